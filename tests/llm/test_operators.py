"""Every operator on tables with nulls, empty and long texts, ties, repeated rows, no rows, and columns of clashing names."""

import hashlib
import math
import zlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from treematch.llm import addressable, apportion, content_sort, context_mixing, discriminant, fertility, packing, queries, secrets, slot_table, vantage
from treematch.llm.common import byte_words, id_bucket
from treematch.llm.encoding import _load, vocabulary

SF = "/root/testdata/sf0.001"
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, size long, kept boolean, fp string"
WORD = vocabulary("word_bpe_49k.json")
BYTE = vocabulary("byte_bpe_50k.json")
PIECE = vocabulary("piece_bpe_32k.model")
RANKS = vocabulary("byte_bpe_50k.tiktoken")


@pytest.fixture(scope="module")
def rows():
    base = "The quick brown fox jumps over the lazy dog near the river bank while seven wise owls look on and say nothing at all today."
    texts = [None, "", " \n", base, base.upper(), base, base + " More.", "word " * 9000, "é ü ß 中文 😀", "x", base.replace("fox", "cat"), "A b", "a B"]
    out = [(k, t, "en" if k % 3 else None, f"s{k % 3}" if k != 4 else None, len(t or ""), 7, False, "z") for k, t in enumerate(texts)]
    out += [out[3], out[5], (None, base, None, None, 1, 1, None, None), (None, None, None, None, None, None, None, None)]
    return out


@pytest.fixture(scope="module")
def docs(spark, rows):
    return spark.createDataFrame(rows, SCHEMA).repartition(3).cache()


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], SCHEMA)


def low(t):
    return "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in (t or ""))


def test_content_sort(docs, none, rows):
    got = sorted(map(tuple, content_sort.mark_duplicates(docs).collect()), key=str)
    groups = {}
    for r in rows:
        groups.setdefault(low(r[1]), []).append(r[0])
    seen, want = {}, []
    for r in rows:
        n = low(r[1])
        top = max((i for i in groups[n] if i is not None), default=None)
        want.append((r[0], top, len(groups[n]), hashlib.sha256(n.encode()).hexdigest()))
    assert sorted(((g[0], g[1], g[2], g[4]) for g in got), key=str) == sorted(want, key=str)
    kept = [g for g in got if g[3]]
    assert len(kept) == len(groups) and all(g[0] == g[1] for g in kept)
    left = content_sort.drop_duplicates(docs)
    assert left.columns == docs.columns and sorted(low(r["text"]) for r in left.collect()) == sorted(groups)
    assert content_sort.mark_duplicates(none).count() == content_sort.drop_duplicates(none).count() == 0


def test_hot_text_spans_salts(spark):
    many = spark.range(4000).select(F.col("id").alias("doc_id"), F.when(F.col("id") % 3 == 0, F.lit("Same")).otherwise(F.col("id").cast("string")).alias("text"))
    got = content_sort.mark_duplicates(many)
    assert got.where("kept").count() == 4000 - 1334 + 1
    hot = got.where("group_size > 1").agg(F.min("keep_id"), F.max("keep_id"), F.min("group_size"), F.count("*"), F.sum(F.col("kept").cast("int"))).first()
    assert tuple(hot) == (3999, 3999, 1334, 1334, 1)
    assert content_sort.drop_duplicates(many).count() == 4000 - 1334 + 1


def test_slot_table(docs, none, spark):
    names = [f"n{k}" for k in range(5)]
    owner = slot_table.slot_table(names, 101)
    got = slot_table.place(docs.withColumn("slot", F.lit(9)), "doc_id", names, 101)
    assert got.count() == docs.count()
    for r in got.collect():
        h = int(hashlib.md5(("" if r["doc_id"] is None else str(r["doc_id"])).encode()).hexdigest()[:8], 16) % 101
        assert (r["slot"], r["shard"]) == (h, owner[h])
    assert slot_table.place(none, "doc_id", names, 101).count() == 0


def test_mix(docs, none, rows):
    got = apportion.mix(docs, block=4, shard_words=64).collect()
    assert len(got) == len(rows)
    sizes, taken, goal = Counter(), Counter(), {}
    for r in got:
        sizes[r["source"]] += r["size"]
        taken[r["source"]] += r["taken"]
        goal[r["source"]] = r["target"]
        assert 0 <= r["taken"] <= 3 * r["size"] and r["taken"] == r["copies"] * r["size"] + sum(p["b"] - p["a"] for p in r["arcs"])
    order = sorted(sizes, key=lambda s: (s is None, s or ""))
    assert np.allclose([goal[s] for s in order], apportion.targets([sizes[s] for s in order], [k % 3 + 1 for k in range(len(order))]))
    assert all(abs(taken[s] - goal[s]) <= 16 for s in order)
    again = apportion.mix(docs.repartition(5), block=4, shard_words=64).collect()
    assert sorted(map(str, got)) == sorted(map(str, again))
    mixed = apportion.apply_mix(docs, block=4, shard_words=64)
    assert mixed.columns == docs.columns
    of_mix, texts = Counter(), {}
    for r in rows:
        texts.setdefault((r[0], r[3]), []).append(" ".join(w.decode() for w in byte_words(r[1])))
    for r in mixed.collect():
        of_mix[r["source"]] += len(byte_words(r["text"]))
        part = " ".join(w.decode() for w in byte_words(r["text"]))
        assert any(part in t for t in texts[r["doc_id"], r["source"]])
    assert +of_mix == +taken  # rows that repeat an id, or have none, have their own shares
    assert apportion.mix(none).count() == apportion.apply_mix(none).count() == 0


def test_addressable_round_trip(docs, none, rows):
    got = addressable.round_trip(docs, WORD).collect()
    whole = _load(WORD)
    ids = {}
    for r in rows:
        ids.setdefault(r[0], []).append(whole.encode(r[1] or "", add_special_tokens=False).ids + [2])
    at, ends = 0, {}
    for r in sorted(got, key=lambda r: r["start"]):
        assert r["start"] == at
        at += r["n_tokens"]
        ends.setdefault(r["doc_id"], []).append((r["n_tokens"], r["ids_crc32"]))
    want = {k: sorted((len(x), zlib.crc32(np.array(x, "<u4").tobytes())) for x in v) for k, v in ids.items()}
    assert {k: sorted(v) for k, v in ends.items()} == want
    order = [r["doc_id"] for r in sorted(got, key=lambda r: r["start"])]
    assert order == sorted(order, key=lambda x: (x is not None, x))
    assert addressable.round_trip(none, WORD).count() == 0


def test_packing(docs, none, rows):
    got = packing.pack(docs, BYTE, group=5).collect()
    whole, pieces = _load(BYTE), []
    for r in rows:
        ids = whole.encode(r[1] or "", add_special_tokens=False).ids + [0]
        pieces += [(r[0], k, a, n, zlib.crc32(np.array(ids[a : a + n], "<u4").tobytes())) for k, (a, n) in enumerate(packing.cut(len(ids)))]
    assert sorted((tuple(r)[:5] for r in got), key=str) == sorted(pieces, key=str)
    bins = {}
    for r in got:
        bins.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for b in bins.values():
        at = 0
        for offset, n in sorted(b):
            assert offset == at
            at += n
        assert at <= 2048
    assert packing.pack(none, BYTE).count() == 0


def test_secrets(docs, none, rows):
    got = secrets.scan(docs, RANKS).collect()
    assert len(got) == len(rows) and {r["base_sha256"] for r in got} == {hashlib.sha256(b"").hexdigest()}
    assert secrets.scan(none, RANKS).count() == 0


def test_fertility(docs, none, rows):
    got = fertility.judge(docs, PIECE).collect()
    assert len(got) == len(rows)
    by_id = {r["doc_id"]: r for r in got if r["doc_id"] is not None}
    for r in rows:
        if r[0] is None:
            continue
        words = byte_words(r[1])
        g = by_id[r[0]]
        assert (g["n_words"], g["word_chars"], g["n_symbols"]) == (len(words), sum(len(w.decode()) for w in words), sum((r[1] or "").count(c) for c in "#*$%&|<>"))
        assert g["base_failed"] == (len(words) < 20 or 100 * g["n_repeat_words"] > 30 * len(words)) and not (g["base_failed"] and g["kept"])
    assert by_id[7]["n_repeat_words"] == 9000 and by_id[3]["kept"]
    kept = fertility.keep_good(docs, PIECE)
    assert kept.columns == docs.columns and {3, 4, 5, 6, 10} >= {r["doc_id"] for r in kept.collect()} - {None}
    assert fertility.judge(none, PIECE).count() == fertility.keep_good(none, PIECE).count() == 0


def test_simhash(docs, none, rows):
    got = vantage.cluster(docs).collect()
    fps = [(r[0], vantage.fingerprint(r[1])) for r in rows]
    parent = list(range(len(fps)))

    def find(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for i, (_, a) in enumerate(fps):
        for j, (_, b) in enumerate(fps):
            if (a ^ b).bit_count() <= 4:
                parent[find(i)] = find(j)
    want = []
    for i, (d, f) in enumerate(fps):
        ids = [fps[j][0] for j in range(len(fps)) if find(j) == find(i) and fps[j][0] is not None]
        want.append((d, f - (1 << 64) if f >= 1 << 63 else f, min(ids, default=None)))
    assert sorted(map(tuple, got), key=str) == sorted(want, key=str)
    first = vantage.keep_first(docs)
    heads = {w for _, _, w in want if w is not None}
    left = [r["doc_id"] for r in first.collect()]
    assert first.columns == docs.columns and sorted(left) == sorted(heads)  # one row a group; a null id loses against any id
    assert vantage.cluster(none).count() == vantage.keep_first(none).count() == 0


def test_components_of_chains_and_stars(spark):
    edges = [(k, k + 1) for k in range(0, 60)] + [(100, k) for k in range(101, 160)] + [(-5, -9), (7, 7)]
    got = {r["node"]: r["root"] for r in vantage.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert {got[k] for k in range(1, 61)} == {0} and {got[k] for k in range(101, 160)} == {100} and got[-5] == -9


def test_context_mixing(docs, none, rows):
    held = id_bucket(F.col("doc_id"), 7) == 2
    got = context_mixing.score(docs, held).collect()
    assert len(got) == len(rows)
    bucket = lambda d: zlib.crc32(("" if d is None else str(d)).encode()) % 7
    counts = Counter(w for r in rows if bucket(r[0]) != 2 for w in [*byte_words(r[1]), b""])
    n, v = sum(counts.values()), len(counts)
    want = sorted((str(r[0]), bucket(r[0]) == 2, len(x := [*byte_words(r[1]), b""]), sum(counts[w] > 0 for w in x), n, round(sum(math.log10((counts[w] + 1) / (n + v + 1)) for w in x), 6)) for r in rows)
    assert sorted((str(r[0]), *tuple(r)[1:5], round(r[5], 6)) for r in got) == want
    assert all(r["score"] < 0 for r in got)
    assert context_mixing.score(none, held).count() == 0


def test_discriminant(spark, docs, none, rows):
    labels = spark.createDataFrame([(3, 1), (5, 1), (6, 1), (7, 0), (9, 0), (2, 0), (3, 0)], "doc_id long, quality int")
    got = discriminant.score(docs, labels, id_bucket(F.col("doc_id"), 5) == 0).collect()
    assert len(got) == len(rows) and all(0 <= r["score"] <= 1 and r["predicted"] == int(r["score"] >= 0.3) for r in got)
    assert discriminant.score(none, labels, F.lit(False)).count() == 0


def test_held_out_quality(spark):
    df = queries.op2_quadratic_discriminant(spark, "/root/testdata/sf0.01").where("held_out")
    labels = spark.read.parquet("/root/testdata/sf0.01/labels.parquet").select("doc_id", "quality")
    got = df.join(labels, "doc_id").collect()
    assert np.mean([r["predicted"] == r["quality"] for r in got]) > 0.95


def test_registered_queries_cover_their_tables(spark):
    n = spark.read.parquet(f"{SF}/documents.parquet").count()
    for name, q in queries.queries().items():
        if not name.startswith("op10_"):
            assert q(spark, SF).count() == n, name


def test_sql_of_queries(spark):
    import duckdb

    con = duckdb.connect()
    con.sql(f"CREATE VIEW documents AS SELECT * FROM '{SF}/documents.parquet'")
    for name, sql in queries.oracle_sql().items():
        df = queries.queries()[name](spark, SF)
        want = con.sql(sql)
        order = [want.columns.index(c) for c in df.columns]
        assert sorted(map(str, (tuple(r) for r in df.collect()))) == sorted(str(tuple(r[k] for k in order)) for r in want.fetchall()), name


def test_pipeline(spark):
    import corpus_pipeline

    docs = spark.read.parquet(f"{SF}/documents.parquet")
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality_rules", "exact_dedup", "near_dedup", "source_mix", "packing"]
    ids = {r["doc_id"] for r in docs.collect()}
    verdict = {r["doc_id"] for r in fertility.judge(docs, PIECE).where("kept").collect()}
    first = corpus_pipeline.quality_rules(spark, docs, SF)
    assert {r["doc_id"] for r in first.collect()} == verdict < ids
    out = corpus_pipeline.run(spark, SF)
    assert out.where("length > 2048 or offset + length > 2048").count() == 0 and out.count() > 0
    full = out.groupBy("sequence_id").agg(F.sum("length").alias("n")).agg(F.count("*"), F.sum("n")).first()
    assert full[0] <= math.ceil(full[1] / 2048) + 2
