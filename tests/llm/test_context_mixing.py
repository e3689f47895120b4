"""The context-mixing model against a slow reference in plain Python: dictionaries for tables, one decision at a time."""

import math
import random
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from treematch.llm import context_mixing as cm
from treematch.llm import queries
from treematch.llm.common import byte_words


def corpus(n=120, seed=3):
    rng = random.Random(seed)
    common = "the of and a in to it is was on he she they red blue cat dog ran sat house garden".split()
    texts = [" ".join(rng.choice(common) if rng.random() < 0.8 else "w" + str(rng.randrange(90)) for _ in range(rng.randrange(1, 40))) for _ in range(n)]
    return [(k, k % 5 == 0, t) for k, t in enumerate([*texts, texts[3], None, "", " \n", "THE Of"])]


def state(n, most, top):
    if n <= 0:
        return 0
    size, share = min(int(math.log2(n)), 5), most / n
    return 2 * (1 + size * 5 + (share >= 0.25) + (share >= 0.5) + (share >= 0.75) + (share >= 1)) + top


def called_states(docs):
    """Both states of every word, document by document, from counts of what follows what."""
    def befores(words):
        for k, w in enumerate(words):
            one = words[k - 1] if k else None
            yield (w, (words[k - 2] if k > 1 else None, one), one)

    follow, ones = {}, Counter()
    for _, held, words in docs:
        for w, two, one in befores(words):
            ones[one] += 1
            if not held:
                follow.setdefault(two, Counter())[w] += 1
                follow.setdefault(("one", one, ""), Counter())[w] += 1
    mark = lambda w: int((cm._hash_words([w]) * cm._M2 >> np.uint64(64 - cm.KEY_WORD))[0])
    out = []
    for _, held, words in docs:
        got = []
        for w, two, one in befores(words):
            pair = []
            for c, ask in ((two, True), (("one", one, ""), ones[one] > 8)):
                counts = Counter(follow.get(c, {}))
                if not held:
                    counts[w] -= 1
                counts = +counts
                top = min(counts, key=lambda x: (-counts[x], mark(x)), default=None)
                pair.append(state(sum(counts.values()), counts[top] if top is not None else 0, top == w) if ask else 0)
            got.append(tuple(pair))
        out.append(got)
    return out


def spell_costs(code, buckets):
    """{word: (training, held-out)} for buckets of {word: (times, held)}; each learns once from all its words before they cost."""
    tables = {}

    def decisions(word):
        data = word + b" "
        for i, byte in enumerate(data):
            for d in range(code.length[byte]):
                node = int(code.nodes[byte, d])
                contexts = [(0, min(i, 15), node)] + [(k, data[max(0, i - k) : i], node) for k in range(1, 5)]
                yield contexts, ("p", data[:i], node) if i >= 4 else None, d, int(code.bits[byte, d])

    for words in buckets:
        for w, (times, _) in words.items():
            for contexts, _, _, bit in decisions(w):
                for c in contexts:
                    tables.setdefault(c, [0, 0])[bit] += times
    out = {}
    for words in buckets:
        prefixes, mixer = {}, cm.Mixer()
        for w, (times, _) in words.items():
            for _, prefix, _, bit in decisions(w):
                if prefix:
                    prefixes.setdefault(prefix, [0, 0])[bit] += times

        def view(contexts, prefix, d, bit, own, prefixes=prefixes):
            pairs = [tables.get(c, (0, 0)) for c in contexts] + [prefixes.get(prefix, (0, 0))]
            pairs = [(max(a - own * (bit == 0), 0), max(b - own * (bit == 1), 0)) for a, b in pairs]
            x = [math.log((b + cm.PRIOR) / (a + cm.PRIOR)) for a, b in pairs]
            order = max((k + 1 for k, (a, b) in enumerate(pairs) if a + b > 0.5), default=0)
            sure = min(int(math.log2(1 + sum(pairs[max(order - 1, 0)])) / 2.5), 3)
            return x, (order * 4 + sure) * 8 + min(d, 7), order

        steps, mass = {}, Counter()
        for w, (times, _) in words.items():
            for contexts, prefix, d, bit in decisions(w):
                if times:
                    x, gate, order = view(contexts, prefix, d, bit, 1)
                    mixed = max(-12, min(12, sum(a * 0.3 for a in x)))
                    error = (bit - 1 / (1 + math.exp(-mixed))) * times
                    mass[gate] += times
                    step = steps.setdefault(gate, [0.0] * 6)
                    for o in range(6):
                        step[o] += error * x[o]
                    bucket = max(0, min(cm.BUCKETS - 1, round((mixed + 8) * 2)))
                    mixer.fixes[order, bucket, bit] += times
        weights = {g: [0.3 + cm.RATE / math.sqrt(1 + 1 / 16) / max(mass[g], 1) * s for s in step] for g, step in steps.items()}
        for w in words:
            costs = []
            for own in (1, 0):
                total = 0.0
                for contexts, prefix, d, bit in decisions(w):
                    x, gate, order = view(contexts, prefix, d, bit, own)
                    mixed = max(-12, min(12, sum(a * b for a, b in zip(x, weights.get(gate, [0.3] * 6), strict=True))))
                    at = max(0.0, min((mixed + 8) * 2, cm.BUCKETS - 1.001))
                    odds = mixer.fixes[order, :, 1] / mixer.fixes[order].sum(axis=1)
                    refined = odds[int(at)] * (1 - at % 1) + odds[int(at) + 1] * (at % 1)
                    p = max(1e-6, min(1 - 1e-6, (1 / (1 + math.exp(-mixed)) + refined) / 2))
                    total += math.log10(p if bit else 1 - p)
                costs.append(total)
            out[w] = costs
    return out


def test_scores_are_those_of_a_slow_reference(spark):
    rows = corpus()
    docs = [(k, held, [*byte_words(t), b""]) for k, held, t in rows]
    df = spark.createDataFrame([(k, t, held) for k, held, t in rows], "doc_id long, text string, held boolean").coalesce(1)
    got = {r["doc_id"]: r for r in cm.score(df.select("doc_id", "text", "held"), F.col("held")).collect()}
    times, others = (Counter(w for _, h, words in docs if h == flag for w in words) for flag in (False, True))
    every = sorted(set(times) | set(others))
    data = b"".join((w + b" ") * times[w] for w in every)
    code = cm.Code(np.bincount(np.frombuffer(data, np.uint8), minlength=256).astype(float))
    begins = np.array(every, "S4").view(np.uint32).astype(np.uint64)
    bucket = cm._part(cm._spread(begins * cm._M1 + np.uint64(9)), 8)
    costs = spell_costs(code, [{w: (times[w], others[w]) for w, b in zip(every, bucket, strict=True) if b == k} for k in range(8)])
    counts, parts = np.zeros(2 * cm.SITUATIONS), {}
    for (k, held, words), states in zip(docs, called_states(docs), strict=True):
        run, codes, spelled = 0, [], 0.0
        for w, (two, one) in zip(words, states, strict=True):
            base = ((two // 2) * cm.CELLS + one // 2) * cm.RUNS + min(run, 3)
            hit = False
            if two > 1:
                hit = bool(two & 1)
                codes.append(2 * base + hit)
            if not hit and one > 1:
                hit = bool(one & 1)
                codes.append(2 * base + cm.SITUATIONS + hit)
            if not hit:
                spelled += costs[w][held]
            run = run + 1 if (two | one) & 1 else 0
        parts[k] = spelled, codes
        if not held:
            np.add.at(counts, codes, 1)
    logs = cm.call_model(counts)
    for k, held, words in docs:
        want = parts[k][0] + sum(logs[c] for c in parts[k][1])
        assert got[k]["score"] == pytest.approx(want, rel=2e-4, abs=2e-3), k
        assert got[k]["bits_per_byte"] == pytest.approx(-want * math.log2(10) / sum(len(w) + 1 for w in words), rel=1e-3)


def test_many_chunks_and_parts_give_what_one_gives(spark, monkeypatch):
    rows = [(k, t, held) for k, held, t in corpus(300, 8)]
    df = spark.createDataFrame(rows, "doc_id long, text string, held boolean")
    chunks = [cm.score(df.repartition(n).select("doc_id", "text", "held"), F.col("held")).orderBy("doc_id").collect() for n in (2, 4)]
    for a, b in zip(*chunks, strict=True):
        assert tuple(a)[:6] == pytest.approx(tuple(b)[:6])


def test_probabilities_sum_to_one_at_most():
    words = sorted({w.encode() for w in "the cat sat on the mat and the dog sat on the rug thereafter theres".split()})
    times = np.full(len(words), 5)
    code = cm.Code(np.bincount(np.frombuffer(b" ".join(words), np.uint8), minlength=256).astype(float))
    assert sum(2.0 ** -code.length) == pytest.approx(1)
    tables, mixer = cm.Tables(len(words)), cm.Mixer()
    tables.add(code, words, times)
    one_byte = [bytes([b]) for b in range(256) if b != 32]
    every = [*words, b"", *one_byte]
    n = np.array([*times, *[0] * (len(every) - len(words))])
    _, held = cm.cost_words(tables, code, mixer, every, n, np.ones(len(every), int))
    assert held[: len(words)].mean() > held[len(words) + 1 :].mean()
    # Frozen, the first byte and what follows: no more than everything.
    flat, owner, place, context, _ = cm.spell(every)
    at, depth, node, bit = code.decisions(flat)
    both = tables.counts.view(np.complex64).ravel().take(tables.slots(context[at], node))
    zeros, ones = (np.hstack([x, np.zeros((len(x), 1), np.float32)]) for x in (both.real, both.imag))
    p = mixer.probability(mixer.mix(zeros, ones, depth))
    logs = np.bincount(owner[at], np.log(np.where(bit == 1, p, 1 - p)), len(every))
    assert np.exp(logs[len(words) :]).sum() <= 1 + 1e-6
    hist = np.zeros(2 * cm.SITUATIONS)
    hist[:200] = np.arange(200)
    assert (10 ** cm.call_model(hist)).reshape(-1, 2).sum(axis=1) == pytest.approx(1)


def test_held_out_texts_score_above_the_base_and_copies_stand_apart(spark):
    rng = random.Random(2)
    vocabulary = ["".join(rng.choice("abcdefghij") for _ in range(rng.randrange(2, 8))) for _ in range(2000)]
    texts = [" ".join(rng.choice(vocabulary) for _ in range(80)) for _ in range(400)]
    rows = [(k, t) for k, t in enumerate([*texts, *texts[:20]])]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    got = {r["doc_id"]: r["score"] / r["n_tokens"] for r in cm.score(df, F.lit(False)).collect()}
    assert max(got[k] for k in range(20, 400)) < min(got[k] for k in [*range(20), *range(400, 420)])
    clean = spark.read.parquet("/root/testdata/sf0.01/labels.parquet").where("quality = 1").select("doc_id")
    held = queries.op8_context_mixing(spark, "/root/testdata/sf0.01").where("held_out").join(clean, "doc_id").collect()
    # The base gives any unknown word one fixed probability, whatever its length, so short corpora leave single texts below it.
    assert sum(r["score"] for r in held) > sum(r["base_score"] for r in held)
    assert sum(r["score"] > r["base_score"] for r in held) > 0.6 * len(held)
