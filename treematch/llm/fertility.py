"""Quality rules: base counts of a text, and how a public tokenizer takes it.

A vocabulary with byte fallback encodes every word. Three measures come of it: characters per token (fertility), the share of
byte-fallback tokens, and the entropy of the text's tokens against the most that so many tokens could have.
Each language has a band for each measure at every size, around the median of all its documents (a script's band where the
language is null). No other language's band judges it: few documents make a band wider (by ``FEW`` documents' worth), and only
the trend of entropy over length leans on all documents then. Widths are in median
deviations and allow for length: fertility and fallback vary with the root of the token count, entropy is taken
against the language's line over the log of the token count. A document is rejected when its shortfalls in fertility and
entropy together pass ``DEVIATIONS``, or any measure exceeds twice that. Bands rest on all documents; nothing is sampled.

Defined results: null, empty and blank texts have no words: base_failed, not kept; rows that repeat an id are
separate rows; an empty table gives no rows."""

from __future__ import annotations

import math
from array import array
from collections import Counter
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treematch.llm.common import Memo, forget, materialize, remembered, slices, words_of

SYMBOLS = "#*$%&|<>"
WINDOW = 8
FEW = 10.0
DEVIATIONS = 8.0
SHORT = 200.0  # tokens below which entropy counts for less
PIECES = 32_000
LEAST_DEVIATION = {"c": 0.3, "f": 0.05, "h": 0.02}  # so that uniform corpora don't reject trifles
_rng = np.random.default_rng(8)
_MIX = _rng.integers(1, 1 << 63, WINDOW, dtype=np.uint64) | np.uint64(1)


def repeated_words(words: list[str], window: int = WINDOW) -> int:
    """Words that lie in a window of ``window`` words which the text holds twice or more. Windows are found by
    hash; those that share one are compared word by word."""
    n = len(words) - window + 1
    if n < 2:
        return 0
    index: dict[str, int] = {}
    ids = np.fromiter((index.setdefault(w, len(index)) for w in words), np.uint64, len(words))
    if len(index) == len(words):
        return 0
    ids = (ids + np.uint64(1)) * np.uint64(0x9E3779B97F4A7C15)
    ids ^= ids >> np.uint64(29)
    h = ids[:n] * _MIX[0]
    for k in range(1, window):
        h = h + ids[k : k + n] * _MIX[k]
    order = np.argsort(h, kind="stable")
    s = h[order]
    same = s[1:] == s[:-1]
    if not same.any():
        return 0
    hit = np.zeros(n, bool)
    hit[order[1:][same]] = True
    hit[order[:-1][same]] = True
    at = np.flatnonzero(hit).tolist()
    counts = Counter(tuple(words[i : i + window]) for i in at)
    edge = np.zeros(len(words) + 1, np.int64)
    for i in at:
        if counts[tuple(words[i : i + window])] > 1:
            edge[i] += 1
            edge[i + window] -= 1
    return int((np.cumsum(edge[:-1]) > 0).sum())


def duplicate_lines(text: str) -> int:
    seen: set[str] = set()
    n = 0
    for line in text.split("\n"):
        if line in seen:
            n += 1
        elif words_of(line):
            seen.add(line)
    return n


def script_of(text: str) -> str:
    """The script of most letters among the first that occur, told by code point ranges: latin, greek, cyrillic, hebrew, arabic, other."""
    counts: Counter[str] = Counter()
    for c in filter(str.isalpha, text):
        p = ord(c)
        counts["latin" if p < 0x250 else "greek" if p < 0x400 else "cyrillic" if p < 0x530 else "hebrew" if 0x590 <= p < 0x600 else "arabic" if 0x600 <= p < 0x780 else "other"] += 1
    return counts.most_common(1)[0][0] if counts else "none"


_COUNTS = "doc_id long, lang string, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, n_tokens long, chars_per_token double, fallback_share double, entropy_share double"


@remembered
@lru_cache(maxsize=2)
def _tokens(model_path: str) -> tuple[Memo, np.ndarray]:
    """Token ids per word, and which ids are bytes; one per worker process, so that its tasks share what is remembered."""
    from sentencepiece import SentencePieceProcessor

    model = SentencePieceProcessor(model_file=model_path)
    # One word a call: the library's calls for many words start threads each time.
    memo = Memo(lambda w: array("H", model.encode(w)).tobytes(), 200_000)
    return memo, np.array([model.is_byte(k) for k in range(model.get_piece_size())])


def _measure(model_path: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        forget(_tokens)
        memo, is_byte = _tokens(model_path)
        for batch in slices(batches):
            out: list[list] = [[] for _ in range(11)]
            for doc_id, text, lang in zip(*(batch.column(k).to_pylist() for k in range(3)), strict=True):
                text = text or ""
                words = words_of(text)
                chars = sum(map(len, words))
                tokens = np.frombuffer(b"".join(map(memo.__getitem__, words)), np.uint16)
                n = len(tokens)
                counts = np.bincount(tokens) if n else np.zeros(0, int)
                p = counts[counts > 0] / max(n, 1)
                most = math.log2(min(n, len(is_byte))) if n > 1 else 0.0
                row = (
                    doc_id, lang if lang is not None else f"script:{script_of(text)}", len(words), chars, sum(map(text.count, SYMBOLS)), duplicate_lines(text), repeated_words(words), n,
                    chars / n if n else 0.0, float(is_byte[tokens].mean()) if n else 0.0, float(-(p * np.log2(p)).sum() / most) if most else 1.0,
                )
                for column, value in zip(out, row, strict=True):
                    column.append(value)
            kinds = [pa.int64(), pa.string(), *[pa.int64()] * 6, *[pa.float64()] * 3]
            names = [c.split()[0] for c in _COUNTS.split(", ")]
            columns = [pa.array(v, k) for v, k in zip(out, kinds, strict=True)]
            yield pa.RecordBatch.from_arrays(columns + batch.columns[3:], names + batch.schema.names[3:])

    return run


def measure(docs: DataFrame, model: str, carry: list[str] | None = None) -> DataFrame:
    """Counts and measures of every row, and the columns ``carry`` as they are."""
    carry = carry or []
    rows = docs.select(F.col("doc_id").cast("long"), "text", F.col("lang").cast("string"), *carry)
    return rows.mapInArrow(_measure(model), ", ".join([_COUNTS, *(f"{c} {rows.schema[c].dataType.simpleString()}" for c in carry)]))


def _bands(sound: DataFrame) -> DataFrame:
    """Per language: its number of documents, the usual fertility, fallback share and entropy, and their median deviations. One
    line a language, written as a table, so that nothing is collected and small ones are broadcast."""
    trend = sound.agg(F.regr_slope("__tm_h", "__tm_ln").alias("slope")).first()["slope"] or 0.0
    slope = (F.col("n") * F.coalesce("own", F.lit(trend)) + F.lit(FEW * trend)) / (F.col("n") + F.lit(FEW))
    lines = materialize(
        sound.groupBy("lang").agg(
            F.count(F.lit(1)).alias("n"), F.regr_slope("__tm_h", "__tm_ln").alias("own"), F.avg("__tm_h").alias("h"), F.avg("__tm_ln").alias("ln"),
            F.percentile_approx("chars_per_token", 0.5, 2000).alias("mid_c"), F.percentile_approx("fallback_share", 0.5, 2000).alias("mid_f"),
        ).withColumn("slope", slope).select("lang", "n", "slope", (F.col("h") - F.col("slope") * F.col("ln")).alias("intercept"), "mid_c", "mid_f"),
        "bands",
    )
    mid = sound.join(lines, "lang").groupBy("lang").agg(F.percentile_approx(_residual(), 0.5, 2000).alias("mid_h"))
    lines = materialize(lines.join(mid, "lang"), "bands")
    dev = sound.join(lines, "lang").groupBy("lang").agg(
        F.percentile_approx(F.abs(F.col("chars_per_token") - F.col("mid_c")) * F.sqrt("n_tokens"), 0.5, 2000).alias("dev_c"),
        F.percentile_approx(F.abs(F.col("fallback_share") - F.col("mid_f")) * F.sqrt("n_tokens"), 0.5, 2000).alias("dev_f"),
        F.percentile_approx(F.abs(_residual() - F.col("mid_h")), 0.5, 2000).alias("dev_h"),
    )
    return materialize(lines.join(dev, "lang"), "bands")


def _residual():
    return (F.col("__tm_h") - F.col("intercept") - F.col("slope") * F.col("__tm_ln")) * F.least(F.lit(1.0), F.sqrt(F.col("n_tokens") / SHORT))


def judge(docs: DataFrame, model: str, carry: list[str] | None = None, deviations: float = DEVIATIONS) -> DataFrame:
    """Counts, measures, base_failed and kept for every row of ``docs``, and the columns ``carry``."""
    rows = materialize(measure(docs, model, carry), "fertility")
    base_failed = (F.col("n_words") < 20) | (100 * F.col("n_repeat_words") > 30 * F.col("n_words"))
    columns = [*rows.columns, "base_failed"]
    tokens = F.greatest(F.col("n_tokens"), F.lit(2))
    judged = rows.withColumns({"base_failed": base_failed, "__tm_ln": F.log(tokens), "__tm_h": F.col("entropy_share") * F.log2(F.least(tokens, F.lit(PIECES)))})
    sound = judged.where(~F.col("base_failed"))
    names = ("n", "slope", "intercept", "mid_c", "mid_f", "mid_h", "dev_c", "dev_f", "dev_h")
    near = judged.join(_bands(sound).withColumnsRenamed({c: f"__tm_{c}" for c in names}), "lang", "left").withColumnsRenamed({f"__tm_{c}": c for c in names})
    wide = 1 + F.lit(FEW) / F.col("n")
    root = F.sqrt("n_tokens")
    z_c = (F.col("chars_per_token") - F.col("mid_c")) * root / (wide * F.greatest(F.col("dev_c"), F.lit(LEAST_DEVIATION["c"])))
    z_f = (F.col("fallback_share") - F.col("mid_f")) * root / (wide * F.greatest(F.col("dev_f"), F.lit(LEAST_DEVIATION["f"])))
    z_h = (_residual() - F.col("mid_h")) / (wide * F.greatest(F.col("dev_h"), F.lit(LEAST_DEVIATION["h"])))
    low = lambda z: F.pow(F.least(z, F.lit(0.0)), F.lit(2.0))
    bad = (F.sqrt(low(z_c) + low(z_h)) > deviations) | (F.greatest(z_c, z_h) > 2 * deviations) | (z_f > 2 * deviations)
    return near.select(*columns, (~F.col("base_failed") & ~F.coalesce(bad, F.lit(False))).alias("kept"))


def keep_good(docs: DataFrame, model: str) -> DataFrame:
    """The rows of ``docs`` that are kept. A verdict is a function of a row's language and text, which its key hashes (the id only
    spreads copies); so every row has its own verdict, whatever other rows of its id have."""
    shown = lambda c: F.coalesce(F.concat(F.length(c).cast("string"), F.lit(":"), c), F.lit("-"))
    key = F.unhex(F.md5(F.concat(*(shown(F.col(c).cast("string")) for c in ("doc_id", "lang", "text"))).cast("binary")))
    keyed = docs.withColumn("__tm_key", key)
    gone = judge(keyed, model, ["__tm_key"]).where(~F.col("kept")).select("__tm_key").distinct()
    return keyed.join(gone, "__tm_key", "left_anti").select(*docs.columns)
