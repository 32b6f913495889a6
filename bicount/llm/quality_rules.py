"""Likelihood-ratio quality rules.

Two multinomials over hashed token uni- and bigrams are estimated from corpus-wide
counts: one from the trusted target (documents labelled good), one from the whole raw
corpus. A document's statistic is the mean over its n-grams of
``log p_target - log p_raw``; a fixed threshold decides. Both multinomials use the same
additive smoothing after the raw counts are scaled to the target's total, so an n-gram
that neither side has seen is neutral.

Two scans: one to count (each task emits at most ``buckets`` rows), one to score. The
table sent to executors has exactly ``buckets`` entries, whatever the input.

Defined results: a null or empty text has no words and fails the base rule; a text
without n-grams has statistic 0; with no target documents every statistic is 0; repeated
rows are scored alike; extra columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bicount.llm import bytescan as bs
from bicount.llm.store import ship

BUCKETS = 1 << 16
SMOOTHING = 8.0
THRESHOLD = -0.15
MIN_WORDS = 20
MAX_REPEAT_PERCENT = 30
WINDOW = 8

_SYMBOL = np.zeros(256, dtype=bool)
_SYMBOL[list(b"#*$%&|<>")] = True
#: 0 space, 1 letters, digits and bytes of multi-byte characters, 2 other ASCII.
_KIND = np.full(256, 2, dtype=np.uint8)
_KIND[bs.IS_SPACE] = 0
for _lo, _hi in ((0x30, 0x39), (0x41, 0x5A), (0x5F, 0x5F), (0x61, 0x7A), (0x80, 0xFF)):
    _KIND[_lo : _hi + 1] = 1

SCHEMA = "doc_id long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, n_grams long, llr double, kept boolean"


def ngram_buckets(data: np.ndarray, off: np.ndarray, buckets: int) -> tuple[np.ndarray, np.ndarray]:
    """Buckets of every uni- and bigram, and the text each belongs to."""
    low = bs.LOWER[data]
    s, e, n = bs.spans(_KIND[low], off)
    h, own = bs.span_hash(low, s, e), bs.owner(n)
    pair = own[1:] == own[:-1]
    two = bs.mix(h[:-1] * np.uint64(0x9FB21C651E98DF25) + h[1:])[pair]
    mask = np.uint64(buckets - 1)
    return np.concatenate([h & mask, two & mask]).astype(np.int64), np.concatenate([own, own[1:][pair]])


def base_counts(data: np.ndarray, off: np.ndarray) -> dict[str, np.ndarray]:
    n = len(off) - 1
    s, e, n_words = bs.words(data, off)
    prefix = bs.prefix_hash(data)
    own = bs.owner(n_words)
    space = bs.IS_SPACE[data]
    out = {"n_words": n_words, "word_chars": bs.count_where(~space & ((data & 0xC0) != 0x80), off), "n_symbols": bs.count_where(_SYMBOL[data], off)}

    ls, le, n_lines = bs.spans(data != 0x0A, off)
    filled = np.concatenate([[0], np.cumsum(~space)])
    ok = filled[le] > filled[ls]
    line_own = bs.owner(n_lines)[ok]
    _, first = np.unique(bs.keyed(line_own, bs.span_hash(data, ls[ok], le[ok], prefix)), return_index=True)
    out["n_dup_lines"] = np.bincount(line_own, minlength=n) - np.bincount(line_own[first], minlength=n)

    h = bs.span_hash(data, s, e, prefix)
    covered = np.zeros(len(h) + 1, dtype=np.int64)
    if len(h) >= WINDOW:
        m = len(h) - WINDOW + 1
        win = np.zeros(m, dtype=np.uint64)
        for j in range(WINDOW):
            win = win * np.uint64(0xC2B2AE3D27D4EB4F) + h[j : j + m]
        at = np.flatnonzero(own[:m] == own[WINDOW - 1 :])
        key = bs.keyed(own[at], win[at])
        order = np.argsort(key)
        same = key[order][1:] == key[order][:-1]
        twice = np.zeros(len(at), dtype=bool)
        twice[order[1:][same]] = twice[order[:-1][same]] = True
        hit = at[twice]
        np.add.at(covered, hit, 1)
        np.add.at(covered, hit + WINDOW, -1)
    out["n_repeat_words"] = np.bincount(own[np.cumsum(covered[:-1]) > 0], minlength=n)
    return out


def corpus_counts(docs: DataFrame, trusted: DataFrame, id_col: str = "doc_id", text_col: str = "text", buckets: int = BUCKETS) -> np.ndarray:
    """(2, buckets) counts: all documents, and those whose id is in ``trusted``."""
    ship(docs.sparkSession)
    mark = trusted.select(F.col(id_col).alias("_id")).where("_id is not null").distinct().withColumn("_good", F.lit(True))
    rows = docs.select(F.col(id_col).alias("_id"), F.col(text_col).alias("_text")).join(mark.hint("merge"), "_id", "left").select("_text", F.coalesce("_good", F.lit(False)).alias("_good"))

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen = np.zeros((2, buckets), dtype=np.int64)
        for batch in batches:
            good = batch.column(1).to_numpy(zero_copy_only=False).astype(bool)
            for i, j, data, off in bs.chunked(*bs.flat_bytes(batch.column(0))):
                b, own = ngram_buckets(data, off, buckets)
                seen[0] += np.bincount(b, minlength=buckets)
                seen[1] += np.bincount(b[good[i:j][own]], minlength=buckets)
        at = np.flatnonzero(seen[0])
        yield pa.RecordBatch.from_arrays([pa.array(at.astype(np.int32)), pa.array(seen[0][at]), pa.array(seen[1][at])], names=["b", "r", "t"])

    summed = rows.mapInArrow(count, "b int, r long, t long").groupBy("b").agg(F.sum("r").alias("r"), F.sum("t").alias("t"))
    out = np.zeros((2, buckets), dtype=np.int64)
    got = summed.toPandas()  # at most ``buckets`` rows
    out[0, got["b"]], out[1, got["b"]] = got["r"], got["t"]
    return out


def log_ratios(counts: np.ndarray, smoothing: float = SMOOTHING) -> np.ndarray:
    raw, target = counts.astype(float)
    share = target.sum() / raw.sum() if raw.sum() else 0.0
    return np.log((target + smoothing) / (raw * share + smoothing))


def judge(data: np.ndarray, off: np.ndarray, ratios: np.ndarray, threshold: float) -> dict[str, np.ndarray]:
    """Base counts, statistic and verdict of each text."""
    c = base_counts(data, off)
    n_texts = len(off) - 1
    b, own = ngram_buckets(data, off, len(ratios))
    n = np.bincount(own, minlength=n_texts)
    c["base_failed"] = (c["n_words"] < MIN_WORDS) | (100 * c["n_repeat_words"] > MAX_REPEAT_PERCENT * c["n_words"])
    c["n_grams"], c["llr"] = n, bs.total(ratios[b], own, n_texts) / np.maximum(n, 1)
    c["kept"] = ~c["base_failed"] & (c["llr"] >= threshold)
    return c


def apply_rules(docs: DataFrame, trusted: DataFrame, id_col: str = "doc_id", text_col: str = "text", buckets: int = BUCKETS, smoothing: float = SMOOTHING, threshold: float = THRESHOLD) -> DataFrame:
    """Base counts, statistic and verdict of every document."""
    ratios = log_ratios(corpus_counts(docs, trusted, id_col, text_col, buckets), smoothing)
    names = [x.split()[0] for x in SCHEMA.split(", ")]

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i, j, data, off in bs.chunked(*bs.flat_bytes(batch.column(1))):
                c = judge(data, off, ratios, threshold)
                cols = [c[k] if c[k].dtype.kind in "bf" else c[k].astype(np.int64) for k in names[1:]]
                yield pa.RecordBatch.from_arrays([batch.column(0)[i:j], *map(pa.array, cols)], names=names)

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(score, SCHEMA)
