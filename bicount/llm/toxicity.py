"""Toxicity: linear classifier over character n-grams scaled by naive Bayes ratios.

Features are hashed n-grams (``SIZES`` characters, A to Z lower-cased, with word
boundaries) present in a text. From at most ``SAMPLE`` labelled documents the smoothed
log-count ratio between the classes is computed for every n-gram; those whose share
differs clearly between classes stay, and a logistic regression is fitted on presence
times ratio. Other n-grams have weight 0, so that a long clean text does not add up noise.

N-grams are taken from the distinct words of a chunk, and only words with a kept n-gram
are expanded again per text.

Defined results: null and empty texts get the model's intercept; without usable labels,
or with labels of one class, every score is that class's smoothed share; repeated rows
get equal scores; extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bicount.llm import bytescan as bs
from bicount.llm.labelled import held_out, training_sample
from bicount.llm.store import ship, stash

BUCKETS = 1 << 18
SIZES = (3, 4, 5, 6)
SAMPLE = 20_000
CLEAR = 4.5
CUT = 0.5


def word_grams(data: np.ndarray, s: np.ndarray, e: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(n-gram bucket, index of its word) over words given by byte ranges.

    A word is hashed with a boundary byte on both sides; words shorter than a size give
    one n-gram, the whole bounded word.
    """
    n = e - s + 2
    at = np.concatenate([[0], np.cumsum(n)])
    buf = np.full(int(at[-1]), 0x20, dtype=np.uint8)
    body = np.arange(at[-1]) - np.repeat(at[:-1], n)
    inner = (body > 0) & (body < np.repeat(n, n) - 1)
    buf[inner] = data[(np.repeat(s, n) + body - 1)[inner]]
    prefix = bs.prefix_hash(buf)
    owner = bs.owner(n)
    first = np.flatnonzero((buf & 0xC0) != 0x80)  # bytes that begin a character
    word = owner[first]
    edge = np.concatenate([[0], np.cumsum(np.bincount(word, minlength=len(n)))])
    k = np.arange(len(first))
    left = edge[word + 1] - k  # characters from here to the word's end
    begin = np.append(first, len(buf))
    grams, own = [], []
    for size in SIZES:
        p = np.flatnonzero((left >= size) | (k == edge[word]))
        grams.append(bs.span_hash(buf, first[p], begin[p + np.minimum(size, left[p])], prefix))
        own.append(word[p])
    return (np.concatenate(grams) & np.uint64(BUCKETS - 1)).astype(np.int64), np.concatenate(own)


def present(data: np.ndarray, off: np.ndarray, wanted: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Distinct (text, n-gram bucket) pairs, sorted; ``wanted`` restricts the buckets."""
    low = bs.LOWER[data]
    s, e, counts = bs.words(low, off)
    if not len(s):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    own = bs.owner(counts)
    h = bs.span_hash(low, s, e)
    _, first, back = np.unique(h, return_index=True, return_inverse=True)
    gram, word = word_grams(low, s[first], e[first])
    if wanted is not None:
        ok = wanted[gram]
        gram, word = gram[ok], word[ok]
    order = np.argsort(word, kind="stable")
    gram, per = gram[order], np.bincount(word, minlength=len(first))
    begin = np.concatenate([[0], np.cumsum(per)[:-1]])
    use = np.flatnonzero(per[back])
    pair = np.unique(own[use] * len(first) + back[use])  # distinct words of each text
    own, w = pair // len(first), pair % len(first)
    n = per[w]
    at = np.repeat(begin[w] - np.concatenate([[0], np.cumsum(n)[:-1]]), n) + np.arange(n.sum())
    pair = np.unique(np.repeat(own, n) * BUCKETS + gram[at])
    return pair // BUCKETS, pair % BUCKETS


@dataclass
class Linear:
    bias: float
    weight: np.ndarray  # BUCKETS, 0 where an n-gram isn't kept

    def probability(self, data: np.ndarray, off: np.ndarray) -> np.ndarray:
        own, gram = present(data, off, self.weight != 0)
        margin = self.bias + bs.total(self.weight[gram], own, len(off) - 1)
        return 1 / (1 + np.exp(-np.clip(margin, -35, 35)))


def ratios(df: np.ndarray, totals: np.ndarray, alpha: float = 1.0) -> np.ndarray:
    """Naive Bayes log-count ratios from (2, BUCKETS) document counts, class 1 over class 0."""
    p, q = df[1] + alpha, df[0] + alpha
    return np.log(p / p.sum()) - np.log(q / q.sum()) if totals.min() else np.zeros(df.shape[1])


def clear(df: np.ndarray, totals: np.ndarray, least: float = CLEAR) -> np.ndarray:
    """N-grams whose shares of the two classes differ by ``least`` standard errors."""
    share = df.sum(0) / totals.sum()
    error = np.sqrt(np.maximum(share * (1 - share), 1e-12) * (1 / totals[0] + 1 / totals[1]))
    return np.abs(df[1] / totals[1] - df[0] / totals[0]) > least * error


def logistic(own: np.ndarray, gram: np.ndarray, labels: np.ndarray, scale: np.ndarray, steps: int = 300, rate: float = 0.2, penalty: float = 2e-4) -> tuple[float, np.ndarray]:
    """Full-batch Adam; returns bias and weights by bucket (with the scale folded in)."""
    used, back = np.unique(gram, return_inverse=True)
    x = scale[used]
    w, b, n = np.zeros(len(used)), float(np.log((labels.sum() + 1) / (len(labels) - labels.sum() + 1))), len(labels)
    m1, m2 = np.zeros(len(used) + 1), np.zeros(len(used) + 1)
    for t in range(1, steps + 1):
        margin = b + np.bincount(own, weights=(w * x)[back], minlength=n)
        miss = (1 / (1 + np.exp(-np.clip(margin, -35, 35))) - labels) / n
        grad = np.append(np.bincount(back, weights=miss[own], minlength=len(used)) * x + penalty * w, miss.sum())
        m1 = 0.9 * m1 + 0.1 * grad
        m2 = 0.999 * m2 + 0.001 * grad * grad
        step = rate / np.sqrt(t) * (m1 / (1 - 0.9**t)) / (np.sqrt(m2 / (1 - 0.999**t)) + 1e-9)
        w, b = w - step[:-1], b - step[-1]
    out = np.zeros(BUCKETS)
    out[used] = w * x
    return float(b), out


def fit(docs: DataFrame, labels: DataFrame, label_col: str = "toxic", sample: int = SAMPLE, id_col: str = "doc_id", text_col: str = "text") -> Linear:
    spark = docs.sparkSession
    ship(spark)
    rows = stash(training_sample(docs, labels, label_col, sample, id_col, text_col), "toxicity-sample")

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        df, n = np.zeros((2, BUCKETS), np.int64), np.zeros(2, np.int64)
        for batch in batches:
            label = batch.column(2).to_numpy()
            n += np.bincount(label, minlength=2)
            for i, j, data, off in bs.chunked(*bs.flat_bytes(batch.column(1))):
                own, gram = present(data, off)
                y = label[i:j][own]
                for c in (0, 1):
                    df[c] += np.bincount(gram[y == c], minlength=BUCKETS)
        at = np.flatnonzero(df.sum(0))
        key = np.concatenate([at, [-1]]).astype(np.int32)
        yield pa.RecordBatch.from_arrays([pa.array(key), *[pa.array(np.append(df[c][at], n[c])) for c in (0, 1)]], names=["g", "n0", "n1"])

    got = rows.mapInArrow(count, "g int, n0 long, n1 long").groupBy("g").agg(F.sum("n0").alias("n0"), F.sum("n1").alias("n1")).toPandas()  # at most BUCKETS + 1 rows
    df, totals = np.zeros((2, BUCKETS)), np.zeros(2)
    for c in (0, 1):
        totals[c] = got.loc[got.g < 0, f"n{c}"].sum()
        df[c, got.g[got.g >= 0]] = got.loc[got.g >= 0, f"n{c}"]
    if not totals.min():
        share = (totals[1] + 1) / (totals.sum() + 2)
        return Linear(float(np.log(share / (1 - share))), np.zeros(BUCKETS))
    r, chosen = ratios(df, totals), clear(df, totals)

    def extract(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i, j, data, off in bs.chunked(*bs.flat_bytes(batch.column(1))):
                own, gram = present(data, off, chosen)
                at = np.concatenate([[0], np.cumsum(np.bincount(own, minlength=j - i))]).astype(np.int32)
                yield pa.RecordBatch.from_arrays([batch.column(0)[i:j], pa.ListArray.from_arrays(at, pa.array(gram.astype(np.int32))), batch.column(2)[i:j]], names=["_id", "g", "label"])

    got = rows.mapInArrow(extract, "_id long, g array<int>, label int").toArrow()
    order = np.argsort(got["_id"].to_numpy(), kind="stable")
    lists = got["g"].combine_chunks()
    at, flat = lists.offsets.to_numpy(), lists.values.to_numpy()
    gram = np.concatenate([flat[at[i] : at[i + 1]] for i in order]).astype(np.int64)
    bias, weight = logistic(bs.owner(np.diff(at)[order]), gram, got["label"].to_numpy()[order].astype(float), r)
    return Linear(bias, weight)


def score(docs: DataFrame, model: Linear, id_col: str = "doc_id", text_col: str = "text", cut: float = CUT) -> DataFrame:
    """doc_id, held_out, score, predicted for every document."""
    ship(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast(model)  # BUCKETS weights, fixed

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        for batch in batches:
            for i, j, data, off in bs.chunked(*bs.flat_bytes(batch.column(2))):
                yield pa.RecordBatch.from_arrays([batch.column(0)[i:j], batch.column(1)[i:j], pa.array(m.probability(data, off))], names=["doc_id", "held_out", "score"])

    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), held_out(id_col).alias("held_out"), F.col(text_col).cast("string").alias("_text"))
    return rows.mapInArrow(run, "doc_id long, held_out boolean, score double").withColumn("predicted", (F.col("score") >= cut).cast("int"))
