"""Quality classifier: a second-order factorisation machine.

Inputs of a score come from the text alone: hashed words (L2-normalised counts), binned
structure statistics (symbols, capitals, digits, punctuation, repetition, lengths) and
metadata that the text itself gives (characters, bytes per character). Language, source,
id and labels are never inputs. Every pair of features interacts through rank-``RANK``
vectors; the pair sum is evaluated in linear time as half the difference between the
square of the sum and the sum of the squares.

Training is AdaGrad on the driver over at most ``SAMPLE`` labelled documents, whose
features executors extract; scoring is one scan of all documents. The model has
``WORDS + STATS * BINS`` rows of fixed size.

Defined results: null and empty texts are scored from their statistics; without usable
labels, or with labels of one class, every score is that class's smoothed share;
repeated rows get equal scores; extra columns are ignored.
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
from bicount.llm.quality_rules import _KIND, base_counts
from bicount.llm.store import ship

WORDS = 1 << 14
RANK = 8
BINS = 10
SAMPLE = 6000
CUT = 0.3

_UPPER = np.zeros(256, bool)
_UPPER[ord("A") : ord("Z") + 1] = True
_LOWER = np.zeros(256, bool)
_LOWER[ord("a") : ord("z") + 1] = True
_DIGIT = np.zeros(256, bool)
_DIGIT[ord("0") : ord("9") + 1] = True


def statistics(data: np.ndarray, off: np.ndarray) -> np.ndarray:
    """(texts, STATS) values, each 0 or more."""
    c = base_counts(data, off)
    n = lambda flag: bs.count_where(flag, off).astype(float)
    size = np.diff(off).astype(float)
    chars = n((data & 0xC0) != 0x80)
    words, lines = np.maximum(c["n_words"], 1), 1 + n(data == 0x0A)
    some = np.maximum(chars, 1)
    upper, lower = n(_UPPER[data]), n(_LOWER[data])
    punctuation = n((_KIND[data] == 2) & (data < 0x80))
    shares = [
        c["n_symbols"] / words, upper / np.maximum(upper + lower, 1), n(_DIGIT[data]) / some, punctuation / words,
        n(data == ord("!")) / words, c["n_repeat_words"] / words, c["n_dup_lines"] / lines, (size - chars) / some,
        n((data == ord(".")) | (data == ord(","))) / words,
    ]
    lengths = [np.log1p(c["n_words"]), np.log1p(chars), c["word_chars"] / words, np.log1p(words / lines), size / some]
    return np.column_stack([np.sqrt(np.minimum(x, 1)) * BINS for x in shares] + lengths)


STATS = 14
FEATURES = WORDS + STATS * BINS


def features(data: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Feature ids, values and number of features of each text; no text has none."""
    n = len(off) - 1
    low = bs.LOWER[data]
    s, e, counts = bs.spans(_KIND[low], off)
    own = bs.owner(counts)
    bucket = (bs.span_hash(low, s, e) & np.uint64(WORDS - 1)).astype(np.int64)
    key, times = np.unique(own * WORDS + bucket, return_counts=True)
    own, ids = key // WORDS, key % WORDS
    times = times.astype(float)
    norm = np.sqrt(np.maximum(bs.total(times * times, own, n), 1))
    bins = np.minimum(statistics(data, off).astype(np.int64), BINS - 1)
    stat_ids = WORDS + np.arange(STATS) * BINS + bins
    all_own = np.concatenate([own, np.repeat(np.arange(n), STATS)])
    order = np.argsort(all_own, kind="stable")
    ids = np.concatenate([ids, stat_ids.ravel()])[order]
    values = np.concatenate([times / norm[own], np.full(n * STATS, 0.5)])[order]
    return ids, values, np.bincount(all_own, minlength=n)


@dataclass
class Machine:
    bias: float
    linear: np.ndarray
    pairs: np.ndarray

    def margin(self, ids: np.ndarray, values: np.ndarray, counts: np.ndarray) -> np.ndarray:
        at = np.concatenate([[0], np.cumsum(counts)[:-1]])
        vx = self.pairs[ids] * values[:, None]
        whole = np.add.reduceat(vx, at)
        parts = np.add.reduceat(vx * vx, at)
        return self.bias + np.add.reduceat(self.linear[ids] * values, at) + 0.5 * (whole * whole - parts).sum(1)

    def probability(self, ids: np.ndarray, values: np.ndarray, counts: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.margin(ids, values, counts), -35, 35)))


def prior(labels: np.ndarray) -> Machine:
    share = (labels.sum() + 1) / (len(labels) + 2)
    return Machine(float(np.log(share / (1 - share))), np.zeros(FEATURES), np.zeros((FEATURES, RANK)))


def train(rows: list[tuple[np.ndarray, np.ndarray]], labels: np.ndarray, epochs: int | None = None, rate: float = 0.08, decay: float = 1e-5, batch: int = 64, seed: int = 7) -> Machine:
    m = prior(labels)
    if not len(labels) or labels.min() == labels.max():
        return m
    if epochs is None:  # few rows are gone over more often
        epochs = max(6, min(60, 36_000 // len(labels)))
    rng = np.random.default_rng(seed)
    m.pairs = rng.normal(0, 0.05, (FEATURES, RANK))
    g0, g1, g2 = 1e-6, np.full(FEATURES, 1e-6), np.full((FEATURES, RANK), 1e-6)
    for _ in range(epochs):
        turn = rng.permutation(len(labels))
        for k in range(0, len(turn), batch):
            pick = turn[k : k + batch]
            ids = np.concatenate([rows[i][0] for i in pick])
            values = np.concatenate([rows[i][1] for i in pick])
            counts = np.array([len(rows[i][0]) for i in pick])
            own = bs.owner(counts)
            miss = (m.probability(ids, values, counts) - labels[pick]) / len(pick)
            vx = m.pairs[ids] * values[:, None]
            whole = np.add.reduceat(vx, np.concatenate([[0], np.cumsum(counts)[:-1]]))
            slope = (miss[own] * values)[:, None] * (whole[own] - vx)
            used, back = np.unique(ids, return_inverse=True)
            d1 = np.bincount(back, weights=miss[own] * values) + decay * m.linear[used]
            d2 = np.column_stack([np.bincount(back, weights=slope[:, f]) for f in range(RANK)]) + decay * m.pairs[used]
            d0 = miss.sum()
            g0 += d0 * d0
            g1[used] += d1 * d1
            g2[used] += d2 * d2
            m.bias -= rate * d0 / np.sqrt(g0)
            m.linear[used] -= rate * d1 / np.sqrt(g1[used])
            m.pairs[used] -= rate * d2 / np.sqrt(g2[used])
    return m


def fit(docs: DataFrame, labels: DataFrame, label_col: str = "quality", sample: int = SAMPLE, id_col: str = "doc_id", text_col: str = "text") -> Machine:
    ship(docs.sparkSession)

    def extract(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i, j, data, off in bs.chunked(*bs.flat_bytes(batch.column(1))):
                ids, values, counts = features(data, off)
                at = np.concatenate([[0], np.cumsum(counts)]).astype(np.int32)
                lists = [pa.ListArray.from_arrays(at, pa.array(x.astype(t))) for x, t in ((ids, np.int32), (values, np.float32))]
                yield pa.RecordBatch.from_arrays([batch.column(0)[i:j], *lists, batch.column(2)[i:j]], names=["_id", "ids", "vals", "label"])

    got = training_sample(docs, labels, label_col, sample, id_col, text_col).mapInArrow(extract, "_id long, ids array<int>, vals array<float>, label int").toArrow()
    order = np.argsort(got["_id"].to_numpy(), kind="stable")
    ids, vals = got["ids"].combine_chunks(), got["vals"].combine_chunks()
    at, flat_ids, flat_vals = ids.offsets.to_numpy(), ids.values.to_numpy(), vals.values.to_numpy().astype(float)
    rows = [(flat_ids[at[i] : at[i + 1]], flat_vals[at[i] : at[i + 1]]) for i in order]
    return train(rows, got["label"].to_numpy()[order].astype(float))


def score(docs: DataFrame, machine: Machine, id_col: str = "doc_id", text_col: str = "text", cut: float = CUT, keep: list[str] | None = None) -> DataFrame:
    """doc_id, held_out, score, predicted; ``keep`` names further columns to carry."""
    ship(docs.sparkSession)
    keep = keep or []
    model = docs.sparkSession.sparkContext.broadcast(machine)  # FEATURES rows, fixed
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), held_out(id_col).alias("held_out"), F.col(text_col).cast("string").alias("_text"), *[F.col(c) for c in keep])
    schema = rows.drop("_text").schema.add("score", "double")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = model.value
        for batch in batches:
            for i, j, data, off in bs.chunked(*bs.flat_bytes(batch.column(2))):
                rest = [batch.column(k)[i:j] for k in range(batch.num_columns) if k != 2]
                yield pa.RecordBatch.from_arrays([*rest, pa.array(m.probability(*features(data, off)))], names=schema.names)

    return rows.mapInArrow(run, schema).withColumn("predicted", (F.col("score") >= cut).cast("int"))
