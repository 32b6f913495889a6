"""Packing token sequences by minimum bin slack over a length histogram.

A document's ids are cut into full sequences and one remainder shorter than ``CAPACITY``.
Only the number of remainders of each length matters to the packing, so the driver plans
over a histogram of at most ``CAPACITY - 1`` entries: the longest remaining length opens a
window, a bitset subset-sum finds the multiset of remaining lengths that fills it closest
to capacity, counts are backtracked, and the window is repeated as often as the counts
allow. If slack remains although longer remainders are left, one of them is cut to fill
the window and its tail goes back into the histogram.

Executors then look up every remainder by (length, rank). Ranks are gapless within a
length and are made without a large window: documents are dealt evenly into lanes by
hash, ranked per lane, and shifted by the counts of the lanes before.

Defined results: null texts are empty and hold the end id alone; rows that repeat an id
are packed as separate documents; null ids are kept; an empty table gives no pieces;
extra columns are ignored.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from bicount.llm import tokens
from bicount.llm.store import ship, stash

CAPACITY = 1024
LANE_ROWS = 20_000
TEXTS_AT_ONCE = 1 << 20


def fullest(counts: dict[int, int], room: int) -> dict[int, int]:
    """Multiset of lengths with the largest sum up to ``room``.

    Each length enters as binary parts of its usable count; a bit of ``reach`` stands for
    a sum. Longer lengths come first and are preferred when parts are traced back.
    """
    mask = (2 << room) - 1
    reach, parts = 1, []
    for size in sorted((x for x in counts if x <= room), reverse=True):
        left, k = min(counts[size], room // size), 1
        while left:
            k = min(k, left)
            parts.append((size, k, reach))
            reach |= (reach << (size * k)) & mask
            left -= k
            k *= 2
        if reach >> room & 1:
            break
    total, used = reach.bit_length() - 1, {}
    for size, k, before in reversed(parts):
        if not before >> total & 1:
            used[size] = used.get(size, 0) + k
            total -= size * k
    return used


@dataclass
class Plan:
    """Rank ranges of each length and what happens to them.

    A range is placed (``cut`` 0): ``per`` pieces a window from ``sequence`` on, at
    ``offset``; or cut: heads of ``cut`` ids go to consecutive windows, tails become
    pieces of length - cut with ranks from ``tail`` on.
    """

    length: list[int] = field(default_factory=list)
    end: list[int] = field(default_factory=list)
    begin: list[int] = field(default_factory=list)
    per: list[int] = field(default_factory=list)
    sequence: list[int] = field(default_factory=list)
    offset: list[int] = field(default_factory=list)
    cut: list[int] = field(default_factory=list)
    tail: list[int] = field(default_factory=list)
    sequences: int = 0
    padding: int = 0

    def add(self, **row: int) -> None:
        for name, value in row.items():
            getattr(self, name).append(value)


def plan(histogram: dict[int, int], capacity: int = CAPACITY) -> Plan:
    left = {k: v for k, v in histogram.items() if v}
    at = dict.fromkeys(range(capacity), 0)
    made = dict(left)
    out = Plan()

    def take(size: int, n: int) -> int:
        at[size] += n
        left[size] -= n
        if not left[size]:
            del left[size]
        return at[size] - n

    while left:
        longest = max(left)
        rest = left | {longest: left[longest] - 1}
        used = {k: v for k, v in fullest({k: v for k, v in rest.items() if v}, capacity - longest).items()}
        used[longest] = used.get(longest, 0) + 1
        slack = capacity - sum(k * v for k, v in used.items())
        times = min(left[k] // v for k, v in used.items())
        split = min((k for k in left if k > slack and left[k] > used.get(k, 0)), default=0) if slack else 0
        if split:
            times = min(times, left[split] // (used.get(split, 0) + 1))
        offset = 0
        for size in sorted(used, reverse=True):
            n = used[size]
            begin = take(size, n * times)
            out.add(length=size, begin=begin, end=begin + n * times, per=n, sequence=out.sequences, offset=offset, cut=0, tail=0)
            offset += size * n
        if split:
            begin, tail = take(split, times), split - slack
            out.add(length=split, begin=begin, end=begin + times, per=1, sequence=out.sequences, offset=offset, cut=slack, tail=made.get(tail, 0))
            made[tail] = made.get(tail, 0) + times
            left[tail] = left.get(tail, 0) + times
        elif slack and offset & (offset - 1):
            out.padding += slack * times
        out.sequences += times
    return out


class Placer:
    """Vectorised lookup of remainders in a plan."""

    def __init__(self, p: Plan) -> None:
        self.rows = {k: np.array(getattr(p, k), np.int64) for k in ("length", "begin", "end", "per", "sequence", "offset", "cut", "tail")}
        order = np.lexsort((self.rows["begin"], self.rows["length"]))
        self.rows = {k: v[order] for k, v in self.rows.items()}
        self.key = self._key(self.rows["length"], self.rows["end"])

    @staticmethod
    def _key(length: np.ndarray, rank: np.ndarray) -> np.ndarray:
        return length * np.int64(1 << 50) + rank

    def __call__(self, length: np.ndarray, rank: np.ndarray) -> tuple[np.ndarray, ...]:
        """(item, start, length, sequence, offset) of every piece."""
        item, start = np.arange(len(length)), np.zeros(len(length), np.int64)
        out = []
        while len(item):
            k = np.searchsorted(self.key, self._key(length, rank), side="right")
            r = {name: v[k] for name, v in self.rows.items()}
            nth = rank - r["begin"]
            cut = r["cut"] > 0
            size = np.where(cut, r["cut"], length)
            out.append((item, start, size, r["sequence"] + nth // r["per"], r["offset"] + nth % r["per"] * length))
            item, start, length, rank = item[cut], (start + size)[cut], (length - size)[cut], (r["tail"] + nth)[cut]
        return tuple(np.concatenate(x) for x in zip(*out, strict=True)) if out else (np.zeros(0, np.int64),) * 5


def cut_texts(docs: DataFrame, id_col: str, text_col: str, vocabulary: str, end_id: int, capacity: int) -> DataFrame:
    """doc_id, doc_tokens, full (crc of each full piece), rest (ids of the remainder)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = tokens.encoder(vocabulary)
        for batch in batches:
            texts = [t or "" for t in batch.column(1).to_pylist()]
            i = 0
            while i < len(texts):
                j, size = i, 0
                while j < len(texts) and (j == i or size < TEXTS_AT_ONCE):
                    size += len(texts[j])
                    j += 1
                ids, counts = tokens.with_end(*enc.encode(texts[i:j]), end_id)
                edge = np.concatenate([[0], np.cumsum(counts)])
                full, rest = [], []
                for k in range(j - i):
                    own = ids[edge[k] : edge[k + 1]]
                    whole = len(own) // capacity * capacity
                    flat = own[:whole].astype("<u4").tobytes()
                    full.append([zlib.crc32(flat[p : p + 4 * capacity]) for p in range(0, 4 * whole, 4 * capacity)])
                    rest.append(own[whole:].astype("<u4" if own.itemsize == 4 else "<u2").tobytes())
                yield pa.RecordBatch.from_arrays([batch.column(0)[i:j], pa.array(counts), pa.array(full, pa.list_(pa.int64())), pa.array(rest, pa.binary())], names=["doc_id", "doc_tokens", "full", "rest"])
                i = j

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(run, "doc_id long, doc_tokens long, full array<long>, rest binary")


def pack(docs: DataFrame, capacity: int = CAPACITY, id_col: str = "doc_id", text_col: str = "text", vocabulary: str = tokens.VOCABULARY, end_id: int = 0) -> DataFrame:
    """One row per piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset."""
    spark = docs.sparkSession
    ship(spark)
    width = tokens.encoder(vocabulary).dtype().itemsize
    cut = stash(cut_texts(docs, id_col, text_col, vocabulary, end_id, capacity), "cut")
    sized = cut.withColumn("len", (F.octet_length("rest") / width).cast("long"))
    histogram = {r["len"]: r["n"] for r in sized.groupBy("len").agg(F.count("*").alias("n")).collect()}  # below capacity rows
    n_docs = sum(histogram.values())
    histogram.pop(0, None)
    planned = plan(histogram, capacity)
    shared = spark.sparkContext.broadcast(Placer(planned))

    lanes = max(8, -(-n_docs // LANE_ROWS))
    rows = sized.withColumn("lane", F.pmod(F.xxhash64("doc_id", "doc_tokens", F.crc32("rest")), F.lit(lanes)))
    tally = rows.groupBy("lane", "len").agg(F.count("*").alias("n"), F.sum(F.size("full")).alias("m"))
    so_far = lambda what, w: F.coalesce(F.sum(what).over(w.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    by_lane = tally.groupBy("lane").agg(F.sum("m").alias("m")).select("lane", so_far("m", Window.orderBy("lane")).alias("lane_full"))  # one row a lane
    cells = tally.withColumn("rank0", so_far("n", Window.partitionBy("len").orderBy("lane"))).withColumn("full0", so_far("m", Window.partitionBy("lane").orderBy("len")))
    cells = cells.join(by_lane, "lane").select("lane", "len", "rank0", (F.col("full0") + F.col("lane_full") + planned.sequences).alias("first0"))

    in_cell = Window.partitionBy("lane", "len").orderBy("doc_id", "doc_tokens")
    ranked = (
        rows.withColumn("nth", F.row_number().over(in_cell) - 1).withColumn("full_nth", so_far(F.size("full"), in_cell))
        .join(cells, ["lane", "len"])
        .select("doc_id", "doc_tokens", "full", "rest", "len", (F.col("nth") + F.col("rank0")).alias("rank"), (F.col("full_nth") + F.col("first0")).alias("first"))
    )

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        place = shared.value
        dtype = np.dtype("<u2" if width == 2 else "<u4")
        for batch in batches:
            col = {n: batch.column(k) for k, n in enumerate(batch.schema.names)}
            size, rank, first = (col[n].to_numpy() for n in ("len", "rank", "first"))
            tokens_of = col["doc_tokens"].to_numpy()
            live = np.flatnonzero(size)
            item, start, length, sequence, offset = place(size[live], rank[live])
            item = live[item]
            rest = [np.frombuffer(x.as_buffer(), dtype).astype("<u4") if x.as_py() else None for x in col["rest"]]
            crc = [zlib.crc32(rest[i][s : s + n].tobytes()) for i, s, n in zip(item, start, length, strict=True)]
            begin = (tokens_of - size)[item] + start
            whole = col["full"].to_pylist()
            m = np.array([len(x) for x in whole], np.int64)
            own = np.repeat(np.arange(len(m)), m)
            nth = np.arange(len(own)) - np.repeat(np.cumsum(m) - m, m)
            owner = np.concatenate([own, item])
            cols = [
                col["doc_id"].take(pa.array(owner)),
                np.concatenate([nth * capacity, begin]), np.concatenate([np.full(len(own), capacity), length]),
                np.array([c for x in whole for c in x] + crc, np.int64), tokens_of[owner],
                np.concatenate([first[own] + nth, sequence]), np.concatenate([np.zeros(len(own), np.int64), offset]),
            ]
            yield pa.RecordBatch.from_arrays([cols[0], *map(pa.array, cols[1:])], names=["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"])

    return ranked.mapInArrow(run, "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long")
