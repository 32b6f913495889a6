"""Benchmark decontamination by q-gram lemma filtering and banded alignment.

Texts and items are compared case-folded with white space collapsed, as UTF-8 bytes. A
stretch of ``n`` item characters that a text repeats with at most ``k = ERROR * n`` edits
shares at least ``n - Q + 1 - k * Q`` q-grams with it, all on diagonals at most ``k``
apart. So:

1. Every q-gram of a text is looked up in the benchmark's index; a hit is a (text
   position, item, item position).
2. Hits are counted per item in diagonal bands; neighbouring bands overlap by ``k``
   diagonals, so that the hits of one repetition are together in some band. Bands below
   the lemma's count go.
3. What remains is verified by local alignment inside the band. A region counts if it
   covers ``n`` item characters within the edit budget, where ``n`` is ``COVER`` of the
   item, at least ``LEAST`` and at most ``MOST`` (shorter items: the whole item). Items
   under 40 bytes get as many edits as still leave a whole q-gram.

Items over ``PART`` bytes are looked for in parts that overlap by more than ``MOST``, so
no region is lost and ``covered`` is that of the widest part. Hits are expanded at most
``HITS`` at a time, by fewer texts or by part of the items, however common a q-gram is.

The index holds a block of items of at most ``BLOCK`` characters and is broadcast; larger
benchmarks pass as several blocks, one after the other over the same rows.

Defined results: null or empty texts and texts without a hit are clean; null or empty
items match nothing; repeated items are reported under each id; repeated rows are judged
alike; an empty benchmark leaves everything clean; extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bicount.llm.store import ship

Q = 8
ERROR = 0.1
COVER, LEAST, MOST = 0.6, 64, 400
BLOCK = 1 << 20
CHUNK = 1 << 20
PART, OVERLAP = 1 << 13, 1 << 10
HITS = 1 << 22
PENALTY = 3
_FILTER_BITS = 22
_MULTIPLIER = np.uint64(0x9E3779B97F4A7C15)
_UNIT = 1 << 40


def normal(text: str | None) -> bytes:
    return " ".join((text or "").casefold().split()).encode("utf-8", "replace")


def grams(data: np.ndarray) -> np.ndarray:
    """The ``Q`` = 8 bytes from every position on, as integers."""
    if len(data) < Q:
        return np.zeros(0, np.uint64)
    two = data[:-1].astype(np.uint64) | data[1:].astype(np.uint64) << np.uint64(8)
    four = two[:-2] | two[2:] << np.uint64(16)
    return four[:-4] | four[4:] << np.uint64(32)


def needed(size: int) -> tuple[int, int, int]:
    """(characters n to cover, edits k, shared q-grams) for an item of ``size`` bytes."""
    n = min(size, max(LEAST, int(np.ceil(COVER * size))), MOST)
    k = int(ERROR * n)
    while k and n - Q + 1 - k * Q < 1:
        k -= 1
    return n, k, max(1, n - Q + 1 - k * Q)


def in_parts(text: bytes) -> list[bytes]:
    if len(text) <= PART:
        return [text]
    return [text[i : i + PART] for i in range(0, len(text) - OVERLAP, PART - OVERLAP)]


@dataclass
class Index:
    names: list[int]
    texts: list[bytes]
    key: np.ndarray
    item: np.ndarray
    at: np.ndarray
    maybe: np.ndarray

    @classmethod
    def of(cls, items: list[tuple[int, str]]) -> Index:
        parts = [(n, part) for n, t in items for part in in_parts(normal(t))]
        names, texts = [n for n, _ in parts], [t for _, t in parts]
        found = [grams(np.frombuffer(t, np.uint8)) for t in texts]
        key = np.concatenate([*found, np.zeros(0, np.uint64)])
        item = np.repeat(np.arange(len(found)), [len(g) for g in found]) if found else np.zeros(0, np.int64)
        at = np.concatenate([*[np.arange(len(g)) for g in found], np.zeros(0, np.int64)])
        order = np.argsort(key, kind="stable")
        maybe = np.zeros(1 << _FILTER_BITS, bool)
        maybe[cls.slot(key)] = True
        return cls(names, texts, key[order], item[order], at[order], maybe)

    @staticmethod
    def slot(key: np.ndarray) -> np.ndarray:
        return (key * _MULTIPLIER) >> np.uint64(64 - _FILTER_BITS)

    def only(self, first: int, last: int) -> Index:
        """The postings of some items."""
        mine = (self.item >= first) & (self.item < last)
        return Index(self.names, self.texts, self.key[mine], self.item[mine], self.at[mine], self.maybe)

    def hits(self, data: np.ndarray, most: int = HITS) -> tuple[np.ndarray, np.ndarray, np.ndarray] | None:
        """(text position, item, item position); None if there are over ``most``."""
        g = grams(data)
        pos = np.flatnonzero(self.maybe[self.slot(g)])
        lo = np.searchsorted(self.key, g[pos], side="left")
        n = np.searchsorted(self.key, g[pos], side="right") - lo
        if n.sum() > most:
            return None
        where = np.repeat(lo - (np.cumsum(n) - n), n) + np.arange(n.sum())
        return np.repeat(pos, n), self.item[where], self.at[where]


def align(item: bytes, texts: list[np.ndarray], penalty: int = PENALTY) -> list[tuple[int, int]]:
    """(item characters covered, edits) of the best local alignment in each band.

    ``texts[c]`` holds, for band c, the text that item position 0 meets on the band's
    first diagonal onwards; all have the length item + width - 1, padded with 0. Scores,
    start and edits of a cell are kept in one integer, so one maximum decides all three.
    """
    m = len(item)
    stacked = np.stack(texts)
    width = stacked.shape[1] - m + 1
    gap = -penalty * _UNIT + 1
    slope = np.arange(width, dtype=np.int64) * gap
    row = np.zeros((len(texts), width), np.int64)
    best, end = np.zeros(len(texts), np.int64), np.zeros(len(texts), np.int64)
    for j in range(m):
        same = stacked[:, j : j + width] == item[j]
        step = np.maximum(row, j << 20)
        new = step + np.where(same, _UNIT, gap)
        new[:, :-1] = np.maximum(new[:, :-1], row[:, 1:] + gap)
        new = np.maximum.accumulate(new - slope, axis=1) + slope
        row = np.maximum(new, (j + 1) << 20)
        top = row.max(1)
        better = (top >> 40) > (best >> 40)
        best, end = np.where(better, top, best), np.where(better, j + 1, end)
    start, edits = (best >> 20) & ((1 << 20) - 1), best & ((1 << 20) - 1)
    return list(zip(np.where(best >> 40 > 0, end - start, 0).tolist(), edits.tolist(), strict=True))


def within_budget(text: bytes, region: np.ndarray, n: int) -> tuple[int, int]:
    """(covered, edits) of the widest part of an item, at least ``n`` long, that some stretch of
    the band matches with at most ``ERROR`` edits a character; (0, 0) without one.

    Least edits from every start of the part at once, row by row of the item.
    """
    item, width = np.frombuffer(text, np.uint8), len(region) - len(text) + 1
    slope, starts = np.arange(width, dtype=np.int32), np.arange(len(text) - n + 1)
    least, best = np.full((len(starts), width), 1 << 20, np.int32), (0, 0)
    for j in range(len(item)):
        if j < len(starts):
            least[j] = 0
        new = least + (region[j : j + width] != item[j])
        new[:, :-1] = np.minimum(new[:, :-1], least[:, 1:] + 1)
        least = np.minimum.accumulate(new - slope, axis=1) + slope
        long = j + 1 - starts[: max(0, j + 2 - n)]
        if len(long):
            edits = least[: len(long)].min(1)
            fit = np.flatnonzero(edits <= ERROR * long)
            if len(fit) and long[fit[0]] > best[0]:
                best = int(long[fit[0]]), int(edits[fit[0]])
    return best


def matches(index: Index, docs: list[bytes]) -> list[tuple[int, int, int, int]]:
    """(document, item, characters covered, edits) of every confirmed region's document and item."""
    # items without a q-gram are looked for as they are
    short = [(d, i, len(t), 0) for i, t in enumerate(index.texts) if 0 < len(t) < Q for d, text in enumerate(docs) if t in text]
    return sorted([*short, *aligned(index, docs, 0, len(index.texts))])


def aligned(index: Index, docs: list[bytes], first_item: int, last_item: int) -> list[tuple[int, int, int, int]]:
    """The same for items with q-grams, numbered from ``first_item`` on."""
    size = np.array([len(d) + 1 for d in docs], np.int64)
    begin = np.concatenate([[0], np.cumsum(size)])
    data = np.frombuffer(b"\0".join(docs) + b"\0", np.uint8)  # no q-gram of an item holds a 0
    found = index.hits(data)
    if found is None and len(docs) > 1:
        half = len(docs) // 2
        return aligned(index, docs[:half], first_item, last_item) + [(d + half, *rest) for d, *rest in aligned(index, docs[half:], first_item, last_item)]
    if found is None and last_item - first_item > 1:
        half = (first_item + last_item) // 2
        return aligned(index.only(first_item, half), docs, first_item, half) + aligned(index.only(half, last_item), docs, half, last_item)
    pos, item, at = found or index.hits(data, 1 << 62)
    if not len(pos):
        return []
    doc = np.searchsorted(begin, pos, side="right") - 1
    need = np.array([needed(len(t)) for t in index.texts], np.int64)
    edits, least = need[item, 1], need[item, 2]
    band = 1 << np.ceil(np.log2(np.maximum(edits + 1, 16))).astype(np.int64)
    longest = max(map(len, index.texts)) + 1
    diagonal = pos - begin[doc] - at + longest
    number, inside = diagonal // band, diagonal % band
    again = inside < edits  # these belong to the band before, too
    doc, item, number = np.concatenate([doc, doc[again]]), np.concatenate([item, item[again]]), np.concatenate([number, number[again] - 1])
    least, band = np.concatenate([least, least[again]]), np.concatenate([band, band[again]])
    span = int(number.max()) + 2
    key = (doc * len(index.texts) + item) * span + number + 1
    uniq, first, count = np.unique(key, return_index=True, return_counts=True)
    keep = first[count >= least[first]]
    out: dict[tuple[int, int], tuple[int, int]] = {}
    by_item: dict[int, list[int]] = {}
    for k in keep.tolist():
        by_item.setdefault(int(item[k]), []).append(k)
    for i, rows in by_item.items():
        text = index.texts[i]
        n, k_edits, _ = needed(len(text))
        pad = int(ERROR * len(text)) + 1
        width = int(band[rows[0]]) + k_edits + 2 * pad
        for c in range(0, len(rows), 512):
            part, regions = rows[c : c + 512], []
            for r in part:
                d = int(doc[r])
                lo = int(number[r]) * int(band[r]) - longest - pad
                region = np.zeros(len(text) + width - 1, np.uint8)
                a, b = max(0, lo), min(len(docs[d]), lo + len(region))
                if b > a:
                    region[a - lo : b - lo] = np.frombuffer(docs[d], np.uint8)[a:b]
                regions.append(region)
            for r, region, (covered, wrong) in zip(part, regions, align(text, regions), strict=True):
                # a part of n characters within the budget scores this much, so the best region does
                if not (covered >= n and wrong <= ERROR * covered) and covered - 3 * wrong >= (1 - 4 * ERROR) * n:
                    covered, wrong = within_budget(text, region, n)
                if covered >= n and wrong <= ERROR * covered:
                    key2 = (int(doc[r]), i)
                    out[key2] = max(out.get(key2, (0, 0)), (covered, -wrong))
    return [(d, i, covered, -wrong) for (d, i), (covered, wrong) in out.items()]


def blocks(items: DataFrame, id_col: str, text_col: str) -> Iterator[list[tuple[int, str]]]:
    """Items in blocks of at most ``BLOCK`` characters (or a single longer item)."""
    rows = items.select(F.col(id_col).cast("long"), F.col(text_col).cast("string")).where(F.col(id_col).isNotNull() & F.col(text_col).isNotNull()).orderBy(id_col)
    block: list[tuple[int, str]] = []
    size = 0
    for name, text in rows.toLocalIterator():
        if block and size + len(text) > BLOCK:
            yield block
            block, size = [], 0
        block.append((name, text))
        size += len(text)
    if block:
        yield block


def contamination(docs: DataFrame, items: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_id: str = "item_id", item_text: str = "text", keep: list[str] | None = None) -> DataFrame:
    """doc_id, item_ids (sorted), n_items, covered, edits (of the widest region), contaminated, kept.

    ``keep`` names further columns to carry.
    """
    spark = docs.sparkSession
    ship(spark)
    keep = keep or []
    if clash := {"doc_id", "_text", "item_ids", "covered", "edits", "n_items", "contaminated", "kept"} & set(keep):
        raise ValueError(f"results have these names: {sorted(clash)}")
    empty = F.array().cast("array<long>")
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("_text"), empty.alias("item_ids"), F.lit(0).cast("long").alias("covered"), F.lit(0).cast("long").alias("edits"), *[F.col(c) for c in keep])
    schema = rows.schema

    for block in blocks(items, item_id, item_text):
        shared = spark.sparkContext.broadcast(Index.of(block))  # at most BLOCK characters

        def run(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            index = shared.value
            for batch in batches:
                texts = batch.column(1).to_pylist()
                i = 0
                while i < len(texts):
                    j, size, part = i, 0, []
                    while j < len(texts) and (j == i or size < CHUNK):
                        part.append(normal(texts[j]))
                        size += len(part[-1])
                        j += 1
                    found, covered, edits = batch.column(2)[i:j].to_pylist(), batch.column(3)[i:j].to_pylist(), batch.column(4)[i:j].to_pylist()
                    for d, k, n, wrong in matches(index, part):
                        found[d].append(index.names[k])
                        if n > covered[d]:
                            covered[d], edits[d] = n, wrong
                    cols = [pa.array([sorted(set(x)) for x in found], pa.list_(pa.int64())), pa.array(covered, pa.int64()), pa.array(edits, pa.int64())]
                    rest = [batch.column(k)[i:j] for k in range(5, batch.num_columns)]
                    yield pa.RecordBatch.from_arrays([batch.column(0)[i:j], batch.column(1)[i:j], *cols, *rest], names=schema.names)
                    i = j

        rows = rows.mapInArrow(run, schema)
    return rows.drop("_text").withColumn("n_items", F.size("item_ids").cast("long")).withColumn("contaminated", F.size("item_ids") > 0).withColumn("kept", F.size("item_ids") == 0)
