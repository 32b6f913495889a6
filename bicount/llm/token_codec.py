"""Token ids in compressed, independently decodable blocks.

Format. A folder holds ``codebook`` (one row: the code length of every id) and
``blocks`` (rows in lanes; lanes and the blocks in them ascend by document id). A block
is one binary value:

    magic "HTB1" | n_docs, n_ids, n_bits, step (uint64) | document ids (int64) | 1 byte a
    document: id present | ids of each document (uint32) | bit offset of every
    ``step``-th id (uint64) | code bits, most significant bit first, padded to 64

All integers are little-endian. Codes are canonical (by length, then id) and at most
``LIMIT`` bits long, from counts over the whole corpus. Any block decodes without the
others, and any checkpoint without the ids before it; the decoder reads all segments of
a block in step through one lookup table.

Texts are encoded once and stashed. If the input's partitions are ascending, disjoint
runs of ids already, they become lanes as they are; otherwise rows are range-partitioned
and sorted.

Defined results: null texts are empty and hold the end id alone; null ids come first;
rows that repeat an id stay separate documents, in any order; an empty table gives no
blocks; extra columns are ignored.
"""

from __future__ import annotations

import struct
import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from bicount.llm import tokens
from bicount.llm.store import remember, shared_dir, ship

LIMIT = 20
STEP = 256
BLOCK_IDS = 1 << 20
MAGIC = b"HTB1"
TEXTS_AT_ONCE = 1 << 20


def code_lengths(counts: np.ndarray, limit: int = LIMIT) -> np.ndarray:
    """Optimal code lengths of at most ``limit`` bits by merging packages level by level.

    Ids with count 0 get no code. A single used id gets one bit.
    """
    used = np.flatnonzero(counts)
    out = np.zeros(len(counts), np.uint8)
    if len(used) < 2:
        out[used] = 1
        return out
    if len(used) > 1 << limit:
        raise ValueError("more ids than codes of the limited length")
    order = used[np.argsort(counts[used], kind="stable")]
    weight = counts[order].astype(np.float64)
    n = len(weight)
    # is_leaf[level]: for the sorted list of a level, which entries are single ids
    levels: list[np.ndarray] = []
    merged = weight
    leaf = np.ones(n, bool)
    for _ in range(limit - 1):
        levels.append(leaf)
        half = len(merged) // 2
        pairs = merged[0 : 2 * half : 2] + merged[1 : 2 * half : 2]
        both = np.concatenate([weight, pairs])
        rank = np.argsort(both, kind="stable")
        merged, leaf = both[rank], rank < n
    levels.append(leaf)
    take = 2 * n - 2
    depth = np.zeros(n, np.int64)
    for leaf in reversed(levels):
        singles = int(leaf[:take].sum())
        depth[:singles] += 1
        take = 2 * (take - singles)
    out[order] = depth
    return out


def canonical(lengths: np.ndarray) -> np.ndarray:
    """Code words by (length, id)."""
    codes = np.zeros(len(lengths), np.uint64)
    order = np.lexsort((np.arange(len(lengths)), lengths))
    order = order[lengths[order] > 0]
    code = before = 0
    for i in order.tolist():
        size = int(lengths[i])
        code <<= size - before
        codes[i] = code
        code, before = code + 1, size
    return codes


def lookup(lengths: np.ndarray, limit: int = LIMIT) -> tuple[np.ndarray, np.ndarray]:
    """(id, length) for every ``limit``-bit prefix."""
    codes = canonical(lengths)
    order = np.lexsort((np.arange(len(lengths)), lengths))
    order = order[lengths[order] > 0]
    width = np.left_shift(1, limit - lengths[order].astype(np.int64))
    ids = np.zeros(1 << limit, np.uint32)
    size = np.ones(1 << limit, np.uint8)
    begin = (codes[order].astype(np.int64)) << (limit - lengths[order].astype(np.int64))
    end = int(begin[-1] + width[-1]) if len(order) else 0
    ids[:end] = np.repeat(order, width)
    size[:end] = np.repeat(lengths[order], width)
    return ids, size


def pack_bits(ids: np.ndarray, codes: np.ndarray, lengths: np.ndarray) -> tuple[bytes, np.ndarray, int]:
    """(bits, bit offset of every id, number of bits)."""
    size = lengths[ids].astype(np.int64)
    end = np.cumsum(size)
    if not len(ids):
        return b"", end, 0
    at = end - size
    word, code = at >> 6, codes[ids]
    room = 64 - (at & 63) - size
    here = np.where(room >= 0, code << np.maximum(room, 0).astype(np.uint64), code >> np.maximum(-room, 0).astype(np.uint64))
    out = np.zeros(int(word[-1]) + 2, np.uint64)
    first = np.flatnonzero(np.concatenate([[True], word[1:] != word[:-1]]))
    out[word[first]] = np.add.reduceat(here, first)
    over = np.flatnonzero(room < 0)
    out[word[over] + 1] += code[over] << (64 + room[over]).astype(np.uint64)
    return out.astype(">u8").tobytes(), at, int(end[-1])


def encode_block(doc_ids: list[int | None], counts: np.ndarray, ids: np.ndarray, codes: np.ndarray, lengths: np.ndarray, step: int = STEP) -> bytes:
    bits, at, n_bits = pack_bits(ids, codes, lengths)
    known = np.array([d is not None for d in doc_ids], np.uint8)
    names = np.array([d or 0 for d in doc_ids], np.int64)
    head = MAGIC + struct.pack("<4Q", len(doc_ids), len(ids), n_bits, step)
    return b"".join([head, names.astype("<i8").tobytes(), known.tobytes(), counts.astype("<u4").tobytes(), at[::step].astype("<u8").tobytes(), bits])


def decode_block(block: bytes, table: tuple[np.ndarray, np.ndarray], limit: int = LIMIT) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(document ids, whether each is known, ids per document, all ids)."""
    if block[:4] != MAGIC:
        raise ValueError("not a token block")
    n_docs, n_ids, n_bits, step = struct.unpack_from("<4Q", block, 4)
    at = 36
    names = np.frombuffer(block, "<i8", n_docs, at)
    known = np.frombuffer(block, np.uint8, n_docs, at + 8 * n_docs).astype(bool)
    counts = np.frombuffer(block, "<u4", n_docs, at + 9 * n_docs)
    at += 13 * n_docs
    n_marks = -(-n_ids // step)
    marks = np.frombuffer(block, "<u8", n_marks, at).astype(np.int64)
    raw = np.concatenate([np.frombuffer(block, np.uint8, offset=at + 8 * n_marks), np.zeros(8, np.uint8)]).astype(np.uint32)
    window = (raw[:-3] << np.uint32(24)) | (raw[1:-2] << np.uint32(16)) | (raw[2:-1] << np.uint32(8)) | raw[3:]
    out = np.zeros((step, n_marks), np.uint32)
    pos, mask = marks.copy(), np.uint32((1 << limit) - 1)
    last = n_ids - (n_marks - 1) * step if n_marks else 0
    ids, size = table
    for k in range(step if n_marks > 1 else last):
        if k == last:
            pos = pos[:-1]
        peek = (window[pos >> 3] >> (np.uint32(32 - limit) - (pos & 7).astype(np.uint32))) & mask
        out[k, : len(pos)] = ids[peek]
        pos += size[peek]
    return names, known, counts.astype(np.int64), out.T.ravel()[:n_ids]


def encode_texts(docs: DataFrame, id_col: str, text_col: str, vocabulary: str, end_id: int) -> DataFrame:
    """doc_id, lane, seq, n, ids (binary), in input order; lanes are ascending runs."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = tokens.encoder(vocabulary)
        lane, seq, before = TaskContext.get().partitionId() << 24, 0, None
        for batch in batches:
            names = batch.column(0).to_pylist()
            texts = [t or "" for t in batch.column(1).to_pylist()]
            i = 0
            while i < len(texts):
                j, size = i, 0
                while j < len(texts) and (j == i or size < TEXTS_AT_ONCE):
                    size += len(texts[j])
                    j += 1
                ids, counts = tokens.with_end(*enc.encode(texts[i:j]), end_id)
                lanes, seqs = [], []
                for d in names[i:j]:
                    if seq and (before is None or d is None or d <= before):
                        lane, seq = lane + 1, 0
                    lanes.append(lane)
                    seqs.append(seq)
                    before, seq = d, seq + 1
                edge = np.concatenate([[0], np.cumsum(counts)]) * ids.itemsize
                raw = pa.LargeBinaryArray.from_buffers(pa.large_binary(), j - i, [None, pa.py_buffer(edge.astype(np.int64).tobytes()), pa.py_buffer(ids.tobytes())]).cast(pa.binary())
                yield pa.RecordBatch.from_arrays([batch.column(0)[i:j], pa.array(lanes, pa.int64()), pa.array(seqs, pa.int64()), pa.array(counts), raw], names=["doc_id", "lane", "seq", "n", "ids"])
                i = j

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(run, "doc_id long, lane long, seq long, n long, ids binary")


def id_counts(encoded: DataFrame, size: int, dtype: type) -> np.ndarray:
    """How often each id occurs; at most ``size`` rows reach the driver."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen = np.zeros(size, np.int64)
        for batch in batches:
            for x in batch.column(0):
                seen += np.bincount(np.frombuffer(x.as_buffer(), dtype), minlength=size)
        at = np.flatnonzero(seen)
        yield pa.RecordBatch.from_arrays([pa.array(at.astype(np.int32)), pa.array(seen[at])], names=["t", "c"])

    got = encoded.select("ids").mapInArrow(run, "t int, c long").groupBy("t").agg(F.sum("c").alias("c")).toPandas()
    out = np.zeros(size, np.int64)
    out[got["t"]] = got["c"]
    return out


def _ascending(encoded: DataFrame) -> bool:
    """Whether the lanes are few and disjoint; the driver gets one row a lane then."""
    lanes = encoded.groupBy("lane").agg(F.min("doc_id").alias("lo"), F.max("doc_id").alias("hi"), F.count("*").alias("n"), F.count("doc_id").alias("k"))
    tasks = encoded.select((F.col("lane") / (1 << 24)).cast("long").alias("p")).distinct().count()
    rows = lanes.limit(2 * tasks + 1).collect()
    if len(rows) > 2 * tasks or any(r.n != r.k for r in rows):
        return False
    rows.sort(key=lambda r: r.lo)
    return all(a.hi < b.lo for a, b in zip(rows, rows[1:], strict=False))


def write(docs: DataFrame, path: str, id_col: str = "doc_id", text_col: str = "text", vocabulary: str = tokens.VOCABULARY, end_id: int = 0) -> None:
    """Encode every document's ids, with ``end_id`` appended, into files under ``path``."""
    spark = docs.sparkSession
    ship(spark)
    enc = tokens.encoder(vocabulary)
    dtype, alphabet = enc.dtype, enc.library.get_vocab_size()
    raw = f"{shared_dir(spark)}/stash-{uuid.uuid4().hex}"
    remember(spark, raw)
    plain = encode_texts(docs, id_col, text_col, vocabulary, end_id)
    plain.write.option("compression", "zstd").parquet(f"{raw}/ids")
    encoded = spark.read.schema(plain.schema).parquet(f"{raw}/ids")
    lengths = code_lengths(id_counts(encoded, alphabet, dtype))
    codes = canonical(lengths)
    spark.createDataFrame([(alphabet, LIMIT, lengths.tobytes())], "alphabet int, bits int, lengths binary").coalesce(1).write.parquet(f"{path}/codebook")
    ordered = _ascending(encoded)
    if not ordered:
        encoded = encoded.repartitionByRange("doc_id").sortWithinPartitions("doc_id")
    book = spark.sparkContext.broadcast((codes, lengths))  # one entry an id of the vocabulary

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own_codes, own_lengths = book.value
        part, names, parts, lane, first, expect, size = TaskContext.get().partitionId(), [], [], None, 0, 0, 0
        own_seq = 0

        def flush() -> Iterator[pa.RecordBatch]:
            if names:
                counts = np.array([len(x) for x in parts], np.int64)
                block = encode_block(names, counts, np.concatenate(parts), own_codes, own_lengths)
                yield pa.RecordBatch.from_arrays([pa.array([lane], pa.int64()), pa.array([first], pa.int64()), pa.array([names[0]], pa.int64()), pa.array([int(counts.sum())], pa.int64()), pa.array([block], pa.binary())], names=["lane", "seq", "first_doc", "n_ids", "block"])

        for batch in batches:
            for d, la, se, x in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2).to_pylist(), batch.column(3), strict=True):
                if not ordered:
                    la, se, own_seq = part, own_seq, own_seq + 1
                if names and (la != lane or se != expect or size >= BLOCK_IDS):
                    yield from flush()
                    names, parts, size = [], [], 0
                if not names:
                    lane, first = la, se
                expect = se + 1
                names.append(d)
                parts.append(np.frombuffer(x.as_buffer(), dtype))
                size += len(parts[-1])
        yield from flush()

    encoded.select("doc_id", "lane", "seq", "ids").mapInArrow(run, "lane long, seq long, first_doc long, n_ids long, block binary").write.option("compression", "uncompressed").parquet(f"{path}/blocks")


def read(spark: SparkSession, path: str, with_ids: bool = True) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 and, if wanted, ids (array<int>) from the files."""
    ship(spark)
    book = spark.read.parquet(f"{path}/codebook").first()
    table = spark.sparkContext.broadcast(lookup(np.frombuffer(bytes(book.lengths), np.uint8), book.bits))  # 2**LIMIT entries
    limit = book.bits
    blocks = spark.read.parquet(f"{path}/blocks")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = ["doc_id", "lane", "seq", "inner", "n_tokens", "ids_crc32"] + ["ids"] * with_ids
        for batch in batches:
            for lane, seq, block in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2), strict=True):
                docs, known, counts, ids = decode_block(block.as_buffer(), table.value, limit)
                edge = np.concatenate([[0], np.cumsum(counts)])
                flat = memoryview(np.ascontiguousarray(ids, "<u4")).cast("B")
                crc = [zlib.crc32(flat[4 * edge[k] : 4 * edge[k + 1]]) for k in range(len(docs))]
                cols = [pa.array(docs, mask=~known), pa.array([lane] * len(docs), pa.int64()), pa.array([seq] * len(docs), pa.int64()), pa.array(edge[:-1]), pa.array(counts), pa.array(crc, pa.int64())]
                if with_ids:
                    cols.append(pa.ListArray.from_arrays(edge.astype(np.int32), pa.array(ids.astype(np.int32))))
                yield pa.RecordBatch.from_arrays(cols, names=names)

    schema = "doc_id long, lane long, seq long, inner long, n_tokens long, ids_crc32 long" + ", ids array<int>" * with_ids
    rows = blocks.select("lane", "seq", "block").mapInArrow(run, schema)
    # a lane's place follows its first document; within a lane blocks follow their first row
    lanes = blocks.groupBy("lane").agg(F.min_by("first_doc", "seq").alias("lead"), F.sum("n_ids").alias("n"))
    before = Window.orderBy(F.col("lead").asc_nulls_first(), "lane").rowsBetween(Window.unboundedPreceding, -1)
    lanes = lanes.select("lane", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("lane_start"))  # one row a written lane
    inside = Window.partitionBy("lane").orderBy("seq").rowsBetween(Window.unboundedPreceding, -1)
    begin = blocks.select("lane", "seq", F.coalesce(F.sum("n_ids").over(inside), F.lit(0)).alias("block_start")).join(lanes, "lane")
    out = rows.join(begin, ["lane", "seq"])
    return out.select("doc_id", (F.col("lane_start") + F.col("block_start") + F.col("inner")).alias("start"), "n_tokens", "ids_crc32", *["ids"] * with_ids)


def round_trip(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", vocabulary: str = tokens.VOCABULARY, end_id: int = 0) -> DataFrame:
    """Write all documents to the shared folder and return what the files hold."""
    spark = docs.sparkSession
    path = f"{shared_dir(spark)}/stash-{uuid.uuid4().hex}"
    remember(spark, path)
    write(docs, path, id_col, text_col, vocabulary, end_id)
    return read(spark, path, with_ids=False)
