"""Near-duplicate detection with min-max hashing.

Each permutation of a text's shingle set keeps its minimum and its maximum, so a
signature of ``2 K`` values costs ``K`` hash evaluations per shingle. Values are cut into
bands of ``ROWS``; the number of bands follows from the threshold so that a pair at the
threshold misses every band with probability below ``MISS``.

1. Texts with equal shingle sets form a class (salted, pre-aggregated); the smallest id
   stands for it. Copies are never paired.
2. Stars: in every band bucket each representative is paired with the bucket's smallest
   id. Rows stay linear in bucket members, however large the bucket.
3. Pairs whose signatures agree too little are left out (``least_share``; one at the threshold with probability below ``MISS``, too);
   the rest are confirmed on full shingle sets. Confirmed links give components.
4. Remainder: in buckets that still hold several components, members outside the
   bucket's largest component meet the members of other components block by block, and
   only pairs that reach the threshold on hashed sets come out, to be confirmed in the
   same way. No bucket is capped.
5. Components of all confirmed links; a document's component is its class's.

Defined results: texts without words have an empty set, size 0, and stay alone; shorter
texts than a shingle use their whole word sequence; rows that repeat an id are the same
node; null ids are never linked and are kept; extra columns are ignored.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bicount.llm import bytescan as bs
from bicount.llm.components import connected
from bicount.llm.store import arrow_rows, ship, stash

ROWS = 5
MISS = 1e-6
SALTS = 64
BLOCK = 64
#: Rows of an Arrow batch where each holds two texts, or two blocks of sets.
PAIRS, BLOCK_PAIRS = 500, 16


def bands_for(percent: int) -> int:
    return math.ceil(math.log(MISS) / math.log(1 - (percent / 100) ** ROWS))


def least_share(percent: int) -> float:
    """Share of equal signature values below which a pair at the threshold falls with probability under ``MISS``."""
    n, p = bands_for(percent) * ROWS, percent / 100
    k, below = 0, 0.0
    while (below := below + math.comb(n, k) * p**k * (1 - p) ** (n - k)) < MISS:
        k += 1
    return (k - 0.5) / n


def permutations(n: int, seed: int = 11) -> tuple[np.ndarray, np.ndarray]:
    """Odd multipliers and offsets of ``n`` bijections of 32-bit values."""
    rng = np.random.default_rng(seed)
    return rng.integers(0, 1 << 31, n, dtype=np.uint32) * np.uint32(2) + np.uint32(1), rng.integers(0, 1 << 32, n, dtype=np.uint32)


def shingle_hashes(data: np.ndarray, off: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all word shingles of lower-cased texts, and their number in each text."""
    low = bs.LOWER[data]
    s, e, n = bs.words(low, off)
    h, own = bs.span_hash(low, s, e), bs.owner(n)
    m = len(h) - size + 1
    out, of = np.zeros(0, np.uint64), np.zeros(0, np.int64)
    if m > 0:
        key = np.zeros(m, np.uint64)
        for j in range(size):
            key = key * np.uint64(0xC2B2AE3D27D4EB4F) + h[j : j + m]
        ok = own[:m] == own[size - 1 :]
        out, of = bs.mix(key[ok]), own[:m][ok]
    short = np.flatnonzero((n > 0) & (n < size))
    if len(short):
        first = np.concatenate([[0], np.cumsum(n)[:-1]])
        whole = np.zeros(len(short), np.uint64)
        for k in range(size - 1):
            more = n[short] > k
            at = np.minimum(first[short] + k, len(h) - 1)
            whole = np.where(more, whole * np.uint64(0x9FB21C651E98DF25) + h[at] + np.uint64(k + 1), whole)
        out, of = np.concatenate([out, bs.mix(whole ^ n[short].astype(np.uint64))]), np.concatenate([of, short])
        order = np.argsort(of, kind="stable")
        out, of = out[order], of[order]
    return out, np.bincount(of, minlength=len(n))


def shingle_sets(data: np.ndarray, off: np.ndarray, size: int) -> Iterator[np.ndarray]:
    """The sorted set of each text."""
    h, n = shingle_hashes(data, off, size)
    at = np.concatenate([[0], np.cumsum(n)])
    for i in range(len(n)):
        x = np.sort(h[at[i] : at[i + 1]])
        yield x[np.concatenate([[True], x[1:] != x[:-1]])] if len(x) else x


def signature(x: np.ndarray, a: np.ndarray, b: np.ndarray, block: int = 4096) -> np.ndarray:
    """Minimum and maximum of every permutation, interleaved."""
    v = (x >> np.uint64(32)).astype(np.uint32)
    low, high = np.full(len(a), 0xFFFFFFFF, np.uint32), np.zeros(len(a), np.uint32)
    for k in range(0, len(v), block):
        p = v[k : k + block, None] * a + b
        np.minimum(low, p.min(0), out=low)
        np.maximum(high, p.max(0), out=high)
    return np.column_stack([low, high]).ravel()


def sketch(docs: DataFrame, size: int, percent: int, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n (set size), f1 and f2 (set digest), sig (binary; null for empty sets)."""
    bands = bands_for(percent)
    a, b = permutations((bands * ROWS + 1) // 2)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i, j, data, off in bs.chunked(*bs.flat_bytes(batch.column(1))):
                n, f1, f2, sig = [], [], [], []
                for x in shingle_sets(data, off, size):
                    n.append(len(x))
                    f1.append(int(x.sum(dtype=np.uint64).view(np.int64)))
                    f2.append(int(np.bitwise_xor.reduce(bs.mix(x ^ np.uint64(0x5851F42D4C957F2D))).view(np.int64)) if len(x) else 0)
                    sig.append(signature(x, a, b).tobytes() if len(x) else None)
                yield pa.RecordBatch.from_arrays([batch.column(0)[i:j], pa.array(n, pa.int64()), pa.array(f1, pa.int64()), pa.array(f2, pa.int64()), pa.array(sig, pa.binary())], names=["doc_id", "n", "f1", "f2", "sig"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(run, "doc_id long, n long, f1 long, f2 long, sig binary")


def alike(pairs: DataFrame, least: float) -> DataFrame:
    """Rows of (a, b, sig_a, sig_b) whose signatures agree in at least ``least`` of values."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            x, y = (np.frombuffer(b"".join(batch.column(k).to_pylist()), np.uint32).reshape(batch.num_rows, -1) for k in (2, 3))
            ok = pa.array((x == y).mean(1) >= least)
            yield pa.RecordBatch.from_arrays([batch.column(0).filter(ok), batch.column(1).filter(ok)], names=["a", "b"])

    return pairs.select("a", "b", "sig_a", "sig_b").mapInArrow(run, "a long, b long")


def confirm(pairs: DataFrame, texts: DataFrame, size: int, percent: int) -> DataFrame:
    """Pairs (a, b) whose full shingle sets reach the similarity."""
    one = pairs.join(texts.select(F.col("doc_id").alias("a"), F.col("text").alias("text_a")), "a")
    two = one.join(texts.select(F.col("doc_id").alias("b"), F.col("text").alias("text_b")), "b").select("a", "b", "text_a", "text_b")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sides = []
            for k in (2, 3):
                found: list[np.ndarray] = []
                for _, _, data, off in bs.chunked(*bs.flat_bytes(batch.column(k))):
                    found += shingle_sets(data, off, size)
                sides.append(found)
            ok = []
            for x, y in zip(*sides, strict=True):
                z = np.sort(np.concatenate([x, y]))
                both = int((z[1:] == z[:-1]).sum())
                ok.append(100 * both >= percent * (len(x) + len(y) - both) and both > 0)
            keep = pa.array(ok, pa.bool_())
            yield pa.RecordBatch.from_arrays([batch.column(0).filter(keep), batch.column(1).filter(keep)], names=["a", "b"])

    return two.mapInArrow(run, "a long, b long")


def sketched_sets(texts: DataFrame, wanted: DataFrame, sigs: DataFrame, size: int) -> DataFrame:
    """doc_id, sig, set (sorted upper halves of the shingle hashes) of the wanted ids."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i, j, data, off in bs.chunked(*bs.flat_bytes(batch.column(1))):
                sets = [np.unique((x >> np.uint64(32)).astype(np.uint32)).tobytes() for x in shingle_sets(data, off, size)]
                yield pa.RecordBatch.from_arrays([batch.column(0)[i:j], pa.array(sets, pa.binary())], names=["doc_id", "set"])

    rows = texts.join(wanted, "doc_id", "left_semi").mapInArrow(run, "doc_id long, set binary").dropDuplicates(["doc_id"])
    return rows.join(sigs, "doc_id")


def cross_blocks(open_rows: DataFrame, data: DataFrame, percent: int, least: float) -> DataFrame:
    """Likely links (a, b) between different components of a bucket.

    Members of a bucket are dealt by hash into blocks of about ``BLOCK``; each block of
    members outside the largest component meets each block of the bucket. A pair is
    looked at in its first common band only. Rows between the operators are blocks, and
    only pairs whose hashed sets come within a hundredth of the threshold come out.
    """
    rows = open_rows.join(data, "doc_id").withColumn("block", F.pmod(F.xxhash64("doc_id"), F.col("blocks")))
    member = F.collect_list(F.struct("doc_id", "comp", "sig", "set")).alias("m")
    right = rows.groupBy("key", "band", "main", "block").agg(member).select("key", "band", "main", F.col("m").alias("right"))
    left = rows.where("comp <> main").groupBy("key", "block").agg(member).select("key", F.col("m").alias("left"))

    def side(column: pa.StructArray) -> tuple[np.ndarray, np.ndarray, np.ndarray, list[bytes]]:
        doc, comp, sig, sets = column.flatten()
        return doc.to_numpy(), comp.to_numpy(), np.frombuffer(b"".join(sig.to_pylist()), np.uint32).reshape(len(doc), -1), sets.to_pylist()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            a, b = [], []
            for r in range(batch.num_rows):
                band, main = batch.column(0)[r].as_py(), batch.column(1)[r].as_py()
                (d1, c1, s1, x1), (d2, c2, s2, x2) = side(batch.column(2)[r].values), side(batch.column(3)[r].values)
                same = s1[:, None, :] == s2[None, :, :]
                bands = same[:, :, : same.shape[2] // ROWS * ROWS].reshape(len(d1), len(d2), -1, ROWS).all(3)
                look = (same.mean(2) >= least) & (bands.argmax(2) == band) & (c1[:, None] != c2[None, :]) & ((c2 == main)[None, :] | (d1[:, None] < d2[None, :]))
                sets1, sets2 = ([np.frombuffer(x, np.uint32) for x in xs] for xs in (x1, x2))
                for i, j in zip(*np.nonzero(look), strict=True):
                    z = np.sort(np.concatenate([sets1[i], sets2[j]]))
                    both = int((z[1:] == z[:-1]).sum())
                    if 100 * both >= (percent - 1) * (len(z) - both):
                        a.append(min(int(d1[i]), int(d2[j])))
                        b.append(max(int(d1[i]), int(d2[j])))
            yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], names=["a", "b"])

    return left.join(right, "key").select("band", "main", "left", "right").mapInArrow(run, "a long, b long")


def near_duplicates(docs: DataFrame, size: int = 5, percent: int = 80, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_shingles, component_id, kept for every row of ``docs``."""
    spark = docs.sparkSession
    ship(spark)
    bands, least = bands_for(percent), least_share(percent)
    all_rows = stash(sketch(docs, size, percent, id_col, text_col), "sketch")
    linked = all_rows.where("n > 0 and doc_id is not null")

    # classes of equal sets: two levels, so that no task holds a large class
    salt = F.pmod(F.xxhash64("doc_id"), F.lit(SALTS)).cast("int")
    some = linked.groupBy("n", "f1", "f2", salt.alias("salt")).agg(F.min("doc_id").alias("rep"))
    top = some.groupBy("n", "f1", "f2").agg(F.min("rep").alias("rep"))
    classes = stash(some.select("n", "f1", "f2", "salt").join(top, ["n", "f1", "f2"]), "classes")
    reps = linked.join(classes.select("n", "f1", "f2", F.col("rep").alias("doc_id")).distinct(), ["n", "f1", "f2", "doc_id"], "left_semi").select("doc_id", "sig").dropDuplicates(["doc_id"])

    width = 4 * ROWS
    keys = F.expr(f"transform(sequence(0, {bands - 1}), k -> xxhash64(k, substring(sig, k * {width} + 1, {width})))")
    banded = reps.select("doc_id", F.posexplode(keys).alias("band", "key"))
    shared = stash(banded.groupBy("key").agg(F.min("doc_id").alias("a"), F.max("doc_id").alias("z")).where("a <> z").select("key", "a"), "buckets")
    members = stash(banded.join(shared, "key"), "members")
    sigs = stash(reps.join(members.select("doc_id").distinct(), "doc_id", "left_semi"), "signatures")
    as_side = lambda side: sigs.select(F.col("doc_id").alias(side), F.col("sig").alias(f"sig_{side}"))

    texts = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    stars = members.where("doc_id <> a").select("a", F.col("doc_id").alias("b")).distinct()
    likely = stash(alike(stars.join(as_side("b"), "b").join(as_side("a"), "a"), least), "likely")
    with arrow_rows(spark, PAIRS):
        links = stash(confirm(likely, texts, size, percent), "links")

    # what stars leave open
    label = connected(links).withColumnRenamed("node", "doc_id")
    placed = members.join(label, "doc_id", "left").select("key", "band", "doc_id", F.coalesce("label", "doc_id").alias("comp"))
    sizes = placed.groupBy("key", "comp").agg(F.count("*").alias("c"))
    largest = sizes.groupBy("key").agg(F.count("*").alias("n_comps"), F.max_by("comp", "c").alias("main"), F.sum("c").alias("c")).where("n_comps > 1")
    open_rows = stash(placed.join(largest.select("key", "main", F.ceil(F.col("c") / BLOCK).alias("blocks")), "key"), "open")
    data = stash(sketched_sets(texts, open_rows.select("doc_id").distinct(), sigs, size), "open-sets")
    with arrow_rows(spark, BLOCK_PAIRS):
        rest = stash(cross_blocks(open_rows, data, percent, least), "near-links")
    with arrow_rows(spark, PAIRS):
        more = stash(confirm(rest.distinct(), texts, size, percent), "more-links")
    final = connected(links.unionByName(more))

    known = classes.join(final.withColumnRenamed("node", "rep"), "rep", "left").select("n", "f1", "f2", "salt", F.coalesce("label", "rep").alias("component"))
    out = all_rows.drop("sig").withColumn("salt", salt).join(known, ["n", "f1", "f2", "salt"], "left")
    component = F.when(F.col("doc_id").isNotNull(), F.coalesce("component", "doc_id"))
    return out.select("doc_id", F.col("n").alias("n_shingles"), component.alias("component_id"), F.coalesce(F.col("doc_id") == component, F.lit(True)).alias("kept"))
