"""Balanced label propagation: documents into shards of equal row counts.

Documents with equal texts are linked. What moves is a cell: the members of a link group
that share one of ``LANES`` hash lanes, so a small group moves document by document and
a group of any size is at most ``LANES`` rows of state. Cells start in shards given by
their hash. In each round every group names the shard with room that holds most of its
members, of equal ones the one a hash of group and shard prefers, so that requests flow
both ways between shards; cells elsewhere ask to move there unless more members are where
they are. Requests between two shards are met up to a quota: the room of the target plus
what leaves it in exchange. While cells move, shards may hold ``SLACK`` more than their
share, lone documents not counted. Which requests are met is decided by a hash, so no task holds a shard's queue.
Groups larger than a shard spill into the next one that has room. Rounds go on until
few cells ask, or ``PATIENCE`` rounds in a row have not made them fewer.

The last step makes sizes exact (law ``rows``: counts at most one apart). A shard keeps
its linked documents up to its count, groups one after another; what is beyond it and all
lone documents fill the places left over, in order. So besides groups that propagation
left apart, only a group on an overfull shard's limit or on a cut of that order is divided. Positions come from
counts of small pieces of that order (large groups by lane), never from sorting everything
in one task.

DataFrame functions only; of the documents the driver sees matrices of
shards x shards and sums per shard.

Defined results: null texts are empty texts of size 8 and form one group; rows that
repeat an id are separate documents; null ids are placed like others; fewer documents
than shards leave shards empty; extra columns are ignored.
"""

from __future__ import annotations

import itertools
import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from bicount.llm.store import stash

SHARDS = 24
#: Room of a shard beyond its share, as a part of it; the last step evens sizes again.
SLACK = 0.05
#: Share of the linked rows that may still ask when rounds end, and rounds without a new low of it.
FEW = 0.001
PATIENCE = 3
LANES = 4096
LARGE = 2_000
BUCKET_ROWS = 500


def _entry(values: list[float], at: Column) -> Column:
    """Element of a short constant list."""
    return F.get(F.array(*[F.lit(float(v)) for v in values]), at)


def _loads(cells: DataFrame, shards: int) -> list[int]:
    out = [0] * shards
    for r in cells.groupBy("shard").agg(F.sum("n").alias("n")).collect():  # one row a shard
        out[r["shard"]] = r["n"]
    return out


def propagate(state: DataFrame, n_rows: int, shards: int = SHARDS, rounds: int | None = None) -> DataFrame:
    """New shards of cells (g, lane, n, members, shard) of linked documents, after ``rounds``
    or when they settle; lone documents, which go anywhere, leave room for them."""
    load = _loads(state, shards)
    capacity = math.ceil(n_rows / shards * (1 + SLACK))
    of_group, of_part = Window.partitionBy("g"), Window.partitionBy("g", "shard")
    linked, least, since = state.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n")).first()["n"], math.inf, 0
    for turn in itertools.count() if rounds is None else range(rounds):
        room = [max(0, capacity - n) for n in load]
        best = F.max(F.when(_entry(room, F.col("shard")) > 0, F.struct("held", F.xxhash64("g", "shard").alias("rank"), "shard"))).over(of_group)
        asking = (
            state.withColumn("held", F.sum("n").over(of_part)).withColumn("best", best)
            .withColumn("to", F.col("best.shard"))
            .withColumn("asks", F.coalesce((F.col("to") != F.col("shard")) & ((F.col("best.held") > F.col("held")) | ((F.col("best.held") == F.col("held")) & (F.col("best.rank") > F.xxhash64("g", "shard")))), F.lit(False)))
        )
        asked = {(r["shard"], r["to"]): r["n"] for r in asking.where("asks").groupBy("shard", "to").agg(F.sum("n").alias("n")).collect()}
        least, since = (sum(asked.values()), 0) if sum(asked.values()) < least else (least, since + 1)
        if not asked or rounds is None and (sum(asked.values()) <= FEW * linked or since >= PATIENCE):
            break
        into = [sum(n for (_, b), n in asked.items() if b == s) for s in range(shards)]
        chance = [0.0] * (shards * shards)
        for (a, b), n in asked.items():
            chance[a * shards + b] = min(1.0, (min(n, asked.get((b, a), 0)) + room[b] * n / into[b]) / n)
        coin = F.pmod(F.xxhash64("g", "lane", F.lit(turn)), F.lit(1 << 30)) / float(1 << 30)
        goes = F.col("asks") & (coin < _entry(chance, (F.col("shard") * shards + F.col("to")).cast("int")))
        state = stash(asking.select("g", "lane", "n", "members", F.when(goes, F.col("to")).otherwise(F.col("shard")).cast("int").alias("shard")), f"round-{turn}")
        load = _loads(state, shards)
    return state


def assign(docs: DataFrame, shards: int = SHARDS, rounds: int | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot, grown_shard, group of every document."""
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), (F.octet_length(text) + 8).cast("long").alias("size"), F.crc32(text).alias("text_crc32"), F.xxhash64(text, F.crc32(text)).alias("g"))
    rows = stash(rows.withColumn("lane", F.pmod(F.xxhash64("doc_id", F.lit("lane")), F.lit(LANES)).cast("int")), "rows")
    cells = rows.groupBy("g", "lane").agg(F.count("*").alias("n"))
    cells = cells.withColumn("members", F.sum("n").over(Window.partitionBy("g"))).where("members > 1")
    cells = stash(cells.withColumn("shard", F.pmod(F.xxhash64("g", "lane"), F.lit(shards)).cast("int")), "cells")
    n_rows = rows.count()
    placed = propagate(cells, n_rows, shards, rounds).select("g", "lane", "shard", (F.col("members") > LARGE).alias("large"))

    base, extra = divmod(n_rows, shards)
    share = [base + (s < extra) for s in range(shards)]
    buckets = max(16, -(-n_rows // (shards * BUCKET_ROWS)))
    # lone documents lie in as many queues, numbered -1 and below
    queue = -1 - F.pmod(F.xxhash64("g", "doc_id"), F.lit(shards)).cast("int")
    laid = rows.join(placed, ["g", "lane"], "left").withColumns({"shard": F.coalesce("shard", queue), "large": F.coalesce("large", F.lit(False))})
    laid = laid.withColumns({"bucket": F.pmod(F.xxhash64("g", F.lit("bucket")), F.lit(buckets)), "strip": F.when(F.col("large"), F.col("lane")).otherwise(-1)})
    piece = ["shard", "bucket", "strip"]
    sizes = stash(laid.groupBy(*piece).agg(F.count("*").alias("n")), "pieces")
    linked = {r["shard"]: r["n"] for r in sizes.groupBy("shard").agg(F.sum("n").alias("n")).collect()}  # one row a shard and queue
    stays = [min(linked.get(s, 0), share[s]) for s in range(shards)]
    over = list(itertools.accumulate((linked.get(s, 0) - stays[s] for s in range(shards)), initial=0))
    waits = list(itertools.accumulate((linked.get(-1 - s, 0) for s in range(shards)), initial=over[-1]))
    free = list(itertools.accumulate((share[s] - stays[s] for s in range(shards)), initial=0))

    earlier = Window.partitionBy("shard").orderBy("bucket", "strip").rowsBetween(Window.unboundedPreceding, -1)
    sizes = sizes.select(*piece, F.coalesce(F.sum("n").over(earlier), F.lit(0)).alias("before"))
    inside = Window.partitionBy(*piece).orderBy("g", "doc_id", "size")
    lone = F.col("shard") < 0
    kept = ~lone & (F.col("at") < _entry(stays, F.col("shard")))
    queued = F.when(lone, F.col("at") + _entry(waits, -1 - F.col("shard"))).otherwise(F.col("at") + _entry([o - k for o, k in zip(over, stays, strict=False)], F.col("shard"))).cast("long")
    fills = sum((F.col("q") >= n).cast("int") for n in free[1:-1]) if shards > 1 else F.lit(0)
    return (
        laid.join(sizes, piece).withColumn("at", F.col("before") + F.row_number().over(inside) - 1)
        .withColumns({"kept": kept, "q": queued}).withColumn("fills", fills)
        .select(
            "doc_id", "size", "text_crc32", F.lit("rows").alias("law"), F.when(F.col("kept"), F.col("shard")).otherwise(F.col("fills")).alias("shard"),
            F.when(F.col("kept"), F.col("at")).otherwise(F.col("q") + _entry([k - f for k, f in zip(stays, free, strict=False)], F.col("fills"))).cast("long").alias("slot"),
            F.lit(None).cast("int").alias("grown_shard"), F.col("g").alias("group_hash"),
        )
    )


def divided(placed: DataFrame) -> DataFrame:
    """One row: linked groups, groups in more than one shard, and rows outside their group's largest part."""
    parts = placed.groupBy("group_hash", "shard").agg(F.count("*").alias("n"))
    groups = parts.groupBy("group_hash").agg(F.sum("n").alias("n"), F.max("n").alias("most"), F.count("*").alias("parts")).where("n > 1")
    return groups.agg(F.count("*").alias("groups"), F.sum((F.col("parts") > 1).cast("long")).alias("divided_groups"), F.sum(F.col("n") - F.col("most")).alias("rows_apart"), F.sum("n").alias("linked_rows"))
