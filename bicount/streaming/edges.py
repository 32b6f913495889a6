"""Edge streams: simple-graph guarantee, windows, running degrees, reservoir, sinks."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from bicount.operators import exact
from bicount.operators.graph import BipartiteGraph, portable_id

EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def stream_edges(spark: SparkSession, path: str, schema: str = EVENTS, files_per_trigger: int = 1) -> DataFrame:
    """(ts, l, r) from Parquet files of events as they arrive."""
    df = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)
    return as_edges(df)


def as_edges(events: DataFrame) -> DataFrame:
    return events.select(F.col("ts").cast("timestamp").alias("ts"), F.col("user_id").alias("l"), F.get_json_object("props", "$.k").cast("long").alias("r")).na.drop(subset=["l", "r"])


def with_lateness(edges: DataFrame, delay: str = "1 hour") -> DataFrame:
    return edges.withWatermark("ts", delay)


def dedupe_edges(edges: DataFrame) -> DataFrame:
    """First occurrence of each edge within the watermark."""
    return edges.dropDuplicatesWithinWatermark(["l", "r"])


def windowed_edges(edges: DataFrame, kind: str = "tumbling", size: str = "1 day", slide: str = "6 hours", gap: str = "30 minutes") -> DataFrame:
    """(w, l, r, n): edges per tumbling, sliding or session window."""
    w = {"tumbling": lambda: F.window("ts", size), "sliding": lambda: F.window("ts", size, slide), "session": lambda: F.session_window("ts", gap)}[kind]()
    return edges.groupBy(w.alias("w"), "l", "r").agg(F.count("*").alias("n"))


def window_counts(edges: DataFrame) -> DataFrame:
    """(w, butterflies, paths, coefficient) from windowed edges; batch operators keyed by window."""
    g = BipartiteGraph(edges.select(F.col("w.start").cast("string").alias("w"), "l", "r").distinct(), ("w",))
    bf, p3 = exact.butterflies(g).withColumnRenamed("total", "bf"), exact.three_paths(g).withColumnRenamed("total", "p3")
    return p3.join(bf, "w", "left").select("w", F.coalesce("bf", F.lit(0)).cast("long").alias("bf"), F.col("p3").cast("long").alias("p3"), F.when(F.col("p3") > 0, 4 * F.coalesce("bf", F.lit(0)).cast("double") / F.col("p3")).alias("coefficient"))


def stream_degrees(edges: DataFrame) -> DataFrame:
    """Running degree of every left vertex, for update mode."""
    return edges.groupBy("l").agg(F.count("*").alias("d"))


def reservoir(edges: DataFrame, k: int, seed: int = 42) -> DataFrame:
    """Batch form of the reservoir: the k edges of smallest hash, a uniform and mergeable sample."""
    h = portable_id(F.concat_ws(":", F.lit(seed), "l", "r"))
    return edges.select("l", "r", h.alias("h")).distinct().orderBy("h", "l", "r").limit(k)


def stream_reservoir(edges: DataFrame, k: int, seed: int = 42, groups: int = 8) -> DataFrame:
    """(group, l, r, h): per hash group the k edges of smallest hash seen so far; state is k rows a group."""
    h = portable_id(F.concat_ws(":", F.lit(seed), "l", "r"))
    rows = edges.select((F.pmod("l", F.lit(groups))).cast("int").alias("part"), "l", "r", h.alias("h"))

    def keep(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        best = {tuple(x) for x in zip(*state.get, strict=True)} if state.exists else set()
        for f in frames:
            best |= set(zip(f["h"].tolist(), f["l"].tolist(), f["r"].tolist(), strict=True))
            best = set(sorted(best)[:k])
        rows = sorted(best)
        cols = [list(c) for c in zip(*rows, strict=True)]
        state.update(tuple(cols))
        yield pd.DataFrame({"part": key[0], "l": cols[1], "r": cols[2], "h": cols[0]})

    return rows.groupBy("part").applyInPandasWithState(keep, "part int, l long, r long, h long", "h array<long>, l array<long>, r array<long>", "update", GroupStateTimeout.NoTimeout)


def with_profiles(edges: DataFrame, profiles: DataFrame) -> DataFrame:
    """Stream-static join: each edge with its vertex's stored degree."""
    return edges.join(profiles.select(F.col("id").alias("l"), "d"), "l", "left")


def coactive(a: DataFrame, b: DataFrame, within: str = "1 hour") -> DataFrame:
    """Stream-stream interval join: two users on the same right vertex within the interval."""
    x = a.select(F.col("ts").alias("ts_a"), F.col("l").alias("u"), "r").withWatermark("ts_a", within)
    y = b.select(F.col("ts").alias("ts_b"), F.col("l").alias("v"), F.col("r").alias("r_b")).withWatermark("ts_b", within)
    return x.join(y, F.expr(f"r = r_b and u < v and ts_b between ts_a - interval {within} and ts_a + interval {within}")).select("u", "v", "r", "ts_a", "ts_b")


def start(df: DataFrame, checkpoint: str, name: str | None = None, path: str | None = None, each: Callable[[DataFrame, int], None] | None = None, mode: str = "append") -> StreamingQuery:
    """Run what is available into memory, Parquet or a batch function, with recovery from the checkpoint."""
    w = df.writeStream.outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True)
    if each is not None:
        return w.foreachBatch(each).start()
    return w.format("parquet").option("path", path).start() if path else w.format("memory").queryName(name or "edges").start()


def batch_counts(edges: DataFrame) -> DataFrame:
    """(day, bf) of one batch of (ts, l, r): butterflies of every day's edges; for foreachBatch."""
    g = BipartiteGraph(edges.select(F.to_date("ts").cast("string").alias("day"), "l", "r").distinct(), ("day",))
    days = g.edges.select("day").distinct()
    return days.join(exact.butterflies(g), "day", "left").select("day", F.coalesce("total", F.lit(0)).cast("long").alias("bf"))
