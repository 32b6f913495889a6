"""Synthetic bipartite graphs whose edges depend on seed and ids only."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bicount.operators.graph import BipartiteGraph, portable_id


def synthetic_bipartite(spark: SparkSession, n_l: int, n_r: int, m: int, alpha: float = 0.0, seed: int = 42) -> BipartiteGraph:
    """About m edges between fixed sides; ends are drawn with weight falling as rank^-alpha (0: uniform).

    The weighted draw inverts the continuous distribution function, so no table is built.
    """
    unit = lambda s: portable_id(F.concat_ws(":", F.lit(seed), "id", F.lit(s))) / float(1 << 60)
    def end(s: int, n: int):
        if not alpha:
            return F.floor(unit(s) * n)
        k = 1 - alpha
        x = F.exp(unit(s) * F.log(F.lit(float(n)))) if k == 0 else F.pow(unit(s) * (float(n) ** k - 1) + 1, F.lit(1 / k))
        return F.least(F.floor(x - 1), F.lit(n - 1))

    e = spark.range(m).select((end(0, n_l) + 1).cast("long").alias("l"), (end(1, n_r) + 1).cast("long").alias("r"))
    return BipartiteGraph(e.distinct())


def powerlaw_degrees(spark: SparkSession, alpha: float, beta: float, largest: int) -> DataFrame:
    """(id, d): floor(e^alpha / x^beta) vertices of every degree x up to ``largest``."""
    n = F.floor(F.exp(F.lit(alpha)) / F.pow(F.col("d").cast("double"), F.lit(beta))).cast("int")
    rows = spark.range(1, largest + 1).select(F.col("id").alias("d")).withColumn("n", n).where("n > 0")
    return rows.select("d", F.explode(F.sequence(F.lit(1), "n")).alias("k")).select((F.col("d") * 1_000_000_000 + F.col("k")).alias("id"), "d")


def powerlaw_bipartite(spark: SparkSession, alpha: float, beta: float, largest: int, n_r: int, seed: int = 42) -> BipartiteGraph:
    """Left degrees by the power law; each vertex takes distinct right neighbours spread by a hashed start and stride.

    For a prime ``n_r`` any stride visits every right vertex once, so neighbours never repeat.
    """
    d = powerlaw_degrees(spark, alpha, beta, min(largest, n_r))
    h = lambda s: portable_id(F.concat_ws(":", F.lit(seed), "id", F.lit(s)))
    rows = d.select("id", (h(0) % n_r).alias("start"), (h(1) % max(n_r - 1, 1) + 1).alias("stride"), F.explode(F.sequence(F.lit(0).cast("long"), F.col("d") - 1)).alias("k"))
    return BipartiteGraph(rows.select(F.col("id").alias("l"), ((F.col("start") + F.col("k") * F.col("stride")) % n_r + 1).alias("r")).distinct())
