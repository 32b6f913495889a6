"""Vectorised Python forms of a few operators; the built-in forms are the default."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition
from pyspark.sql.functions import pandas_udf, udtf
from pyspark.sql.types import DoubleType, LongType, StructField, StructType

from bicount.operators.graph import BipartiteGraph


@pandas_udf(LongType())
def sorted_overlap(a: pd.Series, b: pd.Series) -> pd.Series:
    """Size of the intersection of two sorted neighbour arrays."""
    return pd.Series([np.intersect1d(x, y, assume_unique=True).size if x is not None and y is not None else 0 for x, y in zip(a, b, strict=True)])


@pandas_udf(DoubleType())
def median_udaf(x: pd.Series) -> float:
    return float(x.median()) if len(x) else 0.0


def cluster_counts(g: BipartiteGraph, key: str) -> DataFrame:
    """(key, bf, p3) of each small graph in one task that holds its edges; use the joins for large ones."""

    def count(part: pd.DataFrame) -> pd.DataFrame:
        name = part[key].iloc[0]
        l, r = (np.unique(part[x].to_numpy(), return_inverse=True)[1] for x in "lr")
        dl, dr = np.bincount(l), np.bincount(r)
        p3 = int(((dl[l] - 1) * (dr[r] - 1)).sum())
        at_r, near_l = np.concatenate([[0], np.cumsum(dr)]), l[np.argsort(r, kind="stable")]
        at_l, near_r = np.concatenate([[0], np.cumsum(dl)]), r[np.argsort(l, kind="stable")]
        ends = 0
        for u in range(len(dl)):  # overlaps of one left vertex with all
            x = near_r[at_l[u] : at_l[u + 1]]
            n = dr[x]
            places = np.arange(n.sum()) + np.repeat(at_r[x] - np.cumsum(n) + n, n)
            xi = np.bincount(near_l[places])
            ends += int((xi * (xi - 1) // 2).sum()) - int(dl[u] * (dl[u] - 1) // 2)
        return pd.DataFrame({key: [name], "bf": [ends // 2], "p3": [p3]})

    return g.edges.groupBy(key).applyInPandas(count, f"{key} string, bf long, p3 long")


@udtf(returnType=StructType([StructField("u", LongType()), StructField("v", LongType())]))
class DrawPairs:
    """Pairs of distinct integers below n for a seed, as a table function."""

    def eval(self, seed: int, t: int, n: int) -> Iterator[tuple[int, int]]:
        rng = np.random.default_rng(seed)
        for u, v in zip(rng.integers(0, n, t).tolist(), rng.integers(0, max(n - 1, 1), t).tolist(), strict=True):
            yield u, v + (v >= u)


@udtf(returnType=StructType([StructField("a", LongType()), StructField("c", LongType())]))
class WedgesOf:
    """Ordered pairs of a sorted neighbour array, for lateral joins over bounded arrays."""

    def eval(self, nbrs: list[int]) -> Iterator[tuple[int, int]]:
        for i, a in enumerate(nbrs):
            for c in nbrs[i + 1 :]:
                yield a, c


class SyntheticBipartite(DataSource):
    """format("bipartite_synthetic"): options n_l, n_r, m, seed, parts."""

    @classmethod
    def name(cls) -> str:
        return "bipartite_synthetic"

    def schema(self) -> str:
        return "l long, r long"

    def reader(self, schema) -> DataSourceReader:
        return _SyntheticReader(self.options)


class _SyntheticReader(DataSourceReader):
    def __init__(self, options: dict) -> None:
        self.n_l, self.n_r, self.m = (int(options[k]) for k in ("n_l", "n_r", "m"))
        self.seed, self.parts = int(options.get("seed", 42)), int(options.get("parts", 4))

    def partitions(self) -> list[InputPartition]:
        return [InputPartition(i) for i in range(self.parts)]

    def read(self, partition: InputPartition) -> Iterator[tuple[int, int]]:
        """The same ends as ``generate.synthetic_bipartite`` without skew, duplicates included."""
        step = -(-self.m // self.parts)
        unit = lambda i, s: int(hashlib.md5(f"{self.seed}:{i}:{s}".encode()).hexdigest()[:15], 16) / float(1 << 60)
        for i in range(partition.value * step, min(self.m, (partition.value + 1) * step)):
            yield int(unit(i, 0) * self.n_l) + 1, int(unit(i, 1) * self.n_r) + 1


def register(spark: SparkSession) -> None:
    spark.udtf.register("draw_pairs", DrawPairs)
    spark.udtf.register("wedges_of", WedgesOf)
    spark.udf.register("sorted_overlap", sorted_overlap)
    spark.dataSource.register(SyntheticBipartite)
    from bicount.functions import local

    local.register(spark)


def overlaps_with(pairs: DataFrame) -> DataFrame:
    """Compare both forms of intersection on columns nu and nv."""
    return pairs.withColumn("built_in", F.size(F.array_intersect("nu", "nv")).cast("long")).withColumn("vectorised", sorted_overlap("nu", "nv"))
