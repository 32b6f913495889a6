"""Communities and dense parts of a bipartite graph."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from bicount.operators.exact import butterflies_per_edge
from bicount.operators.graph import BipartiteGraph, degrees
from bicount.sources.scratch import shared_dir


def _cut(df: DataFrame) -> DataFrame:
    """End the lineage in the shared checkpoint folder, where the session names one."""
    shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def label_propagation(g: BipartiteGraph, rounds: int = 5) -> DataFrame:
    """(side, id, label): each side in turn takes its neighbours' commonest label, ties to the smallest.

    Counts per (vertex, label) are pre-aggregated, so a hub is never one task's list.
    """
    label = {"l": degrees(g, "l").select("id", F.col("id").alias("label")), "r": None}
    for _ in range(rounds):
        for side, other in (("r", "l"), ("l", "r")):
            if label[other] is None:
                continue
            votes = g.edges.join(label[other].select(F.col("id").alias(other), "label"), other).groupBy(F.col(side).alias("id"), "label").agg(F.count("*").alias("n"))
            best = votes.groupBy("id").agg(F.max(F.struct("n", (-F.col("label")).alias("neg"))).alias("b"))
            label[side] = _cut(best.select("id", (-F.col("b.neg")).alias("label")))
    both = [label[s].select(F.lit(s).alias("side"), "id", "label") for s in ("l", "r") if label[s] is not None]
    return both[0] if len(both) == 1 else both[0].unionByName(both[1])


def alpha_beta_core(g: BipartiteGraph, a: int, b: int) -> BipartiteGraph:
    """Largest part in which left degrees are at least a and right degrees at least b."""
    edges, n = g.edges, g.edges.count()
    while True:
        now = BipartiteGraph(edges)
        keep_l = degrees(now, "l").where(F.col("d") >= a).select(F.col("id").alias("l"))
        edges = edges.join(keep_l, "l", "left_semi")
        keep_r = degrees(BipartiteGraph(edges), "r").where(F.col("d") >= b).select(F.col("id").alias("r"))
        edges = _cut(edges.join(keep_r, "r", "left_semi").select("l", "r"))
        left = edges.count()
        if left == n:
            return BipartiteGraph(edges)
        n = left


def wing(g: BipartiteGraph, k: int) -> BipartiteGraph:
    """Largest part in which every edge lies in at least k butterflies."""
    edges, n = g.edges, g.edges.count()
    while True:
        edges = _cut(butterflies_per_edge(BipartiteGraph(edges)).where(F.col("bf") >= k).select("l", "r"))
        left = edges.count()
        if left == n:
            return BipartiteGraph(edges)
        n = left


def modularity(g: BipartiteGraph, labels: DataFrame) -> DataFrame:
    """One row: edges inside communities over m, less the share expected from degrees."""
    side = lambda s: labels.where(F.col("side") == s).select(F.col("id").alias(s), F.col("label").alias(f"k_{s}"))
    inside = g.edges.join(side("l"), "l").join(side("r"), "r").agg(F.count("*").alias("m"), F.count_if(F.col("k_l") == F.col("k_r")).alias("inside"))
    mass = lambda s: degrees(g, s).select(F.col("id").alias(s), "d").join(side(s), s).groupBy(F.col(f"k_{s}").alias("k")).agg(F.sum("d").alias(f"d_{s}"))
    expected = mass("l").join(mass("r"), "k").agg(F.coalesce(F.sum(F.col("d_l").cast("double") * F.col("d_r")), F.lit(0.0)).alias("e"))
    return inside.crossJoin(expected).select((F.col("inside") / F.col("m") - F.col("e") / (F.col("m").cast("double") * F.col("m"))).alias("modularity"))  # one row each


def top_pairs(g: BipartiteGraph, k: int = 10) -> DataFrame:
    """The k left pairs with most butterflies; ties by id."""
    from bicount.functions.local import butterfly_local
    from bicount.operators.graph import pair_overlaps

    return pair_overlaps(g).withColumn("bf", butterfly_local("xi")).orderBy(F.desc("bf"), "u", "v").limit(k)


def top_partners(g: BipartiteGraph, k: int = 3) -> DataFrame:
    """Each left vertex's k partners of largest overlap; ties by id."""
    from bicount.operators.graph import both_ways, pair_overlaps

    w = Window.partitionBy("u").orderBy(F.desc("xi"), "v")
    return both_ways(pair_overlaps(g)).withColumn("place", F.row_number().over(w)).where(F.col("place") <= k)
