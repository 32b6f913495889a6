"""Connected components by distributed minimum labels with pointer jumping."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bicount.llm.store import stash

MAX_ROUNDS = 60


def connected(edges: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """(node, label): for every node of an edge, the smallest node it can reach.

    A round takes the least label among neighbours and then the label of that label,
    so chains shorten by doubling. Rounds are written tables, so lineage stays short
    and a lost executor repeats one round at most. Only a count reaches the driver.
    """
    both = edges.select(F.col(a).alias("u"), F.col(b).alias("v")).where("u <> v")
    both = stash(both.unionByName(both.select(F.col("v").alias("u"), F.col("u").alias("v"))).distinct(), "edges")
    labels = stash(both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("label")).withColumnRenamed("u", "node"), "labels")
    for _ in range(MAX_ROUNDS):
        near = both.join(labels.withColumnRenamed("node", "v"), "v").groupBy("u").agg(F.min("label").alias("near"))
        lower = labels.join(near.withColumnRenamed("u", "node"), "node").select("node", F.col("label").alias("old"), F.least("label", "near").alias("label"))
        jump = labels.select(F.col("node").alias("label"), F.col("label").alias("top"))
        step = stash(lower.join(jump, "label", "left").select("node", "old", F.least(F.col("label"), F.coalesce("top", "label")).alias("label")), "labels")
        moved = step.where("old <> label").limit(1).count()
        labels = step.select("node", "label")
        if not moved:
            return labels
    raise RuntimeError("components did not settle")
