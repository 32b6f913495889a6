"""Common neighbours of drawn vertex sets; with graph keys, within each graph."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bicount.operators.draws import restrict
from bicount.operators.graph import BipartiteGraph
from bicount.sources.scratch import stash


def drawn_edges(g: BipartiteGraph, sets: DataFrame, *names: str) -> DataFrame:
    """Edges (l, r) of the listed left vertices, written once: a few scans follow."""
    return stash(restrict(g, sets, *names), "drawn")


def drawn_degrees(g: BipartiteGraph, e: DataFrame, rows: DataFrame, *names: str) -> DataFrame:
    """Add d_<name> of left vertices from their edges ``e``; 0 for those without any."""
    by = list(g.by)
    d = e.groupBy(*by, "l").agg(F.count("*").alias("d"))
    for n in names:
        rows = rows.join(d.select(*by, F.col("l").alias(n), F.col("d").alias(f"d_{n}")), [*by, n], "left").withColumn(f"d_{n}", F.coalesce(f"d_{n}", F.lit(0)))
    return rows


def pair_overlap(g: BipartiteGraph, pairs: DataFrame, e: DataFrame | None = None) -> DataFrame:
    """(keys, u, v, xi) for the distinct unequal pairs asked for, zeros included; ``e``: ``drawn_edges`` if at hand."""
    by = list(g.by)
    asked = pairs.where("u <> v").select(*by, "u", "v").distinct()
    e = restrict(g, asked, "u", "v") if e is None else e
    near = asked.join(e.select(*by, F.col("l").alias("u"), F.col("r").alias("x")), [*by, "u"]).join(e.select(*by, F.col("l").alias("v"), F.col("r").alias("x")), [*by, "v", "x"])
    key = [*by, "u", "v"]
    return asked.join(near.groupBy(*key).agg(F.count("*").alias("xi")), key, "left").select(*key, F.coalesce("xi", F.lit(0)).alias("xi"))


def pair_overlap_arrays(g: BipartiteGraph, pairs: DataFrame) -> DataFrame:
    """The same by intersecting sorted neighbour arrays; for vertices of bounded degree."""
    by = list(g.by)
    asked = pairs.where("u <> v").select(*by, "u", "v").distinct()
    lists = restrict(g, asked, "u", "v").groupBy(*by, "l").agg(F.array_sort(F.collect_list("r")).alias("n"))
    both = asked.join(lists.select(*by, F.col("l").alias("u"), F.col("n").alias("nu")), [*by, "u"]).join(lists.select(*by, F.col("l").alias("v"), F.col("n").alias("nv")), [*by, "v"])
    return both.select(*by, "u", "v", F.size(F.array_intersect("nu", "nv")).cast("long").alias("xi"))


def triple_overlap(g: BipartiteGraph, triples: DataFrame, e: DataFrame | None = None) -> DataFrame:
    """(keys, u, v, w, a, b, c, t): overlaps of uv, vw, wu and of all three, zeros included."""
    by = list(g.by)
    asked = triples.where("u <> v and v <> w and u <> w").select(*by, "u", "v", "w").distinct()
    e = restrict(g, asked, "u", "v", "w") if e is None else e
    side = lambda n, flag=None: e.select(*by, F.col("l").alias(n), F.col("r").alias("x"), *([F.lit(1).alias(flag)] if flag else []))
    from_u = asked.join(side("u"), [*by, "u"]).join(side("v", "in_v"), [*by, "v", "x"], "left").join(side("w", "in_w"), [*by, "w", "x"], "left")
    key = [*by, "u", "v", "w"]
    one = from_u.groupBy(*key).agg(F.count("in_v").alias("a"), F.count("in_w").alias("c"), F.sum(F.coalesce(F.col("in_v") * F.col("in_w"), F.lit(0))).alias("t"))
    two = asked.join(side("v"), [*by, "v"]).join(side("w"), [*by, "w", "x"]).groupBy(*key).agg(F.count("*").alias("b"))
    zero = lambda n: F.coalesce(n, F.lit(0)).cast("long").alias(n)
    return asked.join(one, key, "left").join(two, key, "left").select(*key, zero("a"), zero("b"), zero("c"), zero("t"))
