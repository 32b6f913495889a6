"""Sampling draws as a relation: one row per draw, nothing looped.

A draw's random integers come from MD5 of seed, run, draw and slot, so any engine and any
partitioning gives the same sample. A uniform edge's end is a vertex drawn in proportion
to its degree, so no table of weights is built. All slots of all draws are looked up in
one scan of the ranked relation. With graph keys every key gets its own draws.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from bicount.functions.local import binom2
from bicount.operators.graph import BipartiteGraph, PreparedGraph, degrees, portable_id, prepare, ranked

#: A draw relation up to this many rows may be broadcast; larger ones are shuffled.
BROADCAST_DRAWS = 1_000_000


def hashed(seed: int, slot: int) -> Column:
    """Random integer of a draw's slot."""
    return portable_id(F.concat_ws(":", F.lit(seed), "rep", "draw", F.lit(slot)))


def draw_rows(g: BipartiteGraph, t: int, c: int, left: bool = False) -> DataFrame:
    """(keys, rep, draw, m, n_l): c runs of t draws for every graph key; n_l if ``left``, else null."""
    g, n = prepare(g), t * c
    if g.by:
        rows = g.sizes().withColumn("_i", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(n - 1).cast("long")))) if n else g.sizes().withColumn("_i", F.lit(0).cast("long")).where("false")
    else:
        rows = g.edges.sparkSession.range(n if g.m() else 0).select(F.col("id").alias("_i"), F.lit(g.m()).cast("long").alias("m"), F.lit(g.n_left() if left and g.m() else None).cast("long").alias("n_l"))
    return rows.select(*g.by, F.floor(F.col("_i") / max(t, 1)).cast("int").alias("rep"), (F.col("_i") % max(t, 1)).alias("draw"), "m", "n_l")


def small(df: DataFrame, rows: int | None) -> DataFrame:
    """Broadcast a relation of a known number of rows if it is within the bound."""
    return F.broadcast(df) if rows is not None and rows <= BROADCAST_DRAWS else df


def _lookup(draws: DataFrame, by: tuple[str, ...], names: str, ranks: DataFrame, values: list[str], rows: int | None, missing: bool = False) -> DataFrame:
    """Replace slots k0, k1, ... by the ``values`` of the rows with these ranks, named <value of names>[_<value>].

    ``missing`` keeps draws whose ranks lie beyond the relation, with nulls.
    """
    key = [*by, "rep", "draw"]
    slots = draws.select(*key, F.posexplode(F.array(*[F.col(f"k{s}") for s in range(len(names))])).alias("_slot", "rank"))
    found = ranks.select(*by, "rank", *[F.col(v).alias(f"_{v}") for v in values]).join(small(slots, rows and rows * len(names)), [*by, "rank"])
    pick = lambda s, v: F.max(F.when(F.col("_slot") == s, F.col(f"_{v}")))
    out = found.groupBy(*key).agg(*[pick(s, v).alias(n if i == 0 else f"{n}_{v}") for s, n in enumerate(names) for i, v in enumerate(values)])
    return draws.select(*key).join(out, key, "left") if missing else out


def _count(g: PreparedGraph, t: int, c: int) -> int | None:
    return None if g.by else t * c


def uniform_vertices(g: BipartiteGraph, t: int, c: int, k: int, seed: int = 42, n_left: int | None = None) -> DataFrame:
    """(keys, rep, draw, u[, v, w]): k distinct left vertices, uniform; later slots are shifted past earlier picks.

    Graphs with fewer vertices give no draws. ``n_left``: the side's size with vertices
    without edges, which are drawn as nulls.
    """
    g = prepare(g)
    rows = draw_rows(g, t, c, True)
    if n_left is not None:
        rows = rows.withColumn("n_l", F.greatest(F.lit(n_left).cast("long"), "n_l"))
    rows = rows.where(F.col("n_l") >= k)
    rows = rows.select(*g.by, "rep", "draw", *[(hashed(seed, s) % (F.col("n_l") - s)).alias(f"k{s}") for s in range(k)])
    if k > 1:
        rows = rows.withColumn("k1", F.col("k1") + (F.col("k1") >= F.col("k0")).cast("long"))
    if k > 2:
        lo, hi = F.least("k0", "k1"), F.greatest("k0", "k1")
        step = F.col("k2") + (F.col("k2") >= lo).cast("long")
        rows = rows.withColumn("k2", step + (step >= hi).cast("long"))
    return _lookup(rows, g.by, "uvw"[:k], g.left(), ["id"], _count(g, t, c), n_left is not None)


def degree_vertices(g: BipartiteGraph, t: int, c: int, k: int, seed: int = 42) -> DataFrame:
    """(keys, rep, draw, u[, v, w]): k left vertices, independent, in proportion to degree; may repeat."""
    g = prepare(g)
    rows = draw_rows(g, t, c)
    rows = rows.select(*g.by, "rep", "draw", *[(hashed(seed, s) % F.col("m")).alias(f"k{s}") for s in range(k)])
    return _lookup(rows, g.by, "uvw"[:k], g.edges, ["l"], _count(g, t, c))


def uniform_edges(g: BipartiteGraph, t: int, c: int, seed: int = 42) -> DataFrame:
    """(keys, rep, draw, l, r): uniform edges, ranked by (l, r)."""
    g = prepare(g)
    rows = draw_rows(g, t, c).select(*g.by, "rep", "draw", (hashed(seed, 0) % F.col("m")).alias("rank"))
    return g.edges.join(small(rows, _count(g, t, c)), [*g.by, "rank"]).select(*g.by, "rep", "draw", "l", "r")


def uniform_wedges(g: BipartiteGraph, t: int, c: int, seed: int = 42) -> DataFrame:
    """(rep, draw, x, u, v): uniform wedges with their centre x on the right. Single graphs only.

    The centre is found by a range lookup of the draw in the running total of C(d, 2)
    over coarse steps; the two ends are distinct neighbour ranks.
    """
    if g.by:
        raise ValueError("wedges are drawn from single graphs")
    d = ranked(degrees(g, "r").where("d > 1").select("id", "d"), "id")
    steps = Window.orderBy("b").rowsBetween(Window.unboundedPreceding, -1)
    d = d.withColumn("b", F.floor(F.col("rank") / 4096)).withColumn("w", binom2("d"))
    starts = d.groupBy("b").agg(F.sum("w").alias("bw")).select("b", F.coalesce(F.sum("bw").over(steps), F.lit(0)).alias("b0"))
    inside = Window.partitionBy("b").orderBy("rank").rowsBetween(Window.unboundedPreceding, -1)
    d = d.join(starts, "b").withColumn("lo", F.col("b0") + F.coalesce(F.sum("w").over(inside), F.lit(0))).select(F.col("id").alias("x"), "d", "lo", (F.col("lo") + F.col("w")).alias("hi"))
    total = d.agg(F.max("hi").alias("n")).first()["n"] or 0
    rows = draw_rows(g, t if total else 0, c).select("rep", "draw", (hashed(seed, 0) % max(total, 1)).alias("k0"))
    width = max(1, total // 4096)
    spread = d.withColumn("cell", F.explode(F.sequence(F.floor(F.col("lo") / width), F.floor((F.col("hi") - 1) / width))))
    found = rows.withColumn("cell", F.floor(F.col("k0") / width)).join(spread, "cell").where("k0 >= lo and k0 < hi")
    found = found.select("rep", "draw", "x", (hashed(seed, 1) % F.col("d")).alias("i"), (hashed(seed, 2) % (F.col("d") - 1)).alias("j")).withColumn("j", F.col("j") + (F.col("j") >= F.col("i")).cast("long"))
    nth = Window.partitionBy("r").orderBy("l")
    near = g.edges.join(found.select(F.col("x").alias("r")).distinct(), "r", "left_semi").withColumn("k", F.row_number().over(nth) - 1)
    for k, name in (("i", "u"), ("j", "v")):
        found = found.join(near.select(F.col("r").alias("x"), F.col("k").cast("long").alias(k), F.col("l").alias(name)), ["x", k]).drop(k)
    return found.select("rep", "draw", "x", "u", "v")


def restrict(g: BipartiteGraph, draws: DataFrame, *names: str) -> DataFrame:
    """Edges of drawn left vertices only."""
    drawn = draws.select(*g.by, F.explode(F.array(*names)).alias("l")).distinct()
    return g.edges.join(drawn, [*g.by, "l"], "left_semi").select(*g.by, "l", "r")
