"""Estimators: draws, local counts, unbiased scale, mean of draws, median of runs.

Every method has a row-level form (``*_draws``: one row per draw with its estimate) and a
total (``estimate``). Graph keys (``by``) give every graph its own draws and estimate.
Draws of equal vertices in weighted methods count as 0 and stay in the mean. Empty graphs
and sides too small for a unit give 0.

Every method reads a prepared graph: one scan looks up the draws, one more takes the edges
of drawn vertices; all else works on these. ``work`` is what a draw reads: neighbour
entries of the vertices it visits.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from bicount.functions.local import binom2, bitriangle_local, butterfly_local, four_path_local, three_path_local
from bicount.operators import blocks
from bicount.operators import draws as D
from bicount.operators.graph import BipartiteGraph, choose_side, degrees, prepare
from bicount.operators.overlap import drawn_degrees, drawn_edges, pair_overlap, triple_overlap
from bicount.sources.scratch import stash


def _with_sizes(g: BipartiteGraph, rows: DataFrame) -> DataFrame:
    """Add m and n_l of the draw's graph."""
    if g.by:
        return rows.join(g.sizes(), list(g.by))
    return rows.withColumns({"m": F.lit(g.m()).cast("long"), "n_l": F.lit(g.n_left() if g.m() else 0).cast("long")})


def _pair_rows(g: BipartiteGraph, drawn: DataFrame) -> DataFrame:
    """Drawn pairs with degrees and overlap."""
    drawn = stash(drawn, "draws")
    e = drawn_edges(g, drawn, "u", "v")
    rows = drawn_degrees(g, e, drawn, "u", "v")
    rows = rows.join(pair_overlap(g, drawn, e), [*g.by, "u", "v"], "left").withColumn("xi", F.coalesce("xi", F.lit(0)))
    return rows.withColumn("work", F.col("d_u") + F.col("d_v"))


def _triple_rows(g: BipartiteGraph, drawn: DataFrame) -> DataFrame:
    drawn = stash(drawn, "draws")
    e = drawn_edges(g, drawn, "u", "v", "w")
    rows = drawn_degrees(g, e, drawn, "u", "v", "w")
    rows = rows.join(triple_overlap(g, drawn, e), [*g.by, "u", "v", "w"], "left").withColumn("work", F.col("d_u") + F.col("d_v") + F.col("d_w"))
    apart = (F.col("u") != F.col("v")) & (F.col("v") != F.col("w")) & (F.col("u") != F.col("w"))
    return rows.withColumn("local", F.when(apart, bitriangle_local("a", "b", "c", "t")).otherwise(F.lit(0).cast("decimal(38,0)")))


def _inverse_degrees(*names: str) -> Column:
    """Product of m / d, taken factor by factor so that it can't overflow."""
    out = F.lit(1.0)
    for n in names:
        out = out * (F.col("m").cast("double") / F.col(f"d_{n}"))
    return out


def uniform_pair_draws(g: BipartiteGraph, t: int, c: int, seed: int = 42, value: str = "butterflies", n_left: int | None = None) -> DataFrame:
    """``n_left``: size of the left side with its vertices without edges; these are drawn too and count 0."""
    g = prepare(g)
    rows = _with_sizes(g, _pair_rows(g, D.uniform_vertices(g, t, c, 2, seed, n_left)))
    local = butterfly_local("xi") if value == "butterflies" else four_path_local("xi", "d_u", "d_v")
    local = F.when((F.col("d_u") > 0) & (F.col("d_v") > 0), local).otherwise(F.lit(0))
    n = (F.col("n_l") if n_left is None else F.greatest(F.lit(n_left).cast("long"), "n_l")).cast("double")
    return rows.withColumn("local", local).withColumn("est", F.col("local") * (n * (n - 1) / 2))


def degree_pair_draws(g: BipartiteGraph, t: int, c: int, seed: int = 42, value: str = "butterflies") -> DataFrame:
    g = prepare(g)
    rows = _with_m(g, _pair_rows(g, D.degree_vertices(g, t, c, 2, seed)))
    local = butterfly_local("xi") if value == "butterflies" else four_path_local("xi", "d_u", "d_v")
    local = F.when(F.col("u") == F.col("v"), F.lit(0)).otherwise(local)
    return rows.withColumn("local", local).withColumn("est", F.col("local") * _inverse_degrees("u", "v") / 2)


def _with_m(g: BipartiteGraph, rows: DataFrame) -> DataFrame:
    return _with_sizes(g, rows) if g.by else rows.withColumn("m", F.lit(g.m()).cast("long"))


def uniform_triple_draws(g: BipartiteGraph, t: int, c: int, seed: int = 42) -> DataFrame:
    g = prepare(g)
    rows = _with_sizes(g, _triple_rows(g, D.uniform_vertices(g, t, c, 3, seed)))
    n = F.col("n_l").cast("double")
    return rows.withColumn("est", F.col("local").cast("double") * (n * (n - 1) * (n - 2) / 6))


def degree_triple_draws(g: BipartiteGraph, t: int, c: int, seed: int = 42) -> DataFrame:
    g = prepare(g)
    rows = _with_m(g, _triple_rows(g, D.degree_vertices(g, t, c, 3, seed)))
    return rows.withColumn("est", F.col("local").cast("double") * _inverse_degrees("u", "v", "w") / 6)


def _degrees_of(g: BipartiteGraph, rows: DataFrame, side: str, col: str, name: str) -> DataFrame:
    """Add the degree of the listed vertices of a side, counted from their edges alone."""
    asked = rows.select(*g.by, F.col(col).alias(side)).distinct()
    d = g.edges.join(asked, [*g.by, side], "left_semi").groupBy(*g.by, F.col(side).alias(col)).agg(F.count("*").alias(name))
    return rows.join(d, [*g.by, col])


def edge_three_path_draws(g: BipartiteGraph, t: int, c: int, seed: int = 42) -> DataFrame:
    """Paths of three edges from uniform edges; the middle edge is unique, so the scale is m."""
    g = prepare(g)
    rows = stash(D.uniform_edges(g, t, c, seed), "draws")
    rows = _with_m(g, _degrees_of(g, _degrees_of(g, rows, "l", "l", "d_u"), "r", "r", "d_r"))
    return rows.withColumn("work", F.lit(2)).withColumn("local", three_path_local("d_u", "d_r")).withColumn("est", F.col("local") * F.col("m").cast("double"))


# ---- baselines -----------------------------------------------------------------------


def _two_hop(g: BipartiteGraph, starts: DataFrame) -> DataFrame:
    """(keys, u, v, xi) from every listed left vertex u to the others it shares neighbours with."""
    by = list(g.by)
    s = starts.select(*by, "u").distinct()
    one = g.edges.select(*by, F.col("l").alias("u"), F.col("r").alias("x")).join(s, [*by, "u"], "left_semi")
    return one.join(g.edges.select(*by, F.col("l").alias("v"), F.col("r").alias("x")), [*by, "x"]).where("u <> v").groupBy(*by, "u", "v").agg(F.count("*").alias("xi"))


def _vertex_butterflies(g: BipartiteGraph, rows: DataFrame) -> DataFrame:
    """(u, local, work) of the listed left vertices by blocks: from their own pairs or, if fewer wedges lie there, from those of the right side."""
    asked = rows.select(F.col("u").alias("l")).distinct()
    dr = degrees(g, "r").select(F.col("id").alias("r"), "d")
    read = stash(g.edges.select("l", "r").join(asked, "l", "left_semi").join(dr, "r").groupBy("l").agg(F.sum(F.col("d") - 1).alias("work")), "read")
    own, other = read.agg(F.sum("work")).first()[0] or 0, degrees(g, "l").agg(F.sum(binom2("d"))).first()[0] or 0
    per = blocks.vertex_butterflies(g, "l", asked) if own <= other else blocks.vertex_butterflies(g.flip(), "r")
    read = read.withColumnRenamed("l", "u")
    if per is None:
        return read.withColumn("local", F.lit(0).cast("long"))
    return read.join(per.select(F.col("id").alias("u"), F.col("bf").alias("local")), "u", "left").select("u", "local", "work")


def vertex_butterfly_draws(g: BipartiteGraph, t: int, c: int, seed: int = 42) -> DataFrame:
    """Uniform left vertex; every butterfly has two of them."""
    g = prepare(g)
    rows = stash(D.uniform_vertices(g, t, c, 1, seed), "draws")
    if g.by:
        local = _two_hop(g, rows).groupBy(*g.by, "u").agg(F.sum(butterfly_local("xi")).alias("local"), F.sum("xi").alias("work"))
    else:
        local = _vertex_butterflies(g, rows)
    rows = _with_sizes(g, rows.join(local, [*g.by, "u"], "left").na.fill(0, ["local", "work"]))
    return rows.withColumn("est", F.col("local") * (F.col("n_l") / 2))


def edge_ends(g: BipartiteGraph, asked: DataFrame) -> DataFrame:
    """(keys, u, r, from_r, from_u): of each listed edge, the entries read by going on from either end:
    the degrees of its neighbours summed."""
    by = list(g.by)
    asked = asked.select(*by, "u", "r").distinct()
    out = asked
    for mine, other, col, name in (("r", "l", "r", "from_r"), ("l", "r", "u", "from_u")):
        near = g.edges.join(asked.select(*by, F.col(col).alias(mine)).distinct(), [*by, mine], "left_semi").select(*by, F.col(mine).alias(col), F.col(other).alias("_n"))
        total = _degrees_of(g, near, other, "_n", "_d").groupBy(*by, col).agg(F.sum("_d").alias(name))
        out = out.join(total, [*by, col])
    return out


def _edge_butterflies(g: BipartiteGraph, ends: DataFrame) -> DataFrame:
    """(u, r, local) of listed edges in a butterfly; each from its cheaper end, or all from one side where ends in common make that cheaper."""
    near = F.col("from_r") <= F.col("from_u")
    cost = lambda n, some: F.sum(F.when(some, F.col(f"from_{n}")))
    row = {}
    for n, mine in (("r", near), ("u", ~near)):
        per = ends.groupBy(n, f"from_{n}").agg(F.max(mine).alias("mine"))
        row |= per.agg(cost(n, F.lit(True)).alias(f"all_{n}"), F.coalesce(cost(n, F.col("mine")), F.lit(0)).alias(f"some_{n}")).first().asDict()
    all_r, all_u = row["all_r"] or 0, row["all_u"] or 0
    if row["some_r"] + row["some_u"] < min(all_r, all_u):
        parts = {"r": ends.where(near), "u": ends.where(~near)}
    else:
        parts = {"r": ends} if all_r <= all_u else {"u": ends}
    out = g.edges.where("false").select(F.col("l").alias("u"), "r", F.lit(0).cast("long").alias("local"))
    for n, part in parts.items():
        h, left, right = (g.flip(), "r", "u") if n == "r" else (g, "u", "r")
        per = blocks.edge_butterflies(h, part.select(F.col(left).alias("l"), F.col(right).alias("r")))
        if per is not None:
            out = out.unionByName(per.select(F.col("l").alias(left), F.col("r").alias(right), F.col("bf").alias("local")))
    return out


def edge_butterflies(g: BipartiteGraph, asked: DataFrame) -> DataFrame:
    """(keys, u, r, local, work): butterflies through each listed edge, expanded from its cheaper end; by blocks for a single graph."""
    by = list(g.by)
    ends = stash(edge_ends(g, asked), "ends")
    if not by:
        found = _edge_butterflies(g, ends)
        return ends.join(found, ["u", "r"], "left").select("u", "r", F.coalesce("local", F.lit(0)).alias("local"), F.least("from_r", "from_u").alias("work"))
    from_r = F.col("from_r") <= F.col("from_u")
    parts = []
    for here, h, mine, other in ((ends.where(from_r), g, "u", "r"), (ends.where(~from_r), BipartiteGraph(g.edges.select(*by, F.col("r").alias("l"), F.col("l").alias("r")), g.by), "r", "u")):
        e = here.select(*by, F.col(mine).alias("u"), F.col(other).alias("r"))
        near = e.join(h.edges.select(*by, F.col("l").alias("v"), "r"), [*by, "r"]).where("u <> v")
        local = near.join(pair_overlap(h, near), [*by, "u", "v"]).groupBy(*by, "u", "r").agg(F.sum(F.col("xi") - 1).alias("local"))
        parts.append(local.select(*by, F.col("u").alias(mine), F.col("r").alias(other), "local"))
    found = parts[0].unionByName(parts[1])
    return ends.join(found, [*by, "u", "r"], "left").select(*by, "u", "r", F.coalesce("local", F.lit(0)).alias("local"), F.least("from_r", "from_u").alias("work"))


def edge_butterfly_draws(g: BipartiteGraph, t: int, c: int, seed: int = 42) -> DataFrame:
    """Uniform edge; every butterfly has four."""
    g = prepare(g)
    rows = stash(D.uniform_edges(g, t, c, seed).withColumnRenamed("l", "u"), "draws")
    rows = _with_m(g, rows.join(edge_butterflies(g, rows), [*g.by, "u", "r"]))
    return rows.withColumn("est", F.col("local") * (F.col("m") / 4))


def edge_probe_draws(g: BipartiteGraph, t: int, c: int, seed: int = 42) -> DataFrame:
    """Uniform edge, one random neighbour at each end, and whether the closing edge exists."""
    g = prepare(g)
    by = list(g.by)
    rows = stash(D.uniform_edges(g, t, c, seed), "draws")
    near = lambda s, k, d: (
        g.edges.join(rows.select(*by, s).distinct(), [*by, s], "left_semi")
        .select(*by, "l", "r", F.count("*").over(Window.partitionBy(*by, s)).alias(d), (F.row_number().over(Window.partitionBy(*by, s).orderBy("l", "r")) - 1).cast("long").alias(k))
    )
    by_l, by_r = near("l", "i", "d_u"), near("r", "j", "d_r")
    rows = rows.join(by_l.select(*by, "l", "r", "d_u", F.col("i").alias("mine")), [*by, "l", "r"]).join(by_r.select(*by, "l", "r", "d_r", F.col("j").alias("yours")), [*by, "l", "r"])
    raw = lambda s: D.hashed(seed, s)
    pick = lambda s, d, skip: F.when(F.col(d) > 1, raw(s) % F.greatest(F.col(d) - 1, F.lit(1)) + (raw(s) % F.greatest(F.col(d) - 1, F.lit(1)) >= F.col(skip)).cast("long"))
    rows = rows.withColumn("i", pick(1, "d_u", "mine")).withColumn("j", pick(2, "d_r", "yours"))
    rows = rows.join(by_l.select(*by, "l", "i", F.col("r").alias("r2")), [*by, "l", "i"], "left").join(by_r.select(*by, "r", "j", F.col("l").alias("l2")), [*by, "r", "j"], "left")
    closed = g.edges.select(*by, F.col("l").alias("l2"), F.col("r").alias("r2"), F.lit(1).alias("closed"))
    rows = rows.join(closed, [*by, "l2", "r2"], "left").withColumn("local", (F.col("d_u") - 1) * (F.col("d_r") - 1) * F.coalesce("closed", F.lit(0)))
    return _with_m(g, rows).withColumn("work", F.lit(3)).withColumn("est", F.col("local") * (F.col("m") / 4))


def wedge_butterfly_draws(g: BipartiteGraph, t: int, c: int, seed: int = 42) -> DataFrame:
    """Uniform wedge centred on the right; every butterfly has two such wedges."""
    g = prepare(g)
    total = degrees(g, "r").agg(F.sum(binom2("d")).alias("w")).first()["w"] or 0
    rows = _pair_rows(g, D.uniform_wedges(g, t, c, seed))
    return rows.withColumn("local", F.col("xi") - 1).withColumn("est", F.col("local") * F.lit(total / 2))


def _wedge_bitriangles(g: BipartiteGraph, wedge: DataFrame) -> DataFrame:
    """(keys, u, v, x, local, work): six-cycles through each wedge u - x - v.

    With S = sum over w of the products of overlaps, D = sum of (degree - 2) over the
    pair's common neighbours and R(u, x) = sum of overlaps of u with x's other
    neighbours, the count is S - R(u) - R(v) + 2 xi - D + 2 (d_x - 2). Overlaps are
    formed from the listed vertices alone.
    """
    by = list(g.by)
    wedge = stash(wedge.select(*by, "u", "v", "x").distinct(), "wedges")
    at = wedge.select(*by, "u", "x").unionByName(wedge.select(*by, F.col("v").alias("u"), "x")).distinct()
    pairs = stash(_two_hop(g, at), "hops")
    ends = wedge.select(*by, "u", "v").distinct()
    hop = lambda n, m: pairs.select(*by, F.col("u").alias(n), F.col("v").alias("w"), F.col("xi").cast("decimal(18,0)").alias(m))
    s = ends.join(hop("u", "p"), [*by, "u"]).join(hop("v", "q"), [*by, "v", "w"]).groupBy(*by, "u", "v").agg(F.sum((F.col("p") * F.col("q")).cast("decimal(38,0)")).alias("s"))
    dr = degrees(g, "r").select(*by, F.col("id").alias("x"), F.col("d").alias("d_x"))
    e = lambda n: g.edges.select(*by, F.col("l").alias(n), F.col("r").alias("x"))
    d = ends.join(e("u"), [*by, "u"]).join(e("v"), [*by, "v", "x"]).join(dr, [*by, "x"]).groupBy(*by, "u", "v").agg(F.sum(F.col("d_x") - 2).alias("dd"), F.count("*").alias("xi"))
    r = at.join(e("v"), [*by, "x"]).where("u <> v").join(pairs, [*by, "u", "v"]).groupBy(*by, "u", "x").agg(F.sum("xi").alias("rs"))
    read = pairs.groupBy(*by, "u").agg(F.sum("xi").alias("read"))
    out = wedge.join(s, [*by, "u", "v"], "left").join(d, [*by, "u", "v"]).join(dr, [*by, "x"])
    for n in ("u", "v"):
        out = out.join(r.select(*by, F.col("u").alias(n), "x", F.col("rs").alias(f"r{n}")), [*by, n, "x"]).join(read.select(*by, F.col("u").alias(n), F.col("read").alias(f"read_{n}")), [*by, n])
    local = F.coalesce(F.col("s"), F.lit(0)) - F.col("ru") - F.col("rv") + 2 * F.col("xi") - F.col("dd") + 2 * (F.col("d_x") - 2)
    return out.select(*by, "u", "v", "x", local.cast("decimal(38,0)").alias("local"), (F.col("read_u") + F.col("read_v")).alias("work"))


def wedge_bitriangle_draws(g: BipartiteGraph, t: int, c: int, seed: int = 42) -> DataFrame:
    """Uniform wedge centred on the right; every six-cycle has three such wedges."""
    g = prepare(g)
    total = degrees(g, "r").agg(F.sum(binom2("d")).alias("w")).first()["w"] or 0
    rows = stash(D.uniform_wedges(g, t, c, seed), "draws")
    return rows.join(_wedge_bitriangles(g, rows), ["u", "v", "x"]).withColumn("est", F.col("local").cast("double") * F.lit(total / 3))


#: Rows of a table of pairs that every executor may hold.
BROADCAST_PAIRS = 200_000


def edge_bitriangles(g: BipartiteGraph, asked: DataFrame) -> DataFrame:
    """(keys, u, x, local, work) six-cycles through each listed edge, from the side where fewer wedges lie."""
    by = list(g.by)
    asked = stash(asked.select(*by, "u", "x").distinct(), "asked")
    cost = lambda side, n: (
        g.edges.join(asked.select(*by, F.col(n).alias(side)).distinct(), [*by, side], "left_semi").groupBy(*by, side).agg(F.count("*").alias("d")).agg(F.sum(F.col("d") * F.col("d"))).first()[0] or 0
    )
    if cost("l", "u") < cost("r", "x"):
        found = _edge_bitriangles(g.flip(), asked.select(*by, F.col("x").alias("u"), F.col("u").alias("x")))
        return found.select(*by, F.col("x").alias("u"), F.col("u").alias("x"), "local", "work")
    return _edge_bitriangles(g, asked)


def _edge_bitriangles(g: BipartiteGraph, asked: DataFrame) -> DataFrame:
    """The wedge counts of ``_wedge_bitriangles`` summed over the other ends v of each listed edge (u, x).

    With K = S - D + 2 xi of a pair, the sum is that of K(u, v), less (d_x - 1) R(u, x) and
    the R(v, x), plus 2 (d_x - 1) (d_x - 2). Wedges meet one table of pairs and are added
    up at once; no wedge is stored.
    """
    by = list(g.by)
    near = g.edges.join(asked.select(*by, F.col("x").alias("r")).distinct(), [*by, "r"], "left_semi").select(*by, F.col("l").alias("u"), F.col("r").alias("x"))
    near = stash(near.join(near.groupBy(*by, "x").agg(F.count("*").alias("d_x")), [*by, "x"]), "near")
    one = g.edges.select(*by, F.col("l").alias("u"), "r").join(near.select(*by, "u").distinct(), [*by, "u"], "left_semi").join(degrees(g, "r").select(*by, F.col("id").alias("r"), "d"), [*by, "r"])
    hops = one.join(g.edges.select(*by, F.col("l").alias("v"), "r").hint("merge"), [*by, "r"]).where("u <> v")
    hops = stash(hops.groupBy(*by, "u", "v").agg(F.count("*").alias("xi"), F.sum(F.col("d") - 2).alias("dd")), "hops")
    hop = lambda n, m: hops.select(*by, F.col("u").alias(n), F.col("v").alias("w"), F.col("xi").cast("decimal(18,0)").alias(m))
    s = hop("u", "p").join(hop("v", "q"), [*by, "w"]).where("u <> v").groupBy(*by, "u", "v").agg(F.sum((F.col("p") * F.col("q")).cast("decimal(38,0)")).alias("s"))
    k = (F.coalesce("s", F.lit(0)) - F.col("dd") + 2 * F.col("xi")).cast("decimal(38,0)")
    pairs = stash(hops.join(s, [*by, "u", "v"], "left").select(*by, "u", "v", "xi", k.alias("k")), "pairs")
    meet = F.broadcast(pairs) if pairs.count() <= BROADCAST_PAIRS else pairs.hint("merge")
    wedge = near.join(near.select(*by, "x", F.col("u").alias("v")).hint("merge"), [*by, "x"]).where("u <> v")
    per = stash(wedge.join(meet, [*by, "u", "v"]).groupBy(*by, "u", "x", "d_x").agg(F.sum("k").alias("k"), F.sum("xi").alias("r")), "edges")
    read = hops.groupBy(*by, "u").agg(F.sum("xi").alias("read"))
    per = per.join(read, [*by, "u"])
    at = per.groupBy(*by, "x").agg(F.sum("r").alias("r_x"), F.sum("read").alias("read_x"))
    d = F.col("d_x")
    local = F.col("k") - (d - 1) * F.col("r") - (F.col("r_x") - F.col("r")) + 2 * (d - 1) * (d - 2)
    work = (d - 2) * F.col("read") + F.col("read_x")
    return asked.join(per, [*by, "u", "x"]).join(at, [*by, "x"]).select(*by, "u", "x", local.cast("decimal(38,0)").alias("local"), work.alias("work"))


def edge_bitriangle_draws(g: BipartiteGraph, t: int, c: int, seed: int = 42) -> DataFrame:
    """Uniform edge; every six-cycle has six."""
    g = prepare(g)
    rows = stash(D.uniform_edges(g, t, c, seed).withColumnsRenamed({"l": "u", "r": "x"}), "draws")
    rows = rows.join(edge_bitriangles(g, rows), [*g.by, "u", "x"], "left").withColumns({"local": F.coalesce("local", F.lit(0).cast("decimal(38,0)")), "work": F.coalesce("work", F.lit(0))})
    return _with_m(g, rows).withColumn("est", F.col("local").cast("double") * (F.col("m") / 6))


def vertex_bitriangles(g: BipartiteGraph, asked: DataFrame) -> DataFrame:
    """(keys, u, local, work) six-cycles through each listed left vertex: half the sum over its edges."""
    by = list(g.by)
    e = g.edges.select(*by, F.col("l").alias("u"), F.col("r").alias("x")).join(asked.select(*by, "u").distinct(), [*by, "u"], "left_semi")
    return edge_bitriangles(g, e).groupBy(*by, "u").agg((F.sum("local") / 2).cast("decimal(38,0)").alias("local"), F.sum("work").alias("work"))


def vertex_bitriangle_draws(g: BipartiteGraph, t: int, c: int, seed: int = 42) -> DataFrame:
    """Uniform left vertex; every six-cycle has three."""
    g = prepare(g)
    rows = stash(D.uniform_vertices(g, t, c, 1, seed), "draws")
    rows = rows.join(vertex_bitriangles(g, rows), [*g.by, "u"], "left").withColumns({"local": F.coalesce("local", F.lit(0).cast("decimal(38,0)")), "work": F.coalesce("work", F.lit(0))})
    return _with_sizes(g, rows).withColumn("est", F.col("local").cast("double") * (F.col("n_l") / 3))


METHODS = {
    "uniform_pair": uniform_pair_draws, "degree_pair": degree_pair_draws, "vertex": vertex_butterfly_draws, "edge": edge_butterfly_draws,
    "edge_probe": edge_probe_draws, "wedge": wedge_butterfly_draws, "uniform_triple": uniform_triple_draws, "degree_triple": degree_triple_draws,
    "vertex_bitriangles": vertex_bitriangle_draws, "edge_bitriangles": edge_bitriangle_draws, "wedge_bitriangles": wedge_bitriangle_draws,
    "edge_three_paths": edge_three_path_draws,
    "degree_pair_four_paths": lambda g, t, c, seed=42: degree_pair_draws(g, t, c, seed, "four_paths"),
    "uniform_pair_four_paths": lambda g, t, c, seed=42: uniform_pair_draws(g, t, c, seed, "four_paths"),
}


def mean_of_draws(draws: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    """(keys, rep, estimate)."""
    return draws.groupBy(*by, "rep").agg(F.avg("est").alias("estimate"))


def median_of_means(draws: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    """One row per graph key: the median over runs of the mean over draws; 0 without draws."""
    return mean_of_draws(draws, by).groupBy(*by).agg(F.coalesce(F.median("estimate"), F.lit(0.0)).alias("estimate"))


def estimate(g: BipartiteGraph, method: str, t: int, c: int = 1, side: str = "auto", seed: int = 42) -> DataFrame:
    """(keys, method, side, t, c, estimate); by default from the side with the smaller sum of squared degrees.

    A graph key without draws (too few vertices for a unit) has the estimate 0.
    """
    if side == "auto":
        side = choose_side(g)
    g = prepare(g.on(side))
    out = median_of_means(METHODS[method](g, t, c, seed), g.by)
    if g.by:
        out = g.sizes().select(*g.by).join(out, list(g.by), "left").withColumn("estimate", F.coalesce("estimate", F.lit(0.0)))
    return out.select(*g.by, F.lit(method).alias("method"), F.lit(side).alias("side"), F.lit(t).alias("t"), F.lit(c).alias("c"), "estimate")


def estimate_view(spark: SparkSession, name: str, edges: str, method: str, t: int, c: int = 1, side: str = "auto", seed: int = 42) -> None:
    """Register the estimate over a table or view of edges (l, r) as a view, for use from SQL."""
    g = BipartiteGraph(spark.table(edges).select("l", "r").distinct())
    estimate(g, method, t, c, side, seed).createOrReplaceTempView(name)
