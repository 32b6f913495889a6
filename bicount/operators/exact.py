"""Exact counters."""

from __future__ import annotations

import zlib
from collections.abc import Iterable

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from bicount.functions.local import binom2, binom3, bitriangle_local, butterfly_local, four_path_local
from bicount.operators import blocks
from bicount.operators.graph import BipartiteGraph, PreparedGraph, both_ways, degrees, pair_overlaps, profile, ranked
from bicount.sources.scratch import stash

BIG = "decimal(38,0)"

#: Edges up to which butterflies per edge are a single plan.
FEW = 1 << 12


def _total(x: Column, name: str = "total") -> Column:
    return F.coalesce(F.sum(x.cast(BIG)), F.lit(0)).cast(BIG).alias(name)


class StoredGraph(BipartiteGraph):
    """A graph whose edges have been written."""

    def flip(self) -> BipartiteGraph:
        turned = super().flip()
        return StoredGraph(turned.edges, turned.by)


def stored(g: BipartiteGraph) -> BipartiteGraph:
    """The graph with its edges written once."""
    return g if isinstance(g, (PreparedGraph, StoredGraph)) else StoredGraph(stash(g.edges.select(*g.by, "l", "r"), "edges"), g.by)


def fewer_pairs(g: BipartiteGraph) -> BipartiteGraph:
    """The graph turned so that its left side has fewer pairs with common neighbours, as far as degrees tell."""
    p = profile(g)
    most = lambda s, o: F.sum(F.least(F.col(f"wedges_{o}"), F.shiftright(F.col(f"n_{s}") * (F.col(f"n_{s}") - 1), 1)))
    row = p.agg(most("l", "r").alias("l"), most("r", "l").alias("r")).first()
    return g if (row["l"] or 0) <= (row["r"] or 0) else g.flip()


def fewer_wedges(g: BipartiteGraph) -> BipartiteGraph:
    """The graph turned so that fewer wedges are centred on its right side."""
    row = profile(g).agg(F.sum("wedges_r").alias("l"), F.sum("wedges_l").alias("r")).first()
    return g if (row["l"] or 0) <= (row["r"] or 0) else g.flip()


def butterflies(g: BipartiteGraph) -> DataFrame:
    """Total from the overlaps of all pairs of the side that fewer wedges join; by blocks for a single graph."""
    g = fewer_wedges(stored(g))
    if g.by:
        return pair_overlaps(g).groupBy(*g.by).agg(_total(butterfly_local("xi")))
    return g.edges.sparkSession.range(1).select(F.lit(str(blocks.butterfly_total(g))).cast(BIG).alias("total"))


def priority_wedges(g: BipartiteGraph) -> DataFrame:
    """(side, s, x, e): wedges whose start outranks its middle and its end, by (degree, id).

    Starts lie on either side; the middle always has fewer edges than the start or as
    many, so hubs are never wedge centres of each other.
    """
    dl, dr = degrees(g, "l"), degrees(g, "r")
    e = g.edges.join(dl.select(F.col("id").alias("l"), F.col("d").alias("dl")), "l").join(dr.select(F.col("id").alias("r"), F.col("d").alias("dr")), "r")
    key = lambda d, side, i: F.struct(F.col(d).alias("d"), F.lit(side).alias("s"), F.col(i).alias("i"))
    e = e.select("l", "r", key("dl", 0, "l").alias("kl"), key("dr", 1, "r").alias("kr"))
    out = None
    for side, s, m in (("l", "l", "r"), ("r", "r", "l")):
        start = e.where(F.col(f"k{s}") > F.col(f"k{m}")).select(F.col(s).alias("s"), F.col(f"k{s}").alias("ks"), F.col(m).alias("x"))
        end = e.select(F.col(s).alias("e"), F.col(f"k{s}").alias("ke"), F.col(m).alias("x"))
        part = start.join(end, "x").where("ks > ke").select(F.lit(side).alias("side"), "s", "x", "e")
        out = part if out is None else out.unionByName(part)
    return out


def butterflies_priority(g: BipartiteGraph) -> DataFrame:
    """Total by vertex priority: every butterfly is found from its highest-ranked vertex."""
    return priority_wedges(g).groupBy("side", "s", "e").agg(F.count("*").alias("k")).agg(_total(binom2("k")))


def butterflies_per_vertex(g: BipartiteGraph, side: str = "l") -> DataFrame:
    """(id, bf) of every vertex of the side, zeros included, by blocks of the side that fewer wedges join."""
    g = stored(g)
    h = fewer_wedges(g)
    per, ids = blocks.vertex_butterflies(h, side if h is g else "lr".replace(side, "")), degrees(g, side).select("id")
    return ids.withColumn("bf", F.lit(0).cast("long")) if per is None else ids.join(per, "id", "left").select("id", F.coalesce("bf", F.lit(0)).alias("bf"))


def butterflies_per_edge(g: BipartiteGraph) -> DataFrame:
    """(l, r, bf) of every edge, zeros included, from the side that fewer wedges join.

    Blocks of overlaps count them; up to ``FEW`` edges, as in the rounds of a peeling, one plan joins the pairs, which saves jobs.
    """
    g = stored(g)
    h = fewer_wedges(g)
    if g.edges.count() > FEW:
        per = blocks.all_edge_butterflies(h)
        return per if h is g else per.select(F.col("r").alias("l"), F.col("l").alias("r"), "bf")
    near = h.edges.select(F.col("l").alias("u"), "r").join(h.edges.select(F.col("l").alias("v"), "r"), "r").where("u <> v")
    per = near.join(both_ways(pair_overlaps(h)), ["u", "v"]).groupBy(F.col("u").alias("l"), "r").agg(F.sum(F.col("xi") - 1).alias("bf"))
    if h is not g:
        per = per.select(F.col("r").alias("l"), F.col("l").alias("r"), "bf")
    return g.edges.join(per, ["l", "r"], "left").select("l", "r", F.coalesce("bf", F.lit(0)).alias("bf"))


def _holds(rows: DataFrame, vertices: list[int], names: str) -> DataFrame:
    for v in vertices:
        rows = rows.where(F.lit(v).cast("long").isin(*[F.col(n) for n in names]))
    return rows


def _around(g: BipartiteGraph, left: list[int], right: list[int]) -> BipartiteGraph:
    """Edges of left vertices that share a neighbour with, or are, one listed vertex: all cycles through it lie there."""
    near = g.edges.where(F.col("l") == left[0]) if left else g.edges.where(F.col("r") == right[0])
    if left:
        keep = g.edges.join(near.select("r").distinct(), "r", "left_semi").select("l").distinct()
    else:
        first = near.select("l").distinct()
        hop = g.edges.join(first, "l", "left_semi").select("r").distinct()
        keep = g.edges.join(hop, "r", "left_semi").select("l").distinct()
    return BipartiteGraph(g.edges.join(keep, "l", "left_semi").select("l", "r"))


def butterflies_through(g: BipartiteGraph, left: Iterable[int] = (), right: Iterable[int] = ()) -> DataFrame:
    """Total of butterflies that contain all listed vertices; none listed: all butterflies.

    More than two vertices of a side are never in one butterfly.
    """
    left, right = sorted(set(left)), sorted(set(right))
    if not left and not right:
        return butterflies(g)
    if len(left) > 2 or len(right) > 2:
        return g.edges.where("false").agg(_total(F.lit(1)))
    if not left:
        return butterflies_through(g.flip(), right, left)
    e = g.edges
    mine = e.where(F.col("l") == left[0]).select("r").distinct()
    other = e.join(mine, "r", "left_semi").where(F.col("l") != left[0])  # edges of others to shared neighbours
    if len(left) == 2:
        other = other.where(F.col("l") == left[1])
    has = [F.coalesce(F.max((F.col("r") == x).cast("int")), F.lit(0)) == 1 for x in right]
    per = other.groupBy("l").agg(F.count("*").alias("xi"), *[h.alias(f"h{i}") for i, h in enumerate(has)])
    for i in range(len(right)):
        per = per.where(f"h{i}")
    local = [butterfly_local("xi"), F.col("xi") - 1, F.lit(1)][len(right)]
    return per.agg(_total(local))


def bitriangles_through(g: BipartiteGraph, left: Iterable[int] = (), right: Iterable[int] = ()) -> DataFrame:
    """Total of bi-triangles that contain all listed vertices; none listed: all.

    Left sets come from the triples' local counts; sets with right vertices list the
    cycles around one of their vertices.
    """
    left, right = sorted(set(left)), sorted(set(right))
    if not left and not right:
        return bitriangles(g)
    if len(left) > 3 or len(right) > 3:
        return g.edges.where("false").agg(_total(F.lit(1)))
    if not left:
        return bitriangles_through(g.flip(), right, left)
    near = _around(g, left, right)
    if not right:
        return _holds(triple_counts(near), left, "uvw").agg(_total(F.col("f")))
    return _holds(_holds(enumerate_bitriangles(near), left, "uvw"), right, "xyz").agg(_total(F.lit(1)))


def triangles(g: BipartiteGraph) -> DataFrame:
    """(u, v, w, a, b, c): triples u < v < w of left vertices that share neighbours pairwise."""
    p = pair_overlaps(g)
    uv = p.select(*g.by, "u", "v", F.col("xi").alias("a"))
    vw = p.select(*g.by, F.col("u").alias("v"), F.col("v").alias("w"), F.col("xi").alias("b"))
    uw = p.select(*g.by, "u", F.col("v").alias("w"), F.col("xi").alias("c"))
    return uv.join(vw, [*g.by, "v"]).join(uw, [*g.by, "u", "w"])


def triple_commons(g: BipartiteGraph) -> DataFrame:
    """(u, v, w, t) of triples with a common neighbour of all three."""
    side = lambda n: g.edges.select(*g.by, F.col("l").alias(n), "r")
    rows = side("u").join(side("v"), [*g.by, "r"]).where("u < v").join(side("w"), [*g.by, "r"]).where("v < w")
    return rows.groupBy(*g.by, "u", "v", "w").agg(F.count("*").alias("t"))


def bitriangles_join(g: BipartiteGraph) -> DataFrame:
    """Total by joining pairs into triples and evaluating each triple's local count."""
    rows = triangles(g).join(triple_commons(g), [*g.by, "u", "v", "w"], "left")
    return rows.groupBy(*g.by).agg(_total(bitriangle_local("a", "b", "c", "t")))


def triple_counts(g: BipartiteGraph) -> DataFrame:
    """(u, v, w, f) of every connected triple."""
    return triangles(g).join(triple_commons(g), [*g.by, "u", "v", "w"], "left").select(*g.by, "u", "v", "w", bitriangle_local("a", "b", "c", "t").alias("f"))


#: Vertices of a side of a block of overlaps; three dense blocks are all a task holds.
BLOCK = 1024


def _block_functions():
    """(pack, cube of three packed blocks); made here so that workers get them without this package."""

    def pack(rows: pd.DataFrame) -> bytes:
        dense = np.zeros((BLOCK, BLOCK), np.uint32)
        dense[rows["a"].to_numpy(), rows["b"].to_numpy()] = rows["xi"].to_numpy()
        return zlib.compress(dense.tobytes(), 1)

    def cube(*packed: bytes) -> int:
        """Sum of ij[a, b] jk[b, c] ik[a, c], exact."""
        ij, jk, ik = (np.frombuffer(zlib.decompress(x), np.uint32).reshape(BLOCK, BLOCK) for x in packed)
        if BLOCK * int(ij.max()) * int(jk.max()) < 1 << 53:  # sums of whole numbers below 2^53 are exact in doubles
            paths = (ij.astype(np.float64) @ jk.astype(np.float64)).astype(np.int64)
        else:
            paths = ij.astype(object) @ jk.astype(object)
        if paths.dtype == object or BLOCK * BLOCK * int(paths.max()) * int(ik.max()) >= 1 << 63:
            return int((paths.astype(object) * ik.astype(object)).sum())
        return int((paths * ik.astype(np.int64)).sum())

    return pack, cube


def overlap_cube(g: BipartiteGraph, pairs: DataFrame) -> DataFrame:
    """(keys, s1): sum over triples u < v < w of the products of their three overlaps, from ``pairs`` (u, v, xi).

    Overlaps are dealt into blocks by the ranks of both ends; a task multiplies three
    blocks, so triples are never rows.
    """
    by = list(g.by)
    pack_block, cube_of_blocks = _block_functions()
    ranks = stash(ranked(degrees(g).select(*by, "id"), "id", by=g.by), "ranks")
    for n, i, a in (("u", "i", "a"), ("v", "j", "b")):
        at = ranks.select(*by, F.col("id").alias(n), F.floor(F.col("rank") / BLOCK).alias(i), (F.col("rank") % BLOCK).alias(a))
        pairs = pairs.join(at, [*by, n])
    types = ranks.select(*by).schema
    head = "".join(f"`{f.name}` {f.dataType.simpleString()}, " for f in types)
    pack = lambda key, part: pd.DataFrame({**{c: [v] for c, v in zip([*by, "i", "j"], key, strict=True)}, "data": [pack_block(part)]})
    blocks = stash(pairs.select(*by, "i", "j", "a", "b", "xi").groupBy(*by, "i", "j").applyInPandas(pack, f"{head}i long, j long, data binary"), "blocks")
    last = blocks.agg(F.max("j")).first()[0] or 0
    each = lambda lo, hi: F.explode(F.sequence(lo, hi))
    i, j, k = F.col("i"), F.col("j"), F.col("k")
    roles = [
        blocks.withColumn("k", each(j, F.lit(last).cast("long"))).select(*by, "i", "j", "k", F.lit(0).alias("role"), "data"),
        blocks.withColumn("k", each(F.lit(0).cast("long"), i)).select(*by, k.alias("i"), i.alias("j"), j.alias("k"), F.lit(1).alias("role"), "data"),
        blocks.withColumn("k", each(i, j)).select(*by, "i", k.alias("j"), j.alias("k"), F.lit(2).alias("role"), "data"),
    ]

    def cube(key: tuple, part: pd.DataFrame) -> pd.DataFrame:
        found = dict(zip(part["role"].tolist(), part["data"].tolist(), strict=True))
        value = cube_of_blocks(*[found[r] for r in range(3)]) if len(found) == 3 else 0
        return pd.DataFrame({**{c: [v] for c, v in zip(by, key, strict=False)}, "s1": [str(value)]})

    rows = roles[0].unionByName(roles[1]).unionByName(roles[2]).groupBy(*by, "i", "j", "k").applyInPandas(cube, f"{head}s1 string")
    return rows.groupBy(*by).agg(_total(F.col("s1").cast(BIG), "s1"))


def _bitriangles_and_butterflies(g: BipartiteGraph) -> list[DataFrame]:
    """Both totals of a single graph from the same overlaps."""
    g = fewer_pairs(stored(g))
    s1, s2, s3, bf = blocks.overlap_sums(g, BLOCK)
    return [g.edges.sparkSession.range(1).select(F.lit(str(x)).cast(BIG).alias("total")) for x in (s1 - s2 + 2 * s3, bf)]


def bitriangles(g: BipartiteGraph) -> DataFrame:
    """Total without triple intersections, from the side with fewer pairs.

    The sum of f = abc - (a + b + c - 2) t over triples splits into pairwise overlaps
    over triangles, a pass over common neighbours, and a term of right degrees alone;
    by blocks for a single graph.
    """
    if not g.by:
        return _bitriangles_and_butterflies(g)[0]
    g = fewer_pairs(stored(g))
    dr = degrees(g, "r").select(*g.by, F.col("id").alias("r"), "d")
    side = lambda n: g.edges.select(*g.by, F.col("l").alias(n), "r")
    near = side("u").join(dr, [*g.by, "r"]).join(side("v").hint("merge"), [*g.by, "r"]).where("u < v")
    pairs = stash(near.groupBy(*g.by, "u", "v").agg(F.count("*").alias("xi"), F.sum(F.col("d") - 2).alias("dd")), "pairs")
    cube = overlap_cube(g, pairs.select(*g.by, "u", "v", "xi"))
    mid = pairs.groupBy(*g.by).agg(_total(F.col("xi") * F.col("dd"), "s2"))
    deg = dr.groupBy(*g.by).agg(_total(binom3("d"), "s3"))
    if g.by:
        all3 = deg.join(mid, list(g.by), "left").join(cube, list(g.by), "left")
    else:
        all3 = deg.crossJoin(mid).crossJoin(cube)  # one row each
    zero = lambda n: F.coalesce(n, F.lit(0))
    return all3.select(*g.by, (zero("s1") - zero("s2") + 2 * zero("s3")).cast(BIG).alias("total"))


def three_paths(g: BipartiteGraph) -> DataFrame:
    """Paths of three edges: over right vertices, d - 1 times the sum of its neighbours' d - 1."""
    e = g.edges.join(degrees(g).select(*g.by, F.col("id").alias("l"), "d"), [*g.by, "l"])
    per = e.groupBy(*g.by, "r").agg(F.sum(F.col("d") - 1).alias("s"), F.count("*").alias("n"))
    return per.groupBy(*g.by).agg(_total(F.col("s").cast("decimal(19,0)") * (F.col("n") - 1).cast("decimal(18,0)")))


def four_paths_pairs(g: BipartiteGraph) -> DataFrame:
    """Paths of four edges centred on the right, pair by pair."""
    d = degrees(g)
    p = pair_overlaps(g)
    for n in ("u", "v"):
        p = p.join(d.select(*g.by, F.col("id").alias(n), F.col("d").alias(f"d_{n}")), [*g.by, n])
    return p.groupBy(*g.by).agg(_total(four_path_local("xi", "d_u", "d_v")))


def four_path_upper(g: BipartiteGraph) -> DataFrame:
    """Walks whose ends may meet: over centres, half of (sum (d-1))^2 - sum (d-1)^2."""
    e = g.edges.join(degrees(g).select(*g.by, F.col("id").alias("l"), "d"), [*g.by, "l"])
    s = e.groupBy(*g.by, "r").agg(F.sum(F.col("d") - 1).alias("s1"), F.sum((F.col("d") - 1) * (F.col("d") - 1)).alias("s2"))
    return s.groupBy(*g.by).agg(_total((F.col("s1") * F.col("s1") - F.col("s2")) / 2))


def four_paths(g: BipartiteGraph, bf: DataFrame | None = None) -> DataFrame:
    """Paths of four edges centred on the right, in linear time given the butterflies."""
    bf = (butterflies(g) if bf is None else bf).withColumnRenamed("total", "bf")
    up = four_path_upper(g)
    rows = up.join(bf, list(g.by), "left") if g.by else up.crossJoin(bf)  # one row each
    return rows.select(*g.by, (F.col("total") - 2 * F.coalesce("bf", F.lit(0))).cast(BIG).alias("total"))


def _ratio(top: DataFrame, k: int, below: DataFrame, by: tuple[str, ...], kind: str) -> DataFrame:
    top, below = top.select(*by, F.col("total").alias("n")), below.select(*by, F.col("total").alias("p"))
    rows = below.join(top, list(by), "left") if by else below.crossJoin(top)  # one row each
    value = F.when(F.col("p") > 0, k * F.coalesce("n", F.lit(0)).cast("double") / F.col("p").cast("double"))
    return rows.select(*by, F.lit(kind).alias("kind"), value.alias("value"))


def butterfly_coefficient(g: BipartiteGraph) -> DataFrame:
    """4 BF / P3; null without paths."""
    g = stored(g)
    return _ratio(butterflies(g), 4, three_paths(g), g.by, "butterfly")


def bitriangle_coefficient(g: BipartiteGraph, centre: str = "r") -> DataFrame:
    """3 BT / P4 of the side ``centre``; not bounded by 1; null without paths."""
    g = stored(g if centre == "r" else g.flip())
    bt, bf = (bitriangles(g), None) if g.by else _bitriangles_and_butterflies(g)
    return _ratio(bt, 3, four_paths(g, bf), g.by, "bitriangle")


def bitriangles_per_edge(g: BipartiteGraph) -> DataFrame:
    """(l, r, bt) of every edge."""
    from bicount.operators.sampling import edge_bitriangles

    per = edge_bitriangles(g, g.edges.select(F.col("l").alias("u"), F.col("r").alias("x"))).select(F.col("u").alias("l"), F.col("x").alias("r"), "local")
    return g.edges.join(per, ["l", "r"], "left").select("l", "r", F.coalesce("local", F.lit(0)).cast(BIG).alias("bt"))


def bitriangles_per_vertex(g: BipartiteGraph, side: str = "l") -> DataFrame:
    """(id, bt): half of the sum over the vertex's edges."""
    return bitriangles_per_edge(g).groupBy(F.col(side).alias("id")).agg((F.sum("bt") / 2).cast(BIG).alias("bt"))


def enumerate_butterflies(g: BipartiteGraph) -> DataFrame:
    """(a, b, c, d): left a < b and right c < d, all four joined. For small graphs."""
    e = lambda n, x: g.edges.select(F.col("l").alias(n), F.col("r").alias(x))
    return e("a", "c").join(e("b", "c"), "c").where("a < b").join(e("a", "d"), "a").where("c < d").join(e("b", "d"), ["b", "d"]).select("a", "b", "c", "d")


def enumerate_bitriangles(g: BipartiteGraph) -> DataFrame:
    """(u, v, w, x, y, z): left u < v < w with distinct x in uv, y in vw, z in uw. For small graphs."""
    e = lambda n, x: g.edges.select(F.col("l").alias(n), F.col("r").alias(x))
    uv = e("u", "x").join(e("v", "x"), "x").where("u < v")
    rows = uv.join(e("v", "y"), "v").where("x <> y").join(e("w", "y"), "y").where("v < w").join(e("w", "z"), "w").where("z <> x and z <> y").join(e("u", "z"), ["u", "z"])
    return rows.select("u", "v", "w", "x", "y", "z")


def naive_coefficient(g: BipartiteGraph) -> DataFrame:
    """Butterfly coefficient with both counts from the two-edge paths between ordered pairs and their
    last edges, which are counted and not listed; a reference for the exact counters."""
    g = fewer_wedges(stored(g))
    ends = degrees(g).select(F.col("id").alias("v"), "d")
    pairs = both_ways(pair_overlaps(g)).join(ends, "v")
    xi = F.col("xi").cast(BIG)
    counts = pairs.agg(F.sum(xi * (F.col("d") - 1)).alias("p"), F.sum(xi * (F.col("xi") - 1)).alias("k"))
    return counts.select(F.when(F.col("p") > 0, F.col("k").cast("double") / F.col("p").cast("double")).alias("value"))


def graphlets(g: BipartiteGraph) -> DataFrame:
    """Butterflies, three-edge paths and three-edge stars of both sides, per graph key."""
    g = stored(g)
    star = lambda s: degrees(g, s).groupBy(*g.by).agg(_total(binom3("d"), f"f_star_{s}"))
    parts = [butterflies(g).withColumnRenamed("total", "f_butterfly"), star("l"), star("r")]
    out = three_paths(g).withColumnRenamed("total", "f_path3")
    for p in parts:
        out = out.join(p, list(g.by), "left") if g.by else out.crossJoin(p)  # one row each
    return out.select(*g.by, *[F.coalesce(c, F.lit(0)).cast("double").alias(c) for c in ("f_butterfly", "f_path3", "f_star_l", "f_star_r")])
