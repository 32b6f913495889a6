"""The graph relation, its preprocessing and its statistics."""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from bicount.functions.local import binom2
from bicount.sources.scratch import stash

#: Neighbours of a vertex that one join key may pair up; those of larger ones are dealt out.
HUB = 2048


@dataclass(frozen=True)
class BipartiteGraph:
    """Unique edges (l, r), both BIGINT, with further key columns ``by`` for many graphs at once."""

    edges: DataFrame
    by: tuple[str, ...] = field(default=())

    def flip(self) -> BipartiteGraph:
        """The same graph with sides exchanged."""
        return BipartiteGraph(self.edges.select(*self.by, F.col("r").alias("l"), F.col("l").alias("r")), self.by)

    def on(self, side: str) -> BipartiteGraph:
        """The graph whose left side is ``side``: "l", "r", or "auto" for the cheaper one."""
        if side == "auto":
            side = choose_side(self)
        return self if side == "l" else self.flip()


def portable_id(raw: Column | str) -> Column:
    """BIGINT id of a text key that any engine with MD5 reproduces."""
    raw = F.col(raw) if isinstance(raw, str) else raw
    return F.conv(F.substring(F.md5(raw), 1, 15), 16, 10).cast("long")


def build_graph(df: DataFrame, l: str | Column, r: str | Column, by: Iterable[str] = (), shared_ids: bool = False) -> BipartiteGraph:
    """Simple graph from raw rows: nulls and duplicates go.

    ``shared_ids``: both columns hold ids of one space; loops go and direction is
    forgotten by listing every edge from both ends.
    """
    by = tuple(by)
    col = lambda x: F.col(x) if isinstance(x, str) else x
    e = df.select(*by, col(l).cast("long").alias("l"), col(r).cast("long").alias("r")).na.drop(subset=["l", "r"])
    if shared_ids:
        e = e.where("l <> r")
        e = e.unionByName(e.select(*by, F.col("r").alias("l"), F.col("l").alias("r")))
    return BipartiteGraph(e.distinct(), by)


def degrees(g: BipartiteGraph, side: str = "l") -> DataFrame:
    """(id, d)."""
    return g.edges.groupBy(*g.by, F.col(side).alias("id")).agg(F.count("*").alias("d"))


def sum_sq_degrees(g: BipartiteGraph) -> DataFrame:
    """(s2_l, s2_r), per graph key."""
    both = [degrees(g, s).withColumn("side", F.lit(s)) for s in ("l", "r")]
    pick = lambda s: F.sum(F.when(F.col("side") == s, F.col("d") * F.col("d"))).alias(f"s2_{s}")
    return both[0].unionByName(both[1]).groupBy(*g.by).agg(pick("l"), pick("r"))


def choose_side(g: BipartiteGraph) -> str:
    """The side with the smaller sum of squared degrees, which costs less to sample."""
    row = sum_sq_degrees(BipartiteGraph(g.edges)).first()
    return "l" if row is None or row["s2_l"] is None or row["s2_l"] <= row["s2_r"] else "r"


def profile(g: BipartiteGraph) -> DataFrame:
    """m, sizes, largest degrees, sums of squares and wedges of both sides, per graph key."""
    both = degrees(g, "l").withColumn("side", F.lit("l")).unionByName(degrees(g, "r").withColumn("side", F.lit("r")))
    when = lambda s, x: F.when(F.col("side") == s, x)
    out = [F.coalesce(F.sum(when("l", F.col("d"))), F.lit(0)).alias("m")]
    for s in ("l", "r"):
        out += [
            F.count(when(s, F.col("d"))).alias(f"n_{s}"), F.coalesce(F.max(when(s, F.col("d"))), F.lit(0)).alias(f"max_{s}"),
            F.coalesce(F.sum(when(s, F.col("d") * F.col("d"))), F.lit(0)).alias(f"s2_{s}"), F.coalesce(F.sum(when(s, binom2("d"))), F.lit(0)).alias(f"wedges_{s}"),
        ]
    return both.groupBy(*g.by).agg(*out)


def adjacency(g: BipartiteGraph, side: str = "l", most: int | None = None) -> DataFrame:
    """(id, d, nbrs) with sorted neighbours; ``most`` leaves out hubs, which stay rows elsewhere."""
    other = "r" if side == "l" else "l"
    e = g.edges
    if most is not None:
        e = degree_filter(g, side, 1, most).edges
    return e.groupBy(*g.by, F.col(side).alias("id")).agg(F.count("*").alias("d"), F.array_sort(F.collect_list(other)).alias("nbrs"))


def wedges(g: BipartiteGraph, centre: str = "r") -> DataFrame:
    """(a, x, c): pairs a < c of neighbours of every centre vertex x. Never stored.

    Centres of over ``HUB`` edges are joined part by part: one end lies in one part, the
    other is listed in all, so that no task pairs up a whole hub.
    """
    end, key = "l" if centre == "r" else "r", [*g.by, "x"]
    e = g.edges.select(*g.by, F.col(end).alias("a"), F.col(centre).alias("x"))
    e = e.withColumn("_d", F.count("*").over(Window.partitionBy(*key)))
    few, many = e.where(F.col("_d") <= HUB), e.where(F.col("_d") > HUB).withColumn("_parts", F.ceil(F.col("_d") / HUB))
    plain = few.select(*key, "a").join(few.select(*key, F.col("a").alias("c")), key)
    one = many.select(*key, "a", F.pmod(F.xxhash64("a"), "_parts").alias("_part"))
    every = many.select(*key, F.col("a").alias("c"), F.explode(F.sequence(F.lit(0).cast("long"), F.col("_parts") - 1)).alias("_part"))
    dealt = one.join(every, [*key, "_part"])
    return plain.where("a < c").select(*g.by, "a", "x", "c").unionByName(dealt.where("a < c").select(*g.by, "a", "x", "c"))


def pair_overlaps(g: BipartiteGraph) -> DataFrame:
    """(u, v, xi): pairs u < v of left vertices with a common neighbour, and how many."""
    return wedges(g, "r").groupBy(*g.by, F.col("a").alias("u"), F.col("c").alias("v")).agg(F.count("*").alias("xi"))


def both_ways(pairs: DataFrame, by: Iterable[str] = ()) -> DataFrame:
    """Every pair from both ends."""
    return pairs.select(*by, "u", "v", "xi").unionByName(pairs.select(*by, F.col("v").alias("u"), F.col("u").alias("v"), "xi"))


def thin(g: BipartiteGraph, p: float, seed: int = 42) -> BipartiteGraph:
    """Keep every edge with probability p, decided by its ends alone."""
    draw = portable_id(F.concat_ws(":", F.lit(seed), "l", "r"))
    return BipartiteGraph(g.edges.where(draw % 1_000_000 < int(round(p * 1_000_000))), g.by)


def induced(g: BipartiteGraph, left: DataFrame | None = None, right: DataFrame | None = None) -> BipartiteGraph:
    """Edges whose ends are listed in ``left`` (column l) and ``right`` (column r)."""
    e = g.edges
    if left is not None:
        e = e.join(left.select("l").distinct(), "l", "left_semi")
    if right is not None:
        e = e.join(right.select("r").distinct(), "r", "left_semi")
    return BipartiteGraph(e.select(*g.by, "l", "r"), g.by)


def degree_filter(g: BipartiteGraph, side: str, lo: int, hi: int) -> BipartiteGraph:
    keep = degrees(g, side).where(F.col("d").between(lo, hi)).select(*g.by, F.col("id").alias(side))
    return BipartiteGraph(g.edges.join(keep, [*g.by, side], "left_semi").select(*g.by, "l", "r"), g.by)


def degree_histogram(g: BipartiteGraph, side: str = "l") -> DataFrame:
    return degrees(g, side).groupBy(*g.by, "d").agg(F.count("*").alias("n_vertices"))


def fit_power_law(g: BipartiteGraph, side: str = "l") -> DataFrame:
    """(alpha, beta, largest): least-squares line log y = alpha - beta log x of the histogram."""
    h = degree_histogram(g, side).select(*g.by, F.log(F.col("n_vertices").cast("double")).alias("y"), F.log(F.col("d").cast("double")).alias("x"), "d")
    return h.groupBy(*g.by).agg(F.regr_intercept("y", "x").alias("alpha"), (-F.regr_slope("y", "x")).alias("beta"), F.max("d").alias("largest"))


def ranked(df: DataFrame, *keys: str, by: Iterable[str] = (), name: str = "rank") -> DataFrame:
    """Gapless ranks from 0 in the order of ``keys``, for every key ``by``, without a window over everything.

    Rows are dealt into ranges of equal size by all columns together, so neither skewed
    ids nor a hub's edges meet in one task, sorted there and written once. A row's rank is
    its place in its range plus the rows of the ranges before it.
    """
    return _ranked(df, keys, tuple(by), name)[0]


def _ranked(df: DataFrame, keys: Iterable[str], by: tuple[str, ...], name: str) -> tuple[DataFrame, int]:
    """The ranked rows and their number."""
    order = [*by, *keys]
    sorted_rows = df.repartitionByRange(*order).sortWithinPartitions(*order)
    dealt = stash(sorted_rows.withColumn("_at", F.monotonically_increasing_id()), "ranked")
    part, place = F.shiftright("_at", 33), F.col("_at").bitwiseAND((1 << 33) - 1)
    sizes = sorted((r["p"], r["n"]) for r in dealt.groupBy(part.alias("p")).agg(F.count("*").alias("n")).collect())  # one row a partition
    total, starts = 0, []
    for p, n in sizes:
        starts.append((p, total))
        total += n
    table = F.broadcast(df.sparkSession.createDataFrame(starts, "_part long, _start long"))
    out = dealt.withColumn("_part", part).join(table, "_part").withColumn(name, F.col("_start") + place)
    if by:
        first = out.groupBy(*by).agg(F.min(name).alias("_first"))
        out = out.join(first, list(by)).withColumn(name, F.col(name) - F.col("_first"))
    return out.select(*df.columns, F.col(name).cast("long").alias(name)), total


@dataclass(frozen=True)
class PreparedGraph(BipartiteGraph):
    """What samplers read again and again, made once: edges (l, r, rank) stored in the order
    of (l, r), counts of edges and left vertices, left vertices ranked by id when asked for.

    ``rank`` counts within a graph key.
    """

    made: dict = field(default_factory=dict, compare=False, repr=False)

    def _once(self, name: str, make):
        if name not in self.made:
            self.made[name] = make()
        return self.made[name]

    def sizes(self) -> DataFrame:
        """(m, n_l) of every graph key; one row without keys."""
        return self._once("sizes", lambda: stash(self.edges.groupBy(*self.by).agg(F.count("*").alias("m"), F.countDistinct("l").alias("n_l")), "sizes"))

    def m(self) -> int:
        return self.made["m"]

    def n_left(self) -> int:
        return self.left().count() if "left" in self.made else self._once("n_left", lambda: self.sizes().first()["n_l"])

    def left(self) -> DataFrame:
        """(id, d, rank) of the left vertices."""
        return self._once("left", lambda: stash(ranked(degrees(self, "l"), "id", by=self.by), "left"))


def prepare(g: BipartiteGraph) -> PreparedGraph:
    """Store the graph for sampling; a prepared one is returned as it is."""
    if isinstance(g, PreparedGraph):
        return g
    edges, m = _ranked(g.edges.select(*g.by, "l", "r"), ("l", "r"), g.by, "rank")
    return PreparedGraph(stash(edges, "edges") if g.by else edges, g.by, {"m": m})


def relabel(g: BipartiteGraph) -> tuple[BipartiteGraph, DataFrame, DataFrame]:
    """Dense ids 1..n on each side, and the dictionaries (raw, id)."""
    books = [ranked(g.edges.select(F.col(s).alias("raw")).distinct(), "raw", name="id").withColumn("id", F.col("id") + 1) for s in ("l", "r")]
    e = g.edges.join(books[0].select(F.col("raw").alias("l"), F.col("id").alias("new_l")), "l").join(books[1].select(F.col("raw").alias("r"), F.col("id").alias("new_r")), "r")
    return BipartiteGraph(e.select(*g.by, F.col("new_l").alias("l"), F.col("new_r").alias("r")), g.by), *books
