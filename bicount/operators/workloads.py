"""Small compositions of operators that the registered workloads share."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bicount.operators import community, exact, features, generate, measures, theory
from bicount.operators import sampling as S
from bicount.operators.graph import BipartiteGraph, build_graph, choose_side, degrees, pair_overlaps, thin
from bicount.operators.overlap import pair_overlap_arrays
from bicount.sources import tables as T


def neighbour_degree_sums(g: BipartiteGraph) -> DataFrame:
    """(side, id, total): sum of the degrees of every vertex's neighbours, the edge sampler's set-up."""
    dl, dr = degrees(g, "l"), degrees(g, "r")
    left = g.edges.join(dr.select(F.col("id").alias("r"), "d"), "r").groupBy(F.col("l").alias("id")).agg(F.sum("d").alias("total")).withColumn("side", F.lit("l"))
    right = g.edges.join(dl.select(F.col("id").alias("l"), "d"), "l").groupBy(F.col("r").alias("id")).agg(F.sum("d").alias("total")).withColumn("side", F.lit("r"))
    return left.unionByName(right).select("side", "id", "total")


def overlap_forms(g: BipartiteGraph) -> DataFrame:
    """Pairs whose overlap by arrays differs from that by joins."""
    p = pair_overlaps(g)
    both = p.join(pair_overlap_arrays(g, p).withColumnRenamed("xi", "again"), ["u", "v"])
    return both.agg(F.count("*").alias("pairs"), F.count_if(F.col("xi") != F.col("again")).alias("different"))


def keyed(g: BipartiteGraph) -> BipartiteGraph:
    """A graph collection's key under the name g."""
    return BipartiteGraph(g.edges.select(F.col(g.by[0]).cast("string").alias("g"), "l", "r"), ("g",))


def purchase_by(spark: SparkSession, d: str, col: str) -> BipartiteGraph:
    c, o, line = (T.load(spark, d, n) for n in ("customer", "orders", "lineitem"))
    df = c.join(o, c.c_custkey == o.o_custkey).join(line, o.o_orderkey == line.l_orderkey).withColumn("g", F.col(col).cast("string"))
    return build_graph(df, "o_custkey", "l_partkey", ("g",))


def lang_source(spark: SparkSession, d: str) -> BipartiteGraph:
    docs = T.load(spark, d, "documents", "doc_id", "text", "lang", "source").withColumn("g", F.concat_ws("/", "lang", "source"))
    return T.words(docs, "doc_id", "text", by=("g",))


def density(g: BipartiteGraph, p: float) -> DataFrame:
    thinned = thin(g, p)
    return exact.butterflies(thinned).crossJoin(thinned.edges.agg(F.count("*").alias("m"))).select("m", F.col("total").cast("long").alias("total"))  # one row each


def coverage_of(g: BipartiteGraph, t: int, c: int, eps: float) -> DataFrame:
    truth = float(exact.butterflies(g).first()["total"])
    return measures.coverage(S.degree_pair_draws(g, t, c), truth, eps)


def plan_of(g: BipartiteGraph, eps: float) -> DataFrame:
    t, mean, var = theory.pilot_plan(lambda t, c: S.degree_pair_draws(g, t, c), eps)
    return g.edges.sparkSession.createDataFrame([(t, mean, var)], "draws long, pilot_mean double, pilot_variance double")


def first_ids(g: BipartiteGraph, side: str, k: int) -> list[int]:
    """The k vertices of highest degree, then smallest id."""
    return [r["id"] for r in degrees(g, side).orderBy(F.desc("d"), "id").limit(k).collect()]


def scaled(spark: SparkSession, m: int) -> DataFrame:
    """Fixed sides, growing edges: exact count, estimate and its relative error."""
    g = generate.synthetic_bipartite(spark, 400, 400, m, 0.5)
    truth = exact.butterflies(g).select(F.col("total").cast("double").alias("truth"))
    est = S.median_of_means(S.degree_pair_draws(g, 4000, 5))
    return truth.crossJoin(est).select(F.lit(m).alias("m"), "truth", F.round("estimate", 3).alias("estimate"), F.round(measures.relative_error("estimate", "truth"), 6).alias("error"))  # one row each


def families(spark: SparkSession, d: str) -> list[tuple[str, BipartiteGraph]]:
    """Graphs of three families: purchases by nation and segment, events by day, words by language and source."""
    buys = T.load(spark, d, "customer").select("c_custkey", F.concat_ws("/", "c_nationkey", "c_mktsegment").alias("g"))
    o, line = T.load(spark, d, "orders"), T.load(spark, d, "lineitem")
    buys = build_graph(buys.join(o, buys.c_custkey == o.o_custkey).join(line, o.o_orderkey == line.l_orderkey), "o_custkey", "l_partkey", ("g",))
    return [("purchase", buys), ("event", keyed(T.user_prop(spark, d, by_day=True))), ("text", lang_source(spark, d))]


def classification(spark: SparkSession, d: str) -> DataFrame:
    """Graphs of the three ``families`` told apart by exact graphlets."""
    rows = None
    for name, g in families(spark, d):
        f = exact.graphlets(g).withColumn("family", F.lit(name))
        rows = f if rows is None else rows.unionByName(f)
    return features.classify(rows.coalesce(1).cache(), "family").select("classifier", F.round("f1", 3).alias("f1"))


def rank_agreement_btcc(g: BipartiteGraph) -> DataFrame:
    """Correlation, over the graphs of a collection, of exact and sampled bi-triangle coefficients."""
    from bicount.operators import coefficients

    real = exact.bitriangle_coefficient(g).select("g", F.col("value").alias("x"))
    near = coefficients.bitriangle_coefficient(g, 400, 5).select("g", F.col("value").alias("y"))
    return real.join(near, "g").agg(F.count("*").alias("graphs"), F.round(F.corr("x", "y"), 6).alias("correlation"))


def rank_agreement(g: BipartiteGraph) -> DataFrame:
    """Correlation, over the graphs of a collection, of exact and approximate butterfly coefficients."""
    real = exact.graphlets(g).select("g", (4 * F.col("f_butterfly") / F.col("f_path3")).alias("x"))
    near = features.graphlet_features(g, "approx", 4000).select("g", (4 * F.col("f_butterfly") / F.col("f_path3")).alias("y"))
    return real.join(near, "g").agg(F.count("*").alias("graphs"), F.round(F.corr("x", "y"), 6).alias("correlation"))


def modularity_of_nations(spark: SparkSession, d: str) -> DataFrame:
    """Customers labelled by nation, parts by the nation that buys them most."""
    g = T.purchase(spark, d)
    mine = T.load(spark, d, "customer").select(F.col("c_custkey").alias("l"), F.col("c_nationkey").cast("long").alias("label"))
    votes = g.edges.join(mine, "l").groupBy("r", "label").agg(F.count("*").alias("n")).groupBy("r").agg(F.max(F.struct("n", (-F.col("label")).alias("neg"))).alias("b"))
    labels = mine.select(F.lit("l").alias("side"), F.col("l").alias("id"), "label").unionByName(votes.select(F.lit("r").alias("side"), F.col("r").alias("id"), (-F.col("b.neg")).alias("label")))
    return community.modularity(g, labels).select(F.round("modularity", 9).alias("modularity"))


def compare_methods(g: BipartiteGraph, methods: list[str], truth: DataFrame, t: int, c: int) -> DataFrame:
    """(method, estimate, error, relative_variance, entries) of samplers of one total, on the same graph and budget of draws.

    ``entries``: neighbour entries a draw reads.
    """
    truth = truth.select(F.col("total").cast("double").alias("truth"))
    out = None
    for m in methods:
        d = S.METHODS[m](g, t, c)
        runs = d.groupBy("rep").agg(F.avg("est").alias("mean"), F.var_samp("est").alias("var"), F.avg("work").alias("n"))
        row = runs.agg(F.median("mean").alias("estimate"), F.avg("var").alias("var"), F.avg("n").alias("entries")).crossJoin(truth)  # one row each
        row = row.select(F.lit(m).alias("method"), "estimate", measures.relative_error("estimate", "truth").alias("error"), (F.col("var") / (F.col("truth") * F.col("truth"))).alias("relative_variance"), "entries")
        out = row if out is None else out.unionByName(row)
    return out


def compare_sides(g: BipartiteGraph) -> DataFrame:
    """(side, chosen, s2, relative_variance, entries, cost): the smaller sum of squares against the other side."""
    chosen, out = choose_side(g), None
    for side in ("l", "r"):
        h = g.on(side)
        v, w, p = theory.variance_pairs(h), theory.expected_work(h), degrees(h).agg(F.sum(F.col("d") * F.col("d")).alias("s2"))
        row = v.crossJoin(w).crossJoin(p)  # one row each
        rel = F.col("var_degree") / (F.col("bf") * F.col("bf"))
        row = row.select(F.lit(side).alias("side"), F.lit(side == chosen).alias("chosen"), "s2", rel.alias("relative_variance"), F.col("degree_pair").alias("entries"), (rel * F.col("degree_pair")).alias("cost"))
        out = row if out is None else out.unionByName(row)
    return out
