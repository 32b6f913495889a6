"""Experiments: accuracy and cost of the samplers side by side with the exact counters.

Every function prepares its graph once and returns a small table. Columns of seconds are
wall time of the Spark jobs on the session at hand, set-up apart; ``entries`` are
neighbour entries read, which no machine changes. A run past its cap counts as infinite.
"""

from __future__ import annotations

import math
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bicount.operators import coefficients, community, exact, features, generate, measures
from bicount.operators import sampling as S
from bicount.operators.graph import BipartiteGraph, PreparedGraph, degrees, prepare, thin

RUNS = 50
CAP = 60.0
BUTTERFLIES = ("degree_pair", "uniform_pair", "edge", "vertex", "wedge")
BITRIANGLES = ("degree_triple", "uniform_triple", "edge_bitriangles", "vertex_bitriangles", "wedge_bitriangles")


def _frame(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(rows, schema)


def set_up(g: BipartiteGraph) -> tuple[PreparedGraph, float]:
    """The prepared graph and the seconds it took: what every sampler does before its first draw."""
    box: list[PreparedGraph] = []

    def job() -> DataFrame:
        box.append(prepare(g))
        return box[0].sizes()

    seconds, _ = measures.timed(job)
    return box[0], seconds


def total_of(df: DataFrame) -> float:
    return float(df.first()["total"])


def run_errors(g: BipartiteGraph, methods: tuple[str, ...], truth: DataFrame, t: int, c: int = RUNS) -> DataFrame:
    """(method, t, error, relative_variance, entries): median error of c runs of t draws, nothing timed."""
    g, real = prepare(g), truth.select(F.col("total").cast("double").alias("truth"))
    out = None
    for m in methods:
        runs = S.METHODS[m](g, t, c).groupBy("rep").agg(F.avg("est").alias("mean"), F.var_samp("est").alias("var"), F.avg("work").alias("n"))
        row = runs.crossJoin(real).groupBy("truth").agg(F.median(measures.relative_error("mean", "truth")).alias("error"), F.avg("var").alias("var"), F.avg("n").alias("entries"))  # one truth
        row = row.select(F.lit(m).alias("method"), F.lit(t).cast("long").alias("t"), "error", (F.col("var") / (F.col("truth") * F.col("truth"))).alias("relative_variance"), "entries")
        out = row if out is None else out.unionByName(row)
    return out


def error_time(g: BipartiteGraph, methods: tuple[str, ...], count: Callable[[BipartiteGraph], DataFrame], ts: tuple[int, ...] = (20, 80, 320), c: int = RUNS, cap: float = CAP) -> DataFrame:
    """(method, t, seconds, error, entries): error against running time, method by method, as t grows."""
    truth = total_of(count(g))
    g, _ = set_up(g)
    rows = []
    for m in methods:
        for t in ts:
            seconds, found = measures.timed(lambda m=m, t=t: S.METHODS[m](g, t, c).groupBy("rep").agg(F.avg("est").alias("mean"), F.sum("work").alias("work")), cap)
            if found is None:
                rows.append((m, t, math.inf, None, None))
                break
            errors = sorted(abs((r["mean"] or 0.0) - truth) / truth for r in found) if truth else []
            middle = (errors[len(errors) // 2] + errors[(len(errors) - 1) // 2]) / 2 if errors else None
            rows.append((m, t, seconds, middle, float(sum(r["work"] or 0 for r in found)) / (t * c)))
    return _frame(g.edges.sparkSession, rows, "method string, t long, seconds double, error double, entries double")


def against_exact(g: BipartiteGraph, method: str, count: Callable[[BipartiteGraph], DataFrame], eps: float = 0.01, c: int = RUNS, cap: float = CAP) -> DataFrame:
    """(method, exact_seconds, set_up_seconds, seconds, draws, error, speed_up) for a median error of eps.

    ``seconds`` are those of one run's share; the speed-up sets exact counting against one
    sampled run, set-up apart, as both read a loaded graph.
    """
    g, prepared = set_up(g)
    exact_seconds, found = measures.timed(lambda: count(g))
    truth = float(found[0]["total"])
    _, t, error = measures.time_to_error(g, method, truth, eps, cap, c)
    seconds, _ = measures.timed(lambda: S.median_of_means(S.METHODS[method](g, t, 1)), cap)
    return _frame(g.edges.sparkSession, [(method, exact_seconds, prepared, seconds, t, error, exact_seconds / seconds)], "method string, exact_seconds double, set_up_seconds double, seconds double, draws long, error double, speed_up double")


def single_draw(g: BipartiteGraph, methods: tuple[str, ...], truth: DataFrame, t: int = 500, c: int = 4) -> DataFrame:
    """(method, seconds_a_draw, entries, relative_variance): cost and spread of one draw."""
    g, real = prepare(g), total_of(truth)
    rows = []
    for m in methods:
        r = S.METHODS[m](g, t, c).agg(F.var_samp("est").alias("v"), F.avg("work").alias("w")).first()
        rows.append((m, coefficients.seconds_a_draw(g, m, c, t), float(r["w"] or 0), float(r["v"] or 0) / (real * real) if real else None))
    return _frame(g.edges.sparkSession, rows, "method string, seconds_a_draw double, entries double, relative_variance double")


def density_times(g: BipartiteGraph, methods: tuple[str, ...], ps: tuple[float, ...] = (0.05, 0.1, 0.2, 0.4, 0.8), eps: float = 0.01, c: int = 9, cap: float = CAP) -> DataFrame:
    """(p, method, seconds, draws, error): time to an error of eps as edges are kept with probability p."""
    rows = []
    for p in ps:
        h = prepare(thin(g, p))
        truth = total_of(exact.butterflies(h))
        for m in methods:
            rows.append((p, m, *(measures.time_to_error(h, m, truth, eps, cap, c) if truth else (0.0, 0, 0.0))))
    return _frame(g.edges.sparkSession, rows, "p double, method string, seconds double, draws long, error double")


def synthetic_times(spark: SparkSession, sides: list[tuple[int, int, int]], methods: tuple[str, ...], count: Callable[[BipartiteGraph], DataFrame], skew: float = 0.5, eps: float = 0.05, c: int = 9, cap: float = CAP) -> DataFrame:
    """(n_l, n_r, m, method, exact_seconds, seconds, draws, error) over synthetic graphs: growing m, or growing sides."""
    rows = []
    for n_l, n_r, m in sides:
        g, _ = set_up(generate.synthetic_bipartite(spark, n_l, n_r, m, skew))
        exact_seconds, found = measures.timed(lambda g=g: count(g), cap)
        truth = float(found[0]["total"]) if found else 0.0
        for method in methods:
            rows.append((n_l, n_r, g.m(), method, exact_seconds, *(measures.time_to_error(g, method, truth, eps, cap, c) if truth else (math.inf, 0, math.nan))))
    return _frame(spark, rows, "n_l long, n_r long, m long, method string, exact_seconds double, seconds double, draws long, error double")


def coefficient_curve(g: BipartiteGraph, kind: str, methods: tuple[str, ...], ts: tuple[int, ...] = (50, 200, 800), c: int = 9) -> DataFrame:
    """(kind, method, t, seconds, error): coefficient estimates against the exact value; the first row of a method is the exact time."""
    real, est = (exact.butterfly_coefficient, coefficients.butterfly_coefficient) if kind == "butterfly" else (exact.bitriangle_coefficient, coefficients.bitriangle_coefficient)
    g, _ = set_up(g)
    exact_seconds, found = measures.timed(lambda: real(g))
    truth = found[0]["value"]
    rows = [(kind, "exact", 0, exact_seconds, 0.0)]
    for m in methods:
        for t in ts:
            seconds, got = measures.timed(lambda m=m, t=t: est(g, t, c, method=m))
            value = got[0]["value"]
            rows.append((kind, m, t, seconds, abs(value - truth) / truth if truth and value is not None else None))
    return _frame(g.edges.sparkSession, rows, "kind string, method string, t long, seconds double, error double")


def classification_times(collections: list[tuple[str, BipartiteGraph]], t: int = 300) -> DataFrame:
    """(features, classifier, feature_seconds, training_seconds, f1): exact against approximate graphlets of labelled graph collections."""
    rows, spark = [], collections[0][1].edges.sparkSession
    graphs = [(name, prepare(g)) for name, g in collections]
    for mode in ("exact", "approx"):
        found: list[tuple] = []
        spent = 0.0
        for name, g in graphs:
            seconds, got = measures.timed(lambda g=g, mode=mode: features.graphlet_features(g, mode, t))
            spent += seconds
            found += [(str(r[g.by[0]]), name, *[float(r[x]) for x in features.FEATURES]) for r in got]  # one row a graph
        table = _frame(spark, found, "g string, family string, " + ", ".join(f"{x} double" for x in features.FEATURES))
        seconds, scored = measures.timed(lambda table=table: features.classify(table, "family"))
        rows += [(mode, r["classifier"], spent, seconds, r["f1"]) for r in scored]
    return _frame(spark, rows, "features string, classifier string, feature_seconds double, training_seconds double, f1 double")


def cluster_quality(g: BipartiteGraph, partitions: dict[str, DataFrame], t: int = 300, c: int = 5, kind: str = "bitriangle") -> DataFrame:
    """(clusterer, clusters, exact, approximate, exact_seconds, seconds): mean coefficient of the clusters of each
    partition, given as labels (side, id, label); edges between clusters are left out."""
    real, est = (exact.butterfly_coefficient, coefficients.butterfly_coefficient) if kind == "butterfly" else (exact.bitriangle_coefficient, coefficients.bitriangle_coefficient)
    rows = []
    for name, labels in partitions.items():
        mine = lambda s, labels=labels: labels.where(F.col("side") == s).select(F.col("id").alias(s), F.col("label").cast("string").alias(f"_{s}"))
        inside = g.edges.join(mine("l"), "l").join(mine("r"), "r").where("_l = _r").select(F.col("_l").alias("g"), "l", "r")
        h = prepare(BipartiteGraph(inside, ("g",)))
        mean = lambda df: df.agg(F.avg("value").alias("v"), F.count("value").alias("n"))
        exact_seconds, a = measures.timed(lambda h=h: mean(real(h)))
        seconds, b = measures.timed(lambda h=h: mean(est(h, t, c)))
        rows.append((name, a[0]["n"], a[0]["v"], b[0]["v"], exact_seconds, seconds))
    return _frame(g.edges.sparkSession, rows, "clusterer string, clusters long, exact double, approximate double, exact_seconds double, seconds double")


def clusterers(g: BipartiteGraph, rounds: int = 3, parts: int = 8) -> dict[str, DataFrame]:
    """Two partitions of both sides: label propagation, and ranges of vertex ids (a crude one to compare with)."""
    spread = lambda s: degrees(g, s).select(F.lit(s).alias("side"), "id", F.pmod(F.xxhash64("id"), F.lit(parts)).alias("label"))
    return {"label_propagation": community.label_propagation(g, rounds), "hashed": spread("l").unionByName(spread("r"))}


def library_call(g: BipartiteGraph, t: int = 500, c: int = 9) -> DataFrame:
    """(way, seconds, value): a coefficient from listed paths, from the exact counters, and sampled."""
    g, _ = set_up(g)
    rows = []
    for way, job in (("listed paths", lambda: exact.naive_coefficient(g)), ("exact counters", lambda: exact.butterfly_coefficient(g)), ("sampled", lambda: coefficients.butterfly_coefficient(g, t, c))):
        seconds, got = measures.timed(job, CAP * 5)
        rows.append((way, seconds, got[0]["value"] if got else None))
    return _frame(g.edges.sparkSession, rows, "way string, seconds double, value double")
