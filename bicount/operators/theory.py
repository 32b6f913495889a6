"""Variances, sample sizes, predicted costs and the power-law model."""

from __future__ import annotations

import math
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bicount.functions.local import binom2, butterfly_local
from bicount.operators import exact
from bicount.operators.graph import BipartiteGraph, degrees, pair_overlaps, prepare, profile
from bicount.operators.sampling import METHODS, edge_ends, median_of_means

P_FAIL = 1 / 32


def _pairs_with_degrees(g: BipartiteGraph) -> DataFrame:
    d, p = degrees(g), pair_overlaps(g)
    for n in ("u", "v"):
        p = p.join(d.select(F.col("id").alias(n), F.col("d").alias(f"d_{n}")), n)
    return p.withColumn("b", butterfly_local("xi").cast("double"))


def variance_pairs(g: BipartiteGraph) -> DataFrame:
    """One row: exact single-draw variances of both pair samplers and their bounds.

    ``t1`` and ``t2`` sum inverse degree products over motifs and over ordered motif
    pairs; read with unordered pairs the bounds would be too small.
    """
    p = profile(BipartiteGraph(g.edges)).select("m", "n_l")
    s = _pairs_with_degrees(g).agg(
        F.coalesce(F.sum("b"), F.lit(0.0)).alias("bf"), F.coalesce(F.sum(F.col("b") * F.col("b")), F.lit(0.0)).alias("sq"), F.coalesce(F.sum(F.col("b") * (F.col("b") - 1)), F.lit(0.0)).alias("ordered"),
        F.coalesce(F.sum(F.col("b") * F.col("b") / (F.col("d_u") * F.col("d_v"))), F.lit(0.0)).alias("wsq"),
        F.coalesce(F.sum(F.col("b") / (F.col("d_u") * F.col("d_v"))), F.lit(0.0)).alias("t1"), F.coalesce(F.sum(F.col("b") * (F.col("b") - 1) / (F.col("d_u") * F.col("d_v"))), F.lit(0.0)).alias("t2"),
    )
    n2, m2 = F.col("n_l") * (F.col("n_l") - 1) / 2, F.col("m").cast("double") * F.col("m") / 2
    return p.crossJoin(s).select(  # one row each
        "bf", (n2 * F.col("sq") - F.col("bf") * F.col("bf")).alias("var_uniform"), (n2 * (F.col("bf") + F.col("ordered"))).alias("bound_uniform"),
        (m2 * F.col("wsq") - F.col("bf") * F.col("bf")).alias("var_degree"), (m2 * (F.col("t1") + F.col("t2"))).alias("bound_degree"), "t1", "t2",
    )


def variance_triples(g: BipartiteGraph) -> DataFrame:
    """One row: exact single-draw variances of both triple samplers and their bounds. For small sides.

    ``t3`` and ``t4`` sum inverse degree products over motifs and over ordered motif pairs
    that share their three left vertices.
    """
    d, t = degrees(g), exact.triple_counts(g)
    for n in ("u", "v", "w"):
        t = t.join(d.select(F.col("id").alias(n), F.col("d").alias(f"d_{n}")), n)
    f, inverse = F.col("f").cast("double"), 1 / (F.col("d_u").cast("double") * F.col("d_v") * F.col("d_w"))
    total = lambda x, n: F.coalesce(F.sum(x), F.lit(0.0)).alias(n)
    s = t.agg(total(f, "bt"), total(f * f, "sq"), total(f * f * inverse, "wsq"), total(f * (f - 1), "ordered"), total(f * inverse, "t3"), total(f * (f - 1) * inverse, "t4"))
    p = profile(BipartiteGraph(g.edges)).select("m", "n_l")
    n3, m3 = F.col("n_l") * (F.col("n_l") - 1) * (F.col("n_l") - 2) / 6, F.pow(F.col("m").cast("double"), 3) / 6
    square = F.col("bt") * F.col("bt")
    return p.crossJoin(s).select(  # one row each
        "bt", (n3 * F.col("sq") - square).alias("var_uniform"), (n3 * (F.col("bt") + F.col("ordered"))).alias("bound_uniform"),
        (m3 * F.col("wsq") - square).alias("var_degree"), (m3 * (F.col("t3") + F.col("t4"))).alias("bound_degree"), "t3", "t4",
    )


def variance_edges(g: BipartiteGraph) -> DataFrame:
    """One row: exact single-draw variance of the uniform edge sampler, and the entries a draw reads from its cheaper end."""
    per = exact.butterflies_per_edge(g).withColumnsRenamed({"l": "u"}).join(edge_ends(g, g.edges.select(F.col("l").alias("u"), "r")), ["u", "r"])
    b, m = F.col("bf").cast("double"), F.col("m").cast("double")
    s = per.agg(F.sum(b).alias("s"), F.sum(b * b).alias("sq"), F.count("*").alias("m"), F.avg(F.least("from_r", "from_u")).alias("entries"))
    return s.select((m * F.col("sq") / 16 - F.col("s") * F.col("s") / 16).alias("var_edge"), "entries")


def draws_needed(variance: float, count: float, eps: float, p_fail: float = P_FAIL) -> int:
    """Draws whose mean misses by more than eps x count with probability below p_fail (Chebyshev)."""
    return max(1, math.ceil(variance / (p_fail * (eps * count) ** 2))) if count else 1


def failure_bound(variance: float, t: int, eps: float, count: float) -> float:
    return min(1.0, variance / (t * (eps * count) ** 2))


def relative_deviation(variance: float, count: float) -> float:
    """Standard deviation of one draw over the count; squared x 10^4 draws reach 1 %."""
    return math.sqrt(max(variance, 0.0)) / count if count else math.nan


def runs_for(p_fail: float) -> int:
    """Runs whose median fails at most that often, each run failing at most a quarter of the time."""
    return max(1, math.ceil(6 * math.log(1 / p_fail)) | 1)


def expected_work(g: BipartiteGraph) -> DataFrame:
    """Neighbour entries read by one draw: uniform pair, weighted pair, edge."""
    p = profile(BipartiteGraph(g.edges))
    top = F.greatest("max_l", "max_r")
    return p.select((2 * F.col("m") / F.col("n_l")).alias("uniform_pair"), (2 * F.col("s2_l") / F.col("m")).alias("degree_pair"), (F.col("m") * top / (F.col("n_l") + F.col("n_r"))).alias("edge"))


def predicted_ratios(g: BipartiteGraph) -> DataFrame:
    """Orders of cost over the weighted samplers: edge : pair, uniform pair : pair, uniform triple : triple."""
    p = profile(BipartiteGraph(g.edges))
    m, n, big, s2 = (F.col(c).cast("double") for c in ("m", "n_l", "max_l", "s2_l"))
    return p.select((m / (F.col("n_l") + F.col("n_r"))).alias("edge_to_pair"), (n * big * big / s2).alias("uniform_to_pair"), (n * n * big * big * big / (s2 * m)).alias("uniform_to_triple"))


def measured_ratios(g: BipartiteGraph) -> DataFrame:
    """Variance x work of the edge and the uniform pair sampler over the weighted pair sampler."""
    v, w, e = variance_pairs(g), expected_work(g), variance_edges(g).withColumnRenamed("entries", "edge_entries")
    below = F.col("var_degree") * F.col("degree_pair")
    return v.crossJoin(w).crossJoin(e).select(  # one row each
        (F.col("var_edge") * F.col("edge_entries") / below).alias("edge_to_pair"), (F.col("var_uniform") * F.col("uniform_pair") / below).alias("uniform_to_pair")
    )


def measured_triple_ratio(g: BipartiteGraph) -> DataFrame:
    """Variance x work of the uniform over the weighted triple sampler. For small sides."""
    p = profile(BipartiteGraph(g.edges))
    work = p.select((3 * F.col("m") / F.col("n_l")).alias("a"), (3 * F.col("s2_l") / F.col("m")).alias("b"))
    return variance_triples(g).crossJoin(work).select((F.col("var_uniform") * F.col("a") / (F.col("var_degree") * F.col("b"))).alias("uniform_to_triple"))  # one row each


def zeta(x: float, y: int) -> float:
    """Truncated zeta: sum of i^-x for i up to y."""
    return math.fsum(i**-x for i in range(1, y + 1))


def zeta_frame(spark, xs: list[float], y: int) -> DataFrame:
    """(x, zeta, lower, upper): the sum between the integrals that enclose it."""
    rows = spark.createDataFrame([(float(x),) for x in xs], "x double").crossJoin(spark.range(1, y + 1))
    s = rows.groupBy("x").agg(F.sum(F.pow(F.col("id").cast("double"), -F.col("x"))).alias("zeta"))
    area = lambda a, b: F.when(F.col("x") == 1, F.log(F.lit(b / a))).otherwise((F.pow(F.lit(float(b)), 1 - F.col("x")) - F.pow(F.lit(float(a)), 1 - F.col("x"))) / (1 - F.col("x")))
    return s.select("x", "zeta", area(1, y + 1).alias("lower"), (1 + area(1, y)).alias("upper"))


def zeta_limits(spark, xs: list[float], y: int) -> DataFrame:
    """(x, zeta, lower, upper): the four cases of the truncated sum's growth in y.

    Exponent above 1: at most 1 + 1 / (x - 1); 1: within 1 of log y; below: between the
    integrals that enclose the sum, which rise for exponents at most 0.
    """
    power = lambda base: (F.pow(F.lit(float(base)), 1 - F.col("x"))) / (1 - F.col("x"))
    lower = F.when(F.col("x") > 1, F.lit(1.0)).when(F.col("x") == 1, F.log(F.lit(float(y)))).when(F.col("x") > 0, power(y + 1) - 1 / (1 - F.col("x"))).otherwise(power(y))
    upper = F.when(F.col("x") > 1, 1 + 1 / (F.col("x") - 1)).when(F.col("x") == 1, 1 + F.log(F.lit(float(y)))).when(F.col("x") > 0, power(y)).otherwise(power(y + 1) - 1 / (1 - F.col("x")))
    return zeta_frame(spark, xs, y).select("x", "zeta", lower.alias("lower"), upper.alias("upper"))


def powerlaw_sizes(alpha: float, beta: float, largest: int) -> tuple[float, float]:
    """(vertices, edges) of the model with e^alpha / x^beta vertices of degree x."""
    return zeta(beta, largest) * math.exp(alpha), zeta(beta - 1, largest) * math.exp(alpha)


def expected_overlap(du: int, dv: int, n_right: int) -> float:
    return du * dv / n_right


def overlap_tail(dv: int, eps: float) -> float:
    """Chance that the overlap's share of dv strays by eps."""
    return math.exp(-2 * eps * eps * dv)


def pilot_plan(draws: Callable[[int, int], DataFrame], eps: float, pilot: int = 2000, p_fail: float = P_FAIL) -> tuple[int, float, float]:
    """(draws, pilot mean, pilot variance) for an error of eps; two numbers reach the driver."""
    r = draws(pilot, 1).agg(F.avg("est").alias("mean"), F.var_samp("est").alias("var")).first()
    mean, var = r["mean"] or 0.0, r["var"] or 0.0
    return draws_needed(var, mean, eps, p_fail), mean, var


def run_planned(g: BipartiteGraph, method: str, eps: float, c: int = 1, pilot: int = 2000, p_fail: float = P_FAIL, seed: int = 42) -> DataFrame:
    """(draws, estimate): a pilot sets the number of draws for an error of eps, then they are made with another seed."""
    g = prepare(g)
    t, _, _ = pilot_plan(lambda t, c: METHODS[method](g, t, c, seed), eps, pilot, p_fail)
    return median_of_means(METHODS[method](g, t, c, seed + 1), g.by).withColumn("draws", F.lit(t).cast("long"))
