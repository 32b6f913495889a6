"""Estimated clustering coefficients as ratios of two independent estimates."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bicount.operators import exact
from bicount.operators.graph import BipartiteGraph, prepare
from bicount.operators.sampling import METHODS, median_of_means


def ratio(top: DataFrame, k: int, below: DataFrame, kind: str, method: str, by: tuple[str, ...] = ()) -> DataFrame:
    top, below = top.withColumnRenamed("estimate", "n"), below.withColumnRenamed("estimate", "p")
    rows = below.join(top, list(by), "left") if by else top.crossJoin(below)  # one row each
    return rows.select(*by, F.lit(kind).alias("kind"), F.lit(method).alias("method"), F.when(F.col("p") > 0, k * F.coalesce("n", F.lit(0.0)) / F.col("p")).alias("value"))


def butterfly_coefficient(g: BipartiteGraph, t: int = 1000, c: int = 1, method: str = "degree_pair", t_paths: int | None = None, seed: int = 42, budget: float | None = None) -> DataFrame:
    """4 BF / P3; ``method`` names the butterfly sampler. The parts draw with different seeds.

    ``budget``: seconds, shared equally by both parts, take the place of t and t_paths.
    """
    g = prepare(g)
    if budget:
        t, t_paths = split_budget(budget, *[seconds_a_draw(g, m, c) for m in (method, "edge_three_paths")], c)
    top = median_of_means(METHODS[method](g, t, c, seed), g.by)
    return ratio(top, 4, median_of_means(METHODS["edge_three_paths"](g, t_paths or t, c, seed + 1), g.by), "butterfly", method, g.by)


def bitriangle_coefficient(g: BipartiteGraph, t: int = 1000, c: int = 1, centre: str = "r", method: str = "degree_triple", paths: str = "degree_pair_four_paths", seed: int = 42, t_paths: int | None = None, budget: float | None = None) -> DataFrame:
    """3 BT / P4 of side ``centre``; the paths' pairs are drawn on the other side."""
    g = prepare(g if centre == "r" else g.flip())
    if budget:
        t, t_paths = split_budget(budget, *[seconds_a_draw(g, m, c) for m in (method, paths)], c)
    return ratio(median_of_means(METHODS[method](g, t, c, seed), g.by), 3, median_of_means(METHODS[paths](g, t_paths or t, c, seed + 1), g.by), "bitriangle", method, g.by)


def seconds_a_draw(g: BipartiteGraph, method: str, c: int, pilot: int = 2000) -> float:
    """Seconds that ``pilot`` further draws a run take, a draw; at least a microsecond."""
    took = []
    for t in (200, 200 + pilot):
        begin = time.perf_counter()
        median_of_means(METHODS[method](g, t, c), g.by).collect()
        took.append(time.perf_counter() - begin)
    return max((took[1] - took[0]) / (pilot * c), 1e-6)


def four_paths_via_butterflies(g: BipartiteGraph, t: int, c: int = 1, seed: int = 42) -> DataFrame:
    """Four-edge paths with the linear part exact and only the butterflies estimated."""
    g = prepare(g)
    bf = median_of_means(METHODS["degree_pair"](g, t, c, seed), g.by)
    up = exact.four_path_upper(g)
    rows = up.join(bf, list(g.by), "left") if g.by else up.crossJoin(bf)  # one row each
    return rows.select(*g.by, (F.col("total").cast("double") - 2 * F.coalesce("estimate", F.lit(0.0))).alias("estimate"))


def ratio_deviation(n: float, var_n: float, p: float, var_p: float) -> float:
    """Relative standard deviation of n / p for independent parts (first order)."""
    return (var_n / (n * n) + var_p / (p * p)) ** 0.5 if n and p else float("nan")


def split_budget(seconds: float, per_draw_top: float, per_draw_below: float, c: int = 1) -> tuple[int, int]:
    """Draws a run of both parts that take the same time each, from pilot seconds a draw."""
    half = seconds / 2 / c
    return max(1, int(half / max(per_draw_top, 1e-9))), max(1, int(half / max(per_draw_below, 1e-9)))
