"""Accuracy and cost measures of estimators."""

from __future__ import annotations

import statistics
import threading
import time
import uuid
from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from bicount.operators.graph import BipartiteGraph, prepare
from bicount.operators.sampling import METHODS


def relative_error(est: Column | str, truth: Column | str | float) -> Column:
    col = lambda x: F.col(x) if isinstance(x, str) else F.lit(x) if isinstance(x, (int, float)) else x
    return F.abs(col(est) - col(truth)) / F.abs(F.nullif(col(truth).cast("double"), F.lit(0.0)))


def error_curve(draws: DataFrame, truth: float, ts: list[int]) -> DataFrame:
    """(t, median_error): median over runs of the error of the mean of the first t draws.

    One draw relation serves every t: prefixes of each run are running means.
    """
    w = Window.partitionBy("rep").orderBy("draw").rowsBetween(Window.unboundedPreceding, 0)
    run = draws.withColumn("mean", F.avg("est").over(w)).where((F.col("draw") + 1).isin(ts)).withColumn("t", F.col("draw") + 1)
    return run.groupBy("t").agg(F.median(relative_error("mean", float(truth))).alias("median_error"))


def coverage(draws: DataFrame, truth: float, eps: float) -> DataFrame:
    """(t_runs, share of runs within eps)."""
    runs = draws.groupBy("rep").agg(F.avg("est").alias("mean"))
    return runs.agg(F.count("*").alias("runs"), F.avg((relative_error("mean", float(truth)) <= eps).cast("double")).alias("coverage"))


def work(draws: DataFrame) -> DataFrame:
    """Neighbour entries a draw reads and the variance of one draw."""
    return draws.agg(F.avg("work").alias("entries_per_draw"), F.var_samp("est").alias("variance"))


def timed(job: Callable[[], DataFrame], cap: float | None = None) -> tuple[float, list | None]:
    """(seconds, rows) of a job; past ``cap`` its Spark jobs are cancelled as they come: (inf, None).

    Jobs are tagged through the context: a session that was tagged itself holds a thread
    local and can't be serialised any more, which fitted models that keep it need.
    """
    context, tag, done = SparkSession.active().sparkContext, f"timed-{uuid.uuid4().hex}", threading.Event()
    begin = time.perf_counter()

    def watch() -> None:
        while not done.wait(0.1):
            if time.perf_counter() - begin > cap:
                context.cancelJobsWithTag(tag)

    if cap:
        threading.Thread(target=watch, daemon=True).start()
    context.addJobTag(tag)
    try:
        rows = job().collect()
    except Exception:
        if cap and time.perf_counter() - begin >= cap:
            return float("inf"), None
        raise
    finally:
        done.set()
        context.removeJobTag(tag)
    seconds = time.perf_counter() - begin
    return (float("inf"), None) if cap and seconds > cap else (seconds, rows)


def time_to_error(g: BipartiteGraph, method: str, truth: float, eps: float = 0.01, cap: float = 60.0, c: int = 50, start: int = 200, growth: int = 4) -> tuple[float, int, float]:
    """(seconds, draws, error) of the first number of draws whose median error over c runs is within eps.

    Seconds are those of the last run alone; a run past ``cap`` is cancelled and counts as inf.
    """
    g, t = prepare(g), start
    while True:
        seconds, rows = timed(lambda t=t: METHODS[method](g, t, c).groupBy("rep").agg(F.avg("est").alias("mean")), cap)
        if rows is None:
            return float("inf"), t, float("nan")
        error = statistics.median(abs((r["mean"] or 0.0) - truth) / truth for r in rows) if rows else float("inf")
        if error <= eps:
            return seconds, t, error
        t *= growth
