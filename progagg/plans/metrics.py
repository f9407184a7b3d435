"""Accuracy and cost measures of convergence curves."""

from __future__ import annotations

import time
from collections.abc import Callable, Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from progagg.functions.stats import relative_error


def with_errors(curve: DataFrame, exact: DataFrame, group: Sequence[str]) -> DataFrame:
    """The curve with the exact answer and its relative error; ``exact`` has the groups and a column ``exact``."""
    c, e = curve.alias("c"), exact.alias("e")
    cond = F.lit(True)
    for g in group:
        cond = cond & F.col(f"c.{g}").eqNullSafe(F.col(f"e.{g}"))
    out = c.join(e, cond, "left").select("c.*", F.col("e.exact").alias("exact"))
    return out.withColumn("rel_error", relative_error(F.col("estimate"), F.col("exact")))


def response_progress(curve: DataFrame, group: Sequence[str], error: float = 0.01, interval: float = 0.05) -> DataFrame:
    """First progress at which both the error and the interval are below their bounds; null if never."""
    met = F.when((F.col("rel_error") < error) & (F.col("rel_interval") < interval), F.col("progress"))
    return curve.groupBy(*group).agg(F.min(met).alias("response_progress"), F.min(F.when(met.isNotNull(), F.col("n_units"))).alias("response_units"))


def progress_to(curve: DataFrame, group: Sequence[str], measure: str, bound: float) -> DataFrame:
    """First progress at which a measure is below a bound."""
    return curve.groupBy(*group).agg(F.min(F.when(F.col(measure) < bound, F.col("progress"))).alias("progress_to"))


def error_summary(curve: DataFrame, group: Sequence[str]) -> DataFrame:
    """Mean, largest and spread of the relative error over all reports."""
    return curve.groupBy(*group).agg(F.avg("rel_error").alias("mean_rel_error"), F.max("rel_error").alias("max_rel_error"), F.stddev_samp("rel_error").alias("volatility"))


def coverage(curves: DataFrame, group: Sequence[str]) -> DataFrame:
    """Share of reports whose interval holds the exact answer, over all seeds in ``curves``; closed reports are left out."""
    held = ((F.col("ci_low") <= F.col("exact")) & (F.col("exact") <= F.col("ci_high"))).cast("double")
    return curves.where("not final and half_width is not null").groupBy(*group).agg(F.avg(held).alias("coverage"), F.count(F.lit(1)).alias("reports"))


def compare_curves(a: DataFrame, b: DataFrame, group: Sequence[str]) -> DataFrame:
    """Differences of error and interval between two samplers at equal steps."""
    return a.alias("a").join(b.alias("b"), ["step", *group]).select("step", *group, (F.col("b.rel_error") - F.col("a.rel_error")).alias("error_gap"), (F.col("b.rel_interval") - F.col("a.rel_interval")).alias("interval_gap"))


def group_share(df: DataFrame, group: Sequence[str]) -> DataFrame:
    """Share of the rows in each group."""
    counts = df.groupBy(*group).agg(F.count(F.lit(1)).alias("n"))
    return counts.withColumn("share", F.col("n") / F.sum("n").over(Window.partitionBy(F.lit(1))))


def timed(run: Callable[[], object]) -> tuple[float, object]:
    start = time.perf_counter()
    out = run()
    return time.perf_counter() - start, out


def overhead(online_s: float, batch_s: float) -> float:
    """What running online adds to the batch time, as a share of it."""
    return online_s / batch_s - 1


def speedup(exact_s: float, response_s: float) -> float:
    """How much sooner an acceptable answer comes than the exact one."""
    return exact_s / response_s
