"""Functions for SQL: Student quantiles, block intervals, progress schedules, and progressive SQL text."""

from __future__ import annotations

import re

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType

from progagg.functions.stats import Confidence, z_quantile
from progagg.plans.single import progressive_aggregate
from progagg.query import BlockLayout, ProgressiveQuery, Schedule


def student_t(p: float, dof: float) -> float:
    """Two-sided quantile by the expansion in 1/dof."""
    z = z_quantile(p)
    terms = ((z**3 + z) / 4, (5 * z**5 + 16 * z**3 + 3 * z) / 96, (3 * z**7 + 19 * z**5 + 17 * z**3 - 15 * z) / 384)
    return z + sum(t / dof ** (k + 1) for k, t in enumerate(terms))


def student_t_udf():
    @F.pandas_udf(DoubleType())
    def student_t_quantile(p: pd.Series, dof: pd.Series) -> pd.Series:
        return pd.Series([student_t(float(a), float(b)) for a, b in zip(p, dof)])

    return student_t_quantile


def block_mean_ci_udf():
    @F.pandas_udf("double")
    def block_half_width(t: pd.Series) -> float:
        return float(z_quantile(0.95) * (t.var(ddof=1) / len(t)) ** 0.5) if len(t) > 1 else float("nan")

    return block_half_width


def block_estimate(total: Column, n_blocks: int, conf: Confidence = Confidence()) -> Column:
    """Aggregate of drawn block totals, zeros included: struct of the whole table's estimate and its half-width."""
    n = F.count(total).cast("double")
    spread = (F.var_samp(total) if conf.ddof else F.var_pop(total)) / n
    shrink = 1 - n / F.lit(float(n_blocks)) if conf.fpc else F.lit(1.0)
    half = F.lit(conf.z * n_blocks) * F.sqrt(spread * F.greatest(shrink, F.lit(0.0)))
    return F.struct((F.avg(total) * F.lit(float(n_blocks))).alias("estimate"), half.alias("half_width"))


class ProgressSchedule:
    """Table function: step and block count of every report."""

    def eval(self, n_blocks: int, every: int):
        for k, n in enumerate(Schedule(every=every).counts(n_blocks)):
            yield k + 1, n


def register_all(spark: SparkSession) -> None:
    spark.udf.register("student_t_quantile", student_t_udf())
    spark.udf.register("block_half_width", block_mean_ci_udf())
    spark.udtf.register("progress_schedule", F.udtf(ProgressSchedule, returnType="step int, n_units int"))


_SQL = re.compile(r"^\s*select\s+(?:(?P<g1>[\w\s,]+?)\s*,\s*)?(?P<op>sum|count|avg|variance|stddev)\s*\((?P<expr>.+?)\)\s+from\s+(?P<table>[\w.]+)(?:\s+where\s+(?P<where>.+?))?(?:\s+group\s+by\s+(?P<g2>[\w\s,]+?))?\s*;?\s*$", re.I | re.S)


def progressive_sql(spark: SparkSession, text: str, id_expr: str, rows_per_block: int, schedule: Schedule = Schedule(), conf: Confidence = Confidence(), seed: str = "42") -> DataFrame:
    """``select g, sum(expr) from t where p group by g`` as a convergence curve."""
    m = _SQL.match(text)
    if not m:
        raise ValueError("one aggregate of one table, with optional where and group by")
    groups = [g.strip() for g in (m["g2"] or "").split(",") if g.strip()]
    if [g.strip() for g in (m["g1"] or "").split(",") if g.strip()] != groups:
        raise ValueError("selected columns are the groups, in the same order")
    expr = None if m["expr"].strip() == "*" else m["expr"]
    q = ProgressiveQuery(spark.table(m["table"]), m["op"].lower(), expr, m["where"], groups)
    return progressive_aggregate(q, BlockLayout(id_expr, rows_per_block), schedule, conf, seed)
