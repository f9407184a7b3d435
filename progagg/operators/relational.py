"""Exact relational operators around the estimators: scans, filters, joins, aggregates, sorts and set operations."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from progagg.functions import ranking


def with_blocks(df: DataFrame, id_expr: str, rows_per_block: int) -> DataFrame:
    """The table with the logical block of every row."""
    return df.withColumn("block_id", F.floor(F.expr(id_expr) / rows_per_block).cast("bigint"))


def masked_sum(df: DataFrame, by: Sequence[str], value: str, masks: dict[str, str]) -> DataFrame:
    """One conditional sum per mask, in one pass."""
    return df.groupBy(*by).agg(*[F.sum(F.when(F.expr(m), F.expr(value))).alias(k) for k, m in masks.items()])


def equi_join(left: DataFrame, right: DataFrame, on: str, how: str = "inner", strategy: str | None = None) -> DataFrame:
    """Equi, semi, anti and outer joins; ``strategy``: shuffle_hash, merge or broadcast, which merges a right side of more than BROADCAST_ROWS rows (counted first)."""
    if strategy == "broadcast" and right.count() > ranking.BROADCAST_ROWS:
        strategy = "merge"  # the hint, as statistics of small files could still lead to a broadcast
    return left.join(right.hint(strategy) if strategy else right, F.expr(on), how)


def range_join(values: DataFrame, bands: DataFrame, value: str, low: str, high: str) -> DataFrame:
    """Rows in [low, high) of a small band table."""
    return values.join(F.broadcast(bands), (F.col(value) >= F.col(low)) & (F.col(value) < F.col(high)))


def band_join(values: DataFrame, bands: DataFrame, value: str, low: str, high: str, width: float) -> DataFrame:
    """The same for large band tables: both sides meet in buckets of ``width``, so the join is an equi-join."""
    left = values.withColumn("_b", F.floor(F.col(value) / width))
    right = bands.withColumn("_b", F.explode(F.sequence(F.floor(F.col(low) / width), F.floor(F.col(high) / width))))
    return left.join(right, "_b").where((F.col(value) >= F.col(low)) & (F.col(value) < F.col(high))).drop("_b")


def aggregates(df: DataFrame, by: Sequence[str], value: str) -> DataFrame:
    """count, sum, avg, min, max, variances and deviations of one value."""
    v = F.expr(value)
    fs = {"n": F.count, "total": F.sum, "mean": F.avg, "low": F.min, "high": F.max, "vp": F.var_pop, "vs": F.var_samp, "sp": F.stddev_pop, "ss": F.stddev_samp}
    return df.groupBy(*by).agg(*[f(v).alias(k) for k, f in fs.items()])


def grouped_sets(df: DataFrame, kind: str, by: Sequence[str], value: str) -> DataFrame:
    """rollup or cube with the id of the grouping."""
    return getattr(df, kind)(*by).agg(F.grouping_id().cast("int").alias("gid"), F.sum(F.expr(value)).alias("total"))


def top_n(df: DataFrame, order: Sequence[Column], n: int, offset: int = 0) -> DataFrame:
    return df.orderBy(*order).offset(offset).limit(n) if offset else df.orderBy(*order).limit(n)


def sorted_partitions(df: DataFrame, by: Sequence[str], order: Sequence[str]) -> DataFrame:
    """Partitioned by ``by`` and sorted inside partitions only."""
    return df.repartition(*by).sortWithinPartitions(*order)
