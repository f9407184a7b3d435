"""Window operators, always partitioned by a key."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

RANKS = {"row_number": F.row_number, "rank": F.rank, "dense_rank": F.dense_rank, "percent_rank": F.percent_rank, "cume_dist": F.cume_dist}


def ranked(df: DataFrame, by: Sequence[str], order: Sequence[Column], fn: str, name: str, tiles: int = 4) -> DataFrame:
    call = F.ntile(tiles) if fn == "ntile" else RANKS[fn]()
    return df.withColumn(name, call.over(Window.partitionBy(*by).orderBy(*order)))


def shifted(df: DataFrame, by: Sequence[str], order: Sequence[str], col: str, k: int, name: str) -> DataFrame:
    """The value k rows before (negative: after)."""
    over = Window.partitionBy(*by).orderBy(*order)
    return df.withColumn(name, (F.lag(col, k) if k > 0 else F.lead(col, -k)).over(over))


def running(df: DataFrame, by: Sequence[str], order: Sequence[str], aggs: dict[str, Column]) -> DataFrame:
    over = Window.partitionBy(*by).orderBy(*order).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return df.withColumns({k: a.over(over) for k, a in aggs.items()})


def moving(df: DataFrame, by: Sequence[str], order: Sequence[str], before: int, after: int, aggs: dict[str, Column]) -> DataFrame:
    over = Window.partitionBy(*by).orderBy(*order).rowsBetween(-before, after)
    return df.withColumns({k: a.over(over) for k, a in aggs.items()})


def range_frame(df: DataFrame, by: Sequence[str], order: str | Column, low: int, high: int, aggs: dict[str, Column]) -> DataFrame:
    over = Window.partitionBy(*by).orderBy(order).rangeBetween(low, high)
    return df.withColumns({k: a.over(over) for k, a in aggs.items()})


def top_k_per_group(df: DataFrame, by: Sequence[str], order: Sequence[Column], k: int) -> DataFrame:
    return ranked(df, by, order, "row_number", "_rn").where(F.col("_rn") <= k).drop("_rn")


def as_of(df: DataFrame, by: Sequence[str], order: Sequence[str], value: Column, name: str) -> DataFrame:
    """The last non-null ``value`` before each row: a self as-of join without a join."""
    over = Window.partitionBy(*by).orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    return df.withColumn(name, F.last(value, ignorenulls=True).over(over))
