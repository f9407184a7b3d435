"""Total orders without a single task, and broadcasts behind a check of size."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: Rows up to which a side is broadcast; larger ones are joined by shuffle.
BROADCAST_ROWS = 1_000_000


def ordered_rank(df: DataFrame, buckets: Sequence[Column], order: Sequence[Column], name: str, of: Sequence[str] = ()) -> DataFrame:
    """``df`` with the place 1, 2, .. of every row in the order of ``buckets``, then ``order``, within each value of ``of``.

    ``buckets`` are coarse parts of the order, as the first digits of a hash:
    rows are numbered inside each bucket, and buckets, counted first, give the
    number that a bucket begins with. Only bucket counts meet in one task, so
    choose buckets of a bounded number.
    """
    own = [f"_bucket{k}" for k in range(len(buckets))]
    placed = df.withColumns(dict(zip(own, buckets)))
    keys = [*of, *own]
    before = Window.partitionBy(*of) if of else Window.partitionBy(F.lit(0))
    counts = placed.groupBy(*keys).agg(F.count(F.lit(1)).alias("_n"))
    first = counts.select(*[F.col(k).alias(f"_f_{k}") for k in keys], F.coalesce(F.sum("_n").over(before.orderBy(*own).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("_first"))
    inside = placed.withColumn("_nth", F.row_number().over(Window.partitionBy(*keys).orderBy(*order)))
    same = F.lit(True)
    for k in keys:
        same = same & F.col(k).eqNullSafe(F.col(f"_f_{k}"))
    return inside.join(first, same).select(*df.columns, (F.col("_first") + F.col("_nth")).cast("bigint").alias(name))


def small_side(df: DataFrame, n_rows: int | None = None) -> DataFrame:
    """``df`` marked for broadcast if it has at most BROADCAST_ROWS rows (counted here unless given), else as it is."""
    n = df.count() if n_rows is None else n_rows
    return F.broadcast(df) if n <= BROADCAST_ROWS else df
