"""Cluster-sampling theory: block against tuple sampling, their variances, intra-block correlation and design effects."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from progagg.query import BlockLayout, ProgressiveQuery


def population_moments(q: ProgressiveQuery, layout: BlockLayout) -> DataFrame:
    """Per group, over all rows of the table (rows outside the group are 0): the ingredients of every formula.

    n_rows, n_blocks, B (rows a block), row mean, S2 and between-block variance
    Sb2 of block totals, scaled to rows. A group is one value of the grouping.
    """
    g = list(q.group_by)
    n_rows, n_blocks = q.source.agg(F.count(F.lit(1)), F.countDistinct(layout.block)).head()
    own = q.rows().select(layout.block.alias("block_id"), *g, q.value().cast("double").alias("v"))
    per = own.groupBy(*g, "block_id").agg(F.sum("v").alias("t"), F.sum(F.col("v") * F.col("v")).alias("v2"))
    sums = per.groupBy(*g).agg(F.sum("t").alias("s1"), F.sum("v2").alias("s2"), F.sum(F.col("t") * F.col("t")).alias("q"))
    n, b = F.lit(float(n_rows)), F.lit(n_rows / n_blocks)
    big = F.lit(float(n_blocks))
    return sums.select(
        *g, F.lit(n_rows).alias("n_rows"), F.lit(n_blocks).alias("n_blocks"), b.alias("rows_per_block"), (F.col("s1") / n).alias("row_mean"),
        ((F.col("s2") - F.col("s1") * F.col("s1") / n) / (n - 1)).alias("row_var"),
        ((F.col("q") - F.col("s1") * F.col("s1") / big) / ((big - 1) * b)).alias("between_var"),
        F.col("q").alias("block_squares"), F.col("s2").alias("row_squares"),
    )


def design_effects(q: ProgressiveQuery, layout: BlockLayout, n_units: int) -> DataFrame:
    """Correlation within blocks, variances of the totals by n blocks and by n rows, and both design effects.

    ``deff_equal_io`` compares n blocks with n rows, as both cost n transfers;
    ``deff_equal_rows`` compares the same number of rows. ``squares_hold`` is
    the inequality that bounds the first by 1.
    """
    p = population_moments(q, layout)
    b, s2, sb2 = F.col("rows_per_block"), F.col("row_var"), F.col("between_var")
    big, n, rows = F.col("n_blocks").cast("double"), F.lit(float(n_units)), F.col("n_rows").cast("double")
    rho = (sb2 - s2) / ((b - 1) * s2)
    by_blocks = big * big * (1 - n / big) * b * sb2 / n
    by_blocks_rho = big * big * (1 - n / big) * b * s2 * (1 + (b - 1) * rho) / n
    by_rows = rows * rows * (1 - n / rows) * s2 / n
    equal = n * b
    return p.select(
        *q.group_by, "n_rows", "n_blocks", "row_mean", "row_var", "between_var", rho.alias("rho"), by_blocks.alias("var_block"), by_blocks_rho.alias("var_block_rho"), by_rows.alias("var_tuple"),
        (by_blocks / by_rows).alias("deff_equal_io"), (sb2 / (b * s2)).alias("deff_equal_io_no_fpc"), (1 + (b - 1) * rho).alias("deff_equal_rows"),
        (by_blocks / F.nullif(rows * rows * (1 - equal / rows) * s2 / equal, F.lit(0.0))).alias("deff_equal_rows_fpc"), (F.col("block_squares") <= b * F.col("row_squares") * (1 + 1e-12)).alias("squares_hold"),
    )


def block_values(values: Sequence[float], rows_per_block: int) -> list[float]:
    """Block totals of a list: the small reference of the tests."""
    return [sum(values[i : i + rows_per_block]) for i in range(0, len(values), rows_per_block)]
