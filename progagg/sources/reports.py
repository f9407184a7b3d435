"""A sink of estimates: reports kept as a table, one partition a refresh."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession


def report_sink(path: str) -> Callable[[DataFrame, int], None]:
    """Writes each report to a partition of its own; a refresh that is repeated takes the place of its earlier one."""

    def write(report: DataFrame, refresh: int) -> None:
        report.write.mode("overwrite").parquet(f"{path.rstrip('/')}/refresh={refresh}")

    return write


def read_reports(spark: SparkSession, path: str) -> DataFrame:
    """All reports, with the column ``refresh``."""
    return spark.read.parquet(path)
