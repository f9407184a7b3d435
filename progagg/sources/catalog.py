"""Tables and the derived workload tables."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


class Relation:
    """A table read from files, with a check of the columns it must have."""

    def __init__(self, df: DataFrame, needs: Sequence[str] = ()):
        missing = [c for c in needs if c not in df.columns]
        if missing:
            raise ValueError(f"missing columns: {', '.join(missing)}")
        self.df = df

    @classmethod
    def parquet(cls, spark: SparkSession, path: str, needs: Sequence[str] = ()) -> "Relation":
        return cls(spark.read.parquet(path), needs)

    @classmethod
    def read(cls, spark: SparkSession, kind: str, path: str, schema: str | None = None, needs: Sequence[str] = (), **options) -> "Relation":
        """csv, json, orc, text or parquet; formats without a schema of their own need one."""
        reader = spark.read.format(kind).options(**options)
        return cls((reader.schema(schema) if schema else reader).load(path), needs)

    @staticmethod
    def write(df: DataFrame, kind: str, path: str, mode: str = "error", **options) -> None:
        df.write.format(kind).mode(mode).options(**options).save(path)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def visit_log(events: DataFrame) -> DataFrame:
    """Page-view log made of events: ten languages, one with 41 % and one with 3.9 % of the rows, views in whole cents."""
    u = F.pmod(F.col("event_id") * 7919, F.lit(1000))
    lang = F.when(u < 410, "L00").when(u < 449, "L01").otherwise(F.concat(F.lit("L0"), (F.pmod(u, F.lit(8)) + 2).cast("string")))
    return events.select("event_id", "ts", F.col("user_id").alias("page"), lang.alias("lang10"), F.round(F.col("value") * 100).cast("bigint").alias("views"))


def page_size(visits: DataFrame) -> DataFrame:
    """One size per page and language."""
    number = F.substring("lang10", 2, 2).cast("int")
    return visits.select("page", "lang10").distinct().withColumn("pagesize", F.pmod(F.col("page") * 7877 + number * 131, F.lit(10000)))
