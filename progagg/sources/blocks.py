"""Physical blocks: layouts written as block files, their manifest, and reads of chosen blocks only."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from progagg.functions.hashing import keyed_digest
from progagg.functions.ranking import ordered_rank
from progagg.query import BlockLayout

#: Partition column of block stores.
BLOCK = "block_no"


def write_layout(df: DataFrame, path: str, order: str, rows_per_block: int, keys: Sequence[str], ids: Sequence[str], tasks: int | None = None) -> None:
    """Write block files of at most ``rows_per_block`` rows.

    'natural' keeps the order of ``ids``, 'random' orders by a keyed hash,
    'clustered' and 'ordered' by ``keys`` then ids. Rows are range-partitioned
    and sorted inside partitions; a file never holds rows of two partitions.
    """
    if order == "random":
        df, cols = df.withColumn("_d", keyed_digest("layout", *ids)), ["_d"]
    else:
        cols = {"natural": list(ids), "clustered": [*keys, *ids], "ordered": [*keys, *ids]}[order]
    spread = df.repartitionByRange(tasks, *cols) if tasks else df.repartitionByRange(*cols)
    spread.sortWithinPartitions(*cols).drop("_d").write.option("maxRecordsPerFile", rows_per_block).parquet(path)


def with_physical_blocks(df: DataFrame) -> DataFrame:
    """Rows of a file-based table with the file and the offset of the block that holds them."""
    return df.select("*", F.col("_metadata.file_path").alias("path"), F.col("_metadata.file_block_start").alias("block_start"))


def build_manifest(spark: SparkSession, path: str) -> DataFrame:
    """block_id, path and n_rows of every block file; ids follow the files' names. No column is read, so rows are counted from the files' footers."""
    files = spark.read.parquet(path).groupBy(F.col("_metadata.file_path").alias("path")).agg(F.count(F.lit(1)).alias("n_rows"))
    name = F.regexp_extract("path", "([^/]*)$", 1)  # part numbers lead the names, so a few leading signs cut them into runs
    ranked = ordered_rank(files, [F.substring(name, 1, 8)], [F.col("path")], "_rank")
    return ranked.select((F.col("_rank") - 1).alias("block_id"), "path", "n_rows")


class BlockStore:
    """A table kept block by block: partitioned by block id, with its manifest beside it.

    Estimates over ``rows()`` with ``layout()`` take the number of blocks from
    the manifest and open the drawn blocks only: partitions are pruned.
    """

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path.rstrip("/")

    @classmethod
    def write(cls, df: DataFrame, layout: BlockLayout, path: str) -> "BlockStore":
        """Write every block of ``layout`` as a partition; each block is one file."""
        own = cls(df.sparkSession, path)
        df.withColumn(BLOCK, layout.block).repartition(BLOCK).sortWithinPartitions(BLOCK).write.partitionBy(BLOCK).parquet(f"{own.path}/rows")
        own.rows().groupBy(F.col(BLOCK).alias("block_id")).agg(F.count(F.lit(1)).alias("n_rows")).write.parquet(f"{own.path}/manifest")
        return own

    def rows(self) -> DataFrame:
        return self.spark.read.parquet(f"{self.path}/rows").withColumn(BLOCK, F.col(BLOCK).cast("bigint"))

    def layout(self) -> BlockLayout:
        return BlockLayout(BLOCK, 1, self.spark.read.parquet(f"{self.path}/manifest"))


def read_blocks(spark: SparkSession, paths: Sequence[str]) -> DataFrame:
    """Only the chosen block files are opened."""
    return spark.read.parquet(*paths)
