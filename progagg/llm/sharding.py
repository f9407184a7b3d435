"""Rendezvous (highest-random-weight) sharding of stable record keys, in DataFrame functions only."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: Buckets a shard's rows are numbered in; bounds the offset table to shards x buckets rows.
SLOT_BUCKETS = 4096


def _scores(key: Column, n: int, weights: Sequence[float] | None, seed: str) -> list[Column]:
    """One pseudo-random score per shard; each md5 gives four of them."""
    blocks = [F.md5(F.concat_ws(":", F.lit(seed), key, F.lit(str(b)))) for b in range((n + 3) // 4)]
    draws = [F.substring(blocks[s // 4], 1 + 8 * (s % 4), 8) for s in range(n)]
    if weights is None:
        return draws  # equal weights: hexadecimal digits order as the numbers do
    unit = [(F.conv(d, 16, 10).cast("double") + F.lit(0.5)) / F.lit(2.0**32) for d in draws]
    return [F.lit(-float(w)) / F.log(u) for w, u in zip(weights, unit)]


def _winner(scores: list[Column]) -> Column:
    """Index of the greatest score; of equal ones the smallest index."""
    return -F.greatest(*[F.struct(x.alias("v"), F.lit(-s).alias("s")) for s, x in enumerate(scores)])["s"]


def rendezvous_shard(key: Column, n_shards: int, weights: Sequence[float] | None = None, seed: str = "shard") -> Column:
    """Shard 0..n_shards-1 of a record key.

    A shard wins a key in proportion to its weight. Adding shard ``n`` moves
    only the keys that it wins; no key moves between the old shards. Null keys
    count as one key.
    """
    if n_shards < 1 or (weights is not None and (len(weights) != n_shards or min(weights) <= 0)):
        raise ValueError("one positive weight for each of at least one shard")
    if n_shards == 1:
        return F.lit(0)
    text = F.coalesce(key.cast("string"), F.lit("\\N"))
    return _winner(_scores(text, n_shards, weights, seed))


def assign_shards(docs: DataFrame, n_shards: int = 24, key: str = "doc_id", weights: Sequence[float] | None = None, grown_weight: float | None = None, buckets: int = SLOT_BUCKETS) -> DataFrame:
    """Shard, slot in the shard and the shard after one more is added, for every row.

    Rows are numbered without gaps inside each shard. A window over a whole
    shard would be one task; so rows are numbered in hashed buckets, and the
    buckets' row counts (at most shards x buckets rows, broadcast) give each
    bucket's first slot. Null text has size 8 and checksum 0. Rows that repeat
    a key share its shard and get slots of their own; equal rows in any order.
    An empty table gives an empty result. Other columns are ignored.
    """
    text = F.coalesce(F.col("text"), F.lit(""))
    grown = None if weights is None else [*weights, 1.0 if grown_weight is None else grown_weight]
    rows = docs.select(
        F.col(key).alias("doc_id"),
        (F.octet_length(text) + F.lit(8)).cast("long").alias("size"),
        F.crc32(F.encode(text, "UTF-8")).alias("text_crc32"),
        rendezvous_shard(F.col(key), n_shards, weights).cast("int").alias("shard"),
        rendezvous_shard(F.col(key), n_shards + 1, grown).cast("int").alias("grown_shard"),
    ).withColumn("bucket", F.pmod(F.xxhash64("doc_id", "size", "text_crc32"), F.lit(buckets)).cast("int"))
    before = Window.partitionBy("shard").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    counts = rows.groupBy("shard", "bucket").agg(F.count(F.lit(1)).alias("n"))
    first = counts.select("shard", "bucket", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("first"))
    inside = Window.partitionBy("shard", "bucket").orderBy("doc_id", "size", "text_crc32")
    return (
        rows.withColumn("nth", F.row_number().over(inside))
        .join(F.broadcast(first), ["shard", "bucket"])
        .select("doc_id", "size", "text_crc32", F.lit("key").alias("law"), "shard", (F.col("first") + F.col("nth") - 1).cast("long").alias("slot"), "grown_shard")
    )
