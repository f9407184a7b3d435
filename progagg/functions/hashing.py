"""Keyed hashes that decide every random choice: the same on any partitioning and in any SQL engine with md5."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def key_text(*cols: str | Column) -> Column:
    """Text of a possibly composite key; null if any part is."""
    parts = [F.col(c) if isinstance(c, str) else c for c in cols]
    return F.concat(*[x for k, p in enumerate(parts) for x in ([F.lit("|")] if k else []) + [p.cast("string")]])


def keyed_digest(seed: str | int | Column, *cols: str | Column) -> Column:
    """md5 of seed (a value or a column) and key: its hexadecimal order is a random order."""
    start = F.concat(seed.cast("string"), F.lit(":")) if isinstance(seed, Column) else F.lit(f"{seed}:")
    return F.md5(F.concat(start, key_text(*cols)))


def hash_number(digest: Column) -> Column:
    """First 32 bits of a digest."""
    return F.conv(F.substring(digest, 1, 8), 16, 10).cast("bigint")


def hash_bucket(m: int, *cols: str | Column, kind: str = "md5") -> Column:
    """Bucket 0..m-1 of a key; ``xxhash64`` is the fast choice, ``md5`` the portable one. Null keys go to bucket m."""
    text = key_text(*cols)
    if kind == "md5":
        bucket = F.pmod(hash_number(F.md5(text)), F.lit(m))
    elif kind == "xxhash64":
        bucket = F.pmod(F.xxhash64(text), F.lit(m))
    else:
        raise ValueError(f"no such hash: {kind}")
    return F.when(text.isNull(), F.lit(m)).otherwise(bucket).cast("int")


def hash_below(seed: str | int, fraction: float, *cols: str | Column) -> Column:
    """True for a fixed random fraction of keys; a larger fraction keeps all that a smaller one keeps."""
    return hash_number(keyed_digest(seed, *cols)) < F.lit(int(fraction * 2**32))
