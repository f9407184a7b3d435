import hashlib
import math
import zlib
from collections import Counter, defaultdict

from progagg.llm.sharding import assign_shards, rendezvous_shard
from pyspark.sql import functions as F


def test_odd_documents(odd_docs, no_docs, odd_rows):
    rows = assign_shards(odd_docs, 3, buckets=2).collect()
    assert len(rows) == 11
    slots = defaultdict(list)
    for r in rows:
        slots[r.shard].append(r.slot)
        assert r.grown_shard in (r.shard, 3)
    assert all(sorted(s) == list(range(len(s))) for s in slots.values())
    want = Counter((r[0], len((r[1] or "").encode()) + 8, zlib.crc32((r[1] or "").encode())) for r in odd_rows)
    assert Counter((r.doc_id, r.size, r.text_crc32) for r in rows) == want
    assert assign_shards(no_docs).count() == 0


def test_adding_a_shard_moves_rows_only_there(spark):
    ids = spark.range(20_000)
    r = ids.select(*[rendezvous_shard(F.col("id"), n).alias(f"s{n}") for n in (23, 24, 25)]).collect()
    assert all(x.s24 in (x.s23, 23) and x.s25 in (x.s24, 24) for x in r)
    moved = sum(x.s24 != x.s25 for x in r)
    assert abs(moved / 20_000 - 1 / 25) < 0.01
    assert max(Counter(x.s24 for x in r).values()) < 1.2 * 20_000 / 24


def test_weights_give_shares(spark):
    shards = spark.range(20_000).select(rendezvous_shard(F.col("id"), 3, [1.0, 2.0, 5.0]).alias("s"), rendezvous_shard(F.col("id"), 4, [1.0, 2.0, 5.0, 2.0]).alias("t")).collect()
    share = Counter(x.s for x in shards)
    assert abs(share[0] / 20_000 - 1 / 8) < 0.02 and abs(share[2] / 20_000 - 5 / 8) < 0.02
    assert all(x.t in (x.s, 3) for x in shards)


def test_query_reads_every_row(spark, sf):
    from progagg.llm.queries import queries

    out = queries()["op5_rendezvous_shards"](spark, sf)
    assert out.count() == spark.read.parquet(f"{sf}/documents.parquet").count()
    assert {r.law for r in out.select("law").distinct().collect()} == {"key"}
    assert "Python" not in out._jdf.queryExecution().toString()


def brute_shard(key, n, weights=None):
    """The shard of the greatest score, from hashlib's md5; the smallest of equal ones."""
    scores = []
    for s in range(n):
        digits = hashlib.md5(f"shard:{key}:{s // 4}".encode()).hexdigest()[8 * (s % 4) : 8 * (s % 4) + 8]
        scores.append(int(digits, 16) if weights is None else -weights[s] / math.log((int(digits, 16) + 0.5) / 2**32))
    return max(range(n), key=lambda s: (scores[s], -s))


def test_query_equals_brute_force(spark, sf):
    from progagg.llm.queries import queries

    rows = queries()["op5_rendezvous_shards"](spark, sf).collect()
    slots = defaultdict(list)
    for r in rows:
        assert (r.shard, r.grown_shard) == (brute_shard(r.doc_id, 24), brute_shard(r.doc_id, 25))
        slots[r.shard].append(r.slot)
    assert all(sorted(s) == list(range(len(s))) for s in slots.values())
    texts = {r.doc_id: (r.text or "").encode() for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    assert {r.doc_id: (r["size"], r.text_crc32) for r in rows} == {k: (len(v) + 8, zlib.crc32(v)) for k, v in texts.items()}


def test_weighted_shards_equal_brute_force(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    rows = assign_shards(docs, 3, weights=[1.0, 2.0, 5.0], grown_weight=2.0).collect()
    assert all(r.shard == brute_shard(r.doc_id, 3, [1, 2, 5]) and r.grown_shard == brute_shard(r.doc_id, 4, [1, 2, 5, 2]) for r in rows)
