"""Baselines: exact batch answers, sequential prefixes, tuple samples, join strategies, the single-node ripple join."""

from __future__ import annotations

from collections.abc import Iterator, Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from progagg.functions.hashing import hash_below, keyed_digest
from progagg.functions.ranking import small_side
from progagg.functions.stats import Confidence
from progagg.query import JoinQuery, ProgressiveQuery

_AGG = {"sum": F.sum, "avg": F.avg, "variance": F.var_pop, "stddev": F.stddev_pop}


def exact(q: ProgressiveQuery) -> DataFrame:
    """The batch answer: one grouped aggregate without online features."""
    agg = F.sum("_v") if q.op == "count" else _AGG[q.op]("_v")
    return q.rows().select(*q.group_by, q.value().alias("_v")).groupBy(*q.group_by).agg(agg.cast("double").alias("exact"))


def tuple_sample_estimate(q: ProgressiveQuery, ids: Sequence[str], n: int | None = None, fraction: float | None = None, conf: Confidence = Confidence(), seed: str | int = 42) -> DataFrame:
    """SUM or COUNT from a simple random sample of rows, of exactly ``n`` rows or by a hash threshold.

    The sample is drawn from the whole table; rows outside a group or the
    predicate are zeros. The exact size orders a hash over all rows; at scale
    take the threshold, which needs no order.
    """
    if q.op not in ("sum", "count"):
        raise ValueError("sum or count")
    total = q.source.count()
    if n is not None:
        low = q.source.withColumn("_d", keyed_digest(seed, *ids)).orderBy("_d", *ids).limit(n)
    else:
        low = q.source.where(hash_below(seed, fraction, *ids))
        n = low.count()
    own = low if q.where is None else low.where(q.where)
    v = q.value().cast("double")
    sums = own.groupBy(*q.group_by).agg(F.sum(v).alias("s1"), F.sum(v * v).alias("s2"))
    spread = F.greatest(F.col("s2") - F.col("s1") * F.col("s1") / n, F.lit(0.0)) / (n - conf.ddof)
    shrink = 1 - n / total if conf.fpc else 1.0
    return sums.select(*q.group_by, F.lit(n).alias("n_units"), (F.col("s1") * F.lit(total / n)).alias("estimate"), (F.lit(conf.z * total) * F.sqrt(spread * F.lit(shrink / n))).alias("half_width"))


def exact_join(q: JoinQuery, strategy: str = "auto") -> DataFrame:
    """The offline join: 'shuffle_hash', 'merge', 'broadcast', 'semijoin' (left reduced first) or left to the optimiser."""
    left = q.left if q.left_where is None else q.left.where(q.left_where)
    for dim, on in q.dims:
        left = left.join(small_side(dim), on)
    right = q.right if q.right_where is None else q.right.where(q.right_where)
    value = {"u": q.u, "v": q.v, "u*v": f"({q.u}) * ({q.v})", "u+v": f"({q.u}) + ({q.v})", "1": "1"}["1" if q.op == "count" else q.form]
    keys_l, keys_r = [a for a, _ in q.on], [f"_r_{b}" for _, b in q.on]
    right = right.select(*[F.col(b).alias(f"_r_{b}") for _, b in q.on], *[c for c in right.columns if c not in left.columns])
    cond = F.lit(True)
    for a, b in zip(keys_l, keys_r):
        cond = cond & (F.col(a) == F.col(b))
    if strategy == "semijoin":
        left = left.join(right.select(*keys_r).distinct(), cond, "left_semi")
    hint = {"shuffle_hash": "shuffle_hash", "merge": "merge", "broadcast": "broadcast"}.get(strategy)
    joined = left.join(right.hint(hint) if hint else right, cond)
    agg = F.avg(F.expr(value)) if q.op == "avg" else F.sum(F.expr(value))
    return joined.groupBy(*q.group_by).agg(agg.cast("double").alias("exact"))


def ripple_reference(r: Sequence[tuple], s: Sequence[tuple], every: int = 1) -> Iterator[tuple[int, float]]:
    """Classic square ripple join of (key, value) and (key, value) rows on one node: running estimates of sum(u * v).

    A reference for tests on small tables: each step adds ``every`` rows of
    both sides and joins new with old, old with new and new with new.
    """
    total, seen_r, seen_s = 0.0, [], []
    for at in range(0, max(len(r), len(s)), every):
        new_r, new_s = list(r[at : at + every]), list(s[at : at + every])
        total += sum(u * v for k, u in new_r for j, v in seen_s + new_s if k == j)
        total += sum(u * v for k, u in seen_r for j, v in new_s if k == j)
        seen_r += new_r
        seen_s += new_s
        yield at + every, total * (len(r) * len(s)) / (len(seen_r) * len(seen_s))


def salted_join(big: DataFrame, small: DataFrame, key: str, salts: int = 16) -> DataFrame:
    """Inner join with a hot key spread over ``salts`` parts; the other side is repeated as often."""
    left = big.withColumn("_salt", F.pmod(F.xxhash64(*big.columns), F.lit(salts)))
    right = small.withColumn("_salt", F.explode(F.sequence(F.lit(0).cast("bigint"), F.lit(salts - 1).cast("bigint"))))
    return left.join(right, [key, "_salt"]).drop("_salt")
