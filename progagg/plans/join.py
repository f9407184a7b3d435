"""Two-phase stratified estimation of equi-join aggregates, with per-key sums in place of joined pairs."""

from __future__ import annotations

from collections.abc import Callable, Sequence
from dataclasses import dataclass, replace
from math import ceil, exp, factorial

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from progagg.functions.hashing import hash_below, hash_bucket, hash_number, key_text, keyed_digest
from progagg.functions.ranking import small_side
from progagg.functions.stats import Confidence, ci_bounds, relative_interval
from progagg.plans.single import BlockRanks, rank_blocks
from progagg.query import BlockLayout, JoinQuery, Schedule


@dataclass(frozen=True)
class TwoPhase:
    """Options of the second phase and of the interval.

    ``m`` strata by ``kind`` of partitioner ('md5' portable, 'xxhash64' fast,
    'range' by key order). ``f2`` is the share of every cell that is drawn;
    1 switches the second phase off. ``draw``: 'proportional' ranks each
    mapper's part of a stratum, 'stratum_srs' the whole stratum, 'threshold'
    keeps hashes below f2 and needs no sort, 'replacement' draws a fixed number
    of times from each cell with replacement, 'poisson' a random one.
    ``alloc`` with 'stratum_srs': 'fraction', or 'equal' or 'neyman' sizes of
    the same total. ``weight``: 'product' of expanded counts, 'ratio_known_n'
    the printed ratio times the known population, 'known' exact stratum sizes.
    ``fpc`` shrinks each side's variance by the share of its rows that was
    drawn; ``first_phase_variance`` adds what the counts of phase 1 vary by, as
    counts of whole blocks.
    """

    m: int = 10
    kind: str = "md5"
    f2: float = 1.0
    draw: str = "proportional"
    alloc: str = "fraction"
    weight: str = "product"
    ci_form: str = "variance_of_mean"
    first_phase_variance: bool = False
    pair_correction: bool = False
    fpc: bool = False
    seeds: tuple[str, str, str] = ("42r", "42s", "42p")
    order: str = "random"
    least: int = 2

    def __post_init__(self) -> None:
        for value, known in (
            (self.kind, ("md5", "xxhash64", "range")), (self.draw, ("proportional", "stratum_srs", "threshold", "replacement", "poisson")), (self.alloc, ("fraction", "equal", "neyman")),
            (self.weight, ("product", "ratio_known_n", "known")), (self.ci_form, ("variance_of_mean", "text_root_n", "listing_root4")),
        ):
            if value not in known:
                raise ValueError(f"{value} is none of {known}")
        if self.fpc and self.draw in ("replacement", "poisson"):
            raise ValueError("draws with replacement have no finite-population correction")


#: Distinct keys, those of the smallest hashes, that range strata are read from.
EDGE_KEYS = 10_000


def _row(keys: Sequence[Column]) -> Column:
    """The key as one value; null if any part is."""
    known = keys[0].isNotNull()
    for k in keys[1:]:
        known = known & k.isNotNull()
    return F.when(known, F.struct(*[k.alias(f"k{i}") for i, k in enumerate(keys)]))


def stratum_of(keys: Sequence[Column], m: int, kind: str = "md5", edges: Sequence[Column] = ()) -> Column:
    """Stratum of a join key; a null key has one of its own, m."""
    if kind == "range":
        own = _row(keys)
        return F.when(own.isNull(), F.lit(m)).otherwise(sum((F.when(own >= e, 1).otherwise(0) for e in edges), F.lit(0))).cast("int")
    return hash_bucket(m, *keys, kind=kind)


def _side(df: DataFrame, layout: BlockLayout, keys: Sequence[Column], value: str | None, where: str | None, groups: Sequence[str], ids: Sequence[str], opts: TwoPhase, edges: Sequence[Column]) -> DataFrame:
    """block, stratum, key, value, groups and row id of one side; filtered in the map."""
    own = df if where is None else df.where(where)
    return own.select(
        layout.block.alias("block_id"), stratum_of(keys, opts.m, opts.kind, edges).alias("h"), _row(keys).alias("k"),
        (F.expr(value) if value else F.lit(1)).alias("x"), *groups, key_text(*ids).alias("rid") if ids else F.lit(None).cast("string").alias("rid"),
    )


def range_edges(df: DataFrame, keys: Sequence[Column], m: int) -> list[Column]:
    """Inner edges of m key ranges with about as many distinct keys, of any types that have an order, read from a bounded sample."""
    if m <= 1:
        return []
    own = df.select(_row(keys).alias("k")).where("k is not null").distinct()
    kinds = [f.dataType for f in own.schema["k"].dataType.fields]
    found = sorted(tuple(r["k"]) for r in own.orderBy(F.md5(F.to_json("k")), "k").limit(EDGE_KEYS).collect())
    cuts = sorted({found[len(found) * i // m] for i in range(1, m)}) if found else []
    return [F.struct(*[F.lit(v).cast(t).alias(f"k{i}") for i, (v, t) in enumerate(zip(cut, kinds))]) for cut in cuts]


_WHOLE, _BROKEN = ("tinyint", "smallint", "int", "bigint"), ("float", "double", "decimal")


def _common(left: str, right: str) -> str | None:
    """The type in which keys of two types are compared; None if they have the same."""
    if left == right:
        return None
    if left in _WHOLE and right in _WHOLE:
        return "bigint"
    return "double" if all(t in _WHOLE or t.startswith(_BROKEN) for t in (left, right)) else "string"


def join_sides(q: JoinQuery, opts: TwoPhase, also: Sequence[str] = ()) -> tuple[DataFrame, DataFrame]:
    """Both sides as _side makes them, with the columns ``also``; the keys keep their columns, so composite keys meet part by part."""
    if opts.f2 < 1 and not (q.left_id and q.right_id):
        raise ValueError("a second phase draws rows by their ids: name left_id and right_id")
    left = q.left
    for dim, on in q.dims:
        left = left.join(small_side(dim), on)
    types = [dict(df.dtypes) for df in (left, q.right)]
    keys: tuple[list[Column], list[Column]] = ([], [])
    for pair in q.on:
        kind = _common(*[t[c] for t, c in zip(types, pair)])
        for own, c in zip(keys, pair):
            own.append(F.col(c).cast(kind) if kind else F.col(c))
    edges = range_edges(q.right, keys[1], opts.m) if opts.kind == "range" else ()
    gl = list(q.group_by) if q.group_side == "left" else []
    gr = list(q.group_by) if q.group_side == "right" else []
    r = _side(left, q.left_blocks, keys[0], q.u, q.left_where, [*gl, *also], q.left_id, opts, edges)
    s = _side(q.right, q.right_blocks, keys[1], q.v, q.right_where, [*gr, *also], q.right_id, opts, edges)
    return r, s


def first_phase(rows: DataFrame, ranks: DataFrame, n_blocks: int | None = None) -> DataFrame:
    """Rows of ranked blocks, each with its block's rank; block rows are broadcast below a bound."""
    return rows.join(small_side(ranks.select("block_id", *[c for c in ranks.columns if c not in ("block_id", "n_rows")]), n_blocks), "block_id")


def cell_counts(rows: DataFrame) -> DataFrame:
    """Phase-1 rows of every block and stratum."""
    return rows.groupBy("block_id", "h").agg(F.count(F.lit(1)).alias("n1"))


def allocation(rows: DataFrame, opts: TwoPhase) -> DataFrame:
    """n_h of every stratum under equal or Neyman allocation of the same total as the plain fraction."""
    # merged means of equal values are off by a rounding, and their deviation, at 1e-16, would weigh as much as the 1e-12 below
    spread = F.when(F.min("x") < F.max("x"), F.stddev_pop("x")).otherwise(F.lit(0.0))
    per = rows.groupBy("h").agg(F.count(F.lit(1)).alias("n1"), spread.alias("sd"))
    every = Window.partitionBy(F.lit(1))  # strata, not rows
    total = F.ceil(F.sum("n1").over(every) * F.lit(opts.f2))
    share = F.lit(1.0) / F.count(F.lit(1)).over(every) if opts.alloc == "equal" else (F.col("n1") * F.col("sd") + 1e-12) / F.sum(F.col("n1") * F.col("sd") + 1e-12).over(every)
    return per.select("h", F.least("n1", F.greatest(F.lit(opts.least), F.round(total * share).cast("bigint"))).alias("n_h"))


def second_phase(rows: DataFrame, opts: TwoPhase, role: str) -> DataFrame:
    """The rows drawn in phase 2, with ``w``, how often each was drawn.

    Fractions of a cell are nested over the steps of a curve: a drawn row stays
    drawn when more blocks arrive. Every stratum keeps ``least`` rows of a cell
    where it has them.
    """
    if opts.f2 >= 1:
        return rows.withColumn("w", F.lit(1))
    digest = keyed_digest(f"{opts.seeds[2]}:{role}", "rid")
    if opts.draw == "threshold":
        return rows.where(hash_below(f"{opts.seeds[2]}:{role}", opts.f2, "rid")).withColumn("w", F.lit(1))
    if opts.draw == "poisson":
        u = hash_number(digest) / F.lit(2.0**32)
        cdf = [sum(exp(-opts.f2) * opts.f2**i / factorial(i) for i in range(k + 1)) for k in range(8)]
        return rows.withColumn("w", sum((F.when(u >= c, 1).otherwise(0) for c in cdf), F.lit(0))).where("w > 0")
    cell = ["h"] if opts.draw == "stratum_srs" else ["block_id", "h"]
    if opts.draw == "replacement":
        return _drawn_again(rows, opts, role, digest)
    ranked = rows.withColumn("_d", F.row_number().over(Window.partitionBy(*cell).orderBy(digest, "rid")))
    if opts.draw == "stratum_srs" and opts.alloc != "fraction":
        return ranked.join(F.broadcast(allocation(rows, opts)), "h").where("_d <= n_h").drop("_d", "n_h").withColumn("w", F.lit(1))
    size = F.count(F.lit(1)).over(Window.partitionBy(*cell))
    return ranked.withColumn("_s", F.greatest(F.lit(opts.least), F.ceil(size * F.lit(opts.f2)))).where("_d <= _s").drop("_d", "_s").withColumn("w", F.lit(1))


def _drawn_again(rows: DataFrame, opts: TwoPhase, role: str, digest: Column) -> DataFrame:
    """A fixed number of draws from every cell, each of any of its rows; ``w`` counts a row's draws."""
    sizes = rows.groupBy("block_id", "h").agg(F.count(F.lit(1)).alias("_s"))
    draws = F.greatest(F.lit(opts.least), F.ceil(F.col("_s") * F.lit(opts.f2))).cast("int")
    each = sizes.select("block_id", "h", "_s", F.explode(F.sequence(F.lit(1), draws)).alias("_i"))
    pick = F.pmod(hash_number(keyed_digest(f"{opts.seeds[2]}:{role}:again", "block_id", "h", "_i")), F.col("_s")) + 1
    times = each.groupBy(F.col("block_id").alias("_b"), F.col("h").alias("_h"), pick.alias("_p")).agg(F.count(F.lit(1)).cast("int").alias("w"))
    ranked = rows.withColumn("_d", F.row_number().over(Window.partitionBy("block_id", "h").orderBy(digest, "rid")))
    return ranked.join(times, F.expr("block_id = _b and h = _h and _d = _p")).drop("_b", "_h", "_p", "_d")


def key_sums(drawn: DataFrame, by: Sequence[str]) -> DataFrame:
    """Count, sum and sum of squares of a side's values per stratum, key and ``by``."""
    x, w = F.coalesce(F.col("x"), F.lit(0)).cast("double"), F.col("w").cast("double")
    return drawn.where("k is not null").groupBy("h", "k", *by).agg(F.sum(w).alias("c"), F.sum(w * x).alias("x1"), F.sum(w * x * x).alias("x2"))


def pair_sums(form: str) -> dict[str, Column]:
    """Per key, from the sums a of R and b of S: total of the pair values, of squared row totals of R and of S, of squared values."""
    c, u, u2, d, v, v2 = (F.col(x) for x in ("a.c", "a.x1", "a.x2", "b.c", "b.x1", "b.x2"))
    return {
        "u*v": {"s": u * v, "q_r": u2 * v * v, "q_s": u * u * v2, "q_p": u2 * v2},
        "u": {"s": u * d, "q_r": u2 * d * d, "q_s": u * u * d, "q_p": u2 * d},
        "v": {"s": c * v, "q_r": c * v * v, "q_s": c * c * v2, "q_p": c * v2},
        "1": {"s": c * d, "q_r": c * d * d, "q_s": c * c * d, "q_p": c * d},
        "u+v": {"s": u * d + c * v, "q_r": d * d * u2 + 2 * d * u * v + c * v * v, "q_s": u * u * d + 2 * u * c * v + c * c * v2, "q_p": u2 * d + 2 * u * v + c * v2},
    }[form]


def ratio_sums(form: str) -> dict[str, Column]:
    """What AVG needs beside: the same sums of the pair count, and of count times value."""
    c, u, d, v = (F.col(x) for x in ("a.c", "a.x1", "b.c", "b.x1"))
    cross = {"u": (u * d * d, u * c * d), "v": (c * v * d, c * c * v)}[form]
    return {"s0": c * d, "q_r0": c * d * d, "q_s0": c * c * d, "q_r01": cross[0], "q_s01": cross[1]}


def _form(q: JoinQuery) -> str:
    return "1" if q.op == "count" else q.form


def stratum_stats_factorised(r2: DataFrame, s2: DataFrame, q: JoinQuery, by: Sequence[str] = ()) -> DataFrame:
    """Pair statistics per ``by``, stratum and group without making pairs: one row a key and side meets one row."""
    gl, gr = (list(q.group_by), []) if q.group_side == "left" else ([], list(q.group_by))
    a, b = key_sums(r2, [*by, *gl]), key_sums(s2, [*by, *gr])
    return _meet(a, b, q, by)


def _meet(a: DataFrame, b: DataFrame, q: JoinQuery, by: Sequence[str]) -> DataFrame:
    on = F.col("a.h") == F.col("b.h")
    for x in ["k", *by]:
        on = on & (F.col(f"a.{x}") == F.col(f"b.{x}"))
    sums = pair_sums(_form(q)) | (ratio_sums(q.form) if q.op == "avg" else {})
    side = "a" if q.group_side == "left" else "b"
    met = a.alias("a").join(b.alias("b"), on)
    groups = [F.col(f"{side}.{g}").alias(g) for g in q.group_by]
    return met.groupBy(*[F.col(f"a.{x}").alias(x) for x in by], F.col("a.h").alias("h"), *groups).agg(*[F.sum(x).alias(k) for k, x in sums.items()])


def stratum_stats_pairs(r2: DataFrame, s2: DataFrame, q: JoinQuery) -> DataFrame:
    """The same by making every pair of a key: for values that do not factorise, and to check the sums.

    A row drawn w times counts as w rows. Names u and v in ``pair`` are the two
    values, so no group column may be called so.
    """
    value = q.pair or {"u": "u", "v": "v", "u*v": "u * v", "u+v": "u + v", "1": "1"}[_form(q)]
    g = list(q.group_by)
    own = lambda df, x, i, w: df.where("k is not null").select("h", "k", *[c for c in g if c in df.columns], F.col("x").alias(x), F.col("w").cast("double").alias(w), F.monotonically_increasing_id().alias(i))
    pairs = own(r2, "u", "ri", "wr").join(own(s2, "v", "si", "ws"), ["h", "k"]).withColumn("p", F.coalesce(F.expr(value).cast("double"), F.lit(0.0)))
    p, wr, ws = F.col("p"), F.col("wr"), F.col("ws")
    tot = lambda i, one, other, name: pairs.groupBy("h", *g, i, one).agg(F.sum(F.col(other) * p).alias("t")).groupBy("h", *g).agg(F.sum(F.col(one) * F.col("t") * F.col("t")).alias(name))
    out = pairs.groupBy("h", *g).agg(F.sum(wr * ws * p).alias("s"), F.sum(wr * ws * p * p).alias("q_p"))
    for part in (tot("ri", "wr", "ws", "q_r"), tot("si", "ws", "wr", "q_s")):
        cond = F.lit(True)
        for x in ["h", *g]:
            cond = cond & out[x].eqNullSafe(part[x])
        out = out.join(part, cond).select(*[out[x] for x in out.columns], part[part.columns[-1]])
    return out


def stratum_stats_ripple(r2: DataFrame, s2: DataFrame, q: JoinQuery, value: Callable, block: int = 1024) -> DataFrame:
    """The same for any NumPy function ``value(u, v)``: each stratum is one grouped map that steps through blocks of both sides in a ripple.

    A step pairs the new left rows with all right rows so far and the new right
    rows with the left rows before. A stratum must fit a worker: take as many
    strata as that needs. Groups are those of the left side.
    """
    import numpy as np
    import pandas as pd

    if q.group_side != "left":
        raise ValueError("groups are columns of the left side")
    g = list(q.group_by)
    key = F.to_json("k").alias("k")
    a = r2.where("k is not null").select("h", key, *g, F.col("x").cast("double").alias("u"), F.col("w").cast("double").alias("w"))
    b = s2.where("k is not null").select("h", key, F.col("x").cast("double").alias("v"), F.col("w").cast("double").alias("w"))

    def ripple(r: pd.DataFrame, s: pd.DataFrame) -> pd.DataFrame:
        out = pd.DataFrame({"h": pd.Series(dtype="int32"), **{c: pd.Series(dtype=object) for c in g}, **{c: pd.Series(dtype=float) for c in ("s", "q_r", "q_s", "q_p")}})
        if not len(r) or not len(s):
            return out
        code = pd.Categorical(pd.concat([r.k, s.k])).codes
        kr, ks, u, v, wr, ws = code[: len(r)], code[len(r) :], r.u.to_numpy(), s.v.to_numpy(), r.w.to_numpy(), s.w.to_numpy()
        own = r.groupby(g, dropna=False, sort=False).ngroup().to_numpy() if g else np.zeros(len(r), int)
        n = own.max() + 1
        row, col, sums, squares = np.zeros(len(r)), np.zeros((n, len(s))), np.zeros(n), np.zeros(n)

        def pair(lo_r: int, hi_r: int, lo_s: int, hi_s: int) -> None:
            i, j = np.nonzero(kr[lo_r:hi_r, None] == ks[None, lo_s:hi_s])
            i, j = i + lo_r, j + lo_s
            p = np.nan_to_num(np.asarray(value(u[i], v[j]), float))
            np.add.at(row, i, ws[j] * p)
            np.add.at(col, (own[i], j), wr[i] * p)
            np.add.at(sums, own[i], wr[i] * ws[j] * p)
            np.add.at(squares, own[i], wr[i] * ws[j] * p * p)

        for at in range(0, max(len(r), len(s)), block):
            for lo in range(0, min(at + block, len(s)), block):  # new left rows with all right rows so far
                pair(at, min(at + block, len(r)), lo, min(lo + block, len(s)))
            for lo in range(0, min(at, len(r)), block):  # new right rows with the left rows before
                pair(lo, min(lo + block, len(r)), at, min(at + block, len(s)))
        q_r = np.bincount(own, wr * row * row, n)
        out = r.groupby(own)[["h", *g]].first() if not g else r.assign(_own=own).drop_duplicates("_own").sort_values("_own")[["h", *g]].reset_index(drop=True)
        return out.assign(s=sums, q_r=q_r, q_s=(ws * col * col).sum(axis=1), q_p=squares)

    kinds = dict(r2.dtypes)
    schema = ", ".join(["h int", *[f"`{c}` {kinds[c]}" for c in g], "s double", "q_r double", "q_s double", "q_p double"])
    return a.groupBy("h").cogroup(b.groupBy("h")).applyInPandas(ripple, schema)


def stratum_sizes(rows: DataFrame, drawn: DataFrame, side: str, by: Sequence[str] = ()) -> DataFrame:
    """Phase-1 and phase-2 rows of every stratum."""
    one = rows.groupBy(*by, "h").agg(F.count(F.lit(1)).alias(f"n1{side}"))
    two = drawn.groupBy(*by, "h").agg(F.sum("w").alias(f"n2{side}"))
    return one.join(two, [*by, "h"], "left").fillna(0, [f"n2{side}"])


def count_variance(rows: DataFrame, side: str, n_blocks: int, big: int) -> DataFrame:
    """Relative variance ``rv`` of a stratum's phase-1 count, a total over ``n_blocks`` drawn blocks of ``big``; blocks without its rows are zeros."""
    cells = cell_counts(rows).groupBy("h").agg(F.sum("n1").cast("double").alias("c1"), F.sum(F.col("n1") * F.col("n1")).cast("double").alias("c2"))
    n = float(n_blocks)
    spread = F.greatest(F.col("c2") - F.col("c1") * F.col("c1") / n, F.lit(0.0)) / max(n - 1, 1.0)
    return cells.select("h", (spread * n * (1 - n / big) / (F.col("c1") * F.col("c1"))).alias(f"rv{side}"))


def part_mean_variance(stats: DataFrame, pair_correction: bool = False, fpc: bool = False) -> DataFrame:
    """mean_h and s2_h over all drawn rows of a stratum, those without a partner included."""
    nr, ns = F.col("n2r").cast("double"), F.col("n2s").cast("double")
    pairs = nr * ns
    mean = F.col("s") / pairs
    v_r = F.greatest(F.col("q_r") / (ns * ns * nr) - mean * mean, F.lit(0.0))
    v_s = F.greatest(F.col("q_s") / (nr * nr * ns) - mean * mean, F.lit(0.0))
    left_r, left_s = ((F.greatest(1 - F.col(f"f{x}") * F.col(f"n2{x}") / F.col(f"n1{x}"), F.lit(0.0)) if fpc else F.lit(1.0)) for x in "rs")
    s2 = v_r / nr * left_r + v_s / ns * left_s
    if pair_correction:
        zeta = (F.col("q_p") / pairs - mean * mean - v_r - v_s) / F.nullif(1 - 1 / nr - 1 / ns, F.lit(0.0))
        s2 = F.greatest(s2 - F.greatest(F.coalesce(zeta, F.lit(0.0)), F.lit(0.0)) / pairs, F.lit(0.0))
    return stats.withColumn("mean_h", mean).withColumn("s2_h", s2)


def combine_strata(stats: DataFrame, q: JoinQuery, opts: TwoPhase, conf: Confidence, by: Sequence[str], closed: Column) -> DataFrame:
    """Estimate and half-width per ``by`` and group: strata weighted by expanded phase-1 counts.

    ``stats`` has per stratum n1r, n1s, n2r, n2s, the pair sums, the block
    fractions fr and fs, and for known weights pop_h or pop.
    """
    cross = F.col("n1r").cast("double") * F.col("n1s").cast("double")
    g = [*by, *q.group_by]
    stats = part_mean_variance(stats, opts.pair_correction, opts.fpc)
    if opts.weight == "product":
        weight = cross / (F.col("fr") * F.col("fs"))
    elif opts.weight == "ratio_known_n":
        weight = F.col("pop") * cross / F.col("cross_all")
    else:
        weight = F.col("pop_h")
    var = weight * weight * F.col("s2_h")
    if opts.first_phase_variance:  # the product of two counts, linearised
        var = var + F.pow(weight * F.col("mean_h"), F.lit(2.0)) * (F.col("rvr") + F.col("rvs"))
    aggs = [F.sum(weight * F.col("mean_h")).alias("_e"), F.sum(var).alias("_var"), F.sum(F.col("n2r") + F.col("n2s")).alias("_n")]
    if q.op == "avg":
        nr, ns = F.col("n2r").cast("double"), F.col("n2s").cast("double")
        pairs, mean0 = nr * ns, F.col("s0") / (F.col("n2r").cast("double") * F.col("n2s"))

        def spread(qr: str, qs: str, product: Column) -> Column:
            return (F.col(qr) / (ns * ns * nr) - product) / nr + (F.col(qs) / (nr * nr * ns) - product) / ns

        aggs += [
            F.sum(weight * F.col("s0") / pairs).alias("_e0"),
            F.sum(weight * weight * spread("q_r0", "q_s0", mean0 * mean0)).alias("_v0"),
            F.sum(weight * weight * spread("q_r01", "q_s01", mean0 * F.col("mean_h"))).alias("_v01"),
        ]
    out = stats.withColumn("_closed", closed).groupBy(*g).agg(*aggs, F.first("_closed").alias("final"))
    if q.op == "avg":
        rate = F.col("_e") / F.nullif(F.col("_e0"), F.lit(0.0))
        var = F.greatest(F.col("_var") - 2 * rate * F.col("_v01") + rate * rate * F.col("_v0"), F.lit(0.0)) / F.pow(F.col("_e0"), F.lit(2.0))
        out = out.withColumn("_rate", rate).withColumn("_var", var).withColumn("_e", F.col("_rate"))
    z, n = F.lit(conf.z), F.col("_n").cast("double")
    half = {"variance_of_mean": z * F.sqrt("_var"), "text_root_n": z * F.sqrt("_var") / F.sqrt(n), "listing_root4": z * F.sqrt(F.col("_var") / F.sqrt(n))}[opts.ci_form]
    half = F.when(F.col("final") & F.lit(conf.fpc and opts.f2 >= 1), F.lit(0.0)).otherwise(half)
    low, high = ci_bounds(F.col("_e"), half)
    return out.select(*g, F.col("_n").alias("n_units"), F.col("_e").alias("estimate"), half.alias("half_width"), low.alias("ci_low"), high.alias("ci_high"), relative_interval(F.col("_e"), half).alias("rel_interval"), "final")


def _ranked(q: JoinQuery, opts: TwoPhase) -> tuple[BlockRanks, BlockRanks]:
    r, s = (rank_blocks(df, lay, seed, opts.order) for df, lay, seed in ((q.left, q.left_blocks, opts.seeds[0]), (q.right, q.right_blocks, opts.seeds[1])))
    return r, s


def join_estimate_at(q: JoinQuery, fraction: float | tuple[int, int], opts: TwoPhase = TwoPhase(), conf: Confidence = Confidence(), pairs: bool = False) -> DataFrame:
    """The answer after a share of both sides' blocks, or after given block counts (left, right); in block stores only these are opened."""
    rank_r, rank_s = _ranked(q, opts)
    big_r, big_s = rank_r.n_blocks, rank_s.n_blocks
    n_r, n_s = fraction if isinstance(fraction, tuple) else (max(1, round(big_r * fraction)), max(1, round(big_s * fraction)))
    drawn = replace(q, left=rank_r.rows(q.left, q.left_blocks, 1, n_r), right=rank_s.rows(q.right, q.right_blocks, 1, n_s))
    if opts.kind == "range":  # the edges are those of the whole table
        drawn = q
    r, s = join_sides(drawn, opts)
    r1, s1 = first_phase(r, rank_r.between(1, n_r), n_r), first_phase(s, rank_s.between(1, n_s), n_s)
    r2, s2 = second_phase(r1, opts, "r"), second_phase(s1, opts, "s")
    stats = stratum_stats_pairs(r2, s2, q) if pairs or q.pair else stratum_stats_factorised(r2, s2, q)
    sizes = stratum_sizes(r1, r2, "r").join(stratum_sizes(s1, s2, "s"), "h")
    if opts.first_phase_variance:
        sizes = sizes.join(count_variance(r1, "r", n_r, big_r), "h").join(count_variance(s1, "s", n_s, big_s), "h")
    if opts.weight != "product":
        r, s = join_sides(q, opts)
        whole = r.groupBy("h").agg(F.count(F.lit(1)).alias("wr")).join(s.groupBy("h").agg(F.count(F.lit(1)).alias("ws")), "h")
        whole = whole.select("h", (F.col("wr").cast("double") * F.col("ws")).alias("pop_h"))
        if opts.weight == "known":
            sizes = sizes.join(whole, "h")
        else:
            every = Window.partitionBy(F.lit(1))  # strata, not rows
            sizes = sizes.withColumn("cross_all", F.sum(F.col("n1r").cast("double") * F.col("n1s")).over(every)).crossJoin(whole.agg(F.sum("pop_h").alias("pop")))
    stats = stats.join(F.broadcast(sizes), "h").withColumn("fr", F.lit(n_r / big_r)).withColumn("fs", F.lit(n_s / big_s))  # m + 1 rows
    closed = F.lit(n_r >= big_r and n_s >= big_s)
    return combine_strata(stats, q, opts, conf, [], closed)


def progressive_join(q: JoinQuery, schedule: Schedule = Schedule(every=10), opts: TwoPhase = TwoPhase(), conf: Confidence = Confidence()) -> DataFrame:
    """The convergence curve: each side is scanned once, its per-key sums are carried over the steps.

    New rows of either side meet old and new rows of the other through the
    carried sums, which is the ripple refresh without its pairs.
    """
    if opts.weight != "product" or opts.draw in ("stratum_srs", "replacement") or opts.first_phase_variance or q.pair:
        raise ValueError("a curve takes product weights, nested draws and values that factorise")
    rank_r, rank_s = _ranked(q, opts)
    big_r, big_s = rank_r.n_blocks, rank_s.n_blocks
    r, s = join_sides(q, opts)
    shares = [c / 10_000 for c in schedule.counts(10_000)]  # of either side's blocks
    steps = len(shares)
    at_r, at_s = ([max(1, ceil(n * f - 1e-9)) for f in shares] for n in (big_r, big_s))
    stepped = []
    for rows, ranks, at, role in ((r, rank_r, at_r, "r"), (s, rank_s, at_s, "s")):
        one = first_phase(rows, ranks.frame, ranks.n_blocks).withColumn("step", F.lit(1) + sum((F.when(F.col("rank") > c, 1).otherwise(0) for c in at[:-1]), F.lit(0)))
        stepped.append((one, second_phase(one, opts, role)))
    spine = q.left.sparkSession.createDataFrame([(k + 1, a / big_r, b / big_s) for k, (a, b) in enumerate(zip(at_r, at_s))], "step int, fr double, fs double")
    stats = _stepped_stats(stepped[0][1], stepped[1][1], q, steps)
    sizes = None
    for (one, two), side in zip(stepped, ("r", "s")):
        own = _carried(stratum_sizes(one, two, side, ["step"]), ["h"], [f"n1{side}", f"n2{side}"], steps)
        sizes = own if sizes is None else sizes.join(own, ["step", "h"])
    full = stats.join(F.broadcast(sizes), ["step", "h"]).join(F.broadcast(spine), "step")
    out = combine_strata(full, q, opts, conf, ["step"], F.col("step") == steps)
    return out.join(F.broadcast(spine.select("step", F.greatest("fr", "fs").alias("progress"))), "step")


def _stepped_stats(r2: DataFrame, s2: DataFrame, q: JoinQuery, steps: int) -> DataFrame:
    """Pair statistics per step, stratum and group. A key adds to a step only what its own rows of that step change, so it takes a row for each change, not for each step."""
    left = q.group_side == "left"
    g, keys = list(q.group_by), ["h", "k"]
    owner, other = key_sums(r2 if left else s2, ["step", *g]), key_sums(s2 if left else r2, ["step"])
    names = ("a", "b") if left else ("b", "a")
    rename = lambda df, x: df.select(*[c for c in df.columns if c not in ("c", "x1", "x2")], *[F.col(c).alias(f"{x}_{c}") for c in ("c", "x1", "x2")])
    held = owner.select(*keys, *g).distinct()
    each = rename(other, names[1]).join(held, keys)
    both = rename(owner, names[0]).unionByName(each, allowMissingColumns=True)
    sums = [f"{x}_{c}" for x in "ab" for c in ("c", "x1", "x2")]
    changes = both.groupBy(*keys, *g, "step").agg(*[F.coalesce(F.sum(c), F.lit(0.0)).alias(c) for c in sums])
    order = Window.partitionBy(*keys, *g).orderBy("step")
    upto = order.rowsBetween(Window.unboundedPreceding, Window.currentRow)
    run = changes.select(*keys, *g, "step", *[F.sum(c).over(upto).alias(c) for c in sums])
    run = run.select(*keys, *g, "step", *[F.struct(*[F.col(f"{x}_{c}").alias(c) for c in ("c", "x1", "x2")]).alias(x) for x in "ab"])
    terms = pair_sums(_form(q)) | (ratio_sums(q.form) if q.op == "avg" else {})
    found = run.select(*keys, *g, "step", *[t.alias(n) for n, t in terms.items()])
    more = found.select("h", *g, "step", *[(F.col(n) - F.coalesce(F.lag(n).over(order), F.lit(0.0))).alias(n) for n in terms])
    # groups of keys that have met no partner yet stay out, as they would of a join
    total = more.groupBy("h", *g, "step").agg(*[F.sum(n).alias(n) for n in terms])
    carried = _carried(total, ["h", *g], list(terms), steps)
    met = run.where("a.c > 0 and b.c > 0").groupBy("h", *g).agg(F.min("step").alias("_from"))
    cond = F.expr("c.h = m.h and c.step >= m._from")
    for x in g:
        cond = cond & F.col(f"c.{x}").eqNullSafe(F.col(f"m.{x}"))
    return carried.alias("c").join(met.alias("m"), cond).select("c.*")


def _carried(deltas: DataFrame, keys: Sequence[str], sums: Sequence[str], steps: int) -> DataFrame:
    """Running sums at every step from a key's first one on."""
    over = Window.partitionBy(*keys).orderBy("step")
    run = deltas.select(*keys, "step", *[F.sum(c).over(over.rowsBetween(Window.unboundedPreceding, Window.currentRow)).alias(c) for c in sums], (F.coalesce(F.lead("step").over(over), F.lit(steps + 1)) - 1).alias("_last"))
    return run.withColumn("step", F.explode(F.sequence("step", "_last"))).drop("_last")


def top_groups(estimates: DataFrame, group: str, k: int) -> DataFrame:
    """The k groups of the largest estimates, and whether their intervals clear all others'."""
    order = Window.partitionBy("step").orderBy(F.col("estimate").desc(), F.col(group)) if "step" in estimates.columns else Window.partitionBy(F.lit(1)).orderBy(F.col("estimate").desc(), F.col(group))
    ranked = estimates.withColumn("_r", F.row_number().over(order))
    rest = Window.partitionBy("step") if "step" in estimates.columns else Window.partitionBy(F.lit(1))
    bar = F.max(F.when(F.col("_r") > k, F.col("ci_high"))).over(rest)
    return ranked.withColumn("separated", F.coalesce(F.col("ci_low") > bar, F.lit(True))).where(F.col("_r") <= k).drop("_r")
