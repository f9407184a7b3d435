"""Single-table progressive aggregation: one number per block and group, blocks in random order, CLT intervals."""

from __future__ import annotations

import hashlib
from collections.abc import Sequence
from dataclasses import dataclass, replace

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from progagg.functions.hashing import keyed_digest
from progagg.functions.ranking import BROADCAST_ROWS, ordered_rank, small_side
from progagg.functions.stats import Confidence, ci_bounds, relative_interval
from progagg.query import BlockLayout, ProgressiveQuery, Schedule


def block_partials(q: ProgressiveQuery, layout: BlockLayout) -> DataFrame:
    """Per block and group: rows, sum, sum of squares of the value, and the sum of the group's squared total."""
    g = list(q.group_by)
    own = q.rows().select(layout.block.alias("block_id"), *g, q.value().alias("_v"))
    aggs = [F.count("_v").alias("rows"), F.sum("_v").alias("t")]
    if q.op in ("variance", "stddev"):
        aggs.append(F.sum(F.col("_v") * F.col("_v")).alias("s2"))
    return own.groupBy("block_id", *g).agg(*aggs).where("t is not null")


def block_manifest(source: DataFrame, layout: BlockLayout) -> DataFrame:
    """block_id and n_rows of every block, whatever its rows hold; from the layout's own list if it has one."""
    if layout.manifest is not None:
        return layout.manifest.select("block_id", "n_rows")
    return source.groupBy(layout.block.alias("block_id")).agg(F.count(F.lit(1)).alias("n_rows"))


#: Hexadecimal digits of a digest, and consecutive blocks, that make a bucket of the order of blocks.
DIGITS, RUN = 3, 1 << 16


def permute_blocks(manifest: DataFrame, seed: str | int | Column = 42, order: str = "random", of: Sequence[str] = ()) -> DataFrame:
    """Rank of every block: random by a keyed hash, or 'sequential' in storage order; for each value of ``of``, if given.

    Blocks are numbered in buckets of the digest's first digits, so no task
    holds all blocks.
    """
    if order == "random":
        digest = keyed_digest(seed, "block_id")
        return ordered_rank(manifest.withColumn("_digest", digest), [F.substring("_digest", 1, DIGITS)], [F.col("_digest"), F.col("block_id")], "rank", of).drop("_digest")
    return ordered_rank(manifest, [F.floor(F.col("block_id") / RUN)], [F.col("block_id")], "rank", of)


#: Blocks up to which a drawing is listed in the scan's filter; more are met by a join.
LISTED = 20_000


@dataclass(frozen=True)
class BlockRanks:
    """block_id, n_rows and rank of all blocks; ``held`` on the driver too if they are few enough to broadcast."""

    frame: DataFrame
    n_blocks: int
    held: pa.Table | None = None

    def between(self, low: int, high: int) -> DataFrame:
        return self.frame.where(F.col("rank").between(low, high))

    def rows(self, source: DataFrame, layout: BlockLayout, low: int, high: int) -> DataFrame:
        """Rows of the blocks ranked ``low`` to ``high`` only; where the block id is a partition column, only these blocks are opened."""
        if low <= 1 and high >= self.n_blocks:
            return source
        if self.held is not None and high - low < LISTED:
            ids = [b for b, r in zip(self.held["block_id"].to_pylist(), self.held["rank"].to_pylist()) if low <= r <= high]
            return source.where(layout.block.isin(ids)) if ids else source.where("false")
        own = small_side(self.between(low, high).select(F.col("block_id").alias("_drawn")), high - low + 1)
        return source.join(own, layout.block == own["_drawn"], "left_semi")


def rank_blocks(source: DataFrame, layout: BlockLayout, seed: str | int = 42, order: str = "random") -> BlockRanks:
    """The blocks of a table in the order they are drawn; blocks are counted once."""
    manifest = block_manifest(source, layout)
    held = manifest.limit(BROADCAST_ROWS + 1).toArrow()
    if held.num_rows > BROADCAST_ROWS:
        frame = permute_blocks(manifest, seed, order).select("block_id", "n_rows", "rank")
        return BlockRanks(frame, frame.count())
    held = _ranked_here(held, seed, order)
    return BlockRanks(source.sparkSession.createDataFrame(held, "block_id bigint, n_rows bigint, rank bigint"), held.num_rows, held)


def _ranked_here(manifest: pa.Table, seed: str | int, order: str) -> pa.Table:
    """The ranks of permute_blocks for a list of blocks that is small enough to broadcast, without a job."""

    def place(b: int | None) -> tuple:
        digest = hashlib.md5(f"{seed}:{b}".encode()).hexdigest() if order == "random" and b is not None else ""
        return b is not None, digest, b or 0  # a null id comes first

    ids = manifest["block_id"].to_pylist()
    ranks = [0] * len(ids)
    for rank, k in enumerate(sorted(range(len(ids)), key=lambda k: place(ids[k])), 1):
        ranks[k] = rank
    return pa.table({"block_id": pa.array(ids, pa.int64()), "n_rows": manifest["n_rows"].cast(pa.int64()), "rank": pa.array(ranks, pa.int64())})


def schedule_table(spark: SparkSession, n_blocks: int, schedule: Schedule) -> DataFrame:
    """step, n_units and progress; as many rows as reports."""
    rows = [(k + 1, n, n / n_blocks) for k, n in enumerate(schedule.counts(n_blocks))]
    return spark.createDataFrame(rows, "step int, n_units long, progress double")


def _step_of_rank(n_blocks: int, schedule: Schedule):
    """First step whose block count reaches a rank, as a column of ``rank``."""
    counts = schedule.counts(n_blocks)
    return F.lit(1) + sum((F.when(F.col("rank") > c, 1).otherwise(0) for c in counts[:-1]), F.lit(0))


_MOMENTS = {
    "sum": {"s1": "t", "q11": "t*t"},
    "count": {"s1": "t", "q11": "t*t"},
    "avg": {"s0": "rows", "s1": "t", "q00": "rows*rows", "q01": "rows*t", "q11": "t*t"},
}
_MOMENTS["variance"] = _MOMENTS["stddev"] = _MOMENTS["avg"] | {"s2": "s2", "q02": "rows*s2", "q12": "t*s2", "q22": "s2*s2"}


def _exact_type(partials: DataFrame) -> str:
    """Whole numbers are summed exactly; others as doubles."""
    return "decimal(38,0)" if dict(partials.dtypes)["t"] in ("tinyint", "smallint", "int", "bigint") else "double"


def step_moments(partials: DataFrame, ranks: DataFrame, q: ProgressiveQuery, n_blocks: int, schedule: Schedule) -> DataFrame:
    """Sums of block values and their products per group and step; ranks are block rows, broadcast below a bound."""
    kind = _exact_type(partials)
    by = ["block_id", *[c for c in ranks.columns if c in q.group_by]]
    placed = partials.join(small_side(ranks.select(*by, "rank"), n_blocks if len(by) == 1 else None), by).withColumn("step", _step_of_rank(n_blocks, schedule))
    cast = {c: f"cast({c} as {kind})" for c in ("rows", "t", "s2")}

    def term(form: str):
        return F.expr("*".join(cast[c] for c in form.split("*")))

    return placed.groupBy(*q.group_by, "step").agg(*[F.sum(term(f)).cast(kind).alias(k) for k, f in _MOMENTS[q.op].items()])


def running_moments(steps: DataFrame, spine: DataFrame, q: ProgressiveQuery) -> DataFrame:
    """Carried sums at every step and group, on a spine of groups x steps, both small."""
    g = list(q.group_by)
    names = list(_MOMENTS[q.op])
    groups = steps.select(*g).distinct() if g else None
    grid = groups.crossJoin(F.broadcast(spine)) if g else spine
    same = [F.col(f"a.{c}").eqNullSafe(F.col(f"b.{c}")) for c in [*g, "step"]]
    cond = same[0]
    for c in same[1:]:
        cond = cond & c
    full = grid.alias("a").join(steps.alias("b"), cond, "left").select(*[F.col(f"a.{c}") for c in [*g, "step", "n_units", "progress"]], *[F.col(f"b.{c}") for c in names])
    upto = (Window.partitionBy(*g) if g else Window.partitionBy(F.lit(0))).orderBy("step").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return full.select(*g, "step", "n_units", "progress", *[F.coalesce(F.sum(c).over(upto), F.lit(0)).alias(c) for c in names])


def estimates(sums: DataFrame, q: ProgressiveQuery, n_blocks: int, conf: Confidence) -> DataFrame:
    """Estimate and interval of each row of carried sums.

    SUM and COUNT expand the mean block total; AVG, VARIANCE and STDDEV are
    smooth functions of block totals with the delta method. Blocks without a
    row of the group are zeros: n is the number of sampled blocks, not of
    blocks that held the group.
    """
    n = F.col("n_units").cast("double")
    c = {k: F.col(k).cast("double") for k in _MOMENTS[q.op]}
    spread = n - conf.ddof
    if q.op in ("sum", "count"):
        whole = F.col("n_units").cast("decimal(20,0)")
        exact = F.col("q11") * whole - F.col("s1") * F.col("s1")
        estimate = F.lit(float(n_blocks)) * c["s1"] / n
        var = F.lit(float(n_blocks) ** 2) * F.greatest(exact.cast("double"), F.lit(0.0)) / n / spread
    elif q.op == "avg":
        estimate = c["s1"] / F.nullif(c["s0"], F.lit(0.0))
        square = c["q11"] - 2 * estimate * c["q01"] + estimate * estimate * c["q00"]
        var = F.greatest(square, F.lit(0.0)) / spread / F.pow(c["s0"] / n, F.lit(2.0))
    else:
        m1, m2 = c["s1"] / F.nullif(c["s0"], F.lit(0.0)), c["s2"] / F.nullif(c["s0"], F.lit(0.0))
        v = F.greatest(m2 - m1 * m1, F.lit(0.0))
        a = 2 * m1 * m1 - m2
        square = c["q22"] + 4 * m1 * m1 * c["q11"] + a * a * c["q00"] - 4 * m1 * c["q12"] + 2 * a * c["q02"] - 4 * m1 * a * c["q01"]
        estimate, var = v, F.greatest(square, F.lit(0.0)) / spread / F.pow(c["s0"] / n, F.lit(2.0))
        if q.op == "stddev":
            estimate, var = F.sqrt(v), var / F.nullif(4 * v, F.lit(0.0))
    if conf.fpc:
        var = var * (1 - n / F.lit(float(n_blocks)))
    least = max(conf.min_units, 1 + conf.ddof)
    closed = F.lit(n_blocks) <= F.col("n_units")
    half = F.when(closed & F.lit(conf.fpc), F.lit(0.0)).when(F.col("n_units") < least, F.lit(None)).otherwise(conf.multiplier(F.col("n_units")) * F.sqrt(var / n))
    out = sums.withColumn("_e", estimate).withColumn("_h", half)
    low, high = ci_bounds(F.col("_e"), F.col("_h"))
    return out.select(
        "step", "progress", *q.group_by, "n_units", F.col("_e").alias("estimate"), F.col("_h").alias("half_width"), low.alias("ci_low"), high.alias("ci_high"),
        relative_interval(F.col("_e"), F.col("_h")).alias("rel_interval"), closed.alias("final"),
    )


def progressive_aggregate(q: ProgressiveQuery, layout: BlockLayout, schedule: Schedule = Schedule(), conf: Confidence = Confidence(), seed: str | int = 42, order: str = "random") -> DataFrame:
    """The whole convergence curve in one pass: an estimate per group at every step of the schedule."""
    ranks = rank_blocks(q.source, layout, seed, order)
    n_blocks = ranks.n_blocks
    spark = q.source.sparkSession
    spine = schedule_table(spark, n_blocks, schedule)
    steps = step_moments(block_partials(q, layout), ranks.frame, q, n_blocks, schedule)
    return estimates(running_moments(steps, spine, q), q, max(n_blocks, 1), conf)


def seeded_curves(q: ProgressiveQuery, layout: BlockLayout, seeds: Sequence[int | str], schedule: Schedule = Schedule(), conf: Confidence = Confidence()) -> DataFrame:
    """Convergence curves of many drawings in one pass, with their ``seed``: block totals are made once and ranked anew for each seed."""
    spark = q.source.sparkSession
    every = F.broadcast(spark.createDataFrame([(str(x),) for x in seeds], "seed string"))
    manifest = block_manifest(q.source, layout)
    n_blocks = manifest.count()
    ranks = permute_blocks(manifest.crossJoin(every), F.col("seed"), of=["seed"])
    own = replace(q, group_by=[*q.group_by, "seed"])
    spine = schedule_table(spark, n_blocks, schedule)
    steps = step_moments(block_partials(q, layout).crossJoin(every), ranks, own, n_blocks, schedule)
    return estimates(running_moments(steps, spine, own), own, max(n_blocks, 1), conf)


def estimate_at(q: ProgressiveQuery, layout: BlockLayout, n_units: int, conf: Confidence = Confidence(), seed: str | int = 42, order: str = "random") -> DataFrame:
    """The answer after ``n_units`` blocks; only they are aggregated, and in a block store only they are opened."""
    ranks = rank_blocks(q.source, layout, seed, order)
    n_blocks = ranks.n_blocks
    n_units = min(n_units, n_blocks)
    one = Schedule("absolute", max(n_blocks, 1))
    own = replace(q, source=ranks.rows(q.source, layout, 1, n_units))
    steps = step_moments(block_partials(own, layout), ranks.between(1, n_units), q, n_blocks, one)
    spine = q.source.sparkSession.createDataFrame([(1, n_units, n_units / max(n_blocks, 1))], "step int, n_units long, progress double")
    return estimates(running_moments(steps, spine, q), q, max(n_blocks, 1), conf)


def ratio_estimate_at(q: ProgressiveQuery, layout: BlockLayout, n_units: int, conf: Confidence = Confidence(), seed: str | int = 42) -> DataFrame:
    """SUM by the ratio estimator: known rows of every block carry what unequal blocks add to the variance."""
    ranks = rank_blocks(q.source, layout, seed)
    n_blocks, n_rows = ranks.n_blocks, ranks.frame.agg(F.coalesce(F.sum("n_rows"), F.lit(0))).head()[0]
    n_units = min(n_units, n_blocks)
    picked = ranks.between(1, n_units)
    size, size2 = picked.agg(F.coalesce(F.sum("n_rows"), F.lit(0)).cast("double"), F.coalesce(F.sum(F.col("n_rows") * F.col("n_rows")), F.lit(0)).cast("double")).head()
    own = replace(q, source=ranks.rows(q.source, layout, 1, n_units))
    met = block_partials(own, layout).join(small_side(picked, n_units), "block_id")
    t, b = F.col("t").cast("double"), F.col("n_rows").cast("double")
    sums = met.groupBy(*q.group_by).agg(F.sum(t).alias("s1"), F.sum(t * t).alias("q11"), F.sum(t * b).alias("q01"))
    rate = F.col("s1") / F.lit(size)
    square = F.greatest(F.col("q11") - 2 * rate * F.col("q01") + rate * rate * F.lit(size2), F.lit(0.0))
    shrink = 1 - n_units / n_blocks if conf.fpc else 1.0
    half = F.lit(conf.z * n_blocks * (shrink / n_units / max(n_units - conf.ddof, 1)) ** 0.5) * F.sqrt(square)
    return sums.select(*q.group_by, (F.lit(float(n_rows)) * rate).alias("estimate"), half.alias("half_width"))
