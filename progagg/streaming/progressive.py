"""Answers while the data are still coming: the interactive loop, the stream, stop rules and reports."""

from __future__ import annotations

from collections.abc import Callable, Iterator, Sequence
from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from progagg.functions.stats import Confidence
from progagg.plans.join import TwoPhase, _meet, combine_strata, join_sides, key_sums, second_phase, stratum_sizes
from progagg.plans.single import _MOMENTS, block_partials, estimates, rank_blocks
from progagg.query import BlockLayout, JoinQuery, ProgressiveQuery, Schedule


@dataclass(frozen=True)
class StopRule:
    """Stop when every group's (or the whole report's mean) relative interval is below a bound, after ``min_steps`` looks.

    Looking often and stopping at the first narrow interval lowers the
    coverage of the last one; ``min_steps`` softens that.
    """

    rel_interval: float = 0.05
    min_steps: int = 2
    per_group: bool = True

    def met(self, step: int, widths: list[float | None]) -> bool:
        if step < self.min_steps or not widths or any(w is None for w in widths):
            return False
        return max(widths) < self.rel_interval if self.per_group else sum(widths) / len(widths) < self.rel_interval


def _totals(partials: DataFrame, q: ProgressiveQuery) -> DataFrame:
    cast = {c: F.col(c).cast("double") for c in ("rows", "t", "s2") if c in partials.columns}

    def term(form: str):
        out = None
        for c in form.split("*"):
            out = cast[c] if out is None else out * cast[c]
        return out

    return partials.groupBy(*q.group_by).agg(*[F.sum(term(f)).alias(k) for k, f in _MOMENTS[q.op].items()])


class Carried:
    """Sums per group carried over refreshes on the driver: one row per group, never per block or row."""

    def __init__(self, q: ProgressiveQuery, n_blocks: int, conf: Confidence = Confidence()):
        self.q, self.n_blocks, self.conf = q, n_blocks, conf
        self.names = list(_MOMENTS[q.op])
        self.sums: dict[tuple, list[float]] = {}
        self.n = self.step = 0

    def update(self, partials: DataFrame, new_blocks: int) -> DataFrame:
        """Add the totals of ``new_blocks`` further blocks, heard of even where they held no row; the new report."""
        for r in _totals(partials, self.q).collect():
            own = self.sums.setdefault(tuple(r[g] for g in self.q.group_by), [0.0] * len(self.names))
            for k, name in enumerate(self.names):
                own[k] += r[name]
        self.n += new_blocks
        self.step += 1
        return self.report()

    def report(self) -> DataFrame:
        fields = [f for f in self.q.source.schema.fields if f.name in self.q.group_by]
        kinds = {f.name: f.dataType.simpleString() for f in fields}
        schema = ", ".join([f"`{g}` {kinds.get(g, 'string')}" for g in self.q.group_by] + ["step int", "n_units long", "progress double"] + [f"{k} double" for k in self.names])
        rows = [(*g, self.step, self.n, self.n / max(self.n_blocks, 1), *s) for g, s in self.sums.items()]
        return estimates(self.q.source.sparkSession.createDataFrame(rows, schema), self.q, self.n_blocks, self.conf)


def interactive(q: ProgressiveQuery, layout: BlockLayout, schedule: Schedule = Schedule(), conf: Confidence = Confidence(), seed: str = "42", rule: StopRule | None = None) -> Iterator[DataFrame]:
    """Reports one after the other; the caller may stop at any. Each aggregates the newly drawn blocks only, and in a block store opens only them."""
    ranks = rank_blocks(q.source, layout, seed)
    state, before = Carried(q, ranks.n_blocks, conf), 0
    for upto in schedule.counts(ranks.n_blocks):
        own = replace(q, source=ranks.rows(q.source, layout, before + 1, upto))
        report = state.update(block_partials(own, layout), upto - before)
        before = upto
        yield report
        if rule and rule.met(state.step, [r["rel_interval"] for r in report.collect()]):
            return


class Versions:
    """Tables saved once for every micro-batch: a restarted query goes on from the last one, a repeated batch writes its own anew."""

    def __init__(self, spark: SparkSession, folder: str, keep: int = 3):
        self.spark, self.folder, self.keep = spark, folder.rstrip("/"), keep

    def _path(self, name: str, batch_id: int) -> str:
        return f"{self.folder}/{name}-{batch_id:012d}"

    def _files(self, path: str):
        own = self.spark._jvm.org.apache.hadoop.fs.Path(path)
        return own.getFileSystem(self.spark._jsparkSession.sessionState().newHadoopConf()), own

    def load(self, name: str, batch_id: int) -> DataFrame | None:
        """The table as batch ``batch_id`` left it; None if there was none."""
        path = self._path(name, batch_id)
        fs, own = self._files(f"{path}/_SUCCESS")
        return self.spark.read.parquet(path) if batch_id >= 0 and fs.exists(own) else None

    def save(self, name: str, batch_id: int, df: DataFrame) -> DataFrame:
        path = self._path(name, batch_id)
        df.write.mode("overwrite").parquet(path)
        if batch_id >= self.keep:
            fs, old = self._files(self._path(name, batch_id - self.keep))
            fs.delete(old, True)
        return self.spark.read.schema(df.schema).parquet(path)


def _added(old: DataFrame | None, new: DataFrame, keys: Sequence[str], sums: Sequence[str]) -> DataFrame:
    both = new if old is None else old.unionByName(new)
    return both.groupBy(*keys).agg(*[F.sum(c).alias(c) for c in sums])


@dataclass
class StreamEstimator:
    """Adds a stream of block rows (with ``block_rank``) to saved sums; every micro-batch is a refresh.

    A block counts once it is drawn, also if the predicate leaves none of its
    rows: the batch's ranks say how many blocks came. Sums and the number of
    blocks are saved for every batch id beside the checkpoint, so a restarted
    query goes on where it stopped and a repeated batch is not added twice. The
    sums stay tables: nothing of a size that grows reaches the driver, but the
    reports if ``keep_reports`` asks for them.
    """

    q: ProgressiveQuery
    n_blocks: int
    conf: Confidence = Confidence()
    rule: StopRule | None = None
    sink: Callable[[DataFrame, int], None] | None = None
    keep_reports: bool = True
    reports: list[list] = field(default_factory=list)

    def __post_init__(self) -> None:
        self.query: StreamingQuery | None = None
        self.versions: Versions | None = None
        self.n = self.step = 0

    def _seen(self, batch_id: int) -> tuple[int, int]:
        old = self.versions.load("progress", batch_id)
        return tuple(old.head()) if old is not None else (0, 0)

    def batch(self, rows: DataFrame, batch_id: int) -> None:
        spark, g, names = rows.sparkSession, list(self.q.group_by), list(_MOMENTS[self.q.op])
        rows = rows.persist()
        try:
            n, step = self._seen(batch_id - 1)
            new = rows.agg(F.countDistinct("block_rank")).head()[0]
            own = ProgressiveQuery(rows, self.q.op, self.q.expr, self.q.where, g)
            sums = _added(self.versions.load("sums", batch_id - 1), _totals(block_partials(own, BlockLayout("block_rank")), self.q), g, names)
            sums = self.versions.save("sums", batch_id, sums if g else sums.where(" or ".join(f"{c} is not null" for c in names)))
            self.n, self.step = n + new, step + (new > 0)
            self.versions.save("progress", batch_id, spark.createDataFrame([(self.n, self.step)], "n long, step int"))
        finally:
            rows.unpersist()
        if not new:
            return
        at = [F.lit(self.step).cast("int").alias("step"), F.lit(self.n).cast("long").alias("n_units"), F.lit(self.n / max(self.n_blocks, 1)).alias("progress")]
        report = estimates(sums.select(*g, *at, *names), self.q, self.n_blocks, self.conf)
        _refreshed(self, report, batch_id)

    def start(self, stream: DataFrame, checkpoint: str, **trigger) -> StreamingQuery:
        self.versions = Versions(stream.sparkSession, f"{checkpoint.rstrip('/')}-sums")
        self.query = stream.writeStream.foreachBatch(self.batch).option("checkpointLocation", checkpoint).trigger(**(trigger or {"processingTime": "0 seconds"})).start()
        return self.query


def _refreshed(own, report: DataFrame, batch_id: int) -> None:
    """Hand a report to the sink, keep it if asked, stop the query if the rule is met."""
    if own.sink:
        own.sink(report, batch_id)
    if own.keep_reports:
        own.reports.append(report.collect())
    if own.query and own.rule:
        widths = report.agg(F.max("rel_interval"), F.avg("rel_interval"), F.count(F.when(F.col("rel_interval").isNull(), 1)), F.count(F.lit(1))).head()
        width = None if widths[2] or not widths[3] else widths[0 if own.rule.per_group else 1]
        if own.rule.met(own.step, [width]):
            own.query.stop()


def ripple_update(state: tuple[DataFrame, DataFrame], new: tuple[DataFrame, DataFrame]) -> tuple[DataFrame, DataFrame]:
    """Key sums (h, k, groups, c, x1, x2) of both sides after new rows came: old and new sums add up.

    New-with-old, old-with-new and new-with-new pairs are all in the product of
    the added sums, so nothing is joined twice.
    """
    out = []
    for old, fresh in zip(state, new):
        keys = [c for c in old.columns if c not in ("c", "x1", "x2")]
        out.append(_added(old, fresh, keys, ("c", "x1", "x2")))
    return out[0], out[1]


@dataclass
class StreamJoinEstimator:
    """A two-phase join estimate while the blocks of both sides arrive (with ``block_rank``), with a report for each micro-batch.

    Each batch draws its second phase, sums its rows by key, and adds them to
    the saved key sums of both sides (``ripple_update``): the refresh joins sums
    of keys, not rows. Blocks whose rows all fail the predicate count as well.
    State is saved for every batch id, as in StreamEstimator.
    """

    q: JoinQuery
    n_blocks: tuple[int, int]
    opts: TwoPhase = TwoPhase()
    conf: Confidence = Confidence()
    rule: StopRule | None = None
    sink: Callable[[DataFrame, int], None] | None = None
    keep_reports: bool = True
    reports: list[list] = field(default_factory=list)

    def __post_init__(self) -> None:
        if self.opts.weight != "product" or self.opts.kind == "range" or self.opts.draw in ("stratum_srs", "replacement") or self.opts.first_phase_variance or self.q.pair:
            raise ValueError("a stream takes hash strata, product weights, draws within blocks and values that factorise")
        self.query: StreamingQuery | None = None
        self.versions: Versions | None = None
        self.n, self.step = (0, 0), 0

    def _tagged(self) -> DataFrame:
        """Rows of both sides in one stream, those that fail a predicate marked, not dropped."""
        q = self.q
        kept = [df.withColumn("_kept", F.coalesce(F.expr(w), F.lit(False)) if w else F.lit(True)) for df, w in ((q.left, q.left_where), (q.right, q.right_where))]
        lay = BlockLayout("block_rank")
        plain = replace(q, left=kept[0], right=kept[1], left_where=None, right_where=None, left_blocks=lay, right_blocks=lay)
        sides = join_sides(plain, self.opts, ["_kept"])
        return sides[0].withColumn("side", F.lit("r")).unionByName(sides[1].withColumn("side", F.lit("s")), allowMissingColumns=True)

    def batch(self, rows: DataFrame, batch_id: int) -> None:
        spark = rows.sparkSession
        rows = rows.persist()
        try:
            old = self.versions.load("progress", batch_id - 1)
            n_r, n_s, step = tuple(old.head()) if old is not None else (0, 0, 0)
            new = {r["side"]: r["n"] for r in rows.groupBy("side").agg(F.countDistinct("block_id").alias("n")).collect()}
            sums, sizes = [], []
            for side, name in (("r", "left"), ("s", "right")):
                g = list(self.q.group_by) if self.q.group_side == name else []
                one = rows.where(f"side = '{side}' and _kept").select("block_id", "h", "k", "x", "rid", *g)
                two = second_phase(one, self.opts, side)
                fresh = key_sums(two, g)
                before = self.versions.load(f"keys-{side}", batch_id - 1)
                sums.append((fresh if before is None else before, fresh.limit(0) if before is None else fresh))
                sizes.append(_added(self.versions.load(f"sizes-{side}", batch_id - 1), stratum_sizes(one, two, side), ["h"], [f"n1{side}", f"n2{side}"]))
            added = ripple_update(*zip(*sums))
            added = [self.versions.save(f"keys-{x}", batch_id, df) for x, df in zip("rs", added)]
            sizes = [self.versions.save(f"sizes-{x}", batch_id, df) for x, df in zip("rs", sizes)]
            self.n, self.step = (n_r + new.get("r", 0), n_s + new.get("s", 0)), step + bool(new)
            self.versions.save("progress", batch_id, spark.createDataFrame([(*self.n, self.step)], "n_r long, n_s long, step int"))
        finally:
            rows.unpersist()
        if not new or not all(self.n):
            return
        big_r, big_s = self.n_blocks
        stats = _meet(added[0], added[1], self.q, []).join(F.broadcast(sizes[0].join(sizes[1], "h")), "h")  # m + 1 rows
        stats = stats.withColumn("fr", F.lit(self.n[0] / big_r)).withColumn("fs", F.lit(self.n[1] / big_s))
        report = combine_strata(stats, self.q, self.opts, self.conf, [], F.lit(self.n == (big_r, big_s)))
        _refreshed(self, report.withColumn("step", F.lit(self.step)).withColumn("progress", F.lit(max(self.n[0] / big_r, self.n[1] / big_s))), batch_id)

    def start(self, checkpoint: str, **trigger) -> StreamingQuery:
        """Run over the streams ``q.left`` and ``q.right``."""
        self.versions = Versions(self.q.left.sparkSession, f"{checkpoint.rstrip('/')}-sums")
        self.query = self._tagged().writeStream.foreachBatch(self.batch).option("checkpointLocation", checkpoint).trigger(**(trigger or {"processingTime": "0 seconds"})).start()
        return self.query


def carried_sums(stream: DataFrame, group: str, value: str) -> DataFrame:
    """Per group and refresh, held in the state store: rows, sum of block totals, sum of their squares, last block rank.

    A stateful operator for streams that bring whole blocks (``block_rank``)
    with each trigger, in update mode. The store survives restarts and counts
    each batch once. Blocks without a row of a group add nothing to its sums.
    """
    import pandas as pd
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    kind = dict(stream.dtypes)[group]

    def add(key: tuple, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        totals: dict[int, float] = {}
        rows, s1, q11, last = state.get if state.exists else (0, 0.0, 0.0, 0)
        for p in parts:
            p = p.dropna(subset=["_v"])
            rows += len(p)
            for rank, t in p.groupby("block_rank")["_v"].sum().items():
                totals[int(rank)] = totals.get(int(rank), 0.0) + float(t)
        s1, q11, last = s1 + sum(totals.values()), q11 + sum(t * t for t in totals.values()), max([last, *totals])
        state.update((rows, s1, q11, last))
        yield pd.DataFrame({group: [key[0]], "rows": [rows], "s1": [s1], "q11": [q11], "last_rank": [last]})

    own = stream.select(group, "block_rank", F.expr(value).cast("double").alias("_v"))
    fields = "rows long, s1 double, q11 double, last_rank long"
    return own.groupBy(group).applyInPandasWithState(add, f"`{group}` {kind}, {fields}", fields, "update", GroupStateTimeout.NoTimeout)
