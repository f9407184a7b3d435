"""Registered queries of the engine: methods, variants, baselines, measures and experiments, each with its DuckDB SQL."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Sequence
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from progagg import oracles as sql
from progagg.functions.hashing import keyed_digest
from progagg.functions.ranking import ordered_rank
from progagg.functions.stats import Confidence, merged_columns
from progagg.operators.registry import Registry
from progagg.plans import baselines, join, metrics, single, theory
from progagg.query import BlockLayout, JoinQuery, ProgressiveQuery, Schedule
from progagg.session import scratch_folder
from progagg.sources.blocks import BlockStore
from progagg.sources.catalog import page_size, table, visit_log

R = Registry()
DAY = "timestamp_ntz'1999-01-01 00:00:00'"

#: Logical blocks of the given tables.
EVENTS = BlockLayout("event_id", 100)
ORDERS = BlockLayout("o_orderkey", 150)
DOCS = BlockLayout("doc_id", 20)
LINES = BlockLayout("l_orderkey", 150)
PAGES = BlockLayout("page", 5)


def _visits(spark: SparkSession, d: str) -> DataFrame:
    return visit_log(table(spark, d, "events"))


def _views(spark: SparkSession, d: str, **k) -> ProgressiveQuery:
    return ProgressiveQuery(_visits(spark, d), "sum", "views", group_by=["lang10"], **k)


def _short(curve: DataFrame, groups: Sequence[str], digits: int = 4, step: bool = True) -> DataFrame:
    return curve.select(*(["step"] if step else []), *groups, "n_units", F.round("estimate", digits).alias("estimate"), F.round("half_width", digits).alias("half_width"))


def _at(n: int, conf: Confidence = Confidence(), seed: str = "42"):
    return lambda spark, d: _short(single.estimate_at(_views(spark, d), EVENTS, n, conf, seed), ["lang10"], step=False)


_V = (sql.VISITS, "event_id / 100", "lang10", "views", "lang10")

# ---- single table ----------------------------------------------------------------------------


@R.add(f"with {sql.blocks_cte(*_V[:4])} select b as block_id, g as lang10, rows, cast(t as bigint) as t from part")
def s03_block_partials(spark, d):
    return single.block_partials(_views(spark, d), EVENTS).select("block_id", "lang10", "rows", "t")


@R.add(f"with {sql.blocks_cte(*_V[:4])} select b as block_id, n_rows, cast(r as int) as rank from rk")
def s04_block_order(spark, d):
    return single.permute_blocks(single.block_manifest(_visits(spark, d), EVENTS))


R.put("s05_block_estimate", _at(25), sql.at_sql(*_V, 25))
R.put("s06a_printed_quantile", _at(25, Confidence(quantile="as_printed")), sql.at_sql(*_V, 25, z=1.6448536269514715))
R.put("s06b_no_fpc", _at(25, Confidence(fpc=False)), sql.at_sql(*_V, 25, fpc=False))
R.put("s06c_ddof0", _at(25, Confidence(ddof=0)), sql.at_sql(*_V, 25, ddof=0))
R.put("s06d_student_t", _at(12, Confidence(student_t=True)), sql.at_sql(*_V, 12, z=Confidence(student_t=True).z + sum(t / 11**k for k, t in enumerate(((sql.Z**3 + sql.Z) / 4, (5 * sql.Z**5 + 16 * sql.Z**3 + 3 * sql.Z) / 96, (3 * sql.Z**7 + 19 * sql.Z**5 + 17 * sql.Z**3 - 15 * sql.Z) / 384), 1))))


@R.add(f"""with {sql.blocks_cte(*_V[:4])}, grid as (select b, g from man cross join (select distinct g from part) gg),
full_ as (select grid.g, coalesce(cast(t as double), 0) as t from grid left join part on part.b = grid.b and part.g is not distinct from grid.g)
select g as lang10, cast(count(*) as bigint) as n, round(avg(t), 6) as mean, round(var_samp(t), 2) as variance from full_ group by g""")
def s07_merged_moments(spark, d):
    """Moments of two halves of the blocks merged, blocks without the group folded in as zeros."""
    p = single.block_partials(_views(spark, d), EVENTS)
    n_blocks = single.block_manifest(_visits(spark, d), EVENTS).count()
    half = p.groupBy("lang10", (F.col("block_id") % 2).alias("half")).agg(F.count("t").alias("n"), F.avg("t").alias("mean"), (F.var_pop("t") * F.count("t")).alias("m2"))
    wide = half.groupBy("lang10").pivot("half", [0, 1]).agg(F.first("n").alias("n"), F.first("mean").alias("mean"), F.first("m2").alias("m2")).fillna(0)
    n, mean, m2 = merged_columns(*[F.col(f"{h}_{c}") for h in (0, 1) for c in ("n", "mean", "m2")])
    n, mean, m2 = merged_columns(n, mean, m2, F.lit(n_blocks) - n, F.lit(0.0), F.lit(0.0))
    return wide.select("lang10", n.alias("n"), F.round(mean, 6).alias("mean"), F.round(m2 / (n - 1), 2).alias("variance"))


@R.add(f"with {sql.blocks_cte(*_V[:4])}, {sql.steps_cte()} select cast(step as int) as step, cast(n as bigint) as n_units, n / cast(big as double) as progress from steps cross join nb")
def s08_schedule(spark, d):
    return single.schedule_table(spark, single.block_manifest(_visits(spark, d), EVENTS).count(), Schedule())


@R.add(sql.curve_sql(*_V))
def s09_curve(spark, d):
    return _short(single.progressive_aggregate(_views(spark, d), EVENTS), ["lang10"])


@R.add(sql.curve_sql(*_V[:3], "1", "lang10"))
def s10_count(spark, d):
    return _short(single.progressive_aggregate(ProgressiveQuery(_visits(spark, d), "count", group_by=["lang10"]), EVENTS), ["lang10"])


def _smooth(op: str, digits=(2, 1)):
    def run(spark, d):
        out = single.estimate_at(ProgressiveQuery(_visits(spark, d), op, "views", group_by=["lang10"]), EVENTS, 40)
        return out.select("lang10", "n_units", F.round("estimate", digits[0]).alias("estimate"), F.round("half_width", digits[1]).alias("half_width"))

    return run


R.put("s11_avg", _smooth("avg"), sql.smooth_sql(*_V, 40, "avg"))
R.put("s12_variance", _smooth("variance"), sql.smooth_sql(*_V, 40, "variance"))
R.put("s12_stddev", _smooth("stddev"), sql.smooth_sql(*_V, 40, "stddev"))


@R.add(sql.at_sql(sql.VISITS, "event_id / 100", "page", "views", "page", 10))
def s13_small_support(spark, d):
    out = single.estimate_at(ProgressiveQuery(_visits(spark, d), "sum", "views", group_by=["page"]), EVENTS, 10)
    return _short(out, ["page"], step=False)


@R.add(f"select lang10, cast(sum(views) as double) as estimate, 0.0 as half_width, true as final from {sql.VISITS} group by lang10")
def s14_final_step(spark, d):
    curve = single.progressive_aggregate(_views(spark, d), EVENTS)
    return curve.where("final").select("lang10", "estimate", F.round("half_width", 4).alias("half_width"), "final")


@R.add(f"""with {sql.blocks_cte("lineitem", "l_orderkey / 150", "l_returnflag", "cast(l_quantity as bigint)")}, p as (select * from rk where r <= 25),
k as (select cast(sum(n_rows) as double) as size, cast(sum(n_rows * n_rows) as double) as size2 from p), a as (select cast(sum(n_rows) as double) as total from man),
x as (select g, cast(sum(t) as double) as s1, cast(sum(t * t) as double) as q11, cast(sum(t * n_rows) as double) as q01 from part join p using (b) group by g)
select g as l_returnflag, round(total * s1 / size, 4) as estimate,
 round({sql.Z} * big * sqrt((1 - 25.0 / big) / 25 / 24 * (q11 - 2 * (s1 / size) * q01 + (s1 / size) * (s1 / size) * size2)), 3) as half_width from x, k, a, nb""")
def s17_ratio_estimator(spark, d):
    q = ProgressiveQuery(table(spark, d, "lineitem"), "sum", "cast(l_quantity as bigint)", group_by=["l_returnflag"])
    out = single.ratio_estimate_at(q, LINES, 25)
    return out.select("l_returnflag", F.round("estimate", 4).alias("estimate"), F.round("half_width", 3).alias("half_width"))


def _plain(name: str, layout: BlockLayout, op: str, expr: str | None, groups: list[str], where: str | None = None, every: int = 2, digits: int = 4):
    def run(spark, d):
        q = ProgressiveQuery(table(spark, d, name), op, expr, where, groups)
        return _short(single.progressive_aggregate(q, layout, Schedule(every=every)), groups, digits)

    return run


R.put("w1_events_by_type", _plain("events", EVENTS, "sum", "cast(round(value * 100) as bigint)", ["event_type"]), sql.curve_sql("events", "event_id / 100", "event_type", "cast(round(value * 100) as bigint)", "event_type"))
R.put("w1_lineitem_by_flag", _plain("lineitem", LINES, "sum", "cast(l_quantity as bigint)", ["l_returnflag"]), sql.curve_sql("lineitem", "l_orderkey / 150", "l_returnflag", "cast(l_quantity as bigint)", "l_returnflag"))
R.put("w1_documents_by_lang", _plain("documents", DOCS, "sum", "n_chars", ["lang"]), sql.curve_sql("documents", "doc_id / 20", "lang", "n_chars", "lang"))
R.put("w1c_lines_by_status", _plain("lineitem", LINES, "count", None, ["l_linestatus"]), sql.curve_sql("lineitem", "l_orderkey / 150", "l_linestatus", "1", "l_linestatus"))
R.put("w1c_turns_by_role", _plain("conversations", BlockLayout("conv_id", 5), "count", None, ["role"]), sql.curve_sql("conversations", "conv_id / 5", "role", "1", "role"))
R.put(
    "w1p_predicate_expression",
    _plain("lineitem", LINES, "sum", "cast(round(l_extendedprice * (1 - l_discount) * 100) as bigint)", ["l_returnflag"], f"l_shipdate < {DAY}", digits=3),
    sql.curve_sql("lineitem", "l_orderkey / 150", "l_returnflag", "cast(round(l_extendedprice * (1 - l_discount) * 100) as bigint)", "l_returnflag", "l_shipdate < timestamp '1999-01-01'", digits=3),
)


@R.add(f"""with {sql.blocks_cte("lineitem", "l_orderkey / 150", "l_returnflag || l_linestatus", "cast(l_quantity as bigint)")},
c as (select g, big, sum(t) as s1, sum(t * t) as q from part join rk using (b) cross join nb where r <= 50 group by all)
select substr(g, 1, 1) as l_returnflag, substr(g, 2, 1) as l_linestatus, cast(50 as bigint) as n_units, round(big * cast(s1 as double) / 50, 4) as estimate, round({sql.half_width("50", "big", "s1", "q")}, 4) as half_width from c""")
def w1_two_column_group(spark, d):
    q = ProgressiveQuery(table(spark, d, "lineitem"), "sum", "cast(l_quantity as bigint)", group_by=["l_returnflag", "l_linestatus"])
    return _short(single.estimate_at(q, LINES, 50), ["l_returnflag", "l_linestatus"], step=False)


# ---- baselines and measures of the single table ----------------------------------------------


@R.add(f"select lang10, cast(sum(views) as double) as exact from {sql.VISITS} group by lang10")
def b1_exact(spark, d):
    return baselines.exact(_views(spark, d))


def layout_order(visits: DataFrame, layout: str) -> DataFrame:
    """Rows renumbered 0, 1, ... in the order of a layout, bucket by bucket: no task holds all rows."""
    run, digest, event = F.floor(F.col("event_id") / 65536), keyed_digest("layout", "event_id"), F.col("event_id")
    buckets, order = {
        "natural": ([run], [event]), "random": ([F.substring(digest, 1, 3)], [digest, event]),
        "clustered": ([F.date_trunc("hour", "ts")], [F.col("lang10"), event]), "ordered": ([F.col("lang10"), run], [event]),
    }[layout]
    return ordered_rank(visits, buckets, order, "pos").withColumn("pos", F.col("pos") - 1)


def layout_sql(layout: str) -> str:
    order = {"natural": "event_id", "random": "md5('layout:' || cast(event_id as varchar)), event_id", "clustered": "date_trunc('hour', ts), lang10, event_id", "ordered": "lang10, event_id"}[layout]
    return f"(select *, row_number() over (order by {order}) - 1 as pos from {sql.VISITS})"


def _layout_curve(layout: str, order: str, rows: int = 100, conf: Confidence = Confidence()):
    def run(spark, d):
        q = ProgressiveQuery(layout_order(_visits(spark, d), layout), "sum", "views", group_by=["lang10"])
        return _short(single.progressive_aggregate(q, BlockLayout("pos", rows), order=order, conf=conf), ["lang10"])

    return run


for _l in ("natural", "random", "clustered", "ordered"):
    R.put(f"w6_layout_{_l}", _layout_curve(_l, "random"), sql.curve_sql(layout_sql(_l), "pos / 100", "lang10", "views", "lang10"))
for _l in ("clustered", "ordered"):
    R.put(f"b3_sequential_{_l}", _layout_curve(_l, "sequential"), sql.curve_sql(layout_sql(_l), "pos / 100", "lang10", "views", "lang10", order="sequential"))
for _b in (50, 100, 200, 400):
    R.put(
        f"w7_block_rows_{_b}",
        lambda spark, d, b=_b: _short(single.progressive_aggregate(_views(spark, d), BlockLayout("event_id", b)), ["lang10"]),
        sql.curve_sql(sql.VISITS, f"event_id / {_b}", "lang10", "views", "lang10"),
    )


@R.add(f"""with s as (select * from {sql.VISITS} order by md5('42:' || cast(event_id as varchar)), event_id limit 1000), n as (select cast(count(*) as double) as big from {sql.VISITS})
select lang10, cast(1000 as bigint) as n_units, round(sum(views) * big / 1000, 4) as estimate,
round({sql.Z} * big * sqrt((sum(cast(views as double) * views) - pow(sum(views), 2) / 1000) / 999 * (1 - 1000 / big) / 1000), 3) as half_width from s, n group by lang10, big""")
def b4_tuple_sample(spark, d):
    out = baselines.tuple_sample_estimate(_views(spark, d), ["event_id"], n=1000)
    return out.select("lang10", F.col("n_units").cast("bigint").alias("n_units"), F.round("estimate", 4).alias("estimate"), F.round("half_width", 3).alias("half_width"))


@R.add(f"select lang10, count(*) as sampled from {sql.VISITS} where cast('0x' || substr(md5('7:' || cast(event_id as varchar)), 1, 8) as bigint) < {int(0.1 * 2**32)} group by lang10")
def b4_threshold_sample(spark, d):
    from progagg.functions.hashing import hash_below

    return _visits(spark, d).where(hash_below(7, 0.1, "event_id")).groupBy("lang10").agg(F.count(F.lit(1)).alias("sampled"))


def _errors_sql(layout: str, order: str) -> str:
    curve = sql.curve_sql(layout_sql(layout), "pos / 100", "lang10", "views", "lang10", order=order, digits=9)
    return f"""with c as ({curve}), e as (select lang10, cast(sum(views) as double) as exact from {sql.VISITS} group by lang10)
select lang10, round(avg(abs(estimate - exact) / exact), 8) as mean_rel_error, round(max(abs(estimate - exact) / exact), 8) as max_rel_error, round(stddev_samp(abs(estimate - exact) / exact), 8) as volatility from c join e using (lang10) group by lang10"""


def error_curve(spark: SparkSession, d: str, layout: str = "natural", order: str = "random", seed: str = "42", rows: int = 100) -> DataFrame:
    visits = _visits(spark, d) if layout == "natural" else layout_order(_visits(spark, d), layout)
    block = BlockLayout("event_id" if layout == "natural" else "pos", rows)
    q = ProgressiveQuery(visits, "sum", "views", group_by=["lang10"])
    return metrics.with_errors(single.progressive_aggregate(q, block, seed=seed, order=order), baselines.exact(q), ["lang10"])


for _l, _o in (("natural", "random"), ("ordered", "random"), ("ordered", "sequential"), ("clustered", "sequential")):
    R.put(
        f"w3_errors_{_l}_{_o}",
        lambda spark, d, a=_l, b=_o: metrics.error_summary(error_curve(spark, d, a, b), ["lang10"]).select("lang10", *[F.round(c, 8).alias(c) for c in ("mean_rel_error", "max_rel_error", "volatility")]),
        _errors_sql(_l, _o),
    )


@R.add(f"""with c as ({sql.curve_sql(*_V, digits=9)}), e as (select lang10, cast(sum(views) as double) as exact from {sql.VISITS} group by lang10)
select lang10, min(case when abs(estimate - exact) / exact < 0.01 and half_width / abs(estimate) < 0.05 then n_units end) as response_units from c join e using (lang10) group by lang10""")
def c03_response(spark, d):
    return metrics.response_progress(error_curve(spark, d), ["lang10"]).select("lang10", "response_units")


@R.add(f"""with c as ({sql.curve_sql(*_V, digits=9)}) select lang10, min(case when half_width / abs(estimate) < 0.05 then n_units end) / 100.0 as progress_to from c group by lang10""")
def c05_progress_to_interval(spark, d):
    curve = single.progressive_aggregate(_views(spark, d), EVENTS)
    n = single.block_manifest(_visits(spark, d), EVENTS).count()
    return metrics.progress_to(curve, ["lang10"], "rel_interval", 0.05).select("lang10", F.round(F.col("progress_to") * n / 100, 6).alias("progress_to"))


SEEDS = 100


@R.add(f"""with {sql.blocks_cte(*_V[:4])}, {sql.steps_cte(10)}, seeds as (select unnest(range(1, {SEEDS + 1})) as seed),
rks as (select seed, b, row_number() over (partition by seed order by md5(cast(seed as varchar) || ':' || cast(b as varchar)), b) as r from man, seeds),
cur as (select seed, step, n, big, gg.g, coalesce(sum(t), 0) as s1, coalesce(sum(t * t), 0) as q from steps cross join nb cross join seeds cross join (select distinct g from part) gg
        left join (select seed as s2, r, part.g as pg, t from part join rks using (b)) p on p.s2 = seed and p.r <= n and p.pg = gg.g group by all),
c as (select seed, g, n, big, big * cast(s1 as double) / n as estimate, {sql.half_width('n', 'big', 's1', 'q')} as half_width from cur),
e as (select lang10, cast(sum(views) as double) as exact from {sql.VISITS} group by lang10)
select lang10, round(avg(case when estimate - half_width <= exact and exact <= estimate + half_width then 1.0 else 0.0 end), 8) as coverage, count(*) as reports from c join e on g = lang10 where n < big and half_width is not null group by lang10""")
def c07_coverage(spark, d):
    """Share of intervals that hold the exact answer, over a hundred drawings made in one pass."""
    q = _views(spark, d)
    curves = metrics.with_errors(single.seeded_curves(q, EVENTS, range(1, SEEDS + 1), Schedule(every=10)), baselines.exact(q), ["lang10"])
    return metrics.coverage(curves, ["lang10"]).withColumn("coverage", F.round("coverage", 8))


@R.add(f"""with a as ({sql.curve_sql(layout_sql('random'), 'pos / 100', 'lang10', 'views', 'lang10', digits=9)}), b as ({sql.curve_sql(layout_sql('ordered'), 'pos / 100', 'lang10', 'views', 'lang10', order='sequential', digits=9)}),
e as (select lang10, cast(sum(views) as double) as exact from {sql.VISITS} group by lang10)
select a.step, lang10, round(abs(b.estimate - exact) / exact - abs(a.estimate - exact) / exact, 8) as error_gap from a join b using (step, lang10) join e using (lang10)""")
def c08_sampler_gap(spark, d):
    both = [error_curve(spark, d, *x) for x in (("random", "random"), ("ordered", "sequential"))]
    return metrics.compare_curves(*both, ["lang10"]).select("step", "lang10", F.round("error_gap", 8).alias("error_gap"))


@R.add(f"select lang10, count(*) as n, round(count(*) / sum(count(*)) over (), 8) as share from {sql.VISITS} group by lang10")
def c10_group_share(spark, d):
    return metrics.group_share(_visits(spark, d), ["lang10"]).withColumn("share", F.round("share", 8))


@R.add(f"with {sql.blocks_cte(*_V[:4])} select count(*) as shuffled_rows, (select count(*) from src) as table_rows, (select big from nb) as blocks from part")
def c11_transfers(spark, d):
    q = _views(spark, d)
    partials = single.block_partials(q, EVENTS).agg(F.count(F.lit(1)).alias("shuffled_rows"))
    rows = q.source.agg(F.count(F.lit(1)).alias("table_rows"), F.countDistinct(EVENTS.block).alias("blocks"))
    return partials.crossJoin(rows)


def _theory_sql(source: str, block: str) -> str:
    return f"""with s as (select cast(floor({block}) as bigint) as b, lang10 as g, cast(views as double) as v from {source}), c as (select cast(count(*) as double) as n, cast(count(distinct b) as double) as m from s),
p as (select g, b, sum(v) as t, sum(v * v) as v2 from s group by g, b), a as (select g, sum(t) as s1, sum(v2) as s2, sum(t * t) as q from p group by g),
f as (select g, n, m, n / m as k, (s2 - s1 * s1 / n) / (n - 1) as rv, (q - s1 * s1 / m) / ((m - 1) * (n / m)) as bv, q, s2 from a, c)
select g as lang10, round((bv - rv) / ((k - 1) * rv), 8) as rho, round(m * m * (1 - 10 / m) * k * bv / 10 / (n * n * (1 - 10 / n) * rv / 10), 6) as deff_equal_io, round(1 + (k - 1) * ((bv - rv) / ((k - 1) * rv)), 6) as deff_equal_rows, q <= k * s2 * (1 + 1e-12) as squares_hold from f"""


for _l in ("natural", "random", "ordered"):
    R.put(
        f"t06_design_effect_{_l}",
        lambda spark, d, a=_l: theory.design_effects(ProgressiveQuery(layout_order(_visits(spark, d), a), "sum", "views", group_by=["lang10"]), BlockLayout("pos", 100), 10).select(
            "lang10", F.round("rho", 8).alias("rho"), F.round("deff_equal_io", 6).alias("deff_equal_io"), F.round("deff_equal_rows", 6).alias("deff_equal_rows"), "squares_hold"
        ),
        _theory_sql(layout_sql(_l), "pos / 100"),
    )
for _share in (25, 50, 75):
    R.put(
        f"w8_data_share_{_share}",
        lambda spark, d, s=_share: _short(
            single.progressive_aggregate(replace(_views(spark, d), source=_first_share(_visits(spark, d), s)), EVENTS), ["lang10"]
        ),
        sql.curve_sql(f"(select * from {sql.VISITS} where event_id < (select count(*) * {_share} // 100 from events))", "event_id / 100", "lang10", "views", "lang10"),
    )
for _p in (90, 99):
    R.put(f"w10_confidence_{_p}", _at(25, Confidence(_p / 100)), sql.at_sql(*_V, 25, z=Confidence(_p / 100).z))


def _first_share(visits: DataFrame, percent: int) -> DataFrame:
    return visits.where(F.col("event_id") < visits.count() * percent // 100)


@R.add(sql.curve_sql("(select * from lineitem join part on l_partkey = p_partkey)", "l_orderkey / 150", "p_brand", "cast(l_quantity as bigint)", "p_brand"))
def w11_rare_groups(spark, d):
    rows = table(spark, d, "lineitem").join(table(spark, d, "part"), F.expr("l_partkey = p_partkey"))
    q = ProgressiveQuery(rows, "sum", "cast(l_quantity as bigint)", group_by=["p_brand"])
    return _short(single.progressive_aggregate(q, LINES), ["p_brand"])


# ---- joins -----------------------------------------------------------------------------------


def visit_join(spark: SparkSession, d: str, **k) -> JoinQuery:
    visits = _visits(spark, d)
    return JoinQuery(visits, page_size(visits), [("page", "page"), ("lang10", "lang10")], EVENTS, PAGES, u="views", right_where="pagesize >= 5000", group_by=["lang10"], left_id=["event_id"], right_id=["page", "lang10"], **k)


_LEFT = {
    "rows": f"select cast(floor(event_id / 100) as bigint) as b, cast(page as varchar) || '|' || lang10 as k, views as x, lang10 as g, cast(event_id as varchar) as rid from {sql.VISITS}",
    "blocks": f"select cast(floor(event_id / 100) as bigint) as b from {sql.VISITS}",
}
_RIGHT = {
    "rows": f"select cast(floor(page / 5) as bigint) as b, cast(page as varchar) || '|' || lang10 as k, 1 as x, 0 as g, cast(page as varchar) || '|' || lang10 as rid from {sql.SIZES} where pagesize >= 5000",
    "blocks": f"select cast(floor(page / 5) as bigint) as b from {sql.SIZES}",
}
_HALF = ("big // 2", "big // 2")


def _half_counts(q: JoinQuery) -> tuple[int, int]:
    n = [single.block_manifest(df, lay).count() for df, lay in ((q.left, q.left_blocks), (q.right, q.right_blocks))]
    return n[0] // 2, n[1] // 2


def _joined(q_of: Callable, groups: Sequence[str], opts: join.TwoPhase = join.TwoPhase(), pairs: bool = False, digits=(3, 1), whole: bool = False):
    def run(spark, d):
        q = q_of(spark, d)
        at = 1.0 if whole else _half_counts(q)
        out = join.join_estimate_at(q, at, opts, pairs=pairs)
        return out.select(*groups, F.col("n_units").cast("bigint").alias("n_units"), F.round("estimate", digits[0]).alias("estimate"), F.round("half_width", digits[1]).alias("half_width"))

    return run


@R.add(f"""select cast(coalesce(cast('0x' || substr(md5(cast(page as varchar) || '|' || lang10), 1, 8) as bigint) % 10, 10) as int) as h, count(*) as n from {sql.VISITS} group by 1""")
def j03_strata(spark, d):
    r, _ = join.join_sides(visit_join(spark, d), join.TwoPhase())
    return r.groupBy("h").agg(F.count(F.lit(1)).alias("n"))


@R.add(f"""with {sql.join_cte(_LEFT, _RIGHT, 'u', 10, '(select big // 2 from rnb)', '(select big // 2 from snb)', 0.3)} select b as block_id, cast(h as int) as h, count(*) as drawn from r2 group by all""")
def j04_second_phase(spark, d):
    q, opts = visit_join(spark, d), join.TwoPhase(f2=0.3)
    r, _ = join.join_sides(q, opts)
    ranks = single.permute_blocks(single.block_manifest(q.left, EVENTS), "42r")
    one = join.first_phase(r, ranks.where(F.col("rank") <= _half_counts(q)[0]))
    return join.second_phase(one, opts, "r").groupBy("block_id", "h").agg(F.count(F.lit(1)).alias("drawn"))


@R.add(f"""with {sql.join_cte(_LEFT, _RIGHT, 'u', 10, '(select big // 2 from rnb)', '(select big // 2 from snb)')}
select cast(h as int) as h, n1r, n1s, round(cast(n1r as double) * n1s / sum(cast(n1r as double) * n1s) over (), 8) as weight from zr join zs using (h)""")
def j06_stratum_weights(spark, d):
    q, opts = visit_join(spark, d), join.TwoPhase()
    n_r, n_s = _half_counts(q)
    r, s = join.join_sides(q, opts)
    one = [
        join.first_phase(x, single.permute_blocks(single.block_manifest(t, lay), seed).where(F.col("rank") <= n)).groupBy("h").agg(F.count(F.lit(1)).alias(f"n1{side}"))
        for x, t, lay, seed, n, side in ((r, q.left, EVENTS, "42r", n_r, "r"), (s, q.right, PAGES, "42s", n_s, "s"))
    ]
    both = one[0].join(one[1], "h")
    cross = F.col("n1r").cast("double") * F.col("n1s")
    return both.withColumn("weight", F.round(cross / F.sum(cross).over(Window.partitionBy(F.lit(1))), 8))


def _stats(pairs: bool):
    def run(spark, d):
        q, opts = visit_join(spark, d), join.TwoPhase(f2=0.5)
        n_r, n_s = _half_counts(q)
        r, s = join.join_sides(q, opts)
        r1 = join.first_phase(r, single.permute_blocks(single.block_manifest(q.left, EVENTS), "42r").where(F.col("rank") <= n_r))
        s1 = join.first_phase(s, single.permute_blocks(single.block_manifest(q.right, PAGES), "42s").where(F.col("rank") <= n_s))
        r2, s2 = join.second_phase(r1, opts, "r"), join.second_phase(s1, opts, "s")
        out = join.stratum_stats_pairs(r2, s2, q) if pairs else join.stratum_stats_factorised(r2, s2, q)
        return out.select("h", "lang10", *[F.round(c, 1).alias(c) for c in ("s", "q_r", "q_s", "q_p")])

    return run


_STAT_SQL = f"""with {sql.join_cte(_LEFT, _RIGHT, 'u', 10, '(select big // 2 from rnb)', '(select big // 2 from snb)', 0.5)}
select cast(h as int) as h, g as lang10, round(s, 1) as s, round(q_r, 1) as q_r, round(q_s, 1) as q_s, round(q_p, 1) as q_p from stat"""
R.put("j07_pair_statistics", _stats(True), _STAT_SQL)
R.put("j07a_factorised_statistics", _stats(False), _STAT_SQL)


def _w2_sql(m: int = 10, f2: float = 1.0, **k) -> str:
    return sql.join_sql(_LEFT, _RIGHT, "u", m, _HALF, "lang10", f2, **k)


R.put("w2_visits_by_language", _joined(visit_join, ["lang10"]), _w2_sql())
R.put("j10_two_phase_estimate", _joined(visit_join, ["lang10"], join.TwoPhase(f2=0.5)), _w2_sql(f2=0.5))
R.put("j10_pairs_estimate", _joined(visit_join, ["lang10"], join.TwoPhase(f2=0.5), pairs=True), _w2_sql(f2=0.5))
R.put("j10b_text_interval", _joined(visit_join, ["lang10"], join.TwoPhase(ci_form="text_root_n")), _w2_sql(half="z * sqrt(var) / sqrt(n)"))
R.put("j10b_listing_interval", _joined(visit_join, ["lang10"], join.TwoPhase(ci_form="listing_root4"), digits=(3, 2)), _w2_sql(half="z * sqrt(var / sqrt(n))", digits=(3, 2)))
R.put("b5_unstratified_join", _joined(visit_join, ["lang10"], join.TwoPhase(m=1)), _w2_sql(m=1))


@R.add(f"select lang10, round(cast(sum(views) as double), 3) as estimate from {sql.VISITS} join (select * from {sql.SIZES} where pagesize >= 5000) using (page, lang10) group by lang10")
def j14_whole_join(spark, d):
    """With all blocks and no second phase the estimate is the exact answer."""
    return join.join_estimate_at(visit_join(spark, d), 1.0).select("lang10", F.round("estimate", 3).alias("estimate"))


def _lines(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "lineitem").withColumn("qty", F.col("l_quantity").cast("bigint"))


def flag_join(spark, d):
    return JoinQuery(_lines(spark, d), table(spark, d, "orders"), [("l_orderkey", "o_orderkey")], LINES, ORDERS, u="qty", right_where="o_totalprice >= 250000", group_by=["l_returnflag"])


def part_join(spark, d):
    return JoinQuery(_lines(spark, d), table(spark, d, "part"), [("l_partkey", "p_partkey")], LINES, BlockLayout("p_partkey", 20), u="qty", group_by=["p_type"], group_side="right")


def price_join(form: str):
    def q(spark, d):
        price = "cast(round(p_retailprice) as bigint)"
        return JoinQuery(_lines(spark, d), table(spark, d, "part"), [("l_partkey", "p_partkey")], LINES, BlockLayout("p_partkey", 20), form=form, u="qty", v=price, group_by=["l_returnflag"])

    return q


def segment_join(spark, d):
    cents = "cast(round(c_acctbal * 100) as bigint)"
    return JoinQuery(table(spark, d, "customer"), table(spark, d, "supplier"), [("c_nationkey", "s_nationkey")], BlockLayout("c_custkey", 15), BlockLayout("s_suppkey", 5), u=cents, group_by=["c_mktsegment"])


def star_join(spark, d):
    orders = table(spark, d, "orders").join(table(spark, d, "customer"), F.expr("o_custkey = c_custkey"))
    return JoinQuery(_lines(spark, d), orders, [("l_orderkey", "o_orderkey")], LINES, ORDERS, u="qty", group_by=["c_mktsegment"], group_side="right")


def _line_side(key: str, group: str = "l_returnflag") -> dict:
    return {"rows": f"select cast(floor(l_orderkey / 150) as bigint) as b, cast({key} as varchar) as k, cast(l_quantity as bigint) as x, {group} as g, '' as rid from lineitem", "blocks": "select cast(floor(l_orderkey / 150) as bigint) as b from lineitem"}


def _other(source: str, key: str, rows: int, x: str = "1", g: str = "0", where: str = "true") -> dict:
    return {"rows": f"select cast(floor({key} / {rows}) as bigint) as b, cast({key} as varchar) as k, {x} as x, {g} as g, '' as rid from {source} where {where}", "blocks": f"select cast(floor({key} / {rows}) as bigint) as b from {source}"}


R.put("w2_lines_by_flag", _joined(flag_join, ["l_returnflag"]), sql.join_sql(_line_side("l_orderkey"), _other("orders", "o_orderkey", 150, where="o_totalprice >= 250000"), "u", 10, _HALF, "l_returnflag"))
R.put("w2s_group_on_right", _joined(part_join, ["p_type"]), sql.join_sql(_line_side("l_partkey", "0"), _other("part", "p_partkey", 20, g="p_type"), "u", 10, _HALF, "p_type", group_side="b"))
_PRICE = "cast(round(p_retailprice) as bigint)"
for _n, _f in (("product", "u*v"), ("sum", "u+v"), ("right", "v")):
    R.put(f"w2b_both_sides_{_n}", _joined(price_join(_f), ["l_returnflag"], digits=(2, 0)), sql.join_sql(_line_side("l_partkey"), _other("part", "p_partkey", 20, x=_PRICE), _f, 10, _HALF, "l_returnflag", digits=(2, 0)))
R.put(
    "w2m_many_to_many", _joined(segment_join, ["c_mktsegment"], join.TwoPhase(m=5)),
    sql.join_sql(
        {"rows": "select cast(floor(c_custkey / 15) as bigint) as b, cast(c_nationkey as varchar) as k, cast(round(c_acctbal * 100) as bigint) as x, c_mktsegment as g, '' as rid from customer", "blocks": "select cast(floor(c_custkey / 15) as bigint) as b from customer"},
        {"rows": "select cast(floor(s_suppkey / 5) as bigint) as b, cast(s_nationkey as varchar) as k, 1 as x, 0 as g, '' as rid from supplier", "blocks": "select cast(floor(s_suppkey / 5) as bigint) as b from supplier"},
        "u", 5, _HALF, "c_mktsegment"),
)
R.put("w2k_three_tables", _joined(star_join, ["c_mktsegment"]), sql.join_sql(_line_side("l_orderkey", "0"), _other("(select * from orders join customer on o_custkey = c_custkey)", "o_orderkey", 150, g="c_mktsegment"), "u", 10, _HALF, "c_mktsegment", group_side="b"))
R.put("j01_join_count", _joined(lambda s, d: replace(flag_join(s, d), op="count"), ["l_returnflag"]), sql.join_sql(_line_side("l_orderkey"), _other("orders", "o_orderkey", 150, where="o_totalprice >= 250000"), "1", 10, _HALF, "l_returnflag"))


for _name, _opts, _sql in (
    ("j04d_stratum_srs", join.TwoPhase(f2=0.3, draw="stratum_srs"), {"f2": 0.3, "draw": "stratum_srs"}),
    ("j04d_threshold", join.TwoPhase(f2=0.3, draw="threshold"), {"f2": 0.3, "draw": "threshold"}),
    ("j04b_with_replacement", join.TwoPhase(f2=0.3, draw="replacement"), {"f2": 0.3, "draw": "replacement"}),
    ("j04b_poisson_draws", join.TwoPhase(f2=0.3, draw="poisson"), {"f2": 0.3, "draw": "poisson"}),
    ("j04c_equal_allocation", join.TwoPhase(f2=0.3, draw="stratum_srs", alloc="equal"), {"f2": 0.3, "draw": "equal"}),
    ("j04c_neyman_allocation", join.TwoPhase(f2=0.3, draw="stratum_srs", alloc="neyman"), {"f2": 0.3, "draw": "neyman"}),
    ("j10a_known_population", join.TwoPhase(weight="ratio_known_n"), {"weight": "ratio_known_n"}),
    ("b10_known_strata", join.TwoPhase(weight="known"), {"weight": "known"}),
    ("j10b_first_phase_term", join.TwoPhase(first_phase_variance=True), {"variance": "first_phase"}),
    ("j10c_pair_correction", join.TwoPhase(pair_correction=True), {"variance": "pairs"}),
    ("j10d_finite_population", join.TwoPhase(fpc=True, f2=0.5), {"variance": "fpc", "f2": 0.5}),
):
    R.put(_name, _joined(visit_join, ["lang10"], _opts), _w2_sql(**_sql))
R.put("j10_pairs_of_drawn_again", _joined(visit_join, ["lang10"], join.TwoPhase(f2=0.3, draw="poisson"), pairs=True), _w2_sql(f2=0.3, draw="poisson"))
# strata that DuckDB cannot make: tests hold them against brute force
for _name, _opts in (("j03_range_strata", join.TwoPhase(kind="range")), ("j03_fast_hash_strata", join.TwoPhase(kind="xxhash64"))):
    R.put(_name, _joined(visit_join, ["lang10"], _opts), None)


@R.add(f"""with p as (select lang10, sum(views * sqrt(pagesize)) as est from {sql.VISITS} join (select * from {sql.SIZES} where pagesize >= 5000) using (page, lang10) group by lang10) select lang10, round(est, 2) as estimate from p""")
def j01_pair_expression(spark, d):
    """A value of both sides that does not factorise by sums: all blocks, so the estimate is exact."""
    q = replace(visit_join(spark, d), v="pagesize", pair="u * sqrt(v)")
    return join.join_estimate_at(q, 1.0).select("lang10", F.round("estimate", 2).alias("estimate"))


@R.add(f"""with {sql.join_cte(_LEFT, _RIGHT, 'u', 10, '(select big // 2 from rnb)', '(select big // 2 from snb)')},
n as (select h, a.g, sum(a.x1 * b.c) as su, sum(a.c * b.c) as sc from kr a join ks b using (h, k) group by all)
select g as lang10, round(sum(cast(n1r as double) * n1s * su / (cast(n2r as double) * n2s)) / sum(cast(n1r as double) * n1s * sc / (cast(n2r as double) * n2s)), 4) as estimate from n join zr using (h) join zs using (h) group by g""")
def j17_join_average(spark, d):
    q = replace(visit_join(spark, d), op="avg")
    return join.join_estimate_at(q, _half_counts(q)).select("lang10", F.round("estimate", 4).alias("estimate"))


def join_curve(spark, d, m: int = 10, f2: float = 1.0, every: int = 2, fpc: bool = False) -> DataFrame:
    return join.progressive_join(visit_join(spark, d), Schedule(every=every), join.TwoPhase(m=m, f2=f2, fpc=fpc))


for _m, _fpc, _name in ((10, False, "w4_stratified_curve"), (1, False, "w4_unstratified_curve"), (10, True, "w4_stratified_curve_fpc"), (1, True, "w4_unstratified_curve_fpc")):
    R.put(
        _name,
        lambda spark, d, m=_m, f=_fpc: join_curve(spark, d, m, fpc=f).select("step", "lang10", F.col("n_units").cast("bigint").alias("n_units"), F.round("estimate", 6).alias("estimate"), F.round("half_width", 1).alias("half_width")),
        sql.join_curve_sql(_LEFT, _RIGHT, "u", _m, "lang10", fpc=_fpc),
    )


def _pruned_store(df: DataFrame, layout: BlockLayout, name: str) -> BlockStore:
    """The table as a block store in the folder that driver and executors share."""
    spark = df.sparkSession
    return BlockStore.write(df, layout, f"{scratch_folder(spark)}/{name}-{uuid.uuid4().hex}")


@R.add(sql.at_sql(*_V, 25))
def s05_block_store_estimate(spark, d):
    """The estimate of s05 from a block store: only the 25 drawn blocks are opened."""
    store = _pruned_store(_visits(spark, d), EVENTS, "visits")
    q = ProgressiveQuery(store.rows(), "sum", "views", group_by=["lang10"])
    return _short(single.estimate_at(q, store.layout(), 25), ["lang10"], step=False)


@R.add(_w2_sql())
def w2_block_stores(spark, d):
    """The two-phase join of w2 with both sides in block stores: only the drawn halves are opened."""
    q = visit_join(spark, d)
    left, right = _pruned_store(q.left, EVENTS, "visits"), _pruned_store(q.right, PAGES, "sizes")
    own = replace(q, left=left.rows(), right=right.rows(), left_blocks=left.layout(), right_blocks=right.layout())
    out = join.join_estimate_at(own, _half_counts(own))
    return out.select("lang10", F.col("n_units").cast("bigint").alias("n_units"), F.round("estimate", 3).alias("estimate"), F.round("half_width", 1).alias("half_width"))

_JOIN_EXACT = f"select lang10, cast(sum(views) as double) as exact from {sql.VISITS} join (select * from {sql.SIZES} where pagesize >= 5000) using (page, lang10) group by lang10"
for _s in ("shuffle_hash", "merge", "broadcast", "semijoin"):
    R.put(f"b7_offline_{_s}", lambda spark, d, s=_s: baselines.exact_join(visit_join(spark, d), s), _JOIN_EXACT)


@R.add(f"""with c as ({sql.join_sql(_LEFT, _RIGHT, 'u', 10, _HALF, 'lang10')}) select lang10, round(estimate, 2) as estimate from c order by estimate desc, lang10 limit 3""")
def o63_top_groups(spark, d):
    q = visit_join(spark, d)
    out = join.top_groups(join.join_estimate_at(q, _half_counts(q)), "lang10", 3)
    return out.select("lang10", F.round("estimate", 2).alias("estimate"))
