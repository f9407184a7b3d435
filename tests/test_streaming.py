import glob
import json

import pytest
from progagg.plans import baselines, join, single
from progagg.query import BlockLayout, JoinQuery, ProgressiveQuery, Schedule
from progagg.sources import blocks
from progagg.sources.catalog import page_size, table, visit_log
from progagg.sources.random_blocks import BlockSampleSource, permuted
from progagg.streaming import events as ev
from progagg.sources.reports import read_reports, report_sink
from progagg.streaming.progressive import StopRule, StreamEstimator, StreamJoinEstimator, carried_sums, interactive


@pytest.fixture(scope="module")
def layout(spark, sf, tmp_path_factory):
    path = str(tmp_path_factory.mktemp("blocks") / "t")
    visits = visit_log(table(spark, sf, "events")).select("event_id", "lang10", "views")
    blocks.write_layout(visits, path, "natural", 50, ["lang10"], ["event_id"], tasks=1)
    return path, visits


def _reader(spark, path, schema, step):
    files = sorted(glob.glob(f"{path}/*.parquet"))
    return spark.readStream.format("random_blocks").schema(schema).option("paths", json.dumps(files)).option("blocks_per_step", step).load()


def _until(run, done):
    for _ in range(6000):
        if done() or not run.isActive:
            break
        run.awaitTermination(0.1)
    run.stop()


def test_layout_and_manifest(spark, layout):
    path, visits = layout
    m = blocks.build_manifest(spark, path)
    assert m.agg({"n_rows": "sum"}).head()[0] == 1000 and m.count() == 20
    two = [r.path for r in m.where("block_id < 2").collect()]
    assert blocks.read_blocks(spark, two).count() == 100
    assert blocks.with_physical_blocks(spark.read.parquet(path)).select("path").distinct().count() == 20


def test_loop_curve_and_stream_agree(spark, layout, tmp_path):
    path, visits = layout
    q = ProgressiveQuery(visits, "sum", "views", "views > 1000", ["lang10"])
    lay, plan = BlockLayout("event_id", 50), Schedule("absolute", 4)
    curve = {(r.step, r.lang10): (r.estimate, r.half_width) for r in single.progressive_aggregate(q, lay, plan).collect()}
    loop = {(r.step, r.lang10): (r.estimate, r.half_width) for rep in interactive(q, lay, plan) for r in rep.collect()}
    for k, v in loop.items():
        assert v == pytest.approx(curve[k], rel=1e-9, abs=1e-6)
    spark.dataSource.register(BlockSampleSource)
    files = sorted(glob.glob(f"{path}/*.parquet"))
    schema = "event_id bigint, lang10 string, views bigint, block_rank bigint"
    reader = lambda r: r.format("random_blocks").schema(schema).option("paths", json.dumps(files)).option("blocks_per_step", 4)
    batch = reader(spark.read).option("first", 6).load()
    assert batch.count() == 300 and batch.select("block_rank").distinct().count() == 6
    stream = reader(spark.readStream).load()
    est = StreamEstimator(ProgressiveQuery(stream, "sum", "views", "views > 1000", ["lang10"]), 20)
    _until(est.start(stream, str(tmp_path / "c")), lambda: len(est.reports) >= 5)
    assert est.n == 20 and len(est.reports) == 5
    exact = {r.lang10: r.exact for r in baselines.exact(q).collect()}
    assert {r.lang10: r.estimate for r in est.reports[-1]} == pytest.approx(exact)


VISITS = "event_id bigint, lang10 string, views bigint, block_rank bigint"


def test_restart_goes_on_and_repeats_count_once(spark, layout, tmp_path):
    path, visits = layout
    spark.dataSource.register(BlockSampleSource)
    stream = _reader(spark, path, VISITS, 4)
    q = ProgressiveQuery(stream, "sum", "views", "views > 1000", ["lang10"])
    sink = report_sink(str(tmp_path / "reports"))
    first = StreamEstimator(q, 20, sink=sink)
    _until(first.start(stream, str(tmp_path / "c")), lambda: len(first.reports) >= 2)
    assert 8 <= first.n < 20
    again = StreamEstimator(q, 20, sink=sink)
    _until(again.start(stream, str(tmp_path / "c")), lambda: again.reports and again.reports[-1][0].final)
    exact = {r.lang10: r.exact for r in baselines.exact(ProgressiveQuery(visits, "sum", "views", "views > 1000", ["lang10"])).collect()}
    assert again.n == 20 and {r.lang10: r.estimate for r in again.reports[-1]} == pytest.approx(exact) and all(r.final for r in again.reports[-1])
    assert read_reports(spark, str(tmp_path / "reports")).select("refresh").distinct().count() == 5
    # a batch that comes again writes its own version anew
    rows = visits.where("event_id < 100").withColumn("block_rank", visits.event_id * 0 + 1)
    twice = StreamEstimator(ProgressiveQuery(visits, "sum", "views", group_by=["lang10"]), 20)
    twice.versions = type(first.versions)(spark, str(tmp_path / "v"))
    for batch_id in (0, 1, 1, 1):
        twice.batch(rows, batch_id)
    assert twice.n == 2 and twice.reports[1] == twice.reports[3]


def test_stream_join_ends_exact(spark, layout, sf, tmp_path):
    path, visits = layout
    spark.dataSource.register(BlockSampleSource)
    sizes = page_size(visit_log(table(spark, sf, "events")))
    right = str(tmp_path / "sizes")
    blocks.write_layout(sizes, right, "natural", 60, [], ["page", "lang10"], tasks=1)
    left = visit_log(table(spark, sf, "events")).select("event_id", "page", "lang10", "views")
    left_path = str(tmp_path / "left")
    blocks.write_layout(left, left_path, "natural", 100, [], ["event_id"], tasks=1)
    n = [len(glob.glob(f"{p}/*.parquet")) for p in (left_path, right)]
    streams = _reader(spark, left_path, "event_id bigint, page bigint, lang10 string, views bigint, block_rank bigint", 3), _reader(spark, right, "page bigint, lang10 string, pagesize bigint, block_rank bigint", 2)
    rank = BlockLayout("block_rank")
    q = JoinQuery(*streams, [("page", "page"), ("lang10", "lang10")], rank, rank, u="views", right_where="pagesize >= 3000", group_by=["lang10"], left_id=["event_id"], right_id=["page", "lang10"])
    est = StreamJoinEstimator(q, tuple(n))
    _until(est.start(str(tmp_path / "cj")), lambda: len(est.reports) >= 2)
    again = StreamJoinEstimator(q, tuple(n))
    _until(again.start(str(tmp_path / "cj")), lambda: again.reports and again.reports[-1][0].final)
    whole = JoinQuery(left, sizes, q.on, rank, rank, u="views", right_where="pagesize >= 3000", group_by=["lang10"])
    exact = {r.lang10: r.exact for r in baselines.exact_join(whole).collect()}
    last = again.reports[-1]
    assert {r.lang10: r.estimate for r in last} == pytest.approx(exact) and all(r.final for r in last)
    with pytest.raises(ValueError):
        StreamJoinEstimator(q, tuple(n), join.TwoPhase(kind="range"))


def test_stateful_sums_survive_restarts(spark, layout, tmp_path):
    path, visits = layout
    spark.dataSource.register(BlockSampleSource)
    got = {}

    def keep(df, batch_id):
        got.update({r.lang10: r for r in df.collect()})

    def run(until):
        out = carried_sums(_reader(spark, path, VISITS, 4), "lang10", "views").writeStream.outputMode("update").foreachBatch(keep)
        q = out.option("checkpointLocation", str(tmp_path / "s")).start()
        _until(q, until)

    run(lambda: len(got) > 0 and max(r.last_rank for r in got.values()) >= 8)
    got.clear()
    run(lambda: len(got) > 0 and max(r.last_rank for r in got.values()) >= 20)
    want = visits.groupBy("lang10", (visits.event_id / 50).cast("int").alias("b")).agg({"views": "sum", "*": "count"}).toPandas()
    for g, part in want.groupby("lang10"):
        assert (got[g].rows, got[g].s1, got[g].q11) == (part["count(1)"].sum(), part["sum(views)"].sum(), (part["sum(views)"].astype(float) ** 2).sum())


def test_block_filter_opens_chosen_files(spark, layout):
    from pyspark.sql.datasource import GreaterThanOrEqual, LessThan
    from pyspark.sql.types import StructType

    reader = BlockSampleSource({"paths": json.dumps([f"p{k}" for k in range(20)]), "pushdown": "true"}).reader(StructType.fromDDL(VISITS))
    other = GreaterThanOrEqual(("views",), 5)
    assert list(reader.pushFilters([GreaterThanOrEqual(("block_rank",), 4), LessThan(("block_rank",), 7), other])) == [other]
    assert [b.rank for b in reader.partitions()] == [4, 5, 6]
    path, _ = layout
    spark.dataSource.register(BlockSampleSource)
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    try:
        files = json.dumps(sorted(glob.glob(f"{path}/*.parquet")))
        rows = spark.read.format("random_blocks").schema(VISITS).option("paths", files).option("pushdown", "true").load().where("block_rank between 2 and 4 and views >= 0")
        assert rows.count() == 150 and rows.rdd.getNumPartitions() == 3
    finally:
        spark.conf.unset("spark.sql.python.filterPushdown.enabled")


def test_stop_rule_and_order(spark, sf):
    rule = StopRule(0.5, min_steps=2)
    assert not rule.met(1, [0.1]) and not rule.met(3, [0.1, None]) and rule.met(2, [0.1, 0.4]) and not rule.met(2, [0.1, 0.6])
    assert StopRule(0.5, 1, per_group=False).met(1, [0.1, 0.8])
    q = ProgressiveQuery(visit_log(table(spark, sf, "events")), "sum", "views")
    assert len(list(interactive(q, BlockLayout("event_id", 20), Schedule("absolute", 5), rule=StopRule(10.0, 2)))) == 2
    assert sorted(permuted(["b", "a", "c"], "42")) == ["a", "b", "c"] == permuted(["b", "a", "c"], "42", "sequential")


def test_event_time_streams_equal_batches(spark, sf, tmp_path):
    src = str(tmp_path / "src")
    batch = table(spark, sf, "events")
    batch.write.parquet(src)
    open_stream = lambda: ev.with_event_time(spark.readStream.schema(batch.schema).parquet(src), "ts", "1 day")
    timed = batch.withColumn("ts", batch.ts.cast("timestamp"))
    rows = lambda df: sorted(map(tuple, df.collect()), key=str)
    for k, f in enumerate((lambda d: ev.tumbling(d, "1 day", ["event_type"]), lambda d: ev.sliding(d, "2 days", "1 day"), lambda d: ev.sessions(d, "30 minutes", ["user_id"]))):
        assert rows(ev.drain(f(open_stream()), f"m{k}", str(tmp_path / f"c{k}"), "complete")) == rows(f(timed))
    assert ev.drain(ev.dedupe(open_stream(), ["event_id"]), "md", str(tmp_path / "cd")).count() == 1000
    dim = table(spark, sf, "customer")
    assert ev.drain(ev.enrich(open_stream(), dim, "user_id = c_custkey"), "me", str(tmp_path / "ce")).count() == ev.enrich(timed, dim, "user_id = c_custkey").count()
    view, buy = (lambda d, kind: d.where(f"event_type = '{kind}'").select("user_id", "ts")), "purchase"
    joined = ev.interval_join(view(open_stream(), "view"), view(open_stream(), buy), "user_id", "1 hour")
    want = ev.interval_join(view(timed, "view"), view(timed, buy), "user_id", "1 hour").count()
    assert ev.drain(joined.selectExpr("a.user_id", "b.ts"), "mj", str(tmp_path / "cj")).count() == want
