from dataclasses import replace

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from progagg.functions.stats import Moments, merge_moments, pad_zero_blocks
from progagg.plans import baselines, join, metrics, single, theory
from progagg.query import BlockLayout, JoinQuery, ProgressiveQuery, Schedule
from progagg.sources.catalog import Relation, page_size, table, visit_log
from pyspark.sql import functions as F

numbers = st.lists(st.floats(-1e6, 1e6), min_size=0, max_size=30)


@settings(max_examples=200, deadline=None)
@given(numbers, numbers, st.integers(0, 20))
def test_moments_merge_in_any_order(a, b, zeros):
    one = pad_zero_blocks(merge_moments(Moments.of(a), Moments.of(b)), zeros)
    two = merge_moments(Moments.of(b), pad_zero_blocks(Moments.of(a), zeros))
    whole = np.array([*a, *b, *[0.0] * zeros])
    for m in (one, two):
        assert m.n == len(whole)
        if len(whole):
            assert m.mean == pytest.approx(whole.mean(), abs=1e-6)
            assert m.m2 == pytest.approx(((whole - whole.mean()) ** 2).sum(), rel=1e-6, abs=1e-3)


@settings(max_examples=200, deadline=None)
@given(st.lists(st.floats(-1e3, 1e3), min_size=1, max_size=60), st.integers(1, 10))
def test_block_squares_are_bounded_by_row_squares(values, rows):
    blocks = theory.block_values(values, rows)
    assert sum(b * b for b in blocks) <= rows * sum(v * v for v in values) * (1 + 1e-9) + 1e-9


@settings(max_examples=100, deadline=None)
@given(st.integers(1, 500), st.sampled_from(["fraction", "absolute", "geometric"]), st.integers(1, 60))
def test_schedules_rise_to_the_end(n, kind, every):
    counts = Schedule(kind, every, first=3).counts(n)
    assert counts[-1] == n and counts == sorted(set(counts)) and counts[0] >= 1


def visits(spark, sf):
    return visit_log(table(spark, sf, "events"))


def test_last_step_is_exact_and_closed(spark, sf):
    for op in ("sum", "count", "avg", "variance", "stddev"):
        q = ProgressiveQuery(visits(spark, sf), op, "views", group_by=["lang10"])
        last = {r.lang10: r for r in single.progressive_aggregate(q, BlockLayout("event_id", 20)).where("final").collect()}
        for r in baselines.exact(q).collect():
            assert last[r.lang10].estimate == pytest.approx(r.exact, rel=1e-9) and last[r.lang10].half_width == 0


def test_partitioning_changes_nothing(spark, sf):
    q = lambda n: ProgressiveQuery(visits(spark, sf).repartition(n), "sum", "views", group_by=["lang10"])
    a, b = ({(r.step, r.lang10): r.estimate for r in single.progressive_aggregate(q(n), BlockLayout("event_id", 20)).collect()} for n in (1, 5))
    assert a == b


def test_edges(spark):
    rows = spark.createDataFrame([(0, "a", 1.5), (0, None, None), (1, "b", -2.0), (2, "b", 4.0), (2, None, 3.0), (3, "c", None)], "id long, g string, v double")
    lay = BlockLayout("id", 1)
    out = {(r.g, r.step): r for r in single.progressive_aggregate(ProgressiveQuery(rows, "sum", "v", group_by=["g"]), lay, Schedule("absolute", 1)).collect()}
    assert out[(None, 4)].estimate == 3.0 and out[("b", 4)].estimate == 2.0 and out[("a", 1)].half_width is None
    assert single.progressive_aggregate(ProgressiveQuery(rows, "sum", "v", "v > 100", ["g"]), lay).count() == 0
    assert single.progressive_aggregate(ProgressiveQuery(rows.limit(0), "sum", "v", group_by=["g"]), lay).count() == 0
    whole = single.progressive_aggregate(ProgressiveQuery(rows, "count"), lay, Schedule("absolute", 4)).head()
    assert whole.estimate == 6 and whole.final
    zero = single.estimate_at(ProgressiveQuery(rows, "sum", "0"), lay, 2).head()
    assert zero.estimate == 0 and zero.rel_interval is None and zero.half_width == 0


def test_bad_queries_are_refused(spark):
    df = spark.range(3)
    with pytest.raises(ValueError):
        ProgressiveQuery(df, "median", "id")
    with pytest.raises(ValueError):
        ProgressiveQuery(df, "sum")
    with pytest.raises(ValueError):
        JoinQuery(df, df, [("id", "id")], BlockLayout("id"), BlockLayout("id"), u="id", how="left")
    with pytest.raises(ValueError):
        Relation(df, ["missing"])


def vjoin(spark, sf, **k):
    v = visits(spark, sf)
    return JoinQuery(v, page_size(v), [("page", "page"), ("lang10", "lang10")], BlockLayout("event_id", 20), BlockLayout("page", 3), u="views", group_by=["lang10"], left_id=["event_id"], right_id=["page", "lang10"], right_where="pagesize >= 3000", **k)


def test_whole_join_is_exact_in_every_form(spark, sf):
    q = vjoin(spark, sf)
    exact = {r.lang10: r.exact for r in baselines.exact_join(q).collect()}
    for opts in (join.TwoPhase(), join.TwoPhase(m=1), join.TwoPhase(kind="xxhash64", m=7), join.TwoPhase(kind="range", m=4), join.TwoPhase(weight="known"), join.TwoPhase(weight="ratio_known_n")):
        got = {r.lang10: r.estimate for r in join.join_estimate_at(q, 1.0, opts).collect()}
        assert got == pytest.approx(exact, rel=1e-9)
    curve = join.progressive_join(q, Schedule(every=25)).where("final").collect()
    assert {r.lang10: r.estimate for r in curve} == pytest.approx(exact, rel=1e-9)


def test_factorised_equals_pairs(spark, sf):
    q = vjoin(spark, sf)
    price = replace(q, v="pagesize")
    for form in ("u", "v", "u*v", "u+v", "1"):
        a, b = ({r.lang10: (r.estimate, r.half_width) for r in join.join_estimate_at(replace(price, form=form), 0.5, join.TwoPhase(f2=0.6), pairs=p).collect()} for p in (False, True))
        assert a.keys() == b.keys()
        for g in a:
            assert a[g] == pytest.approx(b[g], rel=1e-9, abs=1e-6)


def test_join_average_is_exact_at_the_end(spark, sf):
    q = replace(vjoin(spark, sf), op="avg")
    exact = {r.lang10: r.exact for r in baselines.exact_join(q).collect()}
    assert {r.lang10: r.estimate for r in join.join_estimate_at(q, 1.0).collect()} == pytest.approx(exact, rel=1e-9)


def test_no_pairs_and_no_cartesian_product_in_the_plan(spark, sf):
    plan = join.join_estimate_at(vjoin(spark, sf), 0.5)._jdf.queryExecution().toString()
    assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan
    curve = single.progressive_aggregate(ProgressiveQuery(visits(spark, sf), "sum", "views", group_by=["lang10"]), BlockLayout("event_id", 20))
    text = curve._jdf.queryExecution().toString()
    assert "partial_sum" in text and "Python" not in text


def test_measures(spark):
    rows = [(1, 0.1, 10, "a", 90.0, 30.0, 60.0, 120.0, 0.33, False), (2, 0.2, 20, "a", 99.5, 4.0, 95.5, 103.5, 0.04, False), (3, 1.0, 100, "a", 100.0, 0.0, 100.0, 100.0, 0.0, True)]
    curve = spark.createDataFrame(rows, "step int, progress double, n_units long, g string, estimate double, half_width double, ci_low double, ci_high double, rel_interval double, final boolean")
    full = metrics.with_errors(curve, spark.createDataFrame([("a", 100.0)], "g string, exact double"), ["g"])
    assert metrics.response_progress(full, ["g"]).head().response_progress == 0.2
    assert metrics.coverage(full, ["g"]).head().coverage == 1.0
    assert metrics.error_summary(full, ["g"]).head().mean_rel_error == pytest.approx((0.1 + 0.005 + 0) / 3)
    assert metrics.overhead(101, 100) == pytest.approx(0.01) and metrics.speedup(100, 10) == 10


def test_ripple_reference_ends_exact():
    r = [(k % 5, k) for k in range(20)]
    s = [(k % 4, 2 * k) for k in range(20)]
    last = list(baselines.ripple_reference(r, s, 3))[-1][1]
    assert last == pytest.approx(sum(u * v for k, u in r for j, v in s if k == j))


def test_unbiased_and_covering(spark, sf):
    """Mean over seeds near the exact answer, and intervals that hold it about as often as they say (numpy on pulled block totals)."""
    sf = sf.replace("0.001", "0.01")
    q = ProgressiveQuery(visits(spark, sf), "sum", "views", group_by=["lang10"])
    totals = np.zeros(100)
    for r in single.block_partials(q, BlockLayout("event_id", 100)).where("lang10 = 'L00'").collect():
        totals[r.block_id] = r.t
    rng, n, exact = np.random.default_rng(1), 25, totals.sum()
    y = 100 * np.stack([rng.choice(totals, n, replace=False) for _ in range(2000)])
    est, half = y.mean(1), 1.96 * np.sqrt(y.var(1, ddof=1) / n * (1 - n / 100))
    assert abs(est.mean() - exact) < 4 * est.std() / 2000**0.5
    assert 0.92 < np.mean(np.abs(est - exact) <= half) < 0.98


def scanned_rows(df):
    """Rows that the scans of an executed query put out."""
    df.collect()
    plan = df._jdf.queryExecution().executedPlan()
    if plan.getClass().getSimpleName() == "AdaptiveSparkPlanExec":
        plan = plan.executedPlan()
    found, todo = 0, [plan]
    while todo:
        node = todo.pop()
        if node.getClass().getSimpleName().startswith("FileSourceScan"):
            found += node.metrics().apply("numOutputRows").value()
        if hasattr(node, "plan") and node.getClass().getSimpleName().endswith("QueryStageExec"):
            todo.append(node.plan())
        kids = node.children()
        todo += [kids.apply(i) for i in range(kids.size())]
    return found


def test_block_store_opens_drawn_blocks_only(spark, sf, tmp_path):
    from progagg.sources.blocks import BlockStore
    from progagg.streaming.progressive import interactive

    v = visits(spark, sf)
    store = BlockStore.write(v, BlockLayout("event_id", 50), str(tmp_path / "store"))
    q = ProgressiveQuery(store.rows(), "sum", "views", group_by=["lang10"])
    plain = replace(q, source=v)
    a, b = ({r.lang10: (r.estimate, r.half_width) for r in single.estimate_at(x, lay, 5).collect()} for x, lay in ((q, store.layout()), (plain, BlockLayout("event_id", 50))))
    assert a == b
    ranks = single.rank_blocks(store.rows(), store.layout())
    assert ranks.n_blocks == 20
    own = ranks.rows(store.rows(), store.layout(), 3, 7)
    assert len(own.inputFiles()) >= 5 and scanned_rows(own.select("views")) == 250  # 5 of 20 blocks of 50 rows
    assert scanned_rows(single.estimate_at(q, store.layout(), 5)) == 250
    last = list(interactive(q, store.layout(), Schedule("absolute", 10)))[-1]
    assert {r.lang10: r.estimate for r in last.collect()} == pytest.approx({r.lang10: r.exact for r in baselines.exact(plain).collect()})


def test_ranks_without_one_task(spark):
    from progagg.functions.ranking import ordered_rank

    rows = spark.createDataFrame([(k * 7919 % 1000, "ab"[k % 2]) for k in range(1000)], "v long, g string")
    got = ordered_rank(rows, [F.floor(F.col("v") / 100)], [F.col("v")], "r").collect()
    assert all(r.r == r.v + 1 for r in got)
    per = ordered_rank(rows, [F.floor(F.col("v") / 100)], [F.col("v")], "r", ["g"])
    assert per.groupBy("g").agg(F.max("r").alias("m"), F.countDistinct("r").alias("n")).where("m <> n").count() == 0
    text = single.permute_blocks(single.block_manifest(rows, BlockLayout("v")))._jdf.queryExecution().toString()
    assert text.count("SinglePartition") <= 1  # bucket counts only


def test_ranks_on_the_driver_equal_distributed_ranks(spark, sf, monkeypatch):
    v = visits(spark, sf)
    rows = lambda df: sorted((r.block_id, r["rank"]) for r in df.collect())
    for order in ("random", "sequential"):
        near = single.rank_blocks(v, BlockLayout("event_id", 20), 7, order)
        monkeypatch.setattr(single, "BROADCAST_ROWS", 3)
        far = single.rank_blocks(v, BlockLayout("event_id", 20), 7, order)
        monkeypatch.undo()
        assert near.held is not None and far.held is None and near.n_blocks == far.n_blocks and rows(near.frame) == rows(far.frame)
        picked = far.rows(v, BlockLayout("event_id", 20), 2, 4)
        assert sorted(r.event_id for r in picked.collect()) == sorted(r.event_id for r in near.rows(v, BlockLayout("event_id", 20), 2, 4).collect())


def test_composite_keys_meet_part_by_part(spark):
    left = spark.createDataFrame([(0, "a|b", "c", 1), (1, "x", "y", 2), (2, None, "y", 9)], "id long, p string, q string, v int")
    right = spark.createDataFrame([(0, "a", "b|c"), (1, "x", "y"), (2, None, "y")], "id long, p string, q string")
    q = JoinQuery(left, right, [("p", "p"), ("q", "q")], BlockLayout("id"), BlockLayout("id"), u="v")
    assert join.join_estimate_at(q, 1.0).head().estimate == 2
    mixed = JoinQuery(spark.createDataFrame([(0, 1, 5)], "id long, k int, v int"), spark.createDataFrame([(0, 1.0)], "id long, k double"), [("k", "k")], BlockLayout("id"), BlockLayout("id"), u="v")
    assert join.join_estimate_at(mixed, 1.0).head().estimate == 5
    with pytest.raises(ValueError):
        join.join_estimate_at(q, 1.0, join.TwoPhase(f2=0.5))  # rows cannot be drawn without ids


def test_range_strata_of_text_and_composite_keys(spark, sf):
    q = vjoin(spark, sf)
    exact = {r.lang10: r.exact for r in baselines.exact_join(q).collect()}
    text = replace(q, left=q.left.withColumn("page", F.concat(F.lit("p"), "page")), right=q.right.withColumn("page", F.concat(F.lit("p"), "page")), right_blocks=BlockLayout("cast(substr(page, 2) as bigint)", 3))
    for own in (text, q, replace(q, on=[("lang10", "lang10"), ("page", "page")])):
        assert {r.lang10: r.estimate for r in join.join_estimate_at(own, 1.0, join.TwoPhase(kind="range", m=5)).collect()} == pytest.approx(exact)
        r, s = join.join_sides(own, join.TwoPhase(kind="range", m=5))
        rows = r.select("h", "k").distinct().collect()
        assert {x.h for x in rows} == set(range(5))
        order = sorted(rows, key=lambda x: tuple(x.k))
        assert [x.h for x in order] == sorted(x.h for x in order)  # strata are ranges of the key


def test_fast_hash_strata_equal_brute_force(spark, sf):
    """The half-way estimate under xxhash64 strata, recomputed in plain Python from the drawn rows."""
    q, opts = vjoin(spark, sf), join.TwoPhase(kind="xxhash64", m=4)
    ranks = join._ranked(q, opts)
    n = [x.n_blocks // 2 for x in ranks]
    sides = [join.first_phase(rows, x.between(1, k)).collect() for rows, x, k in zip(join.join_sides(q, opts), ranks, n)]
    est = {}
    for h in range(5):
        r, s = ([x for x in side if x.h == h] for side in sides)
        for a in r:
            for b in s:
                if a.k == b.k:
                    est[a.lang10] = est.get(a.lang10, 0) + a.x * ranks[0].n_blocks / n[0] * ranks[1].n_blocks / n[1]
    assert {x.lang10: x.estimate for x in join.join_estimate_at(q, tuple(n), opts).collect()} == pytest.approx(est)


def test_pairs_count_repeated_draws(spark, sf):
    q = vjoin(spark, sf)
    for draw in ("poisson", "replacement"):
        a, b = ({r.lang10: (r.estimate, r.half_width) for r in join.join_estimate_at(q, 0.5, join.TwoPhase(f2=0.6, draw=draw), pairs=p).collect()} for p in (False, True))
        assert a.keys() == b.keys() and all(a[g] == pytest.approx(b[g], rel=1e-9, abs=1e-6) for g in a)
    drawn = join.second_phase(join.first_phase(join.join_sides(q, join.TwoPhase(f2=0.6))[0], join._ranked(q, join.TwoPhase())[0].frame), join.TwoPhase(f2=0.6, draw="replacement"), "r")
    cells = drawn.groupBy("block_id", "h").agg(F.sum("w").alias("w")).collect()
    sizes = {(r.block_id, r.h): r.n1 for r in join.cell_counts(join.first_phase(join.join_sides(q, join.TwoPhase())[0], join._ranked(q, join.TwoPhase())[0].frame)).collect()}
    assert all(c.w == max(2, -(-sizes[c.block_id, c.h] * 6 // 10)) for c in cells)


def test_grouped_ripple_equals_pairs(spark, sf):
    q, opts = replace(vjoin(spark, sf), v="pagesize", pair="u * sqrt(v) + 1"), join.TwoPhase(m=3, f2=0.6, draw="poisson")
    r2, s2 = (join.second_phase(join.first_phase(rows, x.between(1, x.n_blocks // 2)), opts, role) for rows, x, role in zip(join.join_sides(q, opts), join._ranked(q, opts), "rs"))
    rows = lambda df: {(r.h, r.lang10): [getattr(r, c) for c in ("s", "q_r", "q_s", "q_p")] for r in df.collect()}
    a, b = rows(join.stratum_stats_pairs(r2, s2, q)), rows(join.stratum_stats_ripple(r2, s2, q, lambda u, v: u * np.sqrt(v) + 1, block=7))
    for key, v in b.items():
        assert v == pytest.approx(a.get(key, [0.0] * 4), rel=1e-9)
    assert a.keys() <= b.keys()


def test_join_curve_equals_single_estimates(spark, sf):
    q = vjoin(spark, sf)
    curve = {(r.step, r.lang10): (r.estimate, r.half_width) for r in join.progressive_join(q, Schedule(every=25), join.TwoPhase(fpc=True)).collect()}
    ranks = join._ranked(q, join.TwoPhase())
    for step in (1, 2, 3):
        n = tuple(max(1, -(-x.n_blocks * step // 4)) for x in ranks)
        at = {r.lang10: (r.estimate, r.half_width) for r in join.join_estimate_at(q, n, join.TwoPhase(fpc=True)).collect()}
        own = {g: v for (s, g), v in curve.items() if s == step}
        assert own.keys() == at.keys() and all(own[g] == pytest.approx(at[g], rel=1e-6, abs=1e-3) for g in at)
    right = replace(q, group_by=["pagesize"], group_side="right", right=q.right.withColumn("pagesize", F.expr("pagesize div 2500 * 2500")), right_where=None)
    last = {r.pagesize: r.estimate for r in join.progressive_join(right, Schedule(every=50)).where("final").collect()}
    assert last == pytest.approx({r.pagesize: r.estimate for r in join.join_estimate_at(right, 1.0).collect()})


def seeded_join(spark, sf, seeds, share, opts):
    """Estimates of many drawings of both sides' blocks in one plan, by the library's own phases."""
    q = vjoin(spark, sf)
    every = spark.createDataFrame([(str(k),) for k in range(seeds)], "seed string")
    manifests = [single.block_manifest(df, lay) for df, lay in ((q.left, q.left_blocks), (q.right, q.right_blocks))]
    big = [m.count() for m in manifests]
    n = [max(2, round(b * share)) for b in big]
    drawn = []
    for rows, m, k, role in zip(join.join_sides(q, opts), manifests, n, "rs"):
        ranks = single.permute_blocks(m.crossJoin(every), F.concat("seed", F.lit(role)), of=["seed"]).where(F.col("rank") <= k)
        drawn.append(join.first_phase(rows, ranks.select("block_id", "seed")).withColumn("w", F.lit(1)))
    stats = join.stratum_stats_factorised(*drawn, q, ["seed"])
    sizes = join.stratum_sizes(drawn[0], drawn[0], "r", ["seed"]).join(join.stratum_sizes(drawn[1], drawn[1], "s", ["seed"]), ["seed", "h"])
    full = stats.join(sizes, ["seed", "h"]).withColumn("fr", F.lit(n[0] / big[0])).withColumn("fs", F.lit(n[1] / big[1]))
    from progagg.functions.stats import Confidence

    return join.combine_strata(full, q, opts, Confidence(), ["seed"], F.lit(False)), q, n, big, drawn


def test_join_estimates_are_unbiased(spark, sf):
    seeds = 400
    out, q, *_ = seeded_join(spark, sf, seeds, 0.4, join.TwoPhase(m=4))
    exact = {r.lang10: r.exact for r in baselines.exact_join(q).collect()}
    got = out.groupBy("lang10").agg(F.sum("estimate").alias("total"), F.sum(F.col("estimate") * F.col("estimate")).alias("squares")).collect()
    assert {r.lang10 for r in got} == set(exact)
    for r in got:  # a drawing without a row of the group counts as 0
        mean, var = r.total / seeds, r.squares / seeds - (r.total / seeds) ** 2
        assert abs(mean - exact[r.lang10]) < 4 * (var / seeds) ** 0.5


def test_every_pair_is_drawn_equally_often(spark, sf):
    """Blocks of either side are drawn alike and for themselves: each pair of rows is drawn with the product of both shares."""
    seeds = 400
    _, q, n, big, drawn = seeded_join(spark, sf, seeds, 0.4, join.TwoPhase(m=4))
    for side, k, b in zip(drawn, n, big):
        times = [r["count"] for r in side.select("seed", "block_id").distinct().groupBy("block_id").count().collect()]
        expect = seeds * k / b
        assert len(times) == b and all(abs(t - expect) < 4.5 * (expect * (1 - k / b)) ** 0.5 for t in times)
    both = drawn[0].select("seed", F.col("block_id").alias("i")).distinct().join(drawn[1].select("seed", F.col("block_id").alias("j")).distinct(), "seed").groupBy("i", "j").count()
    p = n[0] / big[0] * n[1] / big[1]
    counts = [r["count"] for r in both.collect()]
    assert len(counts) == big[0] * big[1] and sum((c - seeds * p) ** 2 / (seeds * p * (1 - p)) for c in counts) < 1.3 * len(counts)


def test_counts_of_blocks_vary_as_stated(spark, sf):
    """The first-phase term: the relative variance of a stratum's count over drawings is what the drawn blocks say on average."""
    v = visits(spark, sf)
    q = vjoin(spark, sf)
    opts = join.TwoPhase(m=3)
    rows = join.join_sides(q, opts)[0]
    every = spark.createDataFrame([(str(k),) for k in range(300)], "seed string")
    ranks = single.permute_blocks(single.block_manifest(v, BlockLayout("event_id", 20)).crossJoin(every), F.col("seed"), of=["seed"]).where("rank <= 20").select("block_id", "seed")
    cells = rows.groupBy("block_id", "h").agg(F.count(F.lit(1)).alias("n1"))
    counts = join.first_phase(cells, ranks).groupBy("seed", "h").agg(F.sum("n1").alias("c")).groupBy("h").agg(F.avg("c").alias("m"), F.var_samp("c").alias("v")).collect()
    stated = {r.h: [] for r in counts}
    for seed in range(25):
        one = join.first_phase(rows, ranks.where(F.col("seed") == str(seed)))
        for r in join.count_variance(one, "r", 20, 50).collect():
            stated[r.h].append(r.rvr)
    for r in counts:
        assert np.mean(stated[r.h]) == pytest.approx(r.v / r.m**2, rel=0.35)
