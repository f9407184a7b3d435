"""Two examples computed by hand (FIXTURES.md): six blocks of three groups, and a join of two strata."""

from itertools import combinations

import pytest
from progagg.functions.stats import Confidence
from progagg.plans import join, single
from progagg.query import BlockLayout, JoinQuery, ProgressiveQuery

BLOCKS = {1: {"a": 4, "b": 1}, 2: {"a": 2}, 3: {"b": 3, "c": 5}, 4: {"a": 6, "b": 2}, 5: {"c": 1}, 6: {"a": 3, "b": 3}}


def answers(spark, drawn, conf):
    rows = spark.createDataFrame([(b, g, v) for b, own in BLOCKS.items() for g, v in own.items()], "b long, g string, v long")
    q = ProgressiveQuery(rows, "sum", "v", group_by=["g"])
    ranks = spark.createDataFrame([(b, k + 1) for k, b in enumerate(drawn)], "block_id long, rank int")
    spine = spark.createDataFrame([(1, len(drawn), len(drawn) / 6)], "step int, n_units long, progress double")
    from progagg.query import Schedule

    steps = single.step_moments(single.block_partials(q, BlockLayout("b")), ranks, q, 6, Schedule("absolute", 6))
    return {r.g: (r.estimate, r.half_width) for r in single.estimates(single.running_moments(steps, spine, q), q, 6, conf).collect()}


@pytest.mark.parametrize(
    "conf, widths",
    [
        (Confidence(), (8.486893, 3.250233, 8.486893)),
        (Confidence(fpc=False), (14.699730, 5.629568, 14.699730)),
        (Confidence(fpc=False, ddof=0, quantile="as_printed"), (10.683638, 4.091522, 10.683638)),
    ],
)
def test_blocks(spark, conf, widths):
    got = answers(spark, [3, 1, 6, 4], conf)
    for g, e, w in zip("abc", (19.5, 13.5, 7.5), widths):
        assert got[g] == pytest.approx((e, w), abs=2e-6)


def test_all_draws_average_to_the_exact_answer():
    """Every draw of four blocks: the estimator is unbiased, blocks without the group counting as zeros."""
    for g, exact in (("a", 15), ("b", 9), ("c", 6)):
        draws = [6 * sum(BLOCKS[b].get(g, 0) for b in d) / 4 for d in combinations(BLOCKS, 4)]
        assert len(draws) == 15 and sum(draws) / 15 == pytest.approx(exact)


def test_join(spark):
    r = [(0, "2", 10), (0, "2", 20), (0, "4", 5), (1, "1", 7), (1, "3", 1)]
    s = [(0, "2"), (0, "4"), (1, "1"), (1, "1"), (1, "5")]
    r2 = spark.createDataFrame([(0, h, k, x, 1) for h, k, x in r], "block_id int, h int, k string, x int, w int")
    s2 = spark.createDataFrame([(0, h, k, 1, 1) for h, k in s], "block_id int, h int, k string, x int, w int")
    any_df = spark.createDataFrame([(1, 1)], "k int, x int")
    q = JoinQuery(any_df, any_df, [("k", "k")], BlockLayout("k"), BlockLayout("k"), u="x")
    sizes = spark.createDataFrame([(0, 6, 4, 3, 2), (1, 4, 6, 2, 3)], "h int, n1r long, n1s long, n2r long, n2s long")
    for stats in (join.stratum_stats_factorised(r2, s2, q), join.stratum_stats_pairs(r2, s2, q)):
        rows = {x.h: x for x in stats.collect()}
        assert [(rows[h].s, rows[h].q_r, rows[h].q_s) for h in (0, 1)] == [(35, 525, 925), (14, 196, 98)]
        full = stats.join(sizes, "h").selectExpr("*", "0.5D as fr", "0.5D as fs")
        parts = {x.h: x for x in join.part_mean_variance(full).collect()}
        assert parts[0].s2_h == pytest.approx(11.921296, abs=1e-6) and parts[1].s2_h == pytest.approx(3.629630, abs=1e-6)
        from pyspark.sql import functions as F

        out = join.combine_strata(full, q, join.TwoPhase(m=2), Confidence(), [], F.lit(False)).head()
        assert out.estimate == pytest.approx(784) and out.half_width == pytest.approx(741.988972, abs=1e-5)
