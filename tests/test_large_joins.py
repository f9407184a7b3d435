"""Joins whose sides pass the bounds that small tables stay under, and draws that must not depend on partitions."""

import pytest
from progagg.functions import ranking
from progagg.operators.relational import equi_join
from progagg.plans import join
from pyspark.sql import functions as F


@pytest.mark.parametrize("how", ["inner", "left", "left_semi", "left_anti"])
def test_a_large_side_is_not_broadcast(spark, monkeypatch, how):
    monkeypatch.setattr(ranking, "BROADCAST_ROWS", 100)
    left = spark.range(300).select((F.col("id") % 150).alias("a"))
    for rows, broadcast in ((100, True), (101, False)):
        own = equi_join(left, spark.range(rows).withColumnRenamed("id", "b"), "a = b", how, "broadcast")
        assert ("BroadcastHashJoin" in own._jdf.queryExecution().executedPlan().toString()) == broadcast
        met = 2 * rows
        assert own.count() == {"inner": met, "left": 300, "left_semi": met, "left_anti": 300 - met}[how]


@pytest.mark.parametrize("x", ["1", "0.1D", "cast(null as int)"])
def test_strata_of_equal_values_are_drawn_alike(spark, x):
    # 50176 / 50176 of 1 is less than 1 if divided first: the merged mean of one stratum is off by a rounding
    assert (1 / 50_176) * 50_176 < 1 == (1 / 50_000) * 50_000
    opts = join.TwoPhase(f2=0.3, draw="stratum_srs", alloc="neyman")
    for parts in (1, 2):
        rows = spark.range(0, 200_352, 1, parts).select(F.expr("if(id % 100176 < 50176, 0, 1)").alias("h"), F.expr(x).alias("x"))
        assert {r.h: r.n_h for r in join.allocation(rows, opts).collect()} == {0: 30_053, 1: 30_053}


def test_a_stratum_of_equal_values_gives_its_rows_to_the_others(spark):
    opts = join.TwoPhase(f2=0.3, draw="stratum_srs", alloc="neyman")
    rows = spark.range(20_000).select((F.col("id") % 2).cast("int").alias("h"), F.expr("if(id % 2 = 0, 7, id)").alias("x"))
    assert {r.h: r.n_h for r in join.allocation(rows.repartition(61), opts).collect()} == {0: 2, 1: 6000}
