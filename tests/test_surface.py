import pytest
from progagg.functions.surface import block_estimate, progressive_sql, register_all, student_t
from progagg.plans import baselines
from progagg.query import ProgressiveQuery
from progagg.sources.catalog import table, visit_log
from pyspark.sql import functions as F


def test_sql_functions(spark, sf):
    register_all(spark)
    assert spark.sql("select student_t_quantile(0.95D, 30D) as q").head().q == pytest.approx(2.0423, abs=1e-3)
    assert [tuple(r) for r in spark.sql("select * from progress_schedule(10, 50)").collect()] == [(1, 5), (2, 10)]
    half = spark.sql("select block_half_width(cast(id as double)) as h from range(10)").head().h
    assert half == pytest.approx(1.959964 * (9.1666667 / 10) ** 0.5, rel=1e-5)
    both = spark.range(10).agg(block_estimate(F.col("id").cast("double"), 40).alias("e")).head().e
    assert both.estimate == pytest.approx(180) and both.half_width == pytest.approx(1.959964 * 40 * (9.1666667 / 10 * 0.75) ** 0.5, rel=1e-5)
    assert student_t(0.95, 1e9) == pytest.approx(1.959964, abs=1e-5)


def test_progressive_sql(spark, sf):
    visit_log(table(spark, sf, "events")).createOrReplaceTempView("visits")
    out = progressive_sql(spark, "select lang10, sum(views) from visits where views > 100 group by lang10", "event_id", 20)
    q = ProgressiveQuery(spark.table("visits"), "sum", "views", "views > 100", ["lang10"])
    assert {r.lang10: r.estimate for r in out.where("final").collect()} == {r.lang10: r.exact for r in baselines.exact(q).collect()}
    assert progressive_sql(spark, "SELECT count(*) FROM visits", "event_id", 20).where("final").head().estimate == 1000
    for bad in ("select a, sum(b) from t", "select * from t", "delete from t"):
        with pytest.raises(ValueError):
            progressive_sql(spark, bad, "event_id", 20)
