"""Registered queries of the exact operators and scalar functions, with their DuckDB SQL."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from progagg.operators import relational as rel
from progagg.operators import windows as win
from progagg.operators.registry import Registry
from progagg.plans.baselines import salted_join
from progagg.sources.catalog import Relation, page_size, table, visit_log

R = Registry()

# ---- scans, filters, projections --------------------------------------------------------------


@R.add("select count(*) as n, min(o_orderkey) as low, max(o_orderkey) as high from orders")
def o01_checked_scan(spark, d):
    rel_ = Relation.parquet(spark, f"{d}/orders.parquet", ["o_orderkey", "o_totalprice"])
    return rel_.df.agg(F.count(F.lit(1)).alias("n"), F.min("o_orderkey").alias("low"), F.max("o_orderkey").alias("high"))


@R.add("select cast(floor(o_orderkey / 150) as bigint) as block_id, count(*) as n from orders group by 1")
def o02_logical_blocks(spark, d):
    return rel.with_blocks(table(spark, d, "orders"), "o_orderkey", 150).groupBy("block_id").agg(F.count(F.lit(1)).alias("n"))


@R.add("select l_orderkey, round(l_extendedprice * (1 - l_discount), 6) as net from lineitem where l_quantity > 45")
def o10_computed_columns(spark, d):
    return table(spark, d, "lineitem").where("l_quantity > 45").select("l_orderkey", F.round(F.expr("l_extendedprice * (1 - l_discount)"), 6).alias("net"))


@R.add("select p_partkey from part where p_size between 10 and 20 and p_brand in ('Brand#11', 'Brand#12', 'Brand#21') and p_name like '%a%' and regexp_matches(p_type, '^[A-Z]') and p_retailprice is not null and p_brand is not distinct from p_brand")
def o11_predicates(spark, d):
    return table(spark, d, "part").where("p_size between 10 and 20 and p_brand in ('Brand#11', 'Brand#12', 'Brand#21') and p_name like '%a%' and p_type rlike '^[A-Z]' and p_retailprice is not null and p_brand <=> p_brand").select("p_partkey")


@R.add("select case when value < 50 then 'low' when value < 200 then 'mid' else 'high' end as band, count(*) as n from events group by 1")
def o12_case_predicate(spark, d):
    band = F.when(F.col("value") < 50, "low").when(F.col("value") < 200, "mid").otherwise("high")
    return table(spark, d, "events").groupBy(band.alias("band")).agg(F.count(F.lit(1)).alias("n"))


@R.add("select l_returnflag, sum(cast(l_quantity as bigint)) filter (l_linestatus = 'O')::bigint as opened, sum(cast(l_quantity as bigint)) filter (l_linestatus = 'F')::bigint as filled from lineitem group by 1")
def o13_masked_sums(spark, d):
    return rel.masked_sum(table(spark, d, "lineitem"), ["l_returnflag"], "cast(l_quantity as bigint)", {"opened": "l_linestatus = 'O'", "filled": "l_linestatus = 'F'"})


@R.add("select distinct user_id, event_type from events")
def o14_distinct(spark, d):
    return table(spark, d, "events").select("user_id", "event_type").distinct()


# ---- joins --------------------------------------------------------------------------------------

for _k, _s in (("o20", "shuffle_hash"), ("o21", "merge"), ("o22", "broadcast")):
    R.put(
        f"{_k}_join_{_s}",
        lambda spark, d, s=_s: rel.equi_join(table(spark, d, "lineitem"), table(spark, d, "orders"), "l_orderkey = o_orderkey", strategy=s).groupBy("o_orderstatus").agg(F.count(F.lit(1)).alias("n")),
        "select o_orderstatus, count(*) as n from lineitem join orders on l_orderkey = o_orderkey group by 1",
    )
for _h, _q in (("left_semi", "doc_id in (select doc_id from labels)"), ("left_anti", "doc_id not in (select doc_id from labels)")):
    R.put(
        f"o23_join_{_h}",
        lambda spark, d, h=_h: table(spark, d, "documents").join(table(spark, d, "labels"), "doc_id", h).select("doc_id", "lang"),
        f"select doc_id, lang from documents where {_q}",
    )
for _h in ("left", "right", "full"):
    R.put(
        f"o24_join_{_h}_outer",
        lambda spark, d, h=_h: table(spark, d, "documents").where("doc_id % 3 = 0").select("doc_id", "lang").join(table(spark, d, "labels").where("doc_id % 2 = 0").select("doc_id", "quality"), "doc_id", h),
        f"select doc_id, lang, quality from (select doc_id, lang from documents where doc_id % 3 = 0) {_h} join (select doc_id, quality from labels where doc_id % 2 = 0) using (doc_id)",
    )


@R.add("""with v as (select user_id as page, case when (event_id * 7919) % 1000 < 410 then 'L00' when (event_id * 7919) % 1000 < 449 then 'L01' else 'L0' || cast(((event_id * 7919) % 1000) % 8 + 2 as varchar) end as lang10 from events)
select lang10, count(*) as n from v join (select distinct page, lang10 from v) using (page, lang10) group by 1""")
def o25_composite_key(spark, d):
    v = visit_log(table(spark, d, "events"))
    return v.join(page_size(v), ["page", "lang10"]).groupBy("lang10").agg(F.count(F.lit(1)).alias("n"))


@R.add("select c_mktsegment, count(*) as n from customer join supplier on c_nationkey = s_nationkey group by 1")
def o26_many_to_many(spark, d):
    return rel.equi_join(table(spark, d, "customer"), table(spark, d, "supplier"), "c_nationkey = s_nationkey").groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n"))


@R.add("select a.r_name as a, b.r_name as b from region a cross join region b")
def o27_cross_of_dimensions(spark, d):
    r = table(spark, d, "region").select("r_name")
    return r.withColumnRenamed("r_name", "a").crossJoin(F.broadcast(r.withColumnRenamed("r_name", "b")))


_BANDS = "(select * from (values (0.0, 950.0, 'a'), (950.0, 1200.0, 'b'), (1200.0, 1e9, 'c')) as t(lo, hi, band))"


def _bands(spark):
    return spark.createDataFrame([(0.0, 950.0, "a"), (950.0, 1200.0, "b"), (1200.0, 1e9, "c")], "lo double, hi double, band string")


R.put("o28_range_join", lambda spark, d: rel.range_join(table(spark, d, "part"), _bands(spark), "p_retailprice", "lo", "hi").groupBy("band").agg(F.count(F.lit(1)).alias("n")), f"select band, count(*) as n from part join {_BANDS} on p_retailprice >= lo and p_retailprice < hi group by 1")
R.put(
    "o28_banded_range_join",
    lambda spark, d: rel.band_join(table(spark, d, "part"), table(spark, d, "part").where("p_partkey % 100 = 0").select((F.col("p_retailprice") - 5).alias("lo"), (F.col("p_retailprice") + 5).alias("hi"), F.col("p_partkey").alias("near")), "p_retailprice", "lo", "hi", 50.0).select("p_partkey", "near"),
    "select p.p_partkey, b.p_partkey as near from part p join part b on b.p_partkey % 100 = 0 and p.p_retailprice >= b.p_retailprice - 5 and p.p_retailprice < b.p_retailprice + 5",
)


@R.add("select event_id, last_value(case when event_type = 'purchase' then event_id end ignore nulls) over (partition by user_id order by ts, event_id rows between unbounded preceding and 1 preceding) as before from events")
def o29_as_of(spark, d):
    bought = F.when(F.col("event_type") == "purchase", F.col("event_id"))
    return win.as_of(table(spark, d, "events"), ["user_id"], ["ts", "event_id"], bought, "before").select("event_id", "before")


@R.add("select count(*) as n from (select user_id, ts from events where event_type = 'view') a join (select user_id, ts from events where event_type = 'purchase') b on a.user_id = b.user_id and b.ts >= a.ts and b.ts <= a.ts + interval 1 hour")
def o29_interval_join(spark, d):
    e = table(spark, d, "events")
    a, b = e.where("event_type = 'view'").select("user_id", "ts").alias("a"), e.where("event_type = 'purchase'").select("user_id", "ts").alias("b")
    return a.join(b, F.expr("a.user_id = b.user_id and b.ts >= a.ts and b.ts <= a.ts + interval 1 hour")).agg(F.count(F.lit(1)).alias("n"))


@R.add("select n_name, sum(cast(l_quantity as bigint))::bigint as qty from lineitem join orders on l_orderkey = o_orderkey join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey group by 1")
def o30_star_join(spark, d):
    rows = table(spark, d, "lineitem").join(table(spark, d, "orders"), F.expr("l_orderkey = o_orderkey")).join(table(spark, d, "customer"), F.expr("o_custkey = c_custkey"))
    return rows.join(F.broadcast(table(spark, d, "nation")), F.expr("c_nationkey = n_nationkey")).groupBy("n_name").agg(F.sum(F.col("l_quantity").cast("bigint")).alias("qty"))


@R.add("select event_type, count(*) as n from events join (select distinct event_type as et, 1 as one from events) on event_type = et group by 1")
def o31_salted_join(spark, d):
    e = table(spark, d, "events").select("event_id", "event_type")
    return salted_join(e, e.select("event_type").distinct(), "event_type").groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))


# ---- aggregates ---------------------------------------------------------------------------------


@R.add("select l_returnflag, count(q) as n, sum(q)::bigint as total, round(avg(q), 6) as mean, min(q) as low, max(q) as high, round(var_pop(q), 6) as vp, round(var_samp(q), 6) as vs, round(stddev_pop(q), 6) as sp, round(stddev_samp(q), 6) as ss from (select l_returnflag, cast(l_quantity as bigint) as q from lineitem) group by 1")
def o41_aggregates(spark, d):
    out = rel.aggregates(table(spark, d, "lineitem"), ["l_returnflag"], "cast(l_quantity as bigint)")
    return out.withColumns({c: F.round(c, 6) for c in ("mean", "vp", "vs", "sp", "ss")})


@R.add("select event_type, count(distinct user_id) as users from events group by 1")
def o43_count_distinct(spark, d):
    return table(spark, d, "events").groupBy("event_type").agg(F.countDistinct("user_id").alias("users"))


R.put("o43_approx_distinct", lambda spark, d: table(spark, d, "events").groupBy("event_type").agg(F.approx_count_distinct("user_id").alias("users")), None)


@R.add("select event_type, round(quantile_cont(value, 0.5), 6) as p50, round(quantile_cont(value, 0.9), 6) as p90 from events group by 1")
def o44_percentiles(spark, d):
    return table(spark, d, "events").groupBy("event_type").agg(F.round(F.percentile("value", 0.5), 6).alias("p50"), F.round(F.percentile("value", 0.9), 6).alias("p90"))


R.put("o44_approx_percentiles", lambda spark, d: table(spark, d, "events").groupBy("event_type").agg(F.percentile_approx("value", 0.5, 1000).alias("p50")), None)
for _k in ("rollup", "cube"):
    R.put(
        f"o45_{_k}",
        lambda spark, d, k=_k: rel.grouped_sets(table(spark, d, "lineitem"), k, ["l_returnflag", "l_linestatus"], "cast(l_quantity as bigint)"),
        f"select l_returnflag, l_linestatus, cast(grouping(l_returnflag) * 2 + grouping(l_linestatus) as int) as gid, sum(cast(l_quantity as bigint))::bigint as total from lineitem group by {_k}(l_returnflag, l_linestatus)",
    )


@R.add("select o_custkey, count(*) as n from orders group by 1 having count(*) > 15")
def o46_having(spark, d):
    return table(spark, d, "orders").groupBy("o_custkey").agg(F.count(F.lit(1)).alias("n")).where("n > 15")


@R.add("select l_returnflag, count(*) filter (l_linestatus = 'F') as f, count(*) filter (l_linestatus = 'O') as o from lineitem group by 1")
def o46_pivot(spark, d):
    out = table(spark, d, "lineitem").groupBy("l_returnflag").pivot("l_linestatus", ["F", "O"]).agg(F.count(F.lit(1)))
    return out.select("l_returnflag", F.coalesce("F", F.lit(0)).alias("f"), F.coalesce("O", F.lit(0)).alias("o"))


@R.add("select n_regionkey, string_agg(n_name, ',' order by n_name) as names from nation group by 1")
def o46_sorted_list(spark, d):
    return table(spark, d, "nation").groupBy("n_regionkey").agg(F.array_join(F.sort_array(F.collect_list("n_name")), ",").alias("names"))


# ---- windows ------------------------------------------------------------------------------------

for _f, _q in (("row_number", "row_number()"), ("rank", "rank()"), ("dense_rank", "dense_rank()"), ("ntile", "ntile(4)"), ("percent_rank", "percent_rank()"), ("cume_dist", "cume_dist()")):
    R.put(
        f"o50_{_f}",
        lambda spark, d, f=_f: win.ranked(table(spark, d, "orders"), ["o_custkey"], [F.col("o_totalprice"), F.col("o_orderkey")], f, "r").select("o_orderkey", (F.round("r", 8) if f in ("percent_rank", "cume_dist") else F.col("r").cast("int")).alias("r")),
        f"select o_orderkey, {'round(' if _f in ('percent_rank', 'cume_dist') else 'cast('}{_q} over (partition by o_custkey order by o_totalprice, o_orderkey){', 8)' if _f in ('percent_rank', 'cume_dist') else ' as int)'} as r from orders",
    )
for _k in (1, -1):
    R.put(
        f"o51_{'lag' if _k > 0 else 'lead'}",
        lambda spark, d, k=_k: win.shifted(table(spark, d, "events"), ["user_id"], ["ts", "event_id"], "value", k, "other").select("event_id", "other"),
        f"select event_id, {'lag' if _k > 0 else 'lead'}(value, 1) over (partition by user_id order by ts, event_id) as other from events",
    )


@R.add("select event_id, first_value(event_id) over w as a, last_value(event_id) over w as z, nth_value(event_id, 2) over w as second from events window w as (partition by user_id order by ts, event_id rows between unbounded preceding and unbounded following)")
def o51_first_last_nth(spark, d):
    over = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return table(spark, d, "events").select("event_id", F.first("event_id").over(over).alias("a"), F.last("event_id").over(over).alias("z"), F.nth_value("event_id", 2).over(over).alias("second"))


@R.add("select event_id, count(*) over w as n, sum(cast(round(value * 100) as bigint)) over w ::bigint as cents from events window w as (partition by user_id order by ts, event_id rows between unbounded preceding and current row)".replace("over w ::bigint", "over w"))
def o52_running(spark, d):
    e = table(spark, d, "events").withColumn("c", F.round(F.col("value") * 100).cast("bigint"))
    return win.running(e, ["user_id"], ["ts", "event_id"], {"n": F.count(F.lit(1)), "cents": F.sum("c")}).select("event_id", "n", "cents")


@R.add("select event_id, round(avg(cast(round(value * 100) as bigint)) over (partition by user_id order by ts, event_id rows between 2 preceding and current row), 6) as mean3 from events")
def o53_moving(spark, d):
    e = table(spark, d, "events").withColumn("c", F.round(F.col("value") * 100).cast("bigint"))
    return win.moving(e, ["user_id"], ["ts", "event_id"], 2, 0, {"mean3": F.avg("c")}).select("event_id", F.round("mean3", 6).alias("mean3"))


@R.add("select event_id, count(*) over (partition by user_id order by datediff('day', date '1970-01-01', cast(ts as date)) range between 6 preceding and current row) as week from (select event_id, user_id, ts from events)")
def o54_range_frame(spark, d):
    e = table(spark, d, "events").withColumn("day", F.datediff(F.to_date("ts"), F.lit("1970-01-01").cast("date")))
    return win.range_frame(e, ["user_id"], "day", -6, 0, {"week": F.count(F.lit(1))}).select("event_id", "week")


@R.add("select event_id, round(var_samp(cast(round(value * 100) as bigint)) over (partition by user_id order by ts, event_id rows between unbounded preceding and current row), 4) as v from events")
def o55_running_variance(spark, d):
    e = table(spark, d, "events").withColumn("c", F.round(F.col("value") * 100).cast("bigint"))
    return win.running(e, ["user_id"], ["ts", "event_id"], {"v": F.var_samp("c")}).select("event_id", F.round("v", 4).alias("v"))


# ---- order, limits, sets ------------------------------------------------------------------------

R.put("o60_top_n", lambda spark, d: rel.top_n(table(spark, d, "orders"), [F.col("o_totalprice").desc(), F.col("o_orderkey")], 20).select("o_orderkey", "o_totalprice"), "select o_orderkey, o_totalprice from orders order by o_totalprice desc, o_orderkey limit 20")
R.put("o60_offset", lambda spark, d: rel.top_n(table(spark, d, "orders"), [F.col("o_totalprice").desc(), F.col("o_orderkey")], 10, 5).select("o_orderkey"), "select o_orderkey from orders order by o_totalprice desc, o_orderkey limit 10 offset 5")
R.put("o61_top_k_per_group", lambda spark, d: win.top_k_per_group(table(spark, d, "orders"), ["o_orderpriority"], [F.col("o_totalprice").desc(), F.col("o_orderkey")], 3).select("o_orderpriority", "o_orderkey"), "select o_orderpriority, o_orderkey from orders qualify row_number() over (partition by o_orderpriority order by o_totalprice desc, o_orderkey) <= 3")
R.put("o62_sorted_partitions", lambda spark, d: rel.sorted_partitions(table(spark, d, "orders"), ["o_custkey"], ["o_custkey", "o_orderkey"]).select("o_custkey", "o_orderkey"), "select o_custkey, o_orderkey from orders")
for _n, _m, _q in (("o70_union_all", "unionAll", "union all"), ("o70_union", "union", "union"), ("o71_intersect", "intersect", "intersect"), ("o71_intersect_all", "intersectAll", "intersect all"), ("o72_except", "subtract", "except"), ("o72_except_all", "exceptAll", "except all")):
    R.put(
        _n,
        lambda spark, d, m=_m, n=_n: (lambda a, b: getattr(a, m)(b).distinct() if n == "o70_union" else getattr(a, m)(b))(table(spark, d, "customer").select(F.col("c_nationkey").alias("k")), table(spark, d, "supplier").select(F.col("s_nationkey").alias("k"))),
        f"select c_nationkey as k from customer {_q} select s_nationkey from supplier",
    )

# ---- scalar functions ---------------------------------------------------------------------------

#: Per family: table, key, Spark expressions, DuckDB expressions.
SCALARS = {
    "o80_strings": ("part", "p_partkey", {
        "up": ("upper(p_name)",) * 2, "low": ("lower(p_name)",) * 2, "sub": ("substr(p_name, 2, 3)",) * 2, "cat": ("concat_ws('-', p_brand, p_type)",) * 2, "tr": ("trim(concat(' ', p_name, ' '))",) * 2,
        "len": ("length(p_name)", "cast(length(p_name) as int)"), "rep": ("replace(p_name, 'a', 'b')",) * 2, "rx": ("regexp_extract(p_brand, '([0-9]+)', 1)",) * 2, "sp": ("element_at(split(p_brand, '#'), 2)", "split_part(p_brand, '#', 2)"), "h": ("md5(p_name)",) * 2,
    }),
    "o81_dates": ("orders", "o_orderkey", {
        "m": ("cast(cast(date_trunc('month', o_orderdate) as date) as string)",) * 2, "y": ("year(o_orderdate)", "cast(year(o_orderdate) as int)"), "mo": ("month(o_orderdate)", "cast(month(o_orderdate) as int)"), "h": ("hour(o_orderdate)", "cast(hour(o_orderdate) as int)"),
        "dow": ("dayofweek(o_orderdate)", "cast(dayofweek(o_orderdate) + 1 as int)"), "dd": ("datediff(o_orderdate, date'1992-01-01')", "cast(datediff('day', date '1992-01-01', cast(o_orderdate as date)) as int)"), "plus": ("cast(cast(o_orderdate + interval 3 days as date) as string)", "cast(cast(o_orderdate + interval 3 day as date) as varchar)"),
    }),
    "o82_math": ("part", "p_partkey", {
        "r": ("round(p_retailprice, 1)",) * 2, "f": ("cast(floor(p_retailprice) as bigint)",) * 2, "c": ("cast(ceil(p_retailprice) as bigint)",) * 2, "a": ("abs(p_size - 25)",) * 2, "s": ("round(sqrt(p_retailprice), 6)",) * 2, "p": ("power(p_size, 2)", "pow(p_size, 2)"),
        "l": ("round(ln(p_retailprice), 6)",) * 2, "e": ("round(exp(p_size / 10D), 4)", "round(exp(p_size / cast(10 as double)), 4)"), "pm": ("pmod(p_size - 25, 7)", "((p_size - 25) % 7 + 7) % 7"), "lo": ("least(p_size, 10)",) * 2, "hi": ("greatest(p_size, 10)",) * 2, "sg": ("cast(sign(p_size - 25) as int)",) * 2,
    }),
    "o83_arrays": ("embeddings", "vec_id", {
        "n": ("size(embedding)", "cast(len(embedding) as int)"), "e1": ("element_at(embedding, 1)", "embedding[1]"), "sl": ("size(slice(embedding, 2, 3))", "cast(len(embedding[2:4]) as int)"), "tot": ("round(aggregate(embedding, 0D, (a, x) -> a + x), 4)", "round(list_sum(list_transform(embedding, lambda x: cast(x as double))), 4)"),
        "big": ("size(filter(embedding, x -> x > 0))", "cast(len(list_filter(embedding, lambda x: x > 0)) as int)"), "has": ("array_contains(embedding, element_at(embedding, 2))", "list_contains(embedding, embedding[2])"), "top": ("element_at(sort_array(embedding, false), 1)", "list_reverse_sort(embedding)[1]"), "tw": ("round(element_at(transform(embedding, x -> cast(x as double) * 2), 1), 5)", "round(cast(embedding[1] as double) * 2, 5)"),
    }),
    "o85_json": ("events", "event_id", {"k": ("cast(get_json_object(props, '$.k') as bigint)", "cast(json_extract_string(props, '$.k') as bigint)"), "f": ("from_json(props, 'k bigint').k", "cast(json_extract(props, '$.k') as bigint)")}),
    "o87_casts": ("orders", "o_orderkey", {"s": ("cast(o_orderkey as string)", "cast(o_orderkey as varchar)"), "b": ("cast(o_totalprice as bigint)", "cast(trunc(o_totalprice) as bigint)"), "d": ("cast(cast(o_orderdate as date) as string)",) * 2, "t": ("try_cast(o_orderpriority as int)", "try_cast(o_orderpriority as int)"), "q": ("cast(cast(o_totalprice as decimal(18,2)) as double)",) * 2}),
}
for _n, (_t, _k, _e) in SCALARS.items():
    R.put(
        _n,
        lambda spark, d, t=_t, k=_k, e=_e: table(spark, d, t).select(k, *[F.expr(x[0]).alias(c) for c, x in e.items()]),
        f"select {_k}, {', '.join(f'{x[1]} as {c}' for c, x in _e.items())} from {_t}",
    )


@R.add("select event_id, unnest([1, 2]) as pos, unnest([event_type, 'x']) as item from events where event_id < 100000000")
def o83_explode(spark, d):
    return table(spark, d, "events").select("event_id", F.posexplode(F.array("event_type", F.lit("x"))).alias("p", "item")).select("event_id", (F.col("p") + 1).alias("pos"), "item")


@R.add("select user_id, cast(count(distinct event_type) as int) as kinds, count(*) filter (event_type = 'view') as views from events group by 1 having count(*) filter (event_type = 'view') > 0")
def o84_maps(spark, d):
    per = table(spark, d, "events").groupBy("user_id", "event_type").agg(F.count(F.lit(1)).alias("n"))
    m = per.groupBy("user_id").agg(F.map_from_arrays(F.collect_list("event_type"), F.collect_list("n")).alias("m"))
    return m.select("user_id", F.size(F.map_keys("m")).alias("kinds"), F.try_element_at("m", F.lit("view")).alias("views")).where("views is not null")


@R.add("select d.doc_id, coalesce(l.quality, -1) as q, nullif(d.lang, 'en') as other, l.quality is null as missing, l.quality is not distinct from 1 as good from documents d left join labels l using (doc_id)")
def o86_nulls(spark, d):
    both = table(spark, d, "documents").join(table(spark, d, "labels"), "doc_id", "left")
    return both.select("doc_id", F.coalesce("quality", F.lit(-1)).alias("q"), F.nullif(F.col("lang"), F.lit("en")).alias("other"), F.isnull("quality").alias("missing"), F.col("quality").eqNullSafe(1).alias("good"))


@R.add("select event_id, cast('0x' || substr(md5('42:' || cast(event_id as varchar)), 1, 8) as bigint) as r, cast(cast('0x' || substr(md5(cast(event_id as varchar)), 1, 8) as bigint) % 7 as int) as b from events")
def o89_keyed_hashes(spark, d):
    from progagg.functions.hashing import hash_bucket, hash_number, keyed_digest

    return table(spark, d, "events").select("event_id", hash_number(keyed_digest(42, "event_id")).alias("r"), hash_bucket(7, "event_id").alias("b"))
