"""Joins, aggregates, set operations, scalars, streaming windows in batch form: what surrounds the methods."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions.scalars import row_dot
from ..operators import blocks
from ..operators.panel import melt
from ..operators.temporal import asof, interval_join
from ..sources import panels
from ..sources.tables import table
from .recovery import BRAND, EVENT, STAMP

QUERIES, ORACLES = {}, {}


def query(name: str, sql: str | None = None):
    def add(fn):
        QUERIES[name] = fn
        if sql:
            ORACLES[name] = sql
        return fn

    return add


def _sales(spark, sf):
    """Orders with segment, nation and region: two broadcast dimensions of fixed size, one equi-join."""
    c = table(spark, sf, "customer").select("c_custkey", "c_nationkey", "c_mktsegment")
    n = table(spark, sf, "nation").select("n_nationkey", "n_name", "n_regionkey")
    r = table(spark, sf, "region").select("r_regionkey", "r_name")
    o = table(spark, sf, "orders").select("o_orderkey", "o_custkey", "o_totalprice")
    return o.join(c, F.col("o_custkey") == F.col("c_custkey")).join(F.broadcast(n), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(r), F.col("n_regionkey") == F.col("r_regionkey"))


SALES = "orders join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey"


def _totals():
    return [F.round(F.sum("o_totalprice"), 0).alias("total"), F.count(F.lit(1)).alias("n")]


SUMS = "round(sum(o_totalprice), 0) as total, count(*) as n"

query("rollup_sales", f"select r_name, n_name, {SUMS} from {SALES} group by rollup (r_name, n_name)")(lambda spark, sf: _sales(spark, sf).rollup("r_name", "n_name").agg(*_totals()))
query("cube_sales", f"select r_name, c_mktsegment, {SUMS} from {SALES} group by cube (r_name, c_mktsegment)")(lambda spark, sf: _sales(spark, sf).cube("r_name", "c_mktsegment").agg(*_totals()))


@query("grouping_sets_sales", f"select r_name, c_mktsegment, {SUMS} from {SALES} group by grouping sets ((r_name), (c_mktsegment), ())")
def grouping_sets(spark, sf):
    return _sales(spark, sf).groupingSets([["r_name"], ["c_mktsegment"], []], "r_name", "c_mktsegment").agg(*_totals())


SEGMENTS = ("AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY")


@query("pivot_sales", f"select r_name, {', '.join(f'''round(sum(case when c_mktsegment = '{s}' then o_totalprice end), 0) as {s.lower()}''' for s in SEGMENTS)} from {SALES} group by r_name")
def pivot_sales(spark, sf):
    got = _sales(spark, sf).groupBy("r_name").pivot("c_mktsegment", list(SEGMENTS)).agg(F.sum("o_totalprice"))
    return got.select("r_name", *[F.round(s, 0).alias(s.lower()) for s in SEGMENTS])


@query("distinct_count", "select o_orderpriority, count(distinct o_custkey) as customers from orders group by 1")
def distinct_count(spark, sf):
    return table(spark, sf, "orders").groupBy("o_orderpriority").agg(F.count_distinct("o_custkey").alias("customers"))


@query("approx_distinct_count")
def approx_distinct(spark, sf):
    return table(spark, sf, "orders").groupBy("o_orderpriority").agg(F.approx_count_distinct("o_custkey").alias("customers"))


@query("percentiles", "select o_orderpriority, round(quantile_cont(o_totalprice, 0.5), 2) as median, round(quantile_cont(o_totalprice, 0.9), 2) as p90 from orders group by 1")
def percentiles(spark, sf):
    return table(spark, sf, "orders").groupBy("o_orderpriority").agg(F.round(F.percentile("o_totalprice", 0.5), 2).alias("median"), F.round(F.percentile("o_totalprice", 0.9), 2).alias("p90"))


@query("corr_stddev_by_flag", "select l_returnflag, round(corr(l_quantity, l_extendedprice), 6) as r, round(stddev_samp(l_quantity), 6) as sd from lineitem group by 1")
def corr_stddev(spark, sf):
    return table(spark, sf, "lineitem").groupBy("l_returnflag").agg(F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("r"), F.round(F.stddev_samp("l_quantity"), 6).alias("sd"))


@query("revenue_by_supplier_region", "select r_name, round(sum(l_extendedprice * (1 - l_discount)), 0) as revenue from lineitem join supplier on l_suppkey = s_suppkey join nation on s_nationkey = n_nationkey join region on n_regionkey = r_regionkey group by 1")
def revenue(spark, sf):
    s = table(spark, sf, "supplier").select("s_suppkey", "s_nationkey")
    n, r = table(spark, sf, "nation").select("n_nationkey", "n_regionkey"), table(spark, sf, "region").select("r_regionkey", "r_name")
    # Pre-aggregated per supplier: the fact table meets only its keys.
    sold = table(spark, sf, "lineitem").groupBy("l_suppkey").agg(F.sum(F.col("l_extendedprice") * (1 - F.col("l_discount"))).alias("v"))
    joined = sold.join(s, F.col("l_suppkey") == F.col("s_suppkey")).join(F.broadcast(n), F.col("s_nationkey") == F.col("n_nationkey")).join(F.broadcast(r), F.col("n_regionkey") == F.col("r_regionkey"))
    return joined.groupBy("r_name").agg(F.round(F.sum("v"), 0).alias("revenue"))


@query("sort_merge_join_forced", "select o_orderpriority, count(*) as n from orders join customer on o_custkey = c_custkey group by 1")
def merge_join(spark, sf):
    c = table(spark, sf, "customer").select("c_custkey").hint("merge")
    return table(spark, sf, "orders").select("o_custkey", "o_orderpriority").join(c, F.col("o_custkey") == F.col("c_custkey")).groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("n"))


GRID = "g as (select unnest(generate_series((select min(date_trunc('hour', ts)) from events), (select max(date_trunc('hour', ts)) from events), interval 1 hour)) as ts)"


def _grid(spark, sf):
    return panels.event_hourly(spark, sf).df.select("ts")


@query("asof_latest_event", f"with {GRID}, k as (select distinct event_type from events) select strftime(g.ts, '%Y-%m-%d %H:%M') as t, k.event_type as k, e.event_id as id from (g cross join k) asof left join events e on k.event_type = e.event_type and g.ts >= e.ts")
def asof_events(spark, sf):
    events = table(spark, sf, "events").select("event_type", "ts", "event_id")
    kinds = events.select("event_type").distinct()
    probes = _grid(spark, sf).crossJoin(F.broadcast(kinds))
    return asof(probes, events, "ts", ["event_type"], ["event_id"]).select(F.date_format("ts", STAMP).alias("t"), F.col("event_type").alias("k"), F.col("event_id").alias("id"))


_HOLES = f"with {EVENT}, q as (select *, row_number() over (partition by s order by ts) as i from p), h as (select *, i - row_number() over (partition by s order by ts) as r from q where v is null), b as (select s, min(ts) as a, max(ts) as z, count(*) as n from h group by s, r)"


@query("interval_join_blocks", _HOLES + " select b.s, strftime(b.a, '%Y-%m-%d %H:%M') as a, count(e.event_id) as events from b left join events e on e.ts >= b.a and e.ts < b.z + interval 1 hour group by 1, 2")
def interval_blocks(spark, sf):
    found = blocks.detect(panels.event_hourly(spark, sf)).withColumn("stop", F.col("end_ts") + F.expr("INTERVAL 1 HOUR"))
    events = table(spark, sf, "events").select("event_id", "ts")
    joined = interval_join(found, events, "start_ts", "stop", "ts", 6 * 3600)
    return joined.groupBy(F.col("series").alias("s"), F.date_format("start_ts", STAMP).alias("a")).agg(F.count("event_id").alias("events"))


@query("semi_days_with_holes", f"with {BRAND} select distinct strftime(ts, '%Y-%m-%d %H:%M') as t from p where v is null")
def semi_days(spark, sf):
    p = panels.brand_daily(spark, sf)
    return p.df.select("ts").join(blocks.positions(p).select("ts").distinct(), "ts", "left_semi").select(F.date_format("ts", STAMP).alias("t"))


@query("anti_complete_days", f"with {BRAND} select strftime(ts, '%Y-%m-%d %H:%M') as t from p group by ts having count(*) = count(v)")
def anti_days(spark, sf):
    p = panels.brand_daily(spark, sf)
    return p.df.select("ts").join(blocks.positions(p).select("ts").distinct(), "ts", "left_anti").select(F.date_format("ts", STAMP).alias("t"))


DAYS = "select unnest(generate_series((select min(date_trunc('day', o_orderdate)) from orders), (select max(date_trunc('day', o_orderdate)) from orders), interval 1 day)) as ts"


def _calendar(spark, sf):
    from ..operators.panel import bucket

    days = table(spark, sf, "orders").select(bucket("o_orderdate", 86400).alias("ts")).groupBy("ts").agg(F.count(F.lit(1)).alias("n"))
    grid = days.agg(F.min("ts").alias("a"), F.max("ts").alias("b")).select(F.explode(F.expr("sequence(a, b, interval 1 day)")).alias("ts"))
    return grid, days


@query("grid_fill_left_join", f"with g as ({DAYS}), d as (select date_trunc('day', o_orderdate) as ts, count(*) as n from orders group by 1) select strftime(ts, '%Y-%m-%d %H:%M') as t, coalesce(n, 0) as n from g left join d using (ts)")
def grid_fill(spark, sf):
    grid, days = _calendar(spark, sf)
    return grid.join(days, "ts", "left").select(F.date_format("ts", STAMP).alias("t"), F.coalesce("n", F.lit(0)).alias("n"))


@query("missing_days_except", f"with g as ({DAYS}) select strftime(ts, '%Y-%m-%d %H:%M') as t from (select ts from g except select date_trunc('day', o_orderdate) from orders)")
def missing_days(spark, sf):
    grid, days = _calendar(spark, sf)
    return grid.exceptAll(days.select("ts")).select(F.date_format("ts", STAMP).alias("t"))


@query("common_days_intersect", "select strftime(ts, '%Y-%m-%d %H:%M') as t from (select date_trunc('day', o_orderdate) as ts from orders intersect select date_trunc('day', l_shipdate) from lineitem)")
def common_days(spark, sf):
    from ..operators.panel import bucket

    a = table(spark, sf, "orders").select(bucket("o_orderdate", 86400).alias("ts"))
    b = table(spark, sf, "lineitem").select(bucket("l_shipdate", 86400).alias("ts"))
    return a.intersect(b).select(F.date_format("ts", STAMP).alias("t"))


@query("union_series", f"with {EVENT} select strftime(ts, '%Y-%m-%d %H:%M') as t, 'kind' as source, s, round(v, 4) as v from p union all select strftime(date_trunc('day', o_orderdate), '%Y-%m-%d %H:%M'), 'orders', 'count', count(*) from orders group by 1")
def union_series(spark, sf):
    a = melt(panels.event_hourly(spark, sf)).select(F.date_format("ts", STAMP).alias("t"), F.lit("kind").alias("source"), F.col("series").alias("s"), F.round("value", 4).alias("v"))
    _, days = _calendar(spark, sf)
    return a.unionByName(days.select(F.date_format("ts", STAMP).alias("t"), F.lit("orders").alias("source"), F.lit("count").alias("s"), F.col("n").cast("double").alias("v")))


@query("topk_days_per_segment", "select * from (select c_mktsegment, strftime(cast(o_orderdate as date), '%Y-%m-%d') as day, round(sum(o_totalprice), 0) as total, cast(row_number() over (partition by c_mktsegment order by sum(o_totalprice) desc, cast(o_orderdate as date)) as integer) as r from orders join customer on o_custkey = c_custkey group by c_mktsegment, cast(o_orderdate as date)) where r <= 5")
def topk(spark, sf):
    c = table(spark, sf, "customer").select("c_custkey", "c_mktsegment")
    d = table(spark, sf, "orders").join(c, F.col("o_custkey") == F.col("c_custkey")).groupBy("c_mktsegment", F.to_date("o_orderdate").alias("d")).agg(F.sum("o_totalprice").alias("v"))
    w = Window.partitionBy("c_mktsegment").orderBy(F.desc("v"), "d")
    return d.withColumn("r", F.row_number().over(w)).where("r <= 5").select("c_mktsegment", F.date_format("d", "yyyy-MM-dd").alias("day"), F.round("v", 0).alias("total"), "r")


@query("scalar_dates", "select o_orderkey, cast(year(o_orderdate) as integer) as y, cast(month(o_orderdate) as integer) as m, cast(date_diff('day', date '1992-01-01', cast(o_orderdate as date)) as integer) as days, strftime(cast(o_orderdate as date) + interval 1 month, '%Y-%m-%d') as next_month from orders")
def scalar_dates(spark, sf):
    d = F.to_date("o_orderdate")
    return table(spark, sf, "orders").select("o_orderkey", F.year(d).alias("y"), F.month(d).alias("m"), F.datediff(d, F.lit("1992-01-01").cast("date")).alias("days"), F.date_format(F.add_months(d, 1), "yyyy-MM-dd").alias("next_month"))


@query("scalar_math", "select p_partkey, round(sqrt(p_retailprice), 6) as root, round(pow(p_size, 2), 2) as square, cast(sign(p_size - 25) as double) as side from part")
def scalar_math(spark, sf):
    return table(spark, sf, "part").select("p_partkey", F.round(F.sqrt("p_retailprice"), 6).alias("root"), F.round(F.pow("p_size", F.lit(2)), 2).alias("square"), F.signum(F.col("p_size") - 25).alias("side"))


@query("scalar_strings", "select p_partkey, upper(p_name) as u, split_part(p_brand, '#', 2) as b, regexp_extract(p_brand, '([0-9]+)', 1) as digits, length(p_name) as n from part")
def scalar_strings(spark, sf):
    return table(spark, sf, "part").select("p_partkey", F.upper("p_name").alias("u"), F.split_part("p_brand", F.lit("#"), F.lit(2)).alias("b"), F.regexp_extract("p_brand", "([0-9]+)", 1).alias("digits"), F.length("p_name").cast("long").alias("n"))


@query("array_hofs", "select vec_id, round(list_sum(list_transform(embedding, lambda x: cast(x as double) * cast(x as double))), 5) as norm2, round(cast(list_max(embedding) as double), 5) as hi, round(cast(embedding[1] as double) + 2 * cast(embedding[2] as double), 5) as dot from embeddings")
def array_hofs(spark, sf):
    e = F.col("embedding").cast("array<double>")
    return table(spark, sf, "embeddings").select("vec_id", F.round(F.aggregate(F.transform(e, lambda x: x * x), F.lit(0.0), lambda a, x: a + x), 5).alias("norm2"), F.round(F.array_max(F.col("embedding")).cast("double"), 5).alias("hi"), F.round(row_dot(F.slice(e, 1, 2), (1, 2)), 5).alias("dot"))


@query("json_props", "select event_id, json_extract_string(props, '$.k') as k from events")
def json_props(spark, sf):
    return table(spark, sf, "events").select("event_id", F.get_json_object("props", "$.k").alias("k"))


@query("tumbling_hour", "select strftime(date_trunc('hour', ts), '%Y-%m-%d %H:%M') as t, event_type as k, count(*) as n, round(sum(value), 2) as v from events group by 1, 2")
def tumbling(spark, sf):
    e = table(spark, sf, "events")
    return e.groupBy(F.window("ts", "1 hour").alias("w"), F.col("event_type").alias("k")).agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("value"), 2).alias("v")).select(F.date_format("w.start", STAMP).alias("t"), "k", "n", "v")


@query("sliding_6h", "select strftime(a, '%Y-%m-%d %H:%M') as t, count(*) as n from (select unnest([date_trunc('hour', ts) - interval (epoch(date_trunc('hour', ts)) // 3600 % 2) hour - interval (2 * k) hour for k in range(3)]) as a from events) group by 1")
def sliding(spark, sf):
    e = table(spark, sf, "events").select("ts")
    return e.groupBy(F.window("ts", "6 hours", "2 hours").alias("w")).agg(F.count(F.lit(1)).alias("n")).select(F.date_format("w.start", STAMP).alias("t"), "n")


@query("session_gap", "select user_id, strftime(min(ts), '%Y-%m-%d %H:%M') as t, count(*) as n from (select *, sum(new) over (partition by user_id order by ts) as sid from (select user_id, ts, case when ts - lag(ts) over (partition by user_id order by ts) < interval 2 hour then 0 else 1 end as new from events)) group by user_id, sid")
def sessions(spark, sf):
    e = table(spark, sf, "events").select("user_id", "ts")
    return e.groupBy("user_id", F.session_window("ts", "2 hours").alias("w")).agg(F.count(F.lit(1)).alias("n"), F.min("ts").alias("a")).select("user_id", F.date_format("a", STAMP).alias("t"), "n")
