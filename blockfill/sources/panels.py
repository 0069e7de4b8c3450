"""Panels of the experiments, built from the given tables."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.panel import Panel, align, bucket
from ..plans.globalscan import first_rows, number_rows, scan
from .tables import settle, table

DAY, HOUR = 86_400, 3_600
TYPES = ("ECONOMY", "STANDARD", "PROMO", "SMALL", "MEDIUM", "LARGE")


def _names(values, head: str) -> dict:
    return {v: f"{head}{i}" for i, v in enumerate(values)}


def distinct(df: DataFrame, column: str) -> list:
    """The series' keys, a dimension of known small size (brands, types, event kinds)."""
    return sorted(r[0] for r in df.select(column).distinct().limit(10_000).collect())


def brand_daily(spark: SparkSession, sf: str, key: str = "p_brand") -> Panel:
    """Sold quantity per brand (or type) and day: many natural holes."""
    part = table(spark, sf, "part").select("p_partkey", key)
    sold = table(spark, sf, "lineitem").select("l_partkey", "l_shipdate", "l_quantity").join(part, F.col("l_partkey") == F.col("p_partkey"))
    return align(sold, "l_shipdate", key, "l_quantity", DAY, _names(distinct(part, key), "s"), "sum")


def type_daily(spark: SparkSession, sf: str) -> Panel:
    return brand_daily(spark, sf, "p_type")


def nation_running(spark: SparkSession, sf: str, nations: int = 25) -> Panel:
    """Running total of order value per nation, one row per day that has orders."""
    customer = table(spark, sf, "customer").select("c_custkey", "c_nationkey")
    orders = table(spark, sf, "orders").select("o_custkey", "o_orderdate", "o_totalprice").join(customer, F.col("o_custkey") == F.col("c_custkey"))
    cols = [f"s{i}" for i in range(nations)]
    daily = orders.groupBy(bucket("o_orderdate", DAY).alias("ts")).agg(*[F.coalesce(F.sum(F.when(F.col("c_nationkey") == i, F.col("o_totalprice"))), F.lit(0.0)).alias(c) for i, c in enumerate(cols)])
    run = scan(daily, ["ts"], {f"r_{c}": ("sum", c) for c in cols})
    return Panel(run.select("ts", *[F.col(f"r_{c}").alias(c) for c in cols]), "ts", tuple(cols))


def nation_detrended(spark: SparkSession, sf: str, nations: int = 25) -> Panel:
    """Running totals less their least-squares line over the row number."""
    p = nation_running(spark, sf, nations)
    rows = number_rows(p.df, ["ts"], "t").withColumn("t", F.col("t").cast("double"))
    fit = rows.agg(F.avg("t").alias("mt"), *[F.regr_slope(F.col(c), F.col("t")).alias(f"b_{c}") for c in p.cols], *[F.avg(c).alias(f"m_{c}") for c in p.cols])
    flat = rows.crossJoin(F.broadcast(fit))
    return p.with_df(flat.select("ts", *[(F.col(c) - F.col(f"m_{c}") - F.col(f"b_{c}") * (F.col("t") - F.col("mt"))).alias(c) for c in p.cols]))


def event_hourly(spark: SparkSession, sf: str, seconds: int = HOUR) -> Panel:
    """Mean event value per kind and hour."""
    events = table(spark, sf, "events")
    kinds = distinct(events, "event_type")
    return align(events, "ts", "event_type", "value", seconds, {k: k for k in kinds}, "avg")


def user_daily(spark: SparkSession, sf: str, groups: int = 12, days: int = 1) -> Panel:
    """Event value of all users, in ``groups`` by the rest of their number, per day (or several)."""
    events = table(spark, sf, "events").withColumn("g", F.col("user_id") % groups)
    return align(events, "ts", "g", "value", days * DAY, {i: f"u{i}" for i in range(groups)}, "sum")


def embedding_dims(spark: SparkSession, sf: str) -> Panel:
    """Embedding coordinates as series, vectors as time points: no correlation to use."""
    df = table(spark, sf, "embeddings")
    at = F.expr("TIMESTAMP_NTZ'2000-01-01 00:00:00' + make_dt_interval(cast(vec_id as int))")
    return Panel(df.select(at.alias("ts"), *[F.col("embedding")[i].cast("double").alias(f"d{i}") for i in range(64)]), "ts", tuple(f"d{i}" for i in range(64)))


def mixed_rows(spark: SparkSession, sf: str) -> int:
    """Rows that the tables of ``mixed_panel`` have for it."""
    return min(table(spark, sf, t).count() for t in ("events", "lineitem", "orders"))


def mixed_panel(spark: SparkSession, sf: str, n: int | None = None, m: int = 12, noise: float = 0.05, seed: int = 7) -> Panel:
    """Four factors (a sine and running sums of standardised columns of three tables, in key order) under fixed loadings, with noise; as long as the
    shortest of the tables unless a length is asked for."""
    n = mixed_rows(spark, sf) if n is None else n
    rng = np.random.default_rng(seed)
    loads = rng.normal(size=(4, m))

    def factor(name: str, value: str, order: list[str], out: str) -> DataFrame:
        t = table(spark, sf, name).select(*order, F.col(value).alias("v"))
        first = settle(first_rows(t, order, n, "i"))
        stats = first.agg(F.avg("v").alias("mu"), F.stddev_samp("v").alias("sd"))
        z = first.crossJoin(F.broadcast(stats)).select("i", ((F.col("v") - F.col("mu")) / F.col("sd")).alias("z"))
        run = settle(scan(z, ["i"], {"w": ("sum", "z")}))
        size = run.agg(F.stddev_samp("w").alias("s"), F.avg("w").alias("c"))
        return run.crossJoin(F.broadcast(size)).select("i", ((F.col("w") - F.col("c")) / F.col("s")).alias(out))

    a = factor("events", "value", ["event_id"], "f1")
    b = factor("lineitem", "l_quantity", ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey"], "f2")
    c = factor("orders", "o_totalprice", ["o_orderkey"], "f3")
    rows = a.join(b, "i").join(c, "i").withColumn("f0", F.sin(F.col("i") * F.lit(2 * np.pi * 8 / n)) * F.lit(np.sqrt(2.0)))
    out = []
    for j in range(m):
        # Normal noise from two hashed uniforms, the same wherever the row is computed.
        u, v = (F.pmod(F.xxhash64("i", F.lit(j), F.lit(k)), F.lit(1 << 30)) / F.lit(float(1 << 30)) for k in (1, 2))
        g = F.sqrt(-2 * F.log(u + F.lit(1e-12))) * F.cos(v * F.lit(2 * np.pi))
        x = sum((F.col(f"f{k}") * F.lit(float(loads[k, j])) for k in range(1, 4)), F.col("f0") * F.lit(float(loads[0, j])))
        out.append((x + g * F.lit(float(noise * np.abs(loads[:, j]).sum()))).alias(f"s{j}"))
    at = F.expr("TIMESTAMP_NTZ'2010-01-01 00:00:00' + make_dt_interval(0, 0, cast(30 * i as int))")
    return Panel(rows.select(at.alias("ts"), *out), "ts", tuple(f"s{j}" for j in range(m)))


def daily_sales(spark: SparkSession, sf: str) -> DataFrame:
    """d, gross, n_orders per day of orders."""
    o = table(spark, sf, "orders")
    return o.groupBy(F.to_date("o_orderdate").alias("d")).agg(F.sum("o_totalprice").alias("gross"), F.count(F.lit(1)).alias("n_orders"))
