"""Alignment, blocks, fills, measures, sign vectors, decomposition, recovery and baselines as queries."""

from __future__ import annotations

import functools

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import baselines, blocks, decompose, interpolate, metrics, recover, signvec
from ..operators.engine import Distributed, Local
from ..operators.panel import Panel, melt, pack, zscore
from ..sources import panels
from ..sources.tables import settle

QUERIES, ORACLES = {}, {}
STAMP = "yyyy-MM-dd HH:mm"


def query(name: str, sql: str | None = None):
    def add(fn):
        QUERIES[name] = fn
        if sql:
            ORACLES[name] = sql
        return fn

    return add


def shown(p: Panel, digits: int = 4) -> DataFrame:
    return melt(p).select(F.date_format(p.ts, STAMP).alias("t"), F.col("series").alias("s"), F.round("value", digits).alias("v"))


# --- the panels in SQL: p(ts, s, v), dense, NULL where missing --------------------------------


def _grid(source: str, step: str, names: str) -> str:
    return (
        f"{source}, n as ({names}), g as (select unnest(generate_series((select min(ts) from d), (select max(ts) from d), interval {step})) as ts), "
        "p as (select g.ts, n.s, cast(d.v as double) as v from g cross join n left join d on d.ts = g.ts and d.k = n.k)"
    )


def _sold(key: str) -> str:
    return _grid(
        f"d as (select date_trunc('day', l_shipdate) as ts, {key} as k, sum(l_quantity) as v from lineitem join part on l_partkey = p_partkey group by 1, 2)",
        "1 day",
        f"select {key} as k, 's' || (row_number() over (order by {key}) - 1) as s from (select distinct {key} from part)",
    )


BRAND, KIND = _sold("p_brand"), _sold("p_type")
EVENT = _grid("d as (select date_trunc('hour', ts) as ts, event_type as k, avg(value) as v from events group by 1, 2)", "1 hour", "select distinct event_type as k, event_type as s from events")
USER = _grid("d as (select date_trunc('day', ts) as ts, user_id % 12 as k, sum(value) as v from events group by 1, 2)", "1 day", "select range as k, 'u' || range as s from range(12)")
NATION = (
    "o as (select date_trunc('day', o_orderdate) as ts, c_nationkey as k, sum(o_totalprice) as v from orders join customer on o_custkey = c_custkey group by 1, 2), "
    "days as (select distinct ts from o), c as (select days.ts, k.range as k, coalesce(o.v, 0) as v from days cross join range(25) k left join o on o.ts = days.ts and o.k = k.range), "
    "p25 as (select ts, k, 's' || k as s, sum(v) over (partition by k order by ts) as v, row_number() over (partition by k order by ts) as t from c)"
)
FLAT = NATION + (
    ", f as (select k, avg(t) as mt, avg(v) as mv, regr_slope(v, t) as b from p25 group by k), "
    "p as (select p25.ts, p25.s, p25.t, v - mv - b * (t - mt) as v from p25 join f using (k))"
)
OUT = "select strftime(ts, '%Y-%m-%d %H:%M') as t, s, round(v, 4) as v from p"

query("align_event_hourly", f"with {EVENT} {OUT}")(lambda spark, sf: shown(panels.event_hourly(spark, sf)))
query("align_brand_daily", f"with {BRAND} {OUT}")(lambda spark, sf: shown(panels.brand_daily(spark, sf)))
query("align_type_daily", f"with {KIND} {OUT}")(lambda spark, sf: shown(panels.type_daily(spark, sf)))
query("align_user_daily", f"with {USER} {OUT}")(lambda spark, sf: shown(panels.user_daily(spark, sf)))
query("panel_nation_running", f"with {NATION} select strftime(ts, '%Y-%m-%d %H:%M') as t, s, round(v, 2) as v from p25")(lambda spark, sf: shown(panels.nation_running(spark, sf), 2))
query("panel_nation_detrended", f"with {FLAT} select strftime(ts, '%Y-%m-%d %H:%M') as t, s, round(v, 1) as v from p")(lambda spark, sf: shown(panels.nation_detrended(spark, sf), 1))


@query("zscore_brand_daily", f"with {BRAND}, z as (select ts, s, (v - avg(v) over (partition by s)) / stddev_samp(v) over (partition by s) as v from p) select strftime(ts, '%Y-%m-%d %H:%M') as t, s, round(v, 6) as v from z")
def zscore_brand(spark, sf):
    return shown(zscore(panels.brand_daily(spark, sf))[0], 6)


@query("missing_fraction_by_series", f"with {BRAND} select s as series, count(*) as n, count(*) - count(v) as missing, round((count(*) - count(v)) / count(*), 6) as share from p group by s")
def missing_fraction(spark, sf):
    return blocks.fraction(panels.brand_daily(spark, sf)).withColumn("share", F.round("share", 6))


@query("missing_positions", f"with {EVENT} select strftime(ts, '%Y-%m-%d %H:%M') as t, s from p where v is null")
def missing_positions(spark, sf):
    p = panels.event_hourly(spark, sf)
    return blocks.positions(p).select(F.date_format("ts", STAMP).alias("t"), F.col("series").alias("s"))


def _blocks_sql(panel: str) -> str:
    return (
        f"with {panel}, q as (select *, row_number() over (partition by s order by ts) as i from p), h as (select *, i - row_number() over (partition by s order by ts) as r from q where v is null) "
        "select s, strftime(min(ts), '%Y-%m-%d %H:%M') as a, strftime(max(ts), '%Y-%m-%d %H:%M') as b, count(*) as n from h group by s, r"
    )


def _blocks(p: Panel):
    return blocks.detect(p).select(F.col("series").alias("s"), F.date_format("start_ts", STAMP).alias("a"), F.date_format("end_ts", STAMP).alias("b"), F.col("length").alias("n"))


query("missing_blocks", _blocks_sql(EVENT))(lambda spark, sf: _blocks(panels.event_hourly(spark, sf)))
query("missing_blocks_brand", _blocks_sql(BRAND))(lambda spark, sf: _blocks(panels.brand_daily(spark, sf)))


# --- hidden blocks: first three detrended nations --------------------------------------------


def holed(spark, sf, frac: float = 0.2, overlap: str = "half", cols=("s0", "s1", "s2")) -> tuple[Panel, Panel]:
    p = panels.nation_detrended(spark, sf)
    p = p.with_df(settle(p.df))
    return p, blocks.inject(p, blocks.plan_blocks(p.df.count(), cols, frac, overlap))


def _holed_sql(frac: float, overlap: str) -> str:
    """Integer arithmetic as ``plan_blocks`` does it."""
    shift = {"none": "len", "half": "len // 2", "full": "0"}[overlap]
    return (
        f"{FLAT}, z as (select count(distinct ts) as n, cast(floor({frac} * count(distinct ts)) as bigint) as len, cast(floor(0.05 * count(distinct ts)) as bigint) as lead from p), "
        f"h as (select ts, s, t, v as truth, case when s in ('s0', 's1', 's2') and t > lead + cast(substr(s, 2) as int) * ({shift}) "
        f"and t <= least(lead + cast(substr(s, 2) as int) * ({shift}) + len, n) then null else v end as v from p, z)"
    )


for _overlap in ("none", "half", "full"):
    query(f"inject_blocks_nation_{_overlap}", f"with {_holed_sql(0.2, _overlap)} select strftime(ts, '%Y-%m-%d %H:%M') as t, s, round(v, 1) as v from h")(
        lambda spark, sf, o=_overlap: shown(holed(spark, sf, overlap=o)[1], 1)
    )

_NEAR = (
    "w as (select *, last_value({x} ignore nulls) over (partition by s order by ts rows between unbounded preceding and current row) as x0, "
    "last_value(v ignore nulls) over (partition by s order by ts rows between unbounded preceding and current row) as v0, "
    "first_value({x} ignore nulls) over (partition by s order by ts rows between current row and unbounded following) as x1, "
    "first_value(v ignore nulls) over (partition by s order by ts rows between current row and unbounded following) as v1 from q)"
)


def _fill_sql(panel: str, how: str, x: str = "i", table: str = "p", digits: int = 8, out: str | None = None) -> str:
    rule = {
        "linear": "coalesce(v, v0 + (v1 - v0) * (x - x0) / (x1 - x0), v0, v1, 0)",
        "locf": "coalesce(v, v0)",
        "nearest": "coalesce(v, case when v1 is null or x - x0 <= x1 - x then v0 else v1 end, v1)",
    }[how]
    q = f"q0 as (select *, row_number() over (partition by s order by ts) as i, epoch_us(ts) as e from {table}), q as (select *, cast({x} as double) as x, case when v is not null then cast({x} as double) end as xk from q0), "
    return f"with {panel}, {q}{_NEAR.format(x='xk')}, r as (select *, {rule} as filled from w) " + (out or f"select strftime(ts, '%Y-%m-%d %H:%M') as t, s, round(filled, {digits}) as v from r")


query("interpolate_linear_position", _fill_sql(EVENT, "linear"))(lambda spark, sf: shown(interpolate.linear(panels.event_hourly(spark, sf)), 8))
query("interpolate_linear_time", _fill_sql(KIND, "linear", "e"))(lambda spark, sf: shown(interpolate.linear(panels.type_daily(spark, sf), by="time"), 8))
query("interpolate_linear_chunked", _fill_sql(KIND, "linear"))(lambda spark, sf: shown(interpolate.linear(panels.type_daily(spark, sf), chunks=9), 8))
query("fill_locf", _fill_sql(EVENT, "locf"))(lambda spark, sf: shown(interpolate.locf(panels.event_hourly(spark, sf)), 8))
query("fill_nearest", _fill_sql(EVENT, "nearest"))(lambda spark, sf: shown(interpolate.nearest(panels.event_hourly(spark, sf)), 8))
query("fill_mean", f"with {EVENT}, r as (select ts, s, coalesce(v, avg(v) over (partition by s)) as v from p) select strftime(ts, '%Y-%m-%d %H:%M') as t, s, round(v, 4) as v from r")(lambda spark, sf: shown(interpolate.mean(panels.event_hourly(spark, sf))))


# --- measures ----------------------------------------------------------------------------------


def _pcc_sql(panel: str, table: str = "p", value: str = "v") -> str:
    return f"with {panel} select x.s as a, y.s as b, round(corr(x.{value}, y.{value}), 6) as pcc from {table} x join {table} y on x.ts = y.ts and cast(substr(x.s, 2) as int) < cast(substr(y.s, 2) as int) group by 1, 2"


query("pairwise_pcc_nation", _pcc_sql(FLAT))(lambda spark, sf: metrics.correlations(panels.nation_detrended(spark, sf)).withColumn("pcc", F.round("pcc", 6)))


@query(
    "pcc_bias_after_fill",
    _fill_sql(
        _holed_sql(0.2, "half"),
        "linear",
        table="h",
        out="select x.s as a, y.s as b, round(corr(x.v, y.v), 6) as before, round(corr(x.filled, y.filled), 6) as after from r x join r y on x.ts = y.ts and cast(substr(x.s, 2) as int) < cast(substr(y.s, 2) as int) group by 1, 2",
    ),
)
def pcc_bias(spark, sf):
    _, h = holed(spark, sf)
    before, after = metrics.correlations(h), metrics.correlations(interpolate.linear(h))
    return before.join(after.withColumnRenamed("pcc", "q"), ["a", "b"]).select("a", "b", F.round("pcc", 6).alias("before"), F.round("q", 6).alias("after"))


@query("rmse_linear_on_blocks", _fill_sql(_holed_sql(0.2, "half"), "linear", table="h", out="select round(sqrt(avg(pow(truth - filled, 2))), 2) as rmse, count(*) as n from r where v is null"))
def rmse_linear(spark, sf):
    p, h = holed(spark, sf)
    return metrics.rmse(p, interpolate.linear(h), h).select(F.round("rmse", 2).alias("rmse"), "n")


@query("frobenius_change", _fill_sql(_holed_sql(0.2, "half"), "linear", table="h", out="select round(sqrt(sum(pow(truth - filled, 2))), 0) as frobenius from r"))
def frobenius(spark, sf):
    p, h = holed(spark, sf)
    return metrics.frobenius(p, interpolate.linear(h)).select(F.round("frobenius", 0).alias("frobenius"))


# --- sign vectors and decomposition ------------------------------------------------------------

WIDE = f"with {KIND}, m as (select ts, " + ", ".join(f"coalesce(max(case when s = 's{i}' then v end), 0) as x{i}" for i in range(6)) + " from p group by ts)"


def _six(spark, sf) -> Panel:
    """Six series of sold quantity by type, holes as 0."""
    p = panels.type_daily(spark, sf)
    return p.with_df(p.df.na.fill(0.0))


def _matrix(p: Panel) -> np.ndarray:
    """A small panel on the driver, for the forms that need the matrix in memory."""
    return p.df.orderBy(p.ts).select(*p.cols).na.fill(0.0).toPandas().to_numpy(float)


def _rows(p: Panel) -> Distributed:
    """The engine's distributed form of a panel."""
    return Distributed(pack(p), len(p.cols))


@query("centroid_value_all_ones", WIDE + " select round(sqrt(" + " + ".join(f"pow(sum(x{i}), 2)" for i in range(6)) + "), 4) as value from m")
def centroid_all_ones(spark, sf):
    return spark.createDataFrame([(round(float(np.linalg.norm(_rows(_six(spark, sf)).start(None))), 4),)], "value double")


def _centred(prefix: str) -> str:
    return ", c as (select ts, " + ", ".join(f"x{i} - (select avg(x{i}) from m) as x{i}" for i in range(6)) + " from m)"


def _sign_passes(n: int) -> str:
    sql = WIDE + _centred("x") + ", s0 as (select 0.0::double as j, " + ", ".join(f"(select sum(case when x0 + 2 * x1 >= 0 then x{i} else -x{i} end) from c) as s{i}" for i in range(6)) + ")"
    dot = "(" + " + ".join(f"c.x{i} * s.s{i}" for i in range(6)) + ")"
    for k in range(1, n + 1):
        sql += f", s{k} as (select {k}.0::double as j, " + ", ".join(f"sum(case when {dot} >= 0 then c.x{i} else -c.x{i} end) as s{i}" for i in range(6)) + f" from c, s{k - 1} s)"
    return sql


_R = ", ".join(f"round(s{i}, 3) as s{i}" for i in range(6))


def _centre(p: Panel) -> Panel:
    """Columns less their means, by one aggregate."""
    means = p.df.agg(*[F.avg(c).alias(f"m_{c}") for c in p.cols])
    return p.with_df(p.df.crossJoin(F.broadcast(means)).select(p.ts, *[(F.col(c) - F.col(f"m_{c}")).alias(c) for c in p.cols]))


#: The first signs: those of x0 + 2 x1.
FIRST = np.array([1.0, 2, 0, 0, 0, 0])


@query("sign_pass_batch_2", _sign_passes(2) + f" select {_R}, round(sqrt({' + '.join(f'pow(s{i}, 2)' for i in range(6))}), 3) as value from s2")
def sign_pass_2(spark, sf):
    engine = _rows(_centre(_six(spark, sf)))
    s, _ = signvec.batch(engine, None, engine.score(None, FIRST).total, most=2)
    return spark.createDataFrame([(*[round(float(v), 3) for v in s], round(float(np.linalg.norm(s)), 3))], ", ".join(f"s{i} double" for i in range(6)) + ", value double")


@query("cd_component_1", _sign_passes(4) + f", nn as (select *, sqrt({' + '.join(f'pow(s{i}, 2)' for i in range(6))}) as r from s4) select {', '.join(f'round(s{i} / r, 6) as r{i}' for i in range(6))} from nn")
def cd_component_1(spark, sf):
    d = decompose.cd(_rows(_centre(_six(spark, sf))), 1, "batch", [FIRST], most=5)
    return spark.createDataFrame([tuple(round(float(v), 6) for v in d.r[:, 0])], ", ".join(f"r{i} double" for i in range(6)))


_TWO = "d as (select timestamp '1970-01-01' + to_days(cast(date_diff('day', date '1970-01-01', cast(ts as date)) // 2 * 2 as integer)) as ts, user_id % 12 as k, sum(value) as v from events group by 1, 2)"
_TWELVE = "select range as k, 'u' || range as s from range(12)"
_BITS = (
    f"with {_grid(_TWO, '2 day', _TWELVE)}, m as (select ts, row_number() over (order by ts) - 1 as i, " + ", ".join(f"coalesce(max(case when s = 'u{j}' then v end), 0) as x{j}" for j in range(12)) + " from p group by ts), "
    "z as (select range as code from range(cast(pow(2, (select count(*) - 1 from m)) as bigint))), "
    "v as (select code, " + ", ".join(f"sum(case when (code >> i) & 1 = 1 then -x{j} else x{j} end) as s{j}" for j in range(12)) + " from z cross join m group by code) "
    "select round(sqrt(max(" + " + ".join(f"pow(s{j}, 2)" for j in range(12)) + ")), 4) as value from v"
)


@query("sign_vector_exact", _BITS)
def sign_exact(spark, sf):
    """All sign vectors of a month's value in two-day steps, 16 rows at most whatever the number of events."""
    x = _matrix(panels.user_daily(spark, sf, days=2))
    z = signvec.exact(x)
    return spark.createDataFrame([(round(signvec.centroid_value(x, z), 4),)], "value double")


def _values(spark, rows) -> DataFrame:
    return spark.createDataFrame([(a, float(b), int(c)) for a, b, c in rows], "method string, value double, steps long")


@query("sign_vector_one_flip")
def sign_one_flip(spark, sf):
    x = _matrix(_centre(_six(spark, sf)))
    z, flips = signvec.one_flip(x)
    return _values(spark, [("one_flip", signvec.centroid_value(x, z), flips)])


@query("sign_vector_candidate")
def sign_candidate(spark, sf):
    x = _matrix(_centre(_six(spark, sf)))
    out = []
    for name in ("batch", "candidate"):
        s, passes = signvec.METHODS[name](Local(x, np.zeros(x.shape, bool)))
        out.append((name, np.linalg.norm(s), passes))
    return _values(spark, out)


@query("cd_full_reconstruction", WIDE + " select strftime(ts, '%Y-%m-%d %H:%M') as t, " + ", ".join(f"round(x{i}, 4) + 0.0 as s{i}" for i in range(6)) + " from m")
def cd_full(spark, sf):
    """All m components give the input back: L R^T, row by row, in expressions over the literal R."""
    p = _six(spark, sf)
    d = decompose.cd(_rows(p), sign="batch")
    packed = p.df.select(p.ts, F.array(*p.cols).alias("x"))
    back = recover.lowrank(packed, d.r)
    return back.select(F.date_format(p.ts, STAMP).alias("t"), *[(F.round(F.col("x")[i], 4) + F.lit(0.0)).alias(c) for i, c in enumerate(p.cols)])


@query("cd_truncated_error_by_k")
def cd_truncated(spark, sf):
    """Norm of what is left after k components, CD and SVD, on the embedding coordinates."""
    engine = _rows(panels.embedding_dims(spark, sf))
    r, v = decompose.cd(engine, 4, "batch").r, decompose.svd(engine, 4)
    rows = [(k, decompose.left(engine, r[:, :k]), decompose.left(engine, v[:, :k])) for k in (1, 2, 3, 4)]
    return spark.createDataFrame(rows, "k int, cd double, svd double")


# --- recovery ----------------------------------------------------------------------------------


def _rank1_sql() -> str:
    """Three series, rank 1, two rounds, one batch sign pass a round, unrolled."""
    cols = ("a", "b", "c")
    sql = _fill_sql(_holed_sql(0.2, "half"), "linear", table="h", out=" ")
    sql = sql.rstrip() + (
        ", st as (select s, avg(v) as mu, stddev_samp(v) as sd from r where s in ('s0', 's1', 's2') group by s), "
        "y0 as (select ts, " + ", ".join(f"max(case when r.s = 's{i}' then (filled - mu) / sd end) as {c}, bool_or(r.s = 's{i}' and v is null) as m{c}" for i, c in enumerate(cols)) + " from r join st using (s) group by ts)"
    )
    for k in (1, 2):
        sql += (
            f", g{k} as (select " + ", ".join(f"sum({c}) as {c}" for c in cols) + f" from y{k - 1}), "
            f"h{k} as (select " + ", ".join(f"sum(case when y.a * g.a + y.b * g.b + y.c * g.c >= 0 then y.{c} else -y.{c} end) as {c}" for c in cols) + f" from y{k - 1} y, g{k} g), "
            f"n{k} as (select a / sqrt(a*a+b*b+c*c) as a, b / sqrt(a*a+b*b+c*c) as b, c / sqrt(a*a+b*b+c*c) as c from h{k}), "
            f"y{k} as (select y.ts, " + ", ".join(f"case when y.m{c} then (y.a * n.a + y.b * n.b + y.c * n.c) * n.{c} else y.{c} end as {c}, y.m{c}" for c in cols) + f" from y{k - 1} y, n{k} n)"
        )
    own = [f"round(y2.{c} * {c}_.sd + {c}_.mu, 1) + 0.0 as {c}" for c in cols]
    return sql + " select strftime(ts, '%Y-%m-%d %H:%M') as t, " + ", ".join(own) + " from y2" + "".join(f" join st {c}_ on {c}_.s = 's{i}'" for i, c in enumerate(cols))


def _rank1(spark, sf, path):
    """Two rounds of rank 1 with one pass a sign vector from all +1, as unrolled in the SQL."""
    _, h = holed(spark, sf)
    got = recover.recover(h.take(("s0", "s1", "s2")), k=1, max_iter=2, eps=0.0, sign="batch", warm=False, sign_passes=1, path=path).panel
    return got.df.select(F.date_format("ts", STAMP).alias("t"), *[(F.round(f"s{i}", 1) + F.lit(0.0)).alias(c) for i, c in enumerate("abc")])


query("recover_rank1_2rounds", _rank1_sql())(functools.partial(_rank1, path="local"))
query("recover_rank1_2rounds_distributed", _rank1_sql())(functools.partial(_rank1, path="distributed"))


def _recovered(spark, sf, **options):
    _, h = holed(spark, sf)
    return shown(recover.recover(h, **options).panel, 2)


query("recover_nation_m_minus_1")(functools.partial(_recovered, k="m-1"))
query("recover_nation_auto")(functools.partial(_recovered, k="auto"))
query("recover_lowrank_output")(functools.partial(_recovered, k=3, returns="lowrank"))
query("recover_reference_series")(functools.partial(_recovered, k=3, references=("s9", "s10", "s11")))
query("recover_accelerated")(functools.partial(_recovered, k=2, inner="solve"))
query("recover_batch_signs")(functools.partial(_recovered, k=3, sign="batch"))
query("recover_one_flip_signs")(functools.partial(_recovered, k=2, sign="one_flip", max_iter=10))
query("recover_cold_start")(functools.partial(_recovered, k=3, warm=False))
query("recover_distributed")(functools.partial(_recovered, k=1, path="distributed", max_iter=3))
query("recover_distributed_accelerated")(functools.partial(_recovered, k=1, path="distributed", max_iter=3, inner="solve"))


@query("recovery_trace")
def recovery_trace(spark, sf):
    """The change of each round and the passes over the rows that all took, on both paths."""
    _, h = holed(spark, sf)
    rows = []
    for path in ("local", "distributed"):
        got = recover.recover(h, k=2, max_iter=4, path=path)
        rows += [(path, i + 1, float(c), got.k, got.passes) for i, c in enumerate(got.trace)]
    return spark.createDataFrame(rows, "path string, round int, change double, k int, passes int")


@query("recover_complete_panel_unchanged", f"with {FLAT} select strftime(ts, '%Y-%m-%d %H:%M') as t, s, round(v, 1) as v from p")
def recover_complete(spark, sf):
    """A panel without holes is a fixed point."""
    return shown(recover.recover(panels.nation_detrended(spark, sf), k=3).panel, 1)


@query("recover_time_range")
def recover_time_range(spark, sf):
    _, h = holed(spark, sf)
    part = h.take(("s0", "s2", "s6")).between("1995-01-01 00:00:00", "1995-12-31 00:00:00")
    return shown(recover.recover(part, k=2).panel, 2)


@query("recover_table_function")
def recover_table_function(spark, sf):
    """The SQL table function over a sub-query of chosen columns."""
    _, h = holed(spark, sf)
    recover.register_table_function(spark)
    h.df.createOrReplaceTempView("_holed_nations")
    return spark.sql("SELECT * FROM recover_blocks(TABLE(SELECT ts, s0, s2, s6 FROM _holed_nations), '2', 1e-5)")


@query("recover_groups_by_region")
def recover_groups(spark, sf):
    """Hourly means per event kind, recovered separately for each half of the users."""
    p = panels.event_hourly(spark, sf)
    groups = p.df.withColumn("g", F.dayofmonth("ts") % 2)
    return recover.recover_groups(groups, "g", "ts", p.cols, k=2)


@query("recover_natural_holes")
def recover_natural(spark, sf):
    """Brands' sales with their own missing days."""
    return shown(recover.recover(panels.brand_daily(spark, sf), k=1, max_iter=30).panel, 2)


# --- baselines ---------------------------------------------------------------------------------


@query("relational_drop_branch", f"with {KIND}, w as (select ts, " + ", ".join(f"max(case when s = 's{i}' then v end) as s{i}" for i in range(6)) + " from p group by ts) select strftime(ts, '%Y-%m-%d %H:%M') as t, s0, s1 from w where s0 is not null and s1 is not null")
def relational_drop(spark, sf):
    got = baselines.relational(panels.type_daily(spark, sf), alpha=0.0, needed=("s0", "s1"))
    return got.df.select(F.date_format("ts", STAMP).alias("t"), "s0", "s1")


query("relational_impute_tree")(lambda spark, sf: shown(baselines.relational(panels.type_daily(spark, sf), alpha=1.0, rounds=1), 2))
query("bayes_mixture_fill")(lambda spark, sf: shown(baselines.bayes(panels.type_daily(spark, sf), clusters=4, sweeps=6), 2))


@query("export_roundtrip_locf", _fill_sql(EVENT, "locf"))
def export_roundtrip(spark, sf):
    def work(frame):
        cols = frame.columns[1:]
        frame[cols] = frame[cols].ffill()
        return frame

    p = panels.event_hourly(spark, sf)
    got = baselines.export_roundtrip(p, work)
    return shown(got.with_df(got.df.withColumn("ts", F.col("ts").cast("timestamp_ntz"))), 8)


@query("rmse_all_methods")
def rmse_all(spark, sf):
    """Every method's error on the same hidden blocks, in units of each series' deviation."""
    from .. import workloads

    p = workloads.standard(panels.nation_detrended(spark, sf))
    return workloads.compare(spark, p, blocks.plan_blocks(p.df.count(), ("s0", "s1", "s2"), 0.1, "half"), 0.1)


def _experiment(name: str):
    def go(spark, sf):
        from .. import workloads

        return getattr(workloads, name)(spark, sf)

    return go


for _name in ("missing_sweep", "length_sweep", "series_sweep", "scaling", "overlap_modes", "negative_correlation", "wide_panel", "long_panel", "chosen_range"):
    query(f"experiment_{_name}")(_experiment(_name))


@query("stream_recovery_events")
def stream_recovery(spark, sf):
    """Six-hour means of events by kind, repaired slot by slot as the watermark closes them, with a basis of the batch's history."""
    from ..streaming import recovery as streaming

    return streaming.replay(spark, f"{sf}/events.parquet", panels.event_hourly(spark, sf, 6 * panels.HOUR), "event_type", "value", "6 hours", "1 day")


