"""Sign searches by looks against those by passes over all rows."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from blockfill.operators import engine, recover
from blockfill.plans.globalscan import first_rows, number_rows


def holed(n=12_000, m=6):
    rng = np.random.default_rng(5)
    at = np.arange(n)[:, None]
    x = np.sin(at * [0.001, 0.0023, 0.0071]) @ rng.normal(size=(3, m)) + 0.1 * rng.normal(size=(n, m))
    x[:7] = 0.0
    x[1000:4000, 0] = np.nan
    x[2500:5500, 1] = np.nan
    return x


@pytest.mark.parametrize("k", [3, "m-1"])
def test_in_memory_looks_find_what_passes_find(monkeypatch, k):
    x, looks, told = holed(), [], engine.Look.told
    monkeypatch.setattr(engine.Look, "told", lambda self: looks.append(1) or told(self))
    got, new = recover.recover_array(x, k=k, most=40)
    monkeypatch.setattr(engine, "LOOK_ROWS", len(x) + 1)
    seen = len(looks)
    want, old = recover.recover_array(x, k=k, most=40)
    assert new.passes == old.passes and len(new.trace) == len(old.trace) and seen == len(looks)
    assert np.allclose(new.trace, old.trace, rtol=1e-6, atol=1e-9) and np.allclose(got, want, atol=1e-8)
    assert 0 < seen < old.passes / 3


def test_a_look_with_too_many_near_rows_keeps_the_nearest():
    x = np.random.default_rng(1).normal(size=(5000, 4))
    u, v = np.eye(4)[:, :1], np.array([1.0, 1e-4, 0, 0])
    look = engine.Look(u, np.eye(4), np.array([0.5]), 50)
    look.add(x)
    totals, rows, reach, _, n, _ = look.told()
    assert len(rows[0]) == 50 and n == 5000 and np.linalg.norm(v - u[:, 0]) < reach[0] < 0.5
    near = totals[0] + (engine.signs(rows[0] @ v) - engine.signs(rows[0] @ u[:, 0])) @ rows[0]
    assert np.allclose(near, engine.signs(x @ v) @ x)


def test_distributed_rounds_scan_less_often_than_they_pass(spark):
    x = holed()
    cols = [f"s{j}" for j in range(x.shape[1])]
    rows = [(i, [0.0 if np.isnan(v) else float(v) for v in r], [bool(np.isnan(v)) for v in r]) for i, r in enumerate(x)]
    df = spark.createDataFrame(rows, "ts long, x array<double>, miss array<boolean>").repartition(3)
    far = engine.Distributed(df, len(cols))
    r, trace, passes = recover.loop(far, 3, 1e-5, 10)
    near = engine.Local(np.nan_to_num(x), np.isnan(x))
    r2, trace2, passes2 = recover.loop(near, 3, 1e-5, 10)
    assert passes == passes2 and np.allclose(r, r2, atol=1e-8) and np.allclose(trace, trace2, rtol=1e-6)
    assert far.passes < passes / 2
    back = far.filled().orderBy("ts").select("x", "miss").toPandas()
    assert np.allclose(np.array([*back["x"]]), near.x, atol=1e-8) and np.array_equal(np.array([*back["miss"]], bool), np.isnan(x))


def test_first_rows_sorts_only_what_it_numbers(spark):
    df = spark.range(2000).select(F.expr("(id * 7919) % 500").alias("k"), F.col("id").alias("b"))
    want = number_rows(df, ["k", "b"], "i", 10).where("i <= 630").orderBy("i").collect()
    assert first_rows(df, ["k", "b"], 630, "i", 10).orderBy("i").collect() == want and len(want) == 630


def test_only_series_with_holes_are_given_neighbours(spark):
    from blockfill.operators import interpolate
    from blockfill.operators.panel import Panel

    df = spark.range(1, 61).select(F.col("id").alias("ts"), F.sin("id").alias("a"), F.when(~F.col("id").between(20, 29), F.cos("id")).alias("b"))
    p = Panel(df, "ts", ("a", "b"))
    assert interpolate.with_holes(p) == ("b",)
    x = np.array([[r.a, np.nan if r.b is None else r.b] for r in df.orderBy("ts").collect()])
    got = interpolate.linear(p, chunks=4).df.orderBy("ts").collect()
    assert np.allclose([[r.a, r.b] for r in got], recover.interpolated(x))
    none = interpolate.linear(p.take(("a",)), chunks=4).df.orderBy("ts").collect()
    assert np.allclose([r.a for r in none], x[:, 0])
