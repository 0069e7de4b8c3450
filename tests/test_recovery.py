"""Invariants of alignment, sign vectors, decomposition and recovery."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from blockfill.operators import baselines, blocks, decompose, interpolate, recover, signvec
from blockfill.operators.engine import Distributed, Local
from blockfill.operators.panel import Panel, moments, pack
from blockfill.streaming.recovery import Basis, fit


def frame(spark, x):
    rows = [(i, *[None if np.isnan(v) else float(v) for v in r]) for i, r in enumerate(x)]
    cols = tuple(f"s{j}" for j in range(x.shape[1]))
    df = spark.createDataFrame(rows, "i int, " + ", ".join(f"{c} double" for c in cols))
    return Panel(df.select(F.expr("TIMESTAMP_NTZ'2020-01-01' + make_dt_interval(i)").alias("ts"), *cols), "ts", cols)


def mixed(n=400, m=6, k=2, noise=0.02, seed=3):
    rng = np.random.default_rng(seed)
    f = np.cumsum(rng.normal(size=(n, k)), 0)
    f = (f - f.mean(0)) / f.std(0)
    return f @ rng.normal(size=(k, m)) + noise * rng.normal(size=(n, m))


@pytest.mark.parametrize("seed", range(6))
def test_sign_vectors(seed):
    x = np.random.default_rng(seed).normal(size=(12, 4))
    best = signvec.centroid_value(x, signvec.exact(x))
    z, _ = signvec.one_flip(x)
    assert signvec.centroid_value(x, z) <= best + 1e-9 and signvec.optimal(x, x.T @ z)
    s, _ = signvec.candidate(signvec.local(x))
    assert np.linalg.norm(s) <= best + 1e-9 and signvec.optimal(x, s)
    b, _ = signvec.batch(signvec.local(x))
    assert np.linalg.norm(x.sum(0)) - 1e-9 <= np.linalg.norm(b) <= best + 1e-9


def test_decomposition_is_exact_and_orthonormal():
    x = np.random.default_rng(1).normal(size=(60, 5))
    for sign in signvec.METHODS:
        d = decompose.cd(Local(x, np.zeros(x.shape, bool)), sign=sign)
        assert np.allclose(d.r.T @ d.r, np.eye(5)) and np.allclose(decompose.reconstruct(x, d.r), x)
    rank1 = np.outer(np.arange(1.0, 9), [1, 2, 3.0])
    assert decompose.cd(Local(rank1, np.zeros(rank1.shape, bool))).r.shape[1] == 1


def test_recovery_beats_lines_on_shared_factors():
    x = mixed()
    h = x.copy()
    for c, start, n in blocks.plan_blocks(len(x), (0, 1), 0.2, "half"):
        h[start : start + n, c] = np.nan
    miss = np.isnan(h)
    error = lambda y: np.sqrt(np.mean((y[miss] - x[miss]) ** 2))
    full, result = recover.recover_array(h, k=2)
    assert np.array_equal(full[~miss], h[~miss]) and np.isfinite(full).all()
    assert error(full) < 0.6 * error(recover.interpolated(h)) and result.trace[-1] < 1e-5
    assert error(recover.recover_array(h, k="auto")[0]) < 0.6 * error(recover.interpolated(h))
    fast, quick = recover.recover_array(h, k=2, inner="solve")
    assert np.allclose(fast, full, atol=1e-3) and len(quick.trace) <= len(result.trace)
    order = [3, 0, 5, 1, 2, 4]
    assert np.allclose(recover.recover_array(h[:, order], k=2)[0], full[:, order], atol=1e-3)


def test_edges():
    x = mixed(50)
    assert np.array_equal(recover.recover_array(x, k=2)[0], x)
    h = x.copy()
    h[:, 0], h[0, 1], h[-1, 2], h[10] = np.nan, np.nan, np.nan, np.nan
    assert np.isfinite(recover.recover_array(h, k=2)[0]).all()
    one = np.array([[1.0], [np.nan], [3.0]])
    assert recover.recover_array(one)[0][1, 0] == pytest.approx(2.0)
    flat = np.array([[5.0, 1], [np.nan, 2], [5.0, 4]])
    assert np.isfinite(recover.recover_array(flat, k=1)[0]).all()
    with pytest.raises(ValueError):
        blocks.plan_blocks(10, ("a",), 1.0)


def test_local_and_distributed_agree(spark):
    x = mixed(120, 4)
    h = x.copy()
    h[30:50, 0], h[45:60, 1] = np.nan, np.nan
    p = frame(spark, h)
    a = recover.recover(p, k=2, path="local", max_iter=4, sign="batch").panel.df.orderBy("ts").toPandas().iloc[:, 1:].to_numpy(float)
    got = recover.recover(p, k=2, path="distributed", max_iter=4, sign="batch")
    b = got.panel.df.orderBy("ts").toPandas().iloc[:, 1:].to_numpy(float)
    assert np.allclose(a, b, atol=1e-6) and got.path == "distributed" and len(got.trace) == 4
    s = mixed(40, 3)
    engine = Distributed(pack(frame(spark, s)), 3)
    found, _ = signvec.candidate(engine)
    assert np.allclose(np.abs(found), np.abs(signvec.candidate(signvec.local(s))[0]))


def plain_recovery(h, k, rounds, lowrank=False):
    """The loop written out: standardise, straight lines, then components by re-signing all rows until no sign changes."""
    mean, sd = np.nanmean(h, 0), np.nanstd(h, 0, ddof=1)
    z, miss = (h - mean) / sd, np.isnan(h)
    for j in range(z.shape[1]):
        at = np.flatnonzero(~miss[:, j])
        z[:, j] = np.interp(np.arange(len(z)), at, z[at, j])
    sums = [None] * k
    for _ in range(rounds):
        left, r = z.copy(), []
        for j in range(k):
            s = left.sum(0) if sums[j] is None else sums[j] - sum((c * (c @ sums[j]) for c in r), np.zeros(len(left[0])))
            old = None
            while True:
                sign = np.where(left @ s >= 0, 1, -1)
                s = sign @ left
                if old is not None and (sign == old).all():
                    break
                old = sign
            sums[j] = s
            r.append(s / np.linalg.norm(s))
            left = left - np.outer(left @ r[-1], r[-1])
        r = np.array(r).T
        z = np.where(miss, z @ r @ r.T, z)
    out = z @ r @ r.T if lowrank else z
    return out * sd + mean


def test_recovery_against_the_loop_written_out(spark):
    x = mixed(150, 5)
    h = x.copy()
    h[20:60, 0], h[50:80, 2], h[149, 4] = np.nan, np.nan, np.nan
    for k in (1, 2, 4):
        got, result = recover.recover_array(h, k=k, most=6, sign="batch", eps=0)
        assert np.allclose(got, plain_recovery(h, k, 6), atol=1e-8) and len(result.trace) == 6
    assert np.allclose(recover.recover_array(h, k="m-1", most=4, sign="batch", eps=0)[0], plain_recovery(h, 4, 4), atol=1e-8)
    assert np.allclose(recover.recover_array(h, k=2, most=5, sign="batch", eps=0, returns="lowrank")[0], plain_recovery(h, 2, 5, True), atol=1e-8)
    assert np.allclose(recover.recover_array(h, k=1, most=1, sign="batch", warm=False)[0], plain_recovery(h, 1, 1), atol=1e-8)
    some = recover.recover(frame(spark, h), k=2, max_iter=5, sign="batch", eps=0, references=("s1", "s3")).panel
    assert some.cols == ("s0", "s2", "s4")
    assert np.allclose(some.df.orderBy("ts").toPandas().iloc[:, 1:].to_numpy(float), plain_recovery(h, 2, 5)[:, [0, 2, 4]], atol=1e-8)
    warm, cold = recover.recover_array(h, k=2)[1], recover.recover_array(h, k=2, warm=False)[1]
    assert warm.trace[-1] < 1e-5 and cold.trace[-1] < 1e-5 and warm.passes < cold.passes
    part = recover.recover(frame(spark, h).between("2020-01-11", "2020-04-29"), k=1, max_iter=3, sign="batch", eps=0).panel
    assert np.allclose(part.df.orderBy("ts").toPandas().iloc[:, 1:].to_numpy(float), plain_recovery(h[10:120], 1, 3), atol=1e-8)


def values_of(panel):
    rows = panel.df.toPandas()
    return np.sort(np.round(rows.iloc[:, 1:].to_numpy(float), 6), axis=0), len(rows)


def test_both_paths_with_repeated_and_null_times(spark, monkeypatch):
    monkeypatch.setattr(recover, "LARGEST", 2)
    monkeypatch.setattr(recover, "TRIAL_ROUNDS", 2)
    x = mixed(90, 4)
    h = x.copy()
    h[20:40, 0], h[33:50, 1] = np.nan, np.nan
    p = frame(spark, h)
    twice = p.with_df(p.df.union(p.df.withColumn("s2", F.col("s2") + 0.01)).withColumn("ts", F.when(F.dayofmonth("ts") != 7, F.col("ts"))))
    for options in ({"k": 1, "inner": "solve"}, {"k": 2, "returns": "lowrank"}, {"k": 2}):
        a, b = (recover.recover(twice, path=path, max_iter=3, **options) for path in ("local", "distributed"))
        assert a.k == b.k and a.r.shape == b.r.shape == (4, a.k) and len(a.trace) == len(b.trace) > 0 or a.k == 0
        (va, na), (vb, nb) = values_of(a.panel), values_of(b.panel)
        assert na == nb == 180 and np.allclose(va, vb, atol=1e-5)
        if options.get("returns") is None:
            known = twice.df.select("s2").toPandas().s2.to_numpy()
            assert np.array_equal(np.sort(b.panel.df.select("s2").toPandas().s2.to_numpy()), np.sort(known))
    in_order = twice.df.toPandas().sort_values(["ts", *p.cols], na_position="first")[list(p.cols)].to_numpy(float)
    in_order = (in_order - np.nanmean(in_order, 0)) / np.nanstd(in_order, 0, ddof=1)
    assert recover.choose_k(in_order) == recover.choose_k_by_rows(twice, moments(twice), 1e-5, "candidate") > 0
    start = recover.recover(p, k=1, path="distributed", max_iter=2, sample_start=True)
    assert start.panel.df.count() == 90 and len(start.trace) == 2
    with pytest.raises(ValueError, match="one_flip"):
        recover.recover(p, k=1, path="distributed", sign="one_flip")
    empty = recover.recover(p.with_df(p.df.where("false")), k=2)
    assert empty.panel.df.count() == 0 and empty.k == 0


def test_interpolation(spark):
    x = np.array([[np.nan, 1, np.nan], [2.0, np.nan, np.nan], [np.nan, np.nan, np.nan], [6.0, 4, np.nan], [np.nan, 5, np.nan]])
    p = frame(spark, x)
    want = [[2, 1, 0], [2, 2, 0], [4, 3, 0], [6, 4, 0], [6, 5, 0]]
    for chunks in (1, 3):
        got = interpolate.linear(p, chunks=chunks).df.orderBy("ts").toPandas().iloc[:, 1:].to_numpy(float)
        assert np.allclose(got, want)
    carried = interpolate.locf(p, chunks=2).df.orderBy("ts").toPandas()
    assert np.isnan(carried.s0[0]) and list(carried.s0[1:]) == [2, 2, 6, 6]


def test_blocks_of_the_sales_excerpt(spark):
    x = np.array([[0.054, 0.068, np.nan], [np.nan, np.nan, np.nan], [np.nan, 0.061, np.nan], [np.nan, np.nan, 0.047]])
    p = frame(spark, x)
    got = {(r.series, str(r.start_ts)[:10], r.length) for r in blocks.detect(p).collect()}
    assert got == {("s0", "2020-01-02", 3), ("s1", "2020-01-02", 1), ("s1", "2020-01-04", 1), ("s2", "2020-01-01", 3)}
    assert np.isfinite(recover.recover(p, k=1).panel.df.toPandas().iloc[:, 1:].to_numpy(float)).all()


def test_table_function_equals_the_api(spark):
    h = mixed(60, 3)
    h[10:20, 0] = np.nan
    p = frame(spark, h)
    recover.register_table_function(spark)
    p.df.createOrReplaceTempView("_holes")
    a = spark.sql("SELECT * FROM recover_blocks(TABLE(SELECT ts, s0, s1, s2 FROM _holes), '2', 1e-5)").orderBy("ts").toPandas()
    b = recover.recover(p, k=2).panel.df.orderBy("ts").toPandas()
    assert np.allclose(a.iloc[:, 1:].to_numpy(float), b.iloc[:, 1:].to_numpy(float), atol=1e-9)


def test_streamed_rows(spark):
    x = mixed(200, 5)
    basis = fit(frame(spark, x), 2)
    row = x[50].copy()
    row[1] = np.nan
    assert abs(basis.solve(row, np.full(5, np.nan))[1] - x[50, 1]) < 0.3
    nothing = Basis(basis.series, basis.mean, basis.sd, basis.r).solve(np.full(5, np.nan), x[49])
    assert np.allclose(nothing, x[49])


def test_bayes_plan_stays_small_for_many_columns(spark):
    rng = np.random.default_rng(4)
    x = rng.normal(size=(60, 1)) @ rng.normal(size=(1, 25)) + 0.1 * rng.normal(size=(60, 25))
    hidden = x.copy()
    hidden[20:30, 3], hidden[25:35, 7] = np.nan, np.nan
    cols = tuple(f"s{j}" for j in range(25))
    rows = [(i, *[None if np.isnan(v) else float(v) for v in r]) for i, r in enumerate(hidden)]
    df = spark.createDataFrame(rows, "ts long, " + ", ".join(f"{c} double" for c in cols))
    got = baselines.bayes(Panel(df, "ts", cols), clusters=4, sweeps=3, groups=[list(cols)])
    assert len(got.df._jdf.queryExecution().analyzed().toString()) < 100_000
    out = np.array([r[1:] for r in got.df.orderBy("ts").collect()], float)
    known = ~np.isnan(hidden)
    assert np.array_equal(out[known], x[known]) and np.isfinite(out).all()
    assert np.sqrt(np.mean((out[~known] - x[~known]) ** 2)) < np.sqrt(np.mean(x[~known] ** 2))
