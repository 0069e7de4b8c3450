"""Recovery of missing blocks by iterated truncated centroid decomposition.

Interpolate, then repeat: decompose the current matrix, replace only the missing cells by the low-rank product, until the
Frobenius change falls under ``eps``. Options: ``k`` ('m-1', a number, or 'auto': the k whose recovery of one more hidden block is
best), the sign-vector method, warm starts from the last round, ``returns='lowrank'`` (the smoothed matrix instead of the
repaired series), ``inner='solve'`` (missing cells solved exactly for fixed R; damped, falls back if the change grows), and reference
series that lend correlation without being returned.

The driver holds R (m x k) and a trace. Matrices up to ``LOCAL_BYTES`` are one array in one task; larger ones stay rows. Both paths order rows by
time and, where times are equal or null, by values; both give one row for every row that came in, and the same choices of k.
"""

from __future__ import annotations

import json
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.tables import settle
from .decompose import cd
from .engine import Distributed, Local
from .interpolate import filled_rows
from .panel import Panel, moments
from .signvec import MOST_PASSES

LOCAL_BYTES = 128 << 20
EPS, MOST_ROUNDS = 1e-5, 100


@dataclass
class Result:
    panel: Panel | None
    r: np.ndarray
    k: int
    trace: list[float] = field(default_factory=list)
    passes: int = 0
    path: str = "local"


def components(k, m: int) -> int:
    return max(0, m - 1) if k in ("m-1", None) else min(int(k), m)


def scale(stats, c: str) -> tuple[float, float]:
    """Mean and deviation to scale by; an unknown series is not moved, a constant one not stretched."""
    mean, sd = stats[c]
    return float(mean or 0.0), float(sd) if sd else 1.0


def loop(engine, k: int, eps: float = EPS, most: int = MOST_ROUNDS, sign: str = "candidate", warm: bool = True, inner: str = "plain", seeds: list[np.ndarray] | None = None, sign_passes: int = MOST_PASSES) -> tuple[np.ndarray, list[float], int]:
    """R of the last round, the trace of changes, and the passes made. ``seeds``: sums to start the sign vectors of the first round from."""
    r, trace, passes, damping = np.zeros((engine.m, 0)), [], 0, 1.0
    for _ in range(most if k else 0):
        d = cd(engine, k, sign, seeds, sign_passes)
        r, passes = d.r, passes + d.passes
        seeds = d.sums if warm else None
        if inner == "solve":
            change = engine.solve(r, damping)
            if trace and change > trace[-1]:
                damping *= 0.5
                if damping < 0.2:
                    inner = "plain"
        else:
            change = engine.apply(r @ r.T)
        trace.append(change)
        if change < eps:
            break
    return r, trace, passes


def interpolated(x: np.ndarray) -> np.ndarray:
    """Linear by position, nearest beyond the ends, 0 for an unknown series."""
    out = np.array(x, float)
    at = np.arange(len(out))
    for j in range(out.shape[1]):
        known = ~np.isnan(out[:, j])
        out[:, j] = np.interp(at, at[known], out[known, j]) if known.any() else 0.0
    return out


def recover_array(x: np.ndarray, k="m-1", eps: float = EPS, most: int = MOST_ROUNDS, sign: str = "candidate", warm: bool = True, returns: str = "filled", inner: str = "plain", sign_passes: int = MOST_PASSES) -> tuple[np.ndarray, Result]:
    """A matrix with NaN holes, rows in order of time; scaled inside, returned in its own units."""
    x = np.array(x, float)
    miss = np.isnan(x)
    if not miss.any() and returns == "filled":
        return x, Result(None, np.zeros((x.shape[1], 0)), 0)
    with np.errstate(all="ignore"):
        import warnings

        with warnings.catch_warnings():
            warnings.simplefilter("ignore")
            mean = np.nan_to_num(np.nanmean(x, 0))
            sd = np.nanstd(x, 0, ddof=1)
    sd = np.where(np.isfinite(sd) & (sd > 0), sd, 1.0)
    z = interpolated((x - mean) / sd)
    kk = choose_k((x - mean) / sd, eps, sign) if k == "auto" else components(k, x.shape[1])
    engine = Local(z, miss)
    r, trace, passes = loop(engine, kk, eps, most, sign, warm, inner, None, sign_passes)
    out = engine.x @ r @ r.T if returns == "lowrank" and kk else engine.x
    out = out * sd + mean
    if returns == "filled":
        out = np.where(miss, out, x)
    return out, Result(None, r, kk, trace, passes)


def hold_out(known: np.ndarray, sizes: np.ndarray) -> list[tuple[int, int]]:
    """(series, tenth) to hide besides: for each series with holes the tenth of the rows that it knows best, if it knows as much again elsewhere.

    ``known``: known cells by tenth and series; ``sizes``: rows by tenth."""
    out = []
    for j in range(known.shape[1]):
        if 0 < known[:, j].sum() < sizes.sum() and known[:, j].max() > 0 and known[:, j].sum() > 2 * known[:, j].max():
            out.append((j, int(known[:, j].argmax())))
    return out


LARGEST, TRIAL_ROUNDS = 6, 30


def best_k(m: int, start: float, attempt) -> int:
    """The k of least error; interpolation (k = 0, error ``start``) may win."""
    best, error = 0, start
    for k in range(1, min(LARGEST, m - 1) + 1):
        got = attempt(k)
        if got < error:
            best, error = k, got
    return best


def choose_k(x: np.ndarray, eps: float = EPS, sign: str = "candidate") -> int:
    """Hides one more block of a tenth in each series with holes and takes the k of least error there."""
    n, m = x.shape
    tenth = np.arange(n) * 10 // max(n, 1)
    known = np.array([(~np.isnan(x[tenth == t])).sum(0) for t in range(10)]).reshape(10, m)
    more = np.zeros(x.shape, bool)
    for j, t in hold_out(known, np.bincount(tenth, minlength=10)):
        more[tenth == t, j] = True
    more &= ~np.isnan(x)
    if not more.any():
        return min(m - 1, 3) if m > 1 else 0
    hidden = np.where(more, np.nan, x)
    start = interpolated(hidden)

    def attempt(k):
        engine = Local(start, np.isnan(hidden))
        loop(engine, k, eps, TRIAL_ROUNDS, sign)
        return float(np.sqrt(np.mean((engine.x[more] - x[more]) ** 2)))

    return best_k(m, float(np.sqrt(np.mean((start[more] - x[more]) ** 2))), attempt)


def choose_k_by_rows(p: Panel, stats, eps: float, sign: str) -> int:
    """As ``choose_k``, over all rows of a panel that stays distributed."""
    from ..plans.globalscan import number_rows

    m = len(p.cols)
    numbered = number_rows(p.df.select(p.ts, *p.cols), [p.ts, *p.cols], "_rn")
    numbered = settle(numbered.withColumn("_t", F.expr(f"cast((_rn - 1) * 10 div {max(p.df.count(), 1)} as int)")))
    got = {r["_t"]: r for r in numbered.groupBy("_t").agg(F.count(F.lit(1)).alias("_n"), *[F.count(c).alias(c) for c in p.cols]).collect()}
    known = np.array([[got[t][c] if t in got else 0 for c in p.cols] for t in range(10)]).reshape(10, m)
    hide = hold_out(known, np.array([got[t]["_n"] if t in got else 0 for t in range(10)]))
    if not hide:
        return min(m - 1, 3) if m > 1 else 0
    at = {p.cols[j]: t for j, t in hide}
    truth = [F.col(c).alias(f"o_{c}") for c in p.cols]
    hidden = numbered.select(p.ts, "_rn", *[F.when(F.col("_t") != at[c], F.col(c)).alias(c) if c in at else F.col(c) for c in p.cols], *truth)
    rows = settle(filled_rows(Panel(hidden, p.ts, p.cols), stats, [f"o_{c}" for c in p.cols], True, order="_rn"))

    def attempt(k):
        engine = Distributed(rows, m)
        loop(engine, k, eps, TRIAL_ROUNDS, sign)
        return engine.error()

    return best_k(m, Distributed(rows, m).error(), attempt)


def first_guess(engine: Distributed, k: int, sign: str) -> list[np.ndarray] | None:
    """Sums of a decomposition of some rows: where passes over all rows then start from. They decide nothing."""
    x = engine.sample()
    return cd(Local(x, np.zeros(x.shape, bool)), k, sign).sums if len(x) > engine.m else None


def recover(p: Panel, k="m-1", eps: float = EPS, max_iter: int = MOST_ROUNDS, sign: str = "candidate", returns: str = "filled", warm: bool = True, inner: str = "plain", references: tuple[str, ...] = (), path: str | None = None, rows: int | None = None, sign_passes: int = MOST_PASSES, sample_start: bool = False) -> Result:
    """Repairs the series of ``p``; those named in ``references`` take part but are left out of the result.

    ``sample_start``: on the distributed path the first sign vectors start from those of a sample of the rows, which saves passes over all; the passes end
    where no sign changes either way, but it may be at another such place."""
    rows = p.df.count() if rows is None else rows
    path = path or ("local" if rows * len(p.cols) * 8 <= LOCAL_BYTES else "distributed")
    keep = tuple(c for c in p.cols if c not in references)
    if path == "local":
        options = {"k": k, "eps": eps, "most": max_iter, "sign": sign, "returns": returns, "warm": warm, "inner": inner, "sign_passes": sign_passes}
        return _one_group(p, options, keep)
    stats = moments(p)
    if k == "auto":
        k = choose_k_by_rows(p, stats, eps, sign)
    kk = components(k, len(p.cols))
    engine = Distributed(filled_rows(p, stats, list(p.cols)), len(p.cols))
    guess = first_guess(engine, kk, sign) if sample_start and kk else None
    r, trace, passes = loop(engine, kk, eps, max_iter, sign, warm, inner, guess, sign_passes)
    df = engine.filled()
    if returns == "lowrank" and kk:
        df = lowrank(df, r)
    cells = []
    for i, c in enumerate(p.cols):
        mean, sd = scale(stats, c)
        value = F.col("x")[i] * F.lit(sd) + F.lit(mean)
        cells.append((value if returns == "lowrank" else F.when(F.col("miss")[i], value).otherwise(F.col("o")[i])).alias(c))
    out = Panel(df.select(F.col("ts").alias(p.ts), *cells), p.ts, p.cols)
    return Result(out.take(keep), r, kk, trace, passes, "distributed")


def lowrank(df: DataFrame, r: np.ndarray) -> DataFrame:
    """x becomes x R R^T, by expressions: m x m literal weights."""
    p = r @ r.T
    m = len(p)
    out = F.array(*[sum((F.col("x")[i] * F.lit(float(p[i, j])) for i in range(m)), F.lit(0.0)) for j in range(m)])
    return df.withColumn("x", out)


def _repair(frame: pd.DataFrame, ts: str, cols, options, told: bool = False) -> pd.DataFrame:
    cols = list(cols)
    frame = frame.sort_values([ts, *cols], kind="stable", na_position="first").reset_index(drop=True)
    if told:
        frame["_told"] = None
    if len(frame):
        filled, result = recover_array(frame[cols].to_numpy(float), **options)
        frame[cols] = filled
        if told:
            frame.loc[0, "_told"] = json.dumps({"r": result.r.tolist(), "k": result.k, "trace": result.trace, "passes": result.passes})
    return frame


def _one_group(p: Panel, options: dict, keep: tuple[str, ...]) -> Result:
    """The whole panel in one task; what the loop tells comes back in the first row of its result, which is computed once."""
    ts, cols = p.ts, list(p.cols)
    df = p.df.select(ts, *[F.col(c).cast("double").alias(c) for c in cols])
    shape = df.withColumn("_told", F.lit(None).cast("string")).schema
    done = settle(df.groupBy().applyInPandas(lambda f: _repair(f, ts, cols, options, True), shape))
    told = done.where("_told is not null").select("_told").first()
    told = json.loads(told[0]) if told else {"r": [], "k": 0, "trace": [], "passes": 0}
    r = np.array(told["r"], float).reshape(len(cols), -1) if told["r"] else np.zeros((len(cols), 0))
    return Result(Panel(done.drop("_told"), ts, p.cols).take(keep), r, told["k"], told["trace"], told["passes"], "local")


def recover_table(df: DataFrame, ts: str, cols, **options) -> DataFrame:
    """The table-function form on a sub-query's result: same columns, complete; ``ts`` untouched."""
    return recover(Panel(df.select(ts, *cols), ts, tuple(cols)), **options).panel.df


def recover_groups(df: DataFrame, by: str, ts: str, cols, **options) -> DataFrame:
    """Many independent data sets, one task each at a time. A group must fit ``LOCAL_BYTES``."""
    options = {"most" if k == "max_iter" else k: v for k, v in options.items()}
    cols = list(cols)
    df = df.select(by, ts, *[F.col(c).cast("double").alias(c) for c in cols])
    return df.groupBy(by).applyInPandas(lambda f: _repair(f, ts, cols, options), df.schema)


def register_table_function(spark, name: str = "recover_blocks") -> None:
    """SQL: ``SELECT * FROM recover_blocks(TABLE(SELECT ts, a, b FROM t), 'auto', 1e-5)``. Any number of value columns after the first."""
    from pyspark.sql.functions import AnalyzeArgument, AnalyzeResult, OrderingColumn, udtf
    from pyspark.sql.types import DoubleType, StructField, StructType

    class RecoverBlocks:
        @staticmethod
        def analyze(rows: AnalyzeArgument, k: AnalyzeArgument, eps: AnalyzeArgument) -> AnalyzeResult:
            first, *others = rows.dataType.fields
            return AnalyzeResult(StructType([first, *[StructField(f.name, DoubleType()) for f in others]]), withSinglePartition=True, orderBy=[OrderingColumn(first.name)])

        def __init__(self):
            self.rows, self.options = [], None

        def eval(self, rows, k, eps):
            self.options = (k, eps)
            self.rows.append(tuple(rows))

        def terminate(self):
            if not self.rows:
                return
            k, eps = self.options
            x = np.array([[np.nan if v is None else float(v) for v in r[1:]] for r in self.rows])
            k = k if k in ("auto", "m-1") else int(k)
            filled, _ = recover_array(x, k=k, eps=float(eps))
            for r, f in zip(self.rows, filled, strict=True):
                yield (r[0], *map(float, f))

    spark.udtf.register(name, udtf(RecoverBlocks))
