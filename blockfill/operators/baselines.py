"""What the recovery is compared with.

* simple fills: mean, last value, nearest, straight lines (in ``interpolate``);
* relational imputation: each column a query touches is either dropped (its incomplete rows go) or imputed by regression trees on the
  other columns, as a knob between time and quality says;
* Bayesian imputation: groups of columns, a mixture of diagonal Gaussians in each, holes filled by posterior means;
* truncated SVD in place of centroid decomposition;
* export to files, work outside, load again;
* window frames by self-join.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.globalscan import number_rows
from ..sources.tables import read_csv, settle, shared_folder, write_csv
from .decompose import svd
from .engine import Local
from .metrics import correlations, summed
from .panel import Panel
from .recover import interpolated


def incomplete(p: Panel, cols) -> dict[str, float]:
    row = p.df.agg(*[F.avg(F.col(c).isNull().cast("double")).alias(c) for c in cols]).first()
    return {c: row[c] or 0.0 for c in cols}


def plan_relational(shares: dict[str, float], alpha: float, m: int) -> dict[str, str]:
    """'drop', 'impute' or 'keep' by column. alpha 0 is fastest, 1 best.

    Dropping loses ``share`` of the rows; imputing costs training, relative to the number of columns. The lesser of the weighted two is taken.
    """
    out = {}
    for c, share in shares.items():
        out[c] = "keep" if share == 0 else "drop" if alpha * share <= (1 - alpha) * (m / (m + 8.0)) * 0.5 else "impute"
    return out


def relational(p: Panel, alpha: float = 1.0, rounds: int = 2, needed=None, depth: int = 5, sample: int = 200_000) -> Panel:
    """Chained regression trees for the columns that the query touches. Trees learn from at most about ``sample`` rows each."""
    from pyspark.ml.feature import VectorAssembler
    from pyspark.ml.regression import DecisionTreeRegressor

    needed = tuple(needed or p.cols)
    shares = incomplete(p, needed)
    plan = plan_relational(shares, alpha, len(p.cols))
    df = p.df
    if drop := [c for c, what in plan.items() if what == "drop"]:
        df = df.dropna(subset=drop)
    impute = sorted((c for c, what in plan.items() if what == "impute"), key=lambda c: (shares[c], c))
    if not impute:
        return Panel(df.select(p.ts, *needed), p.ts, needed)
    df = settle(df)
    means = df.agg(*[F.avg(c).alias(c) for c in p.cols]).first()
    state = df.select(p.ts, *p.cols, *[F.coalesce(F.col(c), F.lit(float(means[c] or 0.0))).alias(f"f_{c}") for c in p.cols])
    n = df.count()
    for _ in range(rounds):
        for c in impute:
            inputs = [f"f_{o}" for o in p.cols if o != c]
            vectors = VectorAssembler(inputCols=inputs, outputCol="features").transform(state)
            known = vectors.where(F.col(c).isNotNull())
            if n > sample:
                known = known.sample(sample / n, seed=7)
            tree = DecisionTreeRegressor(featuresCol="features", labelCol=c, predictionCol="guess", maxDepth=depth, seed=7).fit(known.select("features", c))
            state = settle(tree.transform(vectors).withColumn(f"f_{c}", F.coalesce(F.col(c), F.col("guess"))).drop("features", "guess"))
    return Panel(state.select(p.ts, *[F.col(f"f_{c}").alias(c) for c in needed]), p.ts, needed)


def column_groups(p: Panel, least: float = 0.3) -> list[list[str]]:
    """Columns joined by correlations of at least ``least`` in size (m(m-1)/2 numbers on the driver)."""
    root = {c: c for c in p.cols}

    def find(c):
        while root[c] != c:
            c = root[c]
        return c

    for r in correlations(p).collect():
        if r.pcc is not None and abs(r.pcc) >= least:
            root[find(r.b)] = find(r.a)
    out: dict[str, list[str]] = {}
    for c in p.cols:
        out.setdefault(find(c), []).append(c)
    return list(out.values())


def bayes(p: Panel, clusters: int = 8, sweeps: int = 20, seed: int = 11, groups: list[list[str]] | None = None) -> Panel:
    """Mixture of diagonal Gaussians per column group; holes become responsibility-weighted means.

    A sweep is one pass: each row's responsibilities from its known cells, then weighted counts, sums and squares by cluster and column, one
    vector a task. Parameters (groups x clusters x columns) live on the driver.
    """
    df = settle(p.df)
    found = []
    for g, cols in enumerate(groups or column_groups(p)):
        m = len(cols)
        stats = df.agg(*[F.avg(c).alias(f"m_{c}") for c in cols], *[F.stddev_samp(c).alias(f"s_{c}") for c in cols]).first()
        mean = np.array([stats[f"m_{c}"] or 0.0 for c in cols])
        sd = np.array([stats[f"s_{c}"] or 1.0 for c in cols])
        rng = np.random.default_rng(seed + g)
        mu = mean + sd * rng.normal(0, 1, (clusters, m))
        var, weight = np.tile(sd**2, (clusters, 1)), np.full(clusters, 1.0 / clusters)
        for _ in range(sweeps):

            def work(x, mu=mu, var=var, weight=weight):
                on, r = ~np.isnan(x), responsibilities(x, mu, var, weight)
                x = np.where(on, x, 0.0)
                return np.concatenate([r.sum(0), (r.T @ on).reshape(-1), (r.T @ x).reshape(-1), (r.T @ (x * x)).reshape(-1)])

            got = summed(df, cols, work, clusters * (1 + 3 * m))
            w, (n, a, b) = got[:clusters], got[clusters:].reshape(3, clusters, m)
            weight = (w + 1) / (w.sum() + clusters)
            # One observation's worth of the column's own mean and variance as a prior.
            mu = (a + mean) / (n + 1)
            var = np.maximum((b - 2 * mu * a + n * mu**2 + sd**2) / (n + 1), 1e-6 * sd**2)
        found.append(([p.cols.index(c) for c in cols], mu, var, weight))
    return p.with_df(_mixed(df, p, found))


def _mixed(df: DataFrame, p: Panel, found: list[tuple]) -> DataFrame:
    """The last pass, which fills: rows in, rows out. (As expressions, responsibilities would be written out for every column and cluster: plans of
    a size in the square of the columns.)"""
    m = len(p.cols)
    known = df.select(F.col(p.ts), F.array(*[F.col(c).cast("double") for c in p.cols]).alias("x"))

    def run(batches):
        for batch in batches:
            x = np.array(batch.column(1).flatten().to_numpy(zero_copy_only=False), float).reshape(-1, m)
            for at, mu, var, weight in found:
                part = x[:, at]
                x[:, at] = np.where(np.isnan(part), responsibilities(part, mu, var, weight) @ mu, part)
            lists = pa.ListArray.from_arrays(np.arange(0, x.size + 1, m, dtype=np.int32), pa.array(x.reshape(-1)))
            yield pa.record_batch([batch.column(0), lists], names=batch.schema.names)

    filled = known.mapInArrow(run, known.schema)
    return filled.select(p.ts, *[F.col("x")[j].alias(c) for j, c in enumerate(p.cols)])


def responsibilities(x: np.ndarray, mu: np.ndarray, var: np.ndarray, weight: np.ndarray) -> np.ndarray:
    """How much of each row (NaN: not known) each cluster explains."""
    d = (x[:, None, :] - mu) ** 2 / (2 * var) + 0.5 * np.log(var)
    logs = np.log(weight) - np.nansum(d, axis=2)
    logs = np.exp(logs - logs.max(1, keepdims=True))
    return logs / logs.sum(1, keepdims=True)


def recover_svd(x: np.ndarray, k: int, eps: float = 1e-5, most: int = 100) -> np.ndarray:
    """The recovery loop with singular vectors in place of centroid components (an ablation)."""
    miss = np.isnan(x)
    mean, sd = np.nan_to_num(np.nanmean(x, 0)), np.nanstd(x, 0, ddof=1)
    sd = np.where(np.isfinite(sd) & (sd > 0), sd, 1.0)
    engine = Local(interpolated((x - mean) / sd), miss)
    for _ in range(most):
        v = svd(engine, k)
        if engine.apply(v @ v.T) < eps:
            break
    return np.where(miss, engine.x * sd + mean, x)


def recover_svd_panel(p: Panel, k: int, eps: float = 1e-5, most: int = 100) -> Panel:
    """The ablation on a panel of at most ``recover.LOCAL_BYTES``, in one task."""
    ts, cols = p.ts, list(p.cols)
    df = p.df.select(ts, *[F.col(c).cast("double").alias(c) for c in cols])

    def work(frame):
        frame = frame.sort_values([ts, *cols], kind="stable", na_position="first").reset_index(drop=True)
        frame[cols] = recover_svd(frame[cols].to_numpy(float), k, eps, most)
        return frame

    return p.with_df(df.groupBy().applyInPandas(work, df.schema))


def export_roundtrip(p: Panel, work) -> Panel:
    """Out to CSV, ``work`` on pandas outside, back by CSV: what keeping the work inside the engine saves. For tables that fit one machine."""
    from pyspark.sql.types import StringType, StructField, StructType

    spark = p.df.sparkSession
    out = shared_folder(spark, "export")
    write_csv(p.df, out)
    schema = StructType([p.df.schema[p.ts], *[p.df.schema[c] for c in p.cols]])
    frame = read_csv(spark, out, schema).toPandas().sort_values(p.ts)
    frame = work(frame)
    back = shared_folder(spark, "import")
    text = frame.assign(**{p.ts: frame[p.ts].astype(str)})
    write_csv(spark.createDataFrame(text, StructType([StructField(p.ts, StringType()), *[p.df.schema[c] for c in p.cols]])), back)
    return p.with_df(read_csv(spark, back, schema))


def naive_window(df: DataFrame, order: str, value: str, before: int, name: str) -> DataFrame:
    """The trailing average by joining every row with all rows of its frame: quadratic, as window evaluation once was."""
    rows = number_rows(df, [order], "_rn")
    other = rows.select(F.col("_rn").alias("_o"), F.col(value).alias("_v"))
    joined = rows.join(other, (F.col("_o") <= F.col("_rn")) & (F.col("_o") >= F.col("_rn") - before))
    return joined.groupBy("_rn", *df.columns).agg(F.avg("_v").alias(name)).drop("_rn")


def unordered_partitions(df: DataFrame, keys: list[str]) -> DataFrame:
    """Rows grouped by a hash of the keys, in no order: what partitioning gave before it implied ascending order."""
    return df.repartition(*keys)
