"""Accuracy and cost measures."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .panel import Panel, melt


def cell_differences(a: Panel, b: Panel) -> DataFrame:
    """ts, series, a, b of all cells."""
    return melt(a).withColumnRenamed("value", "a").join(melt(b).withColumnRenamed("value", "b"), [a.ts, "series"])


def rmse(truth: Panel, recovered: Panel, holed: Panel) -> DataFrame:
    """Root mean square error over the cells that are known in ``truth`` and missing in ``holed``: one row (rmse, n). Times are unique in all three."""
    t, r = (p.df.select(p.ts, *[F.col(c).alias(f"{h}_{c}") for c in p.cols]) for p, h in ((truth, "t"), (recovered, "r")))
    rows = holed.df.join(t, holed.ts).join(r, holed.ts)
    judged = [F.when(F.col(c).isNull() & F.col(f"t_{c}").isNotNull(), F.pow(F.col(f"t_{c}") - F.col(f"r_{c}"), 2)) for c in recovered.cols]
    cells = rows.select(F.explode(F.array(*judged)).alias("d")).where("d is not null")
    return cells.agg(F.sqrt(F.avg("d")).alias("rmse"), F.count(F.lit(1)).alias("n"))


def frobenius(a: Panel, b: Panel) -> DataFrame:
    """The norm of the difference over all cells."""
    d = F.col("a") - F.col("b")
    return cell_differences(a, b).agg(F.sqrt(F.sum(d * d)).alias("frobenius"))


def correlations(p: Panel) -> DataFrame:
    """(a, b, pcc): Pearson correlation of all pairs of series, over rows where both are known.

    One pass over the rows brings back five m x m matrices of sums over pairs, of values less their series' mean; NULL where it is undefined."""
    m, cols = len(p.cols), list(p.cols)
    means = p.df.agg(*[F.avg(c).alias(c) for c in cols]).first()
    centre = np.array([means[c] or 0.0 for c in cols], float)

    def work(x):
        on = ~np.isnan(x)
        x, on = np.where(on, x - centre, 0.0), on.astype(float)
        return np.stack([on.T @ on, x.T @ on, (x * x).T @ on, x.T @ x]).reshape(-1)

    n, s, q, xy = summed(p.df, cols, work, 4 * m * m).reshape(4, m, m)
    with np.errstate(all="ignore"):
        cov = xy - s * s.T / n
        var = q - s * s / n
        r = cov / np.sqrt(var * var.T)
    rows = [(cols[i], cols[j], float(r[i, j]) if n[i, j] > 1 and np.isfinite(r[i, j]) else None) for i in range(m) for j in range(i + 1, m)]
    return p.df.sparkSession.createDataFrame(rows, "a string, b string, pcc double")


def summed(df: DataFrame, cols: list[str], work, width: int) -> np.ndarray:
    """The sum over all rows of ``work(x)``, a vector for a batch of rows x (NaN for NULL): one vector a task, added up by Spark."""
    m = len(cols)

    def run(batches):
        total = np.zeros(width)
        for batch in batches:
            if batch.num_rows:
                total = total + work(np.asarray(batch.column(0).flatten().to_numpy(zero_copy_only=False), float).reshape(-1, m))
        yield pa.record_batch([pa.array([total.tolist()], pa.list_(pa.float64()))], names=["v"])

    partial = df.select(F.array(*[F.col(c).cast("double") for c in cols]).alias("x")).mapInArrow(run, "v array<double>")
    out = np.zeros(width)
    for r in partial.select(F.posexplode("v").alias("i", "v")).groupBy("i").agg(F.sum("v").alias("v")).collect():
        out[r.i] = r.v
    return out


def block_rmse(truth: np.ndarray, got: np.ndarray, hidden: np.ndarray) -> float:
    return float(np.sqrt(np.mean((truth[hidden] - got[hidden]) ** 2)))
