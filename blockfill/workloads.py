"""The experiments, on panels of the given tables: sweeps of missing share, length, number of series and range; block placements; wide and long panels;
a chosen share in a chosen range; all methods side by side.

Every method runs on the same aligned, holed DataFrame and is timed from there to the complete table, all its steps included. Errors are root
mean squares over the hidden cells in units of each series' standard deviation. Ratios compare a method with recovery at k = 4 on the same input: above 1, it is
slower or worse. Panels take all rows of their tables unless the length is what is varied.
"""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .operators import baselines, blocks, interpolate, metrics, recover
from .operators.panel import Panel, align, zscore
from .sources import panels
from .sources.tables import settle, table

SHAPE = "experiment string, n long, m int, missing double, method string, rmse double, seconds double, rounds int, times_slower double, times_worse double"
SHARES = tuple(i / 10 for i in range(1, 9))
MOST = 60


def standard(p: Panel) -> Panel:
    scaled, _ = zscore(p.with_df(settle(p.df)))
    return scaled.with_df(settle(scaled.df))


def methods(m: int) -> dict:
    """Name to a function of the holed panel that gives the filled panel and the rounds it took."""

    def recovered(k):
        def go(h):
            got = recover.recover(h, k=k, max_iter=MOST)
            return got.panel, len(got.trace)

        return go

    return {
        "recover k=4": recovered(min(4, m - 1)),
        "recover k=m-1": recovered("m-1"),
        "recover k=auto": recovered("auto"),
        "linear": lambda h: (interpolate.linear(h), 0),
        "mean": lambda h: (interpolate.mean(h), 0),
        "nearest": lambda h: (interpolate.nearest(h), 0),
        "svd": lambda h: (baselines.recover_svd_panel(h, min(4, m - 1), most=MOST), 0),
        "relational": lambda h: (baselines.relational(h, rounds=1), 0),
        "bayes": lambda h: (baselines.bayes(h, clusters=4, sweeps=5), 0),
    }


RIVALS = ("recover k=4", "recover k=m-1", "linear", "relational", "bayes")
EVERY = ("recover k=4", "recover k=m-1", "recover k=auto", "linear", "mean", "nearest", "svd", "relational", "bayes")


def run(name: str, truth: Panel, plan, missing: float, chosen=RIVALS, n: int | None = None) -> list[tuple]:
    """One row a method for the panel with the blocks of ``plan`` hidden."""
    n = truth.df.count() if n is None else n
    holed = blocks.inject(truth, plan)
    holed = holed.with_df(settle(holed.df))
    made, rows = methods(len(truth.cols)), []
    for method in chosen:
        began = time.perf_counter()
        got, rounds = made[method](holed)
        got = got.with_df(settle(got.df))
        seconds = time.perf_counter() - began
        rows.append((method, metrics.rmse(truth, got, holed).first().rmse, seconds, rounds))
    _, error, took, _ = rows[0]
    return [(name, n, len(truth.cols), missing, a, e, s, r, s / took, e / error if e is not None and error else None) for a, e, s, r in rows]


def frame(spark: SparkSession, rows) -> DataFrame:
    return spark.createDataFrame(rows, SHAPE)


def half(n: int, share: float, cols=("s0", "s1", "s2")):
    return blocks.plan_blocks(n, cols, share, "half")


def missing_sweep(spark: SparkSession, sf: str, shares=SHARES) -> DataFrame:
    """Successive values removed from three of twelve series in steps of a tenth, blocks partly overlapping; both rivals."""
    p = standard(panels.mixed_panel(spark, sf))
    n = p.df.count()
    return frame(spark, [r for f in shares for r in run("missing", p, half(n, f), f, RIVALS, n)])


def lengths(top: int, wanted=(10_000, 20_000, 40_000, 80_000)) -> list[int]:
    return sorted({n for n in wanted if n <= top} or {top // 4, top // 2, top})


def length_sweep(spark: SparkSession, sf: str, chosen=RIVALS) -> DataFrame:
    """Twelve series of growing length, a tenth missing in three."""
    out = []
    for n in lengths(panels.mixed_rows(spark, sf)):
        p = standard(panels.mixed_panel(spark, sf, n))
        out += run("length", p, half(n, 0.1), 0.1, chosen, n)
    return frame(spark, out)


def series_sweep(spark: SparkSession, sf: str, parts=(0.25, 0.5, 1.0)) -> DataFrame:
    """Number of series and range of rows: time should grow gently with both."""
    whole = standard(panels.mixed_panel(spark, sf))
    n, out = whole.df.count(), []
    numbered = blocks.number_rows(whole.df, [whole.ts], "_rn")
    for part in parts:
        rows = settle(numbered.where(F.col("_rn") <= int(part * n)).drop("_rn"))
        for m in (4, 6, 9, 12):
            p = Panel(rows, whole.ts, whole.cols).take(whole.cols[:m])
            out += run(f"range {part}", p, half(int(part * n), 0.1), 0.1, ("recover k=4", "linear"), int(part * n))
    return frame(spark, out)


def scaling(spark: SparkSession, sf: str) -> DataFrame:
    """Slopes of log time over log size, by method: 1 is linear, less is better."""
    rows = length_sweep(spark, sf, ("recover k=4", "linear")).withColumn("by", F.lit("length")).withColumn("size", F.col("n").cast("double"))
    more = series_sweep(spark, sf, (1.0,)).withColumn("by", F.lit("series")).withColumn("size", F.col("m").cast("double"))
    return rows.union(more).groupBy("by", "method").agg(F.regr_slope(F.log("seconds"), F.log("size")).alias("slope"), F.count(F.lit(1)).alias("points"))


def overlap_modes(spark: SparkSession, sf: str) -> DataFrame:
    """Blocks apart, half over each other, one over the other; and blocks of different number and length."""
    p = standard(panels.nation_detrended(spark, sf))
    n, out = p.df.count(), []
    for mode in ("none", "half", "full"):
        out += run(f"overlap {mode}", p, blocks.plan_blocks(n, ("s0", "s1", "s2"), 0.1, mode), 0.1, RIVALS, n)
    at = lambda f: int(f * n)
    mixed = [("s0", at(0.1), at(0.15)), ("s1", at(0.2), at(0.05)), ("s1", at(0.6), at(0.08)), ("s2", at(0.05), at(0.02)), ("s2", at(0.5), at(0.03)), ("s2", at(0.8), at(0.1))]
    return frame(spark, out + run("different blocks", p, mixed, 0.43 / 3, RIVALS, n))


def negative_correlation(spark: SparkSession, sf: str) -> DataFrame:
    """Twenty-five nations, half of them turned round."""
    p = panels.nation_detrended(spark, sf)
    p = standard(p.with_df(p.df.select(p.ts, *[(F.col(c) * (-1.0 if i % 2 else 1.0)).alias(c) for i, c in enumerate(p.cols)])))
    n = p.df.count()
    return frame(spark, run("negative", p, half(n, 0.1), 0.1, EVERY, n))


def wide_panel(spark: SparkSession, sf: str) -> DataFrame:
    """Many short series: every brand and kind of part, 150 by day, with their own holes besides the hidden ones."""
    part = table(spark, sf, "part").select("p_partkey", F.concat_ws("|", "p_brand", "p_type").alias("kind"))
    sold = table(spark, sf, "lineitem").select("l_partkey", "l_shipdate", "l_quantity").join(part, F.col("l_partkey") == F.col("p_partkey"))
    kinds = panels.distinct(part, "kind")
    p = standard(align(sold, "l_shipdate", "kind", "l_quantity", panels.DAY, {k: f"s{i}" for i, k in enumerate(kinds)}, "sum"))
    n = p.df.count()
    return frame(spark, run("wide", p, half(n, 0.1, p.cols[:3]), 0.1, ("recover k=4", "recover k=auto", "mean"), n))


def long_panel(spark: SparkSession, sf: str) -> DataFrame:
    """Twenty long series, all rows of the tables."""
    p = standard(panels.mixed_panel(spark, sf, m=20))
    n = p.df.count()
    return frame(spark, run("long", p, half(n, 0.1), 0.1, ("recover k=4", "linear"), n))


def chosen_range(spark: SparkSession, sf: str, cols=("s1", "s4"), share: float = 0.3, first: float = 0.4, last: float = 0.8) -> DataFrame:
    """A chosen share hidden within a chosen range of chosen series: original beside recovered values, for every cell of these series."""
    p = panels.nation_detrended(spark, sf)
    p = p.with_df(settle(p.df))
    holed = blocks.inject(p, blocks.plan_range(p.df.count(), cols, share, first, last))
    got = recover.recover(holed, k=3, max_iter=MOST).panel
    sides = [(x.df.select(x.ts, *[F.col(c).alias(f"{h}_{c}") for c in cols])) for x, h in ((p, "a"), (holed, "h"), (got, "b"))]
    rows = sides[0].join(sides[1], p.ts).join(sides[2], p.ts)
    cells = F.explode(F.array(*[F.struct(F.lit(c).alias("series"), F.col(f"a_{c}").alias("original"), F.col(f"b_{c}").alias("recovered"), F.col(f"h_{c}").isNull().alias("hidden")) for c in cols])).alias("e")
    return rows.select(F.col(p.ts).alias("ts"), cells).select("ts", "e.*")


def compare(spark: SparkSession, truth: Panel, plan, missing: float) -> DataFrame:
    """Every method on the same hidden blocks."""
    return frame(spark, run("all methods", truth, plan, missing, EVERY))
