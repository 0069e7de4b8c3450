"""Missing positions and blocks: finding them, and hiding blocks on purpose for experiments."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.globalscan import number_rows
from .panel import Panel, melt


def mask(p: Panel) -> Panel:
    """True where a cell is missing."""
    return p.with_df(p.df.select(p.ts, *[F.col(c).isNull().alias(c) for c in p.cols]))


def positions(p: Panel) -> DataFrame:
    """(ts, series) of every missing cell."""
    return melt(mask(p)).where("value").select(p.ts, "series")


def fraction(p: Panel) -> DataFrame:
    """series, n, missing, share."""
    long = melt(p).groupBy("series").agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("value").isNull().cast("long")).alias("missing"))
    return long.withColumn("share", F.col("missing") / F.col("n"))


def detect(p: Panel) -> DataFrame:
    """(series, start_ts, end_ts, length) of runs of missing points.

    Rows are numbered once, chunk-wise, over the panel; per series only missing cells are then looked at, and a run's
    number is its position less its rank among them.
    """
    numbered = number_rows(p.df, [p.ts], "pos")
    holes = numbered.select(p.ts, "pos", F.explode(F.array(*[F.when(F.col(c).isNull(), F.lit(c)) for c in p.cols])).alias("series")).where("series is not null")
    w = Window.partitionBy("series").orderBy("pos")
    runs = holes.withColumn("run", F.col("pos") - F.row_number().over(w))
    return runs.groupBy("series", "run").agg(F.min(p.ts).alias("start_ts"), F.max(p.ts).alias("end_ts"), F.count(F.lit(1)).alias("length")).drop("run")


def plan_blocks(n: int, cols, frac: float, overlap: str = "half", lead: float = 0.05) -> list[tuple[str, int, int]]:
    """(series, first row, length), rows from 0: equal blocks of ``frac * n`` rows, each next one a whole, half or no block later, clipped at the end.

    Refuses to hide a whole series."""
    length = int(frac * n)
    if length >= n:
        raise ValueError("a block would erase a series")
    shift = {"none": length, "half": length // 2, "full": 0}[overlap]
    out = []
    for i, c in enumerate(cols):
        start = int(lead * n) + i * shift
        out.append((c, start, min(length, n - start)))
    return [x for x in out if x[2] > 0]


def plan_range(n: int, cols, share: float, first: float, last: float) -> list[tuple[str, int, int]]:
    """A block of ``share`` of the rows between the fractions ``first`` and ``last`` of the panel, in the middle of that range, for each of ``cols``."""
    start, stop = int(first * n), int(last * n)
    length = int(share * (stop - start))
    if not 0 <= first < last <= 1 or length >= n:
        raise ValueError("a range within the panel, and a block that leaves rows of the series")
    return [(c, start + (stop - start - length) // 2, length) for c in cols] if length else []


def inject(p: Panel, blocks: list[tuple[str, int, int]]) -> Panel:
    """The panel with these blocks hidden; the truth stays in ``p``."""
    numbered = number_rows(p.df, [p.ts], "pos")
    hidden: dict[str, object] = {}
    for c, start, length in blocks:
        cut = (F.col("pos") > start) & (F.col("pos") <= start + length)
        hidden[c] = hidden[c] | cut if c in hidden else cut
    return p.with_df(numbered.select(p.ts, *[F.when(~hidden[c], F.col(c)).alias(c) if c in hidden else F.col(c) for c in p.cols]))
