"""Aligned panels: one timestamp column and one double column per series, NULL where missing."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

EPOCH = "TIMESTAMP_NTZ'1970-01-01 00:00:00'"


@dataclass(frozen=True)
class Panel:
    df: DataFrame
    ts: str
    cols: tuple[str, ...]

    def with_df(self, df: DataFrame) -> Panel:
        return replace(self, df=df)

    def take(self, cols) -> Panel:
        """The chosen series only: reference series lend their correlation, the others are left out before anything is read."""
        return Panel(self.df.select(self.ts, *cols), self.ts, tuple(cols))

    def between(self, lo: str, hi: str) -> Panel:
        """Rows of a time range; placed before recovery, so the scan sees it."""
        return self.with_df(self.df.where(F.col(self.ts).between(F.expr(f"TIMESTAMP_NTZ'{lo}'"), F.expr(f"TIMESTAMP_NTZ'{hi}'"))))


def bucket(ts, seconds: int):
    """The start of the step that holds ``ts``, as TIMESTAMP_NTZ (never through the session's zone)."""
    n = f"floor(timestampdiff(SECOND, {EPOCH}, {ts}) / {seconds}) * {seconds}"
    return F.expr(f"{EPOCH} + make_dt_interval(cast(({n}) div 86400 as int), 0, 0, cast(({n}) % 86400 as decimal(18, 6)))")


def align(df: DataFrame, ts: str, key: str, value: str, seconds: int, keys, agg: str = "avg", dense: bool = True) -> Panel:
    """Long rows to a panel on the grid of ``seconds``. ``keys`` maps series values to column names, so no job is spent on finding them."""
    keys = dict(keys) if not isinstance(keys, dict) else keys
    at = df.select(bucket(ts, seconds).alias("ts"), F.col(key).alias("k"), F.col(value).alias("v"))
    wide = at.groupBy("ts").pivot("k", list(keys)).agg(F.expr(f"{agg}(v)"))
    wide = wide.select("ts", *[F.col(f"`{k}`").cast("double").alias(name) for k, name in keys.items()])
    return Panel(on_grid(wide, seconds) if dense else wide, "ts", tuple(keys.values()))


def on_grid(wide: DataFrame, seconds: int, ts: str = "ts") -> DataFrame:
    """Every step between the first and last row, absent ones as all-NULL rows."""
    grid = wide.agg(F.min(ts).alias("lo"), F.max(ts).alias("hi")).where("lo is not null").select(F.explode(F.expr(f"sequence(lo, hi, make_dt_interval(0, 0, 0, {seconds}))")).alias(ts))
    return grid.join(wide, ts, "left")


def moments(p: Panel) -> dict[str, tuple[float, float]]:
    """Mean and sample standard deviation by series, over known values; one aggregate, 2m numbers to the driver."""
    row = p.df.agg(*[f(c).alias(f"{n}_{c}") for c in p.cols for n, f in (("m", F.avg), ("s", F.stddev_samp))]).first()
    return {c: (row[f"m_{c}"], row[f"s_{c}"]) for c in p.cols}


def zscore(p: Panel, stats: dict[str, tuple[float, float]] | None = None) -> tuple[Panel, dict[str, tuple[float, float]]]:
    """Standardised panel and its moments; a constant or unknown series is shifted only."""
    stats = stats or moments(p)
    out = [((F.col(c) - F.lit(m or 0.0)) / F.lit(s if s else 1.0)).alias(c) for c, (m, s) in ((c, stats[c]) for c in p.cols)]
    return p.with_df(p.df.select(p.ts, *out)), stats


def unscale(p: Panel, stats: dict[str, tuple[float, float]]) -> Panel:
    out = [(F.col(c) * F.lit(s if s else 1.0) + F.lit(m or 0.0)).alias(c) for c, (m, s) in ((c, stats[c]) for c in p.cols)]
    return p.with_df(p.df.select(p.ts, *out))


def melt(p: Panel) -> DataFrame:
    """Long form: ts, series, value (NULL kept)."""
    return p.df.select(p.ts, F.explode(F.array(*[F.struct(F.lit(c).alias("series"), F.col(c).alias("value")) for c in p.cols])).alias("e")).select(p.ts, "e.series", "e.value")


def pack(p: Panel) -> DataFrame:
    """ts, x (array of doubles), miss (array of booleans): what the matrix code reads."""
    return p.df.select(F.col(p.ts).alias("ts"), F.array(*p.cols).cast("array<double>").alias("x"), F.array(*[F.col(c).isNull() for c in p.cols]).alias("miss"))


def unpack(df: DataFrame, p: Panel) -> Panel:
    return p.with_df(df.select(F.col("ts").alias(p.ts), *[F.col("x")[i].alias(c) for i, c in enumerate(p.cols)]))
