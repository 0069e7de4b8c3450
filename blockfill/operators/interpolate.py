"""Linear interpolation (the recovery's first guess and a baseline) and the simpler fills.

All need the nearest known values around a hole. The ordered scan over a whole series is done by chunks: inside a chunk
by windows, across chunks by a small table of each chunk's first and last known values, so no task holds a whole series.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.globalscan import chunked
from .panel import Panel


def with_holes(p: Panel) -> tuple[str, ...]:
    """The series that have missing cells: one aggregate. Only these need neighbours."""
    row = p.df.agg(*[F.count(F.when(F.col(c).isNull(), 1)).alias(c) for c in p.cols]).first()
    return tuple(c for c in p.cols if row[c])


def neighbours(p: Panel, by: str = "position", chunks: int | None = None, carry_also: tuple[str, ...] = (), order: str | None = None, only: tuple[str, ...] | None = None) -> DataFrame:
    """ts, pos and, per series c: c (value), c_p (known value before or at: struct t, v), c_n (known value at or after); and the columns ``carry_also``.
    Series that are not in ``only``, if given, have no c_p and c_n.

    Rows of equal (or null) time follow one another by their values, so that the result is the same however the rows come; or all follow ``order``."""
    key = [order] if order else [p.ts, *p.cols]
    parts = chunked(p.df, key, chunks)
    inside = Window.partitionBy("chunk").orderBy(*[F.col(c).asc_nulls_first() for c in key])
    numbered = parts.withColumn("_i", F.row_number().over(inside))
    sizes = numbered.groupBy("chunk").agg(F.max("_i").alias("_n"))
    over = Window.orderBy("chunk").rowsBetween(Window.unboundedPreceding, -1)  # one row a chunk
    offset = sizes.select("chunk", F.coalesce(F.sum("_n").over(over), F.lit(0)).alias("_o"))
    rows = numbered.join(F.broadcast(offset), "chunk").withColumn("pos", (F.col("_i") + F.col("_o")).cast("long")).drop("_i", "_o")
    t = F.col("pos").cast("double") if by == "position" else F.expr(f"cast(timestampdiff(MICROSECOND, TIMESTAMP_NTZ'1970-01-01 00:00:00', `{p.ts}`) as double)")
    cols = p.cols if only is None else only
    if not cols:
        return rows.select(p.ts, "pos", t.alias("_t"), *carry_also, *p.cols)
    known = {c: F.when(F.col(c).isNotNull(), F.struct(t.alias("t"), F.col(c).alias("v"))) for c in cols}
    edges = rows.groupBy("chunk").agg(*[F.max_by(known[c], F.when(F.col(c).isNotNull(), F.col("pos"))).alias(f"l_{c}") for c in cols], *[F.min_by(known[c], F.when(F.col(c).isNotNull(), F.col("pos"))).alias(f"f_{c}") for c in cols])
    after = Window.orderBy("chunk").rowsBetween(1, Window.unboundedFollowing)
    carry = edges.select("chunk", *[F.last(f"l_{c}", True).over(over).alias(f"l_{c}") for c in cols], *[F.first(f"f_{c}", True).over(after).alias(f"f_{c}") for c in cols])
    back = Window.partitionBy("chunk").orderBy("pos").rowsBetween(Window.unboundedPreceding, 0)
    ahead = Window.partitionBy("chunk").orderBy(F.desc("pos")).rowsBetween(Window.unboundedPreceding, 0)
    near = rows.select("chunk", p.ts, "pos", t.alias("_t"), *carry_also, *p.cols, *[F.last(known[c], True).over(back).alias(f"{c}_p") for c in cols], *[F.last(known[c], True).over(ahead).alias(f"{c}_n") for c in cols])
    joined = near.join(F.broadcast(carry), "chunk")
    return joined.select(p.ts, "pos", "_t", *carry_also, *p.cols, *[F.coalesce(f"{c}_p", f"l_{c}").alias(f"{c}_p") for c in cols], *[F.coalesce(f"{c}_n", f"f_{c}").alias(f"{c}_n") for c in cols])


def _line(c: str, empty: float | None):
    a, b = F.col(f"{c}_p"), F.col(f"{c}_n")
    line = F.when(b["t"] > a["t"], a["v"] + (b["v"] - a["v"]) * (F.col("_t") - a["t"]) / (b["t"] - a["t"]))
    return F.coalesce(F.col(c), line, a["v"], b["v"], F.lit(empty))


def filled_rows(p: Panel, stats: dict[str, tuple[float, float]], kept: list[str], scaled: bool = False, order: str | None = None) -> DataFrame:
    """ts, x (interpolated, standardised by ``stats``), miss, o (the columns ``kept`` as they are, or standardised too): all that the recovery of a
    row needs, so rows are never looked up again by their time."""

    def unit(v, c):
        m, s = stats[c]
        return (v - F.lit(float(m or 0.0))) / F.lit(float(s) if s else 1.0)

    holes = with_holes(p)
    near = neighbours(p, "position", None, tuple(k for k in kept if k not in p.cols), order, holes)
    x = F.array(*[unit(_line(c, float(stats[c][0] or 0.0)) if c in holes else F.col(c), c) for c in p.cols]).cast("array<double>")
    o = F.array(*[unit(F.col(k), c) if scaled else F.col(k) for k, c in zip(kept, p.cols, strict=True)]).cast("array<double>")
    return near.select(F.col(p.ts).alias("ts"), x.alias("x"), F.array(*[F.col(c).isNull() for c in p.cols]).alias("miss"), o.alias("o"))


def linear(p: Panel, by: str = "position", chunks: int | None = None, empty: float | None = 0.0) -> Panel:
    """Straight lines between known neighbours by position or by time; the nearest known value beyond the ends; a series without any value becomes ``empty``."""
    holes = with_holes(p)
    near = neighbours(p, by, chunks, only=holes)
    return p.with_df(near.select(p.ts, *[(_line(c, empty) if c in holes else F.col(c).cast("double")).alias(c) for c in p.cols]))


def locf(p: Panel, chunks: int | None = None) -> Panel:
    """The last known value carried forward; holes before the first stay."""
    return p.with_df(neighbours(p, "position", chunks).select(p.ts, *[F.coalesce(F.col(c), F.col(f"{c}_p")["v"]).alias(c) for c in p.cols]))


def nearest(p: Panel, chunks: int | None = None) -> Panel:
    """The known value at the least distance in positions; the earlier of two."""

    def fill(c: str):
        a, b = F.col(f"{c}_p"), F.col(f"{c}_n")
        pick = F.when(b.isNull() | (F.col("_t") - a["t"] <= b["t"] - F.col("_t")), a["v"]).otherwise(b["v"])
        return F.coalesce(F.col(c), pick, b["v"]).alias(c)

    return p.with_df(neighbours(p, "position", chunks).select(p.ts, *map(fill, p.cols)))


def mean(p: Panel) -> Panel:
    """Each hole becomes its series' mean over known values: one aggregate of m numbers, joined to all rows."""
    means = p.df.agg(*[F.avg(c).alias(f"m_{c}") for c in p.cols])
    return p.with_df(p.df.crossJoin(F.broadcast(means)).select(p.ts, *[F.coalesce(c, f"m_{c}").alias(c) for c in p.cols]))
