"""Joins in time: the latest row at or before a moment, and moments inside intervals."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def asof(probes: DataFrame, rows: DataFrame, ts: str, by: list[str], values: list[str]) -> DataFrame:
    """Every probe with ``values`` of the latest row of its group at or before it; NULL where there is none. Rows of one group are taken to have
    distinct times. One union and one window per group: no pairs are made.
    """
    p = probes.select(*by, ts, F.lit(1).alias("_kind"), *[F.lit(None).cast(rows.schema[v].dataType).alias(v) for v in values])
    r = rows.select(*by, ts, F.lit(0).alias("_kind"), *values)
    w = Window.partitionBy(*by).orderBy(ts, "_kind").rowsBetween(Window.unboundedPreceding, 0)
    carried = p.union(r).withColumn("_last", F.last(F.when(F.col("_kind") == 0, F.struct(*values)), True).over(w))
    return carried.where("_kind = 1").select(*by, ts, *[F.col("_last")[v].alias(v) for v in values])


def interval_join(intervals: DataFrame, rows: DataFrame, start: str, stop: str, ts: str, seconds: int) -> DataFrame:
    """Left join of half-open intervals with the rows whose time they hold, as an equi-join on time cells of ``seconds``.

    An interval is copied to each cell that it touches, a row lies in one; so no pair comes twice.
    """
    epoch = "TIMESTAMP_NTZ'1970-01-01 00:00:00'"
    cell = lambda c: f"floor(timestampdiff(SECOND, {epoch}, `{c}`) / {seconds})"
    numbered = intervals.withColumn("_id", F.xxhash64(*intervals.columns))
    spread = numbered.withColumn("_cell", F.explode(F.expr(f"sequence({cell(start)}, {cell(stop)})")))
    hit = spread.join(rows.withColumn("_cell", F.expr(cell(ts))), "_cell").where((F.col(ts) >= F.col(start)) & (F.col(ts) < F.col(stop)))
    return numbered.join(hit.select("_id", *rows.columns), "_id", "left").drop("_id")
