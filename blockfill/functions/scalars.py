"""Functions that Spark's SQL lacks or names otherwise."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def prod(column) -> Column:
    """Product as an aggregate or over a window, as DOUBLE; NULLs are skipped and an all-NULL set gives NULL."""
    return F.product(column)


def prod_exact(df: DataFrame, value: str, partition: list[str], order: list[str], lo: int, hi: int, name: str) -> DataFrame:
    """An exact product of integers over a ROWS frame, as DECIMAL(38, 0): the frame's values are gathered and multiplied.

    For frames of few rows; an overflow raises in ANSI mode.
    """
    w = Window.partitionBy(*partition).orderBy(*order).rowsBetween(lo, hi)
    df = df.withColumn("_values", F.collect_list(F.col(value).cast("decimal(38,0)")).over(w))
    out = F.when(F.size("_values") > 0, F.expr("aggregate(_values, cast(1 as decimal(38,0)), (p, x) -> cast(p * x as decimal(38,0)))"))
    return df.withColumn(name, out).drop("_values")


def row_dot(x, weights) -> Column:
    """The dot product of an array column with literal weights, inside generated code."""
    return F.aggregate(F.zip_with(x, F.array(*[F.lit(float(w)) for w in weights]), lambda a, b: a * b), F.lit(0.0), lambda s, v: s + v)


def signum(x) -> Column:
    """-1 or 1; 0 counts as 1."""
    return F.when(x >= 0, F.lit(1.0)).otherwise(F.lit(-1.0))
