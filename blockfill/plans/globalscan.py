"""Ordered scans over a whole table by chunks.

A window without PARTITION BY puts every row into one task. Here the order key is cut into ranges (bounds by
an approximate percentile of the leading key, of strings by a bounded sample; equal keys share a chunk), windows run per chunk, and a table with one
row per chunk carries totals across. Bounds come from the data, so chunks are even and stable when a task is run again.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

ROWS_A_CHUNK, MOST_CHUNKS = 1_000_000, 10_000
LEAST_ROWS = 50_000  # chunks of fewer rows are not made for the sake of idle cores


SAMPLE = 20_000


def cutter(df: DataFrame, key: str, chunks: int | None = None):
    """A function from a column of the key's kind to the number of its chunk, from 0 (NULL, too) on: the number of bounds below it."""
    rows = None
    if chunks is None:
        rows = df.count()
        spread = min(2 * df.sparkSession.sparkContext.defaultParallelism, 1 + rows // LEAST_ROWS)
        chunks = int(min(MOST_CHUNKS, max(1 + rows // ROWS_A_CHUNK, spread)))
    if chunks <= 1:
        return lambda c: F.lit(0)
    kind = df.schema[key].dataType.simpleString()
    known = df.select(F.col(key).alias("k")).where("k is not null")
    if kind == "string":
        rows = known.count() if rows is None else rows
        some = sorted(r.k for r in known.sample(min(1.0, SAMPLE / max(rows, 1)), seed=3).limit(2 * SAMPLE).collect())
        bounds = sorted({some[len(some) * i // chunks] for i in range(1, chunks)}) if some else []
        measure = lambda c: c
    else:
        measure = _number(kind)
        shares = [i / chunks for i in range(1, chunks)]
        bounds = sorted(set(known.agg(F.percentile_approx(measure(F.col("k")), shares, 10_000).alias("b")).first()["b"] or []))
    if not bounds:
        return lambda c: F.lit(0)
    # Two steps of at most about a hundred comparisons: which block of bounds, then where in it.
    block = max(1, int(len(bounds) ** 0.5))
    table, heads = F.array(*[F.lit(b) for b in bounds]), F.array(*[F.lit(b) for b in bounds[block - 1 :: block]])

    def cut(c: Column) -> Column:
        at = measure(c)
        full = F.size(F.filter(heads, lambda b: b < at))
        return F.when(at.isNull(), F.lit(0)).otherwise(full * block + F.size(F.filter(F.slice(table, full * block + 1, block), lambda b: b < at))).cast("int")

    return cut


def _number(kind: str):
    """Keys as doubles in their order; times as days and a fraction, never through the session's zone."""
    if kind not in ("timestamp_ntz", "timestamp", "date"):
        return lambda c: c.cast("double")

    def days(c: Column) -> Column:
        at = c.cast("timestamp_ntz")
        seconds = F.hour(at) * 3600 + F.minute(at) * 60 + F.date_part(F.lit("second"), at).cast("double")
        return F.datediff(at.cast("date"), F.lit("1970-01-01").cast("date")) + seconds / 86400

    return days


def chunked(df: DataFrame, order: list[str], chunks: int | None = None) -> DataFrame:
    """``df`` with a column ``chunk`` that rises with the leading order key (NULL keys first); equal keys share a chunk."""
    return df.withColumn("chunk", cutter(df, order[0], chunks)(F.col(order[0])))


def _sorted(order) -> list[Column]:
    return [F.col(c).asc_nulls_first() if isinstance(c, str) else c for c in order]


def number_rows(df: DataFrame, order: list[str], name: str = "rn", chunks: int | None = None) -> DataFrame:
    """Row numbers from 1 over the whole table."""
    return scan(df, order, {name: ("row_number", None)}, chunks)


def first_rows(df: DataFrame, order: list[str], n: int, name: str = "rn", chunks: int | None = None) -> DataFrame:
    """The first ``n`` rows of the whole table, numbered from 1: rows with leading keys that surely come after them are counted, but neither moved nor sorted."""
    key, rows = F.col(order[0]), df.count()
    if n < 0.9 * rows and df.schema[order[0]].dataType.simpleString() in ("bigint", "int", "double"):
        bound = df.agg(F.percentile_approx(key, min(1.0, 1.02 * n / rows + 0.001), 10_000).alias("b")).first()["b"]
        low = df.where(key.isNull() | (key <= F.lit(bound)))
        df = low if low.count() >= n else df
    return number_rows(df, order, name, chunks).where(F.col(name) <= n)


def scan(df: DataFrame, order: list[str], outs: dict[str, tuple[str, str | None]], chunks: int | None = None, tiebreak: list[str] = ()) -> DataFrame:
    """Adds whole-table window results in ``order`` (ascending, NULL first): ``outs`` maps a name to (function, column).

    Functions: row_number, rank, dense_rank, percent_rank, cume_dist, ntile:<b>, and running count, sum, min, max, avg (rows up to
    the current one in order and tiebreak).
    """
    columns = df.columns
    parts = chunked(df, order, chunks)
    full = Window.partitionBy("chunk").orderBy(*_sorted([*order, *tiebreak]))
    peers = Window.partitionBy("chunk").orderBy(*_sorted(order))
    run = full.rowsBetween(Window.unboundedPreceding, 0)
    work = parts
    kinds = {f.split(":")[0] for f, _ in outs.values()}
    add = {"_rn": F.row_number().over(full)}
    if kinds & {"rank", "percent_rank"}:
        add["_rk"] = F.rank().over(peers)
    if "dense_rank" in kinds:
        add["_dr"] = F.dense_rank().over(peers)
    if "cume_dist" in kinds:
        add["_cd"] = F.count(F.lit(1)).over(peers.rangeBetween(Window.unboundedPreceding, 0))
    # Per column only what the asked functions need: sums, counts, least and greatest values.
    wanted = {"sum": ("s",), "count": ("c",), "avg": ("s", "c"), "min": ("lo",), "max": ("hi",)}
    parts_of = {"s": F.sum, "c": F.count, "lo": F.min, "hi": F.max}
    values = sorted({(k, c) for f, c in outs.values() if c for k in wanted[f]})
    for k, c in values:
        add[f"_{k}_{c}"] = parts_of[k](c).over(run)
    work = work.withColumns(add)
    totals = [F.count(F.lit(1)).alias("n")]
    if "dense_rank" in kinds:
        totals.append(F.max("_dr").alias("k"))
    totals += [parts_of[k](c).alias(f"{k}_{c}") for k, c in values]
    before = Window.orderBy("chunk").rowsBetween(Window.unboundedPreceding, -1)  # one row a chunk, MOST_CHUNKS at most
    whole = Window.orderBy("chunk").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    summary = work.groupBy("chunk").agg(*totals)
    carried = [F.coalesce(F.sum("n").over(before), F.lit(0)).alias("_n"), F.sum("n").over(whole).alias("_all")]
    if "dense_rank" in kinds:
        carried.append(F.coalesce(F.sum("k").over(before), F.lit(0)).alias("_k"))
    for k, c in values:
        over = {"s": F.sum, "c": F.sum, "lo": F.min, "hi": F.max}[k](f"{k}_{c}").over(before)
        carried.append((F.coalesce(over, F.lit(0)) if k == "c" else over).alias(f"_p{k}_{c}"))
    work = work.join(F.broadcast(summary.select("chunk", *carried)), "chunk")

    def total(c):
        return F.when(F.col(f"_s_{c}").isNull(), F.col(f"_ps_{c}")).when(F.col(f"_ps_{c}").isNull(), F.col(f"_s_{c}")).otherwise(F.col(f"_s_{c}") + F.col(f"_ps_{c}"))

    def result(f: str, c: str | None) -> Column:
        kind, _, arg = f.partition(":")
        rn, n = F.col("_rn") + F.col("_n"), F.col("_all")
        if kind == "row_number":
            return rn.cast("long")
        if kind == "rank":
            return (F.col("_rk") + F.col("_n")).cast("long")
        if kind == "dense_rank":
            return (F.col("_dr") + F.col("_k")).cast("long")
        if kind == "percent_rank":
            return F.when(n == 1, F.lit(0.0)).otherwise((F.col("_rk") + F.col("_n") - 1) / (n - 1))
        if kind == "cume_dist":
            return (F.col("_cd") + F.col("_n")) / n
        if kind == "ntile":
            b = int(arg)
            q, r, i = F.expr(f"_all div {b}"), F.expr(f"_all % {b}"), rn - 1
            big = r * (q + 1)
            return F.when(i < big, F.floor(i / (q + 1)) + 1).otherwise(r + F.floor((i - big) / F.greatest(q, F.lit(1))) + 1).cast("long")
        if kind in ("count", "avg"):
            count = F.col(f"_c_{c}") + F.col(f"_pc_{c}")
            return count.cast("long") if kind == "count" else total(c) / F.when(count > 0, count)
        return total(c) if kind == "sum" else F.least(f"_lo_{c}", f"_plo_{c}") if kind == "min" else F.greatest(f"_hi_{c}", f"_phi_{c}")

    return work.select(*columns, *[result(f, c).alias(name) for name, (f, c) in outs.items()])


def moving(df: DataFrame, order: str, value: str, before: int, name: str, chunks: int | None = None, agg: str = "avg") -> DataFrame:
    """A trailing ROWS frame of ``before`` rows and the current one over the whole table: each chunk gets a halo of the rows before it.

    The halo is the last ``before`` rows of the chunks ahead of it, at most that many rows a chunk.
    """
    numbered = number_rows(df, [order], "_rn", chunks)
    size = max(before * 4, ROWS_A_CHUNK if chunks is None else 1 + df.count() // max(chunks, 1))
    own = numbered.withColumn("_b", F.expr(f"(_rn - 1) div {size}")).withColumn("_own", F.lit(True))
    halo = own.where(F.expr(f"(_rn - 1) % {size} >= {size - before}")).withColumn("_b", F.col("_b") + 1).withColumn("_own", F.lit(False))
    w = Window.partitionBy("_b").orderBy("_rn").rowsBetween(-before, 0)
    return own.union(halo).withColumn(name, F.expr(f"{agg}({value})").over(w)).where("_own").drop("_b", "_own", "_rn")
