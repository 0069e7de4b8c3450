"""Windows without PARTITION BY, by ranges of the order key instead of one task for all rows.

``chunked`` cuts the leading key (equal keys stay together), then by kind of call:

* ranks, and frames that grow from the first row or shrink to the last: windows per chunk plus what the chunks before hold (one row a chunk);
* the whole table as frame: one aggregate;
* frames with bounds on both sides, LAG and LEAD: each chunk also gets the rows of its neighbours that its frames reach, and no others.

What is left (NTH_VALUE in growing frames, one bound by an offset and the other open) stays with Spark's own window, in one task.
"""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .globalscan import ROWS_A_CHUNK, cutter

CARRIED = ("min", "max", "count", "sum", "avg", "prod")
OPEN = ("unbounded preceding", "unbounded following")


def supported(fn: str, args, w) -> bool:
    if w.partition or not w.order or w.exclude != "no others" or w.lo.column or w.hi.column:
        return False
    if fn in ("row_number", "rank", "dense_rank", "percent_rank", "cume_dist"):
        return True
    if fn in ("ntile", "lag", "lead"):
        return not isinstance(args[0 if fn == "ntile" else min(1, len(args) - 1)], str) or fn != "ntile" and len(args) == 1
    opened = (w.lo.kind in OPEN, w.hi.kind in OPEN)
    if fn == "nth_value":
        return not any(opened) and not isinstance(args[1], str)
    return all(opened) or not any(opened) or (w.lo.kind == OPEN[0] and w.hi.kind == "current row") or (w.hi.kind == OPEN[1] and w.lo.kind == "current row")


def ordering(order, flip: bool = False) -> list[Column]:
    return [F.col(c).desc_nulls_last() if down != flip else F.col(c).asc_nulls_first() for c, down in order]


def add(df: DataFrame, calls: dict[str, tuple], make, chunks: int | None = None) -> DataFrame:
    """``calls``: name to (function, arguments, window), all of one order. ``make(fn, args)`` is the aggregate or value function as a column."""
    order = next(iter(calls.values()))[2].order
    columns = df.columns
    cut = cutter(df, order[0][0], chunks)
    near = {n: c for n, c in calls.items() if c[0] in ("lag", "lead") or c[0] not in RANKS and not any(b.kind in OPEN for b in (c[2].lo, c[2].hi))}
    far = {n: c for n, c in calls.items() if n not in near}
    if far:
        df = _carried(df, far, make, order, cut)
    for n, (fn, args, w) in near.items():
        df = _reaching(df, n, fn, args, w, make, order, cut)
    return df.select(*columns, *calls)


RANKS = ("row_number", "rank", "dense_rank", "percent_rank", "cume_dist", "ntile")


def _carried(df: DataFrame, calls: dict[str, tuple], make, order, cut) -> DataFrame:
    way = -1 if order[0][1] else 1
    work = df.withColumn("_chunk", cut(F.col(order[0][0])) * way)
    rows = Window.partitionBy("_chunk").orderBy(*ordering(order)).rowsBetween(Window.unboundedPreceding, 0)
    peers = Window.partitionBy("_chunk").orderBy(*ordering(order)).rangeBetween(Window.unboundedPreceding, 0)
    plain = Window.partitionBy("_chunk").orderBy(*ordering(order))
    back_rows = Window.partitionBy("_chunk").orderBy(*ordering(order, True)).rowsBetween(Window.unboundedPreceding, 0)
    back_peers = Window.partitionBy("_chunk").orderBy(*ordering(order, True)).rangeBetween(Window.unboundedPreceding, 0)
    before = Window.orderBy("_chunk").rowsBetween(Window.unboundedPreceding, -1)  # one row a chunk
    after = Window.orderBy("_chunk").rowsBetween(1, Window.unboundedFollowing)
    whole = Window.orderBy("_chunk").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    inner: dict[str, Column] = {}
    totals: dict[str, Column] = {"_n": F.count(F.lit(1))}
    carry: dict[str, Column] = {"_n_before": F.coalesce(F.sum("_n").over(before), F.lit(0)), "_all": F.sum("_n").over(whole)}
    out: dict[str, Column] = {}
    n_before, n_all = F.col("_n_before"), F.col("_all")
    for name, (fn, args, w) in calls.items():
        here = f"_w_{name}"
        if fn in ("row_number", "ntile"):
            inner[here] = F.row_number().over(plain)
            place = F.col(here) + n_before
            if fn == "ntile":
                b = int(args[0])
                q, r, i = F.expr(f"_all div {b}"), F.expr(f"_all % {b}"), place - 1
                out[name] = F.when(i < r * (q + 1), F.floor(i / (q + 1)) + 1).otherwise(r + F.floor((i - r * (q + 1)) / F.greatest(q, F.lit(1))) + 1).cast("long")
            else:
                out[name] = place.cast("long")
        elif fn in ("rank", "percent_rank"):
            inner[here] = F.rank().over(plain)
            place = F.col(here) + n_before
            out[name] = place.cast("long") if fn == "rank" else F.when(n_all == 1, F.lit(0.0)).otherwise((place - 1) / (n_all - 1))
        elif fn == "dense_rank":
            inner[here] = F.dense_rank().over(plain)
            totals[f"_t_{name}"] = F.max(here)
            carry[f"_c_{name}"] = F.coalesce(F.sum(f"_t_{name}").over(before), F.lit(0))
            out[name] = (F.col(here) + F.col(f"_c_{name}")).cast("long")
        elif fn == "cume_dist":
            inner[here] = F.count(F.lit(1)).over(peers)
            out[name] = (F.col(here) + n_before) / n_all
        else:
            grows, shrinks = w.lo.kind == OPEN[0], w.hi.kind == OPEN[1]
            both = grows and shrinks
            spec = (rows if w.unit == "rows" else peers) if grows else (back_rows if w.unit == "rows" else back_peers)
            side = whole if both else before if grows else after
            if fn in CARRIED:
                for kind in ("sum", "count") if fn == "avg" else (fn,):
                    h, t, c = f"{here}_{kind}", f"_t_{name}_{kind}", f"_c_{name}_{kind}"
                    if not both:
                        inner[h] = make(kind, args).over(spec)
                    totals[t] = make(kind, args)
                    over = {"min": F.min, "max": F.max, "count": F.sum, "sum": F.sum, "prod": F.product}[kind]
                    carry[c] = over(t).over(side)
                value = {k: _joined(k, None if both else F.col(f"{here}_{k}"), F.col(f"_c_{name}_{k}")) for k in (("sum", "count") if fn == "avg" else (fn,))}
                out[name] = F.when(value["count"] > 0, value["sum"] / value["count"]) if fn == "avg" else value[fn]
            else:
                # The frame's first and last rows: of the table, or of the row's own peers.
                x = args[0]
                if fn == "first_value" and grows or fn == "last_value" and shrinks:
                    one = df.orderBy(*ordering(order, fn == "last_value")).limit(1).select(F.struct(F.col(x).alias("v")).alias(f"_e_{name}"))
                    work = work.crossJoin(F.broadcast(one))
                    out[name] = F.col(f"_e_{name}")["v"]
                elif w.unit == "rows":
                    out[name] = F.col(x)
                else:
                    edge = Window.partitionBy("_chunk").orderBy(*ordering(order)).rangeBetween(0, 0)
                    inner[here] = (F.first if fn == "first_value" else F.last)(x).over(edge)
                    out[name] = F.col(here)
    work = work.withColumns(inner) if inner else work
    summary = work.groupBy("_chunk").agg(*[c.alias(n) for n, c in totals.items()])
    summary = summary.select("_chunk", *[c.alias(n) for n, c in carry.items()])
    return work.join(F.broadcast(summary), "_chunk").select(*df.columns, *[c.alias(n) for n, c in out.items()])


def _joined(kind: str, here: Column | None, other: Column) -> Column:
    if kind == "count":
        return ((F.lit(0) if here is None else here) + F.coalesce(other, F.lit(0))).cast("long")
    if here is None:
        return other
    if kind in ("min", "max"):
        return (F.least if kind == "min" else F.greatest)(here, other)
    return F.when(here.isNull(), other).when(other.isNull(), here).otherwise(here + other if kind == "sum" else here * other)


def _reaching(df: DataFrame, name: str, fn: str, args, w, make, order, cut) -> DataFrame:
    """Rows go to every chunk whose frames reach them; only a row's own chunk reports it."""
    key, down = order[0]
    shift = fn in ("lag", "lead")
    if shift or w.unit in ("rows", "groups"):
        # Positions (of rows or of groups) over the whole table, cut evenly.
        base = _carried(df, {"_at": ("dense_rank" if not shift and w.unit == "groups" else "row_number", (), w)}, make, order, cut)
        if shift:
            x, offset, default = (*args, *(1, None)[len(args) - 1 :])[:3]
            back, ahead = (offset, 0) if fn == "lag" else (0, offset)
            back, ahead = max(back, -ahead, 0), max(ahead, -back, 0)
        else:
            back, ahead = -_literal(w.lo), _literal(w.hi)
        width = max(ROWS_A_CHUNK, 4 * (abs(back) + abs(ahead)))
        place = lambda at: F.floor((at - 1) / F.lit(width)).cast("int")
        lo, hi = place(F.greatest(F.col("_at") - ahead, F.lit(1))), place(F.col("_at") + back)
        own, sort = place(F.col("_at")), [F.col("_at")]
        if shift:
            spec = Window.partitionBy("_to").orderBy("_at")
            call = (F.lag if fn == "lag" else F.lead)(F.col(x), offset, default).over(spec)
        elif w.unit == "rows":
            call = make(fn, args).over(Window.partitionBy("_to").orderBy("_at").rowsBetween(-back, ahead))
        else:
            call = make(fn, args).over(Window.partitionBy("_to").orderBy("_at").rangeBetween(-back, ahead))
    else:
        base = df.withColumn("_at", F.lit(0))
        own = cut(F.col(key))
        ends = [own, *[cut(c) for b in (w.lo, w.hi) for c in _moved(key, b, not down)]]
        lo, hi = F.least(*ends), F.greatest(*ends)
        if any(isinstance(b.offset, str) for b in (w.lo, w.hi)):
            from .windows import range_sql

            call = F.expr(range_sql(fn, args, replace(w, partition=("_to",)), None))
        else:
            call = make(fn, args).over(Window.partitionBy("_to").orderBy(*ordering(order)).rangeBetween(_literal(w.lo), _literal(w.hi)))
    spread = base.withColumn("_to", F.explode(F.sequence(F.least(lo, own), F.greatest(hi, own)))).withColumn("_own", F.col("_to") == own)
    return spread.withColumn(name, call).where("_own").drop("_to", "_own", "_at")


def _literal(b) -> int:
    return 0 if b.kind == "current row" else -b.offset if b.kind == "preceding" else b.offset


def _moved(key: str, b, back: bool) -> list[Column]:
    """The key moved against (``back``) or along a bound: ends of the range of rows whose frames hold it. Months are not all alike, so a few days more."""
    from .windows import interval_text

    if b.kind == "current row":
        return [F.col(key)]
    way = "+" if (b.kind == "following") != back else "-"
    amount = interval_text(b.offset) if isinstance(b.offset, str) else repr(b.offset)
    if isinstance(b.offset, str) and b.offset.split()[1].startswith(("month", "year")):
        return [F.expr(f"`{key}` {way} {amount} {slack} INTERVAL '4' DAY") for slack in "+-"]
    return [F.expr(f"`{key}` {way} {amount}")]
