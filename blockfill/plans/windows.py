"""SQL:2011 window calls on DataFrames: ROWS, RANGE and GROUPS frames, interval and per-row bounds, exclusion, named windows.

A call is text or objects -> names resolved -> checked -> rewritten where Spark has no form of its own -> Spark windows.
Calls over the same partition and order share one exchange and sort.

Rewrites: GROUPS becomes RANGE over a dense rank; RANGE between peers without an order is the whole partition; frames to the
partition's end are turned round to growing ones; bounds given by a column become positions and prefix sums (or, for the
other functions, an ordered array of the frame's partition); EXCLUDE CURRENT ROW, GROUP and TIES subtract
from, or are filtered out of, the frame.
"""

from __future__ import annotations

import re
from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..sources.tables import settle
from . import wholetable

UNBOUNDED_BEFORE, UNBOUNDED_AFTER, CURRENT = "unbounded preceding", "unbounded following", "current row"
AGGREGATES = ("min", "max", "count", "sum", "prod", "avg")
FRAMED = (*AGGREGATES, "first_value", "last_value", "nth_value")
RANKS = ("row_number", "rank", "dense_rank", "percent_rank", "cume_dist", "ntile", "lag", "lead", "first_value", "last_value", "nth_value")


class WindowError(ValueError):
    """A window definition that the rules do not allow."""


@dataclass(frozen=True)
class Bound:
    """``kind``: unbounded/current, or 'preceding'/'following' with an ``offset``: a number, an interval ('1 month'), or a column name."""

    kind: str
    offset: object = None
    column: bool = False


def preceding(x=None, column: bool = False) -> Bound:
    return Bound(UNBOUNDED_BEFORE) if x is None else Bound("preceding", x, column)


def following(x=None, column: bool = False) -> Bound:
    return Bound(UNBOUNDED_AFTER) if x is None else Bound("following", x, column)


HERE = Bound(CURRENT)


@dataclass(frozen=True)
class WindowDef:
    partition: tuple[str, ...] = ()
    order: tuple[tuple[str, bool], ...] = ()  # (column, descending)
    unit: str | None = None
    lo: Bound | None = None
    hi: Bound | None = None
    exclude: str = "no others"
    base: str | None = None

    def extend(self, **more) -> WindowDef:
        """This window with an order or a frame added; what it has already cannot be given again."""
        if more.get("order") and self.order:
            raise WindowError("the base window has an order already")
        if more.get("partition"):
            raise WindowError("a partition cannot be added to a base window")
        if self.unit and more.get("unit"):
            raise WindowError("a window with a frame cannot be a base")
        return replace(self, **more)


@dataclass(frozen=True)
class Call:
    fn: str
    args: tuple = ()
    over: WindowDef | str = WindowDef()


# --- text form -------------------------------------------------------------

_TOKEN = re.compile(r"\s*(?:(?P<str>'[^']*')|(?P<num>-?\d+(?:\.\d+)?)|(?P<id>[A-Za-z_][A-Za-z_0-9]*|\"[^\"]+\"|`[^`]+`)|(?P<op>[(),*]))")
_WORDS = {"PARTITION", "ORDER", "BY", "ROWS", "RANGE", "GROUPS", "BETWEEN", "AND", "EXCLUDE", "EXCLUDING", "ASC", "DESC", "UNBOUNDED", "CURRENT", "INTERVAL", "NULLS"}


class _Reader:
    def __init__(self, text: str):
        self.items, at = [], 0
        text = text.strip()
        while at < len(text):
            m = _TOKEN.match(text, at)
            if not m:
                raise WindowError(f"cannot read {text[at:]!r}")
            kind = m.lastgroup
            value = m[kind].strip('"`') if kind == "id" else m[kind].strip("'") if kind == "str" else m[kind]
            self.items.append((kind, value))
            at = m.end()
        self.at = 0

    def peek(self, *words: str) -> bool:
        return self.at < len(self.items) and self.items[self.at][1].upper() in words and self.items[self.at][0] in ("id", "op")

    def take(self, *words: str) -> str:
        if not self.peek(*words):
            raise WindowError(f"expected {' or '.join(words)} at {self.items[self.at:][:3]}")
        self.at += 1
        return self.items[self.at - 1][1]

    def next(self, *kinds: str) -> tuple[str, str]:
        if self.at >= len(self.items) or kinds and self.items[self.at][0] not in kinds:
            raise WindowError(f"unexpected {self.items[self.at:][:1] or 'end'}")
        self.at += 1
        return self.items[self.at - 1]


def parse(text: str) -> WindowDef:
    """A window specification without its brackets: [name] [PARTITION BY ..] [ORDER BY ..] [frame [EXCLUDE ..]]."""
    r = _Reader(text)
    base, partition, order, unit, lo, hi, exclude = None, [], [], None, None, None, "no others"
    if r.at < len(r.items) and r.items[r.at][0] == "id" and r.items[r.at][1].upper() not in _WORDS:
        base = r.next("id")[1]
    if r.peek("PARTITION"):
        r.take("PARTITION"), r.take("BY")
        partition.append(r.next("id")[1])
        while r.peek(","):
            r.take(",")
            partition.append(r.next("id")[1])
    if r.peek("ORDER"):
        r.take("ORDER"), r.take("BY")
        while True:
            name = r.next("id")[1]
            down = r.peek("ASC", "DESC") and r.take("ASC", "DESC").upper() == "DESC"
            order.append((name, bool(down)))
            if not r.peek(","):
                break
            r.take(",")
    if r.peek("ROWS", "RANGE", "GROUPS"):
        unit = r.take("ROWS", "RANGE", "GROUPS").lower()
        if r.peek("BETWEEN"):
            r.take("BETWEEN")
            lo = _bound(r)
            r.take("AND")
            hi = _bound(r)
        else:
            lo, hi = _bound(r), HERE
            if lo.kind == UNBOUNDED_AFTER or lo.kind == "following":
                raise WindowError("a frame given by its start alone ends at the current row")
        if r.peek("EXCLUDE", "EXCLUDING"):
            r.at += 1
            word = r.next("id")[1].upper()
            exclude = {"CURRENT": "current row", "GROUP": "group", "TIES": "ties", "NO": "no others"}.get(word) or _fail(word)
            if word in ("CURRENT", "NO"):
                r.take("ROW", "OTHERS")
    if r.at < len(r.items):
        raise WindowError(f"left over: {r.items[r.at:]}")
    return WindowDef(tuple(partition), tuple(order), unit, lo, hi, exclude, base)


def _fail(word):
    raise WindowError(f"unexpected {word}")


def _bound(r: _Reader) -> Bound:
    if r.peek("UNBOUNDED"):
        r.take("UNBOUNDED")
        return preceding() if r.take("PRECEDING", "FOLLOWING").upper() == "PRECEDING" else following()
    if r.peek("CURRENT"):
        r.take("CURRENT"), r.take("ROW")
        return HERE
    column = False
    if r.peek("INTERVAL"):
        r.take("INTERVAL")
        offset: object = f"{r.next('str', 'num')[1]} {r.next('id')[1].lower()}"
    else:
        kind, value = r.next("num", "id")
        offset, column = (float(value) if "." in value else int(value), False) if kind == "num" else (value, True)
    side = r.take("PRECEDING", "FOLLOWING").lower()
    return Bound(side, offset, column)


# --- names and checks ------------------------------------------------------


def resolve(over: WindowDef | str, named: dict[str, WindowDef | str], seen: tuple[str, ...] = ()) -> WindowDef:
    """Follows aliases (of aliases) and bases; cycles are errors."""
    if isinstance(over, str):
        if over in seen:
            raise WindowError(f"window {over} refers to itself")
        if over not in named:
            raise WindowError(f"window {over} is not defined")
        return resolve(named[over], named, (*seen, over))
    if over.base:
        base = resolve(over.base, named, seen)
        return replace(_merge(base, over), base=None)
    return over


def _merge(base: WindowDef, over: WindowDef) -> WindowDef:
    given = {k: getattr(over, k) for k in ("partition", "order", "unit", "lo", "hi") if getattr(over, k)}
    if over.exclude != "no others":
        given["exclude"] = over.exclude
    if not given:
        return base  # a mere alias keeps the frame
    return base.extend(**given)


def check(w: WindowDef) -> WindowDef:
    """The complete definition with its default frame, or an error."""
    if w.unit is None:
        if w.exclude != "no others":
            raise WindowError("exclusion needs a frame")
        return replace(w, unit="range", lo=preceding(), hi=HERE if w.order else following())
    if w.unit == "groups" and not w.order:
        raise WindowError("GROUPS needs ORDER BY")
    custom = [b for b in (w.lo, w.hi) if b.kind in ("preceding", "following")]
    if w.unit == "range" and custom and len(w.order) != 1:
        raise WindowError("RANGE with an offset needs ORDER BY one column")
    for b in custom:
        if not b.column and (b.offset is None or isinstance(b.offset, (int, float)) and b.offset < 0):
            raise WindowError("bounds must not be negative or NULL")
        if w.unit != "range" and not b.column and not isinstance(b.offset, int):
            raise WindowError(f"{w.unit.upper()} bounds count rows or groups")
    rank = {UNBOUNDED_BEFORE: 0, "preceding": 1, CURRENT: 2, "following": 3, UNBOUNDED_AFTER: 4}
    if w.lo.kind == UNBOUNDED_AFTER or w.hi.kind == UNBOUNDED_BEFORE or rank[w.lo.kind] > rank[w.hi.kind]:
        raise WindowError("the frame starts after its end")
    if w.lo.kind == w.hi.kind and not w.lo.column and not w.hi.column and all(isinstance(b.offset, (int, float)) for b in (w.lo, w.hi)):
        if w.lo.kind == "preceding" and w.lo.offset < w.hi.offset or w.lo.kind == "following" and w.lo.offset > w.hi.offset:
            raise WindowError("the frame starts after its end")
    return w


# --- lowering --------------------------------------------------------------


def _order(w: WindowDef, flip: bool = False) -> list[Column]:
    """NULL is the least value: first going up, last going down."""
    return [F.col(c).desc_nulls_last() if down != flip else F.col(c).asc_nulls_first() for c, down in w.order]


def _function(fn: str, args) -> Column:
    x = args[0] if args else None
    col = F.lit(1) if x in (None, "*") else F.col(x) if isinstance(x, str) else x
    if fn == "prod":
        return F.product(col)
    if fn == "nth_value":
        return F.nth_value(col, args[1])
    return {"min": F.min, "max": F.max, "count": F.count, "sum": F.sum, "avg": F.avg, "first_value": F.first, "last_value": F.last}[fn](col)


def apply(df: DataFrame, calls: dict[str, Call], named: dict[str, WindowDef | str] | None = None, month_days: int | None = None, chunks: int | None = None) -> DataFrame:
    """``df`` with one more column for each call. ``month_days``: months in RANGE bounds count so many days instead of the calendar.

    Calls without PARTITION BY run by ranges of the order key (``chunks`` of them, by default one for every million rows)."""
    named = named or {}
    columns = list(df.columns)
    ready = [(name, c.fn.lower(), c.args, check(resolve(c.over, named))) for name, c in calls.items()]
    # Same partition and order one after another: the planner then keeps one exchange and sort for them.
    by_column: dict[WindowDef, dict[str, tuple]] = {}
    whole: dict[tuple, dict[str, tuple]] = {}
    for name, fn, args, w in sorted(ready, key=lambda x: (x[3].partition, x[3].order)):
        if _needs_positions(fn, args, w):
            by_column.setdefault(w, {})[name] = (fn, args)
        elif wholetable.supported(fn, args, w):
            whole.setdefault(w.order, {})[name] = (fn, args, in_days(w, month_days))
        else:
            df = _one(df, name, fn, args, w, month_days)
    for order, group in whole.items():
        df = wholetable.add(df, group, _function, chunks)
    for w, group in by_column.items():
        df = _by_position(df, group, w)
    return df.select(*columns, *calls)


def _needs_positions(fn: str, args, w: WindowDef) -> bool:
    return fn in FRAMED and w.exclude == "no others" and (any(b.column for b in (w.lo, w.hi)) or fn == "nth_value" and isinstance(args[1], str))


def _one(df: DataFrame, name: str, fn: str, args, w: WindowDef, month_days) -> DataFrame:
    if fn in RANKS and fn not in FRAMED:
        return _rank(df, name, fn, args, w)
    if fn not in FRAMED:
        raise WindowError(f"unknown window function {fn}")
    if w.exclude != "no others":
        return _excluding(df, name, fn, args, w, month_days)
    if _needs_positions(fn, args, w):
        return _by_position(df, {name: (fn, args)}, w)
    if w.unit == "groups":
        df = df.withColumn("_g", F.dense_rank().over(Window.partitionBy(*w.partition).orderBy(*_order(w))))
        inner = replace(w, unit="range", order=(("_g", False),))
        return _one(df, name, fn, args, inner, month_days).drop("_g")
    if w.unit == "range" and not w.order:
        # All rows of a partition are peers.
        whole = Window.partitionBy(*w.partition).rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
        return df.withColumn(name, _function(fn, args).over(whole))
    if w.unit == "range" and any(isinstance(b.offset, str) for b in (w.lo, w.hi)):
        return df.withColumn(name, F.expr(range_sql(fn, args, w, month_days)))
    flip = w.hi.kind == UNBOUNDED_AFTER and w.lo.kind != UNBOUNDED_BEFORE and fn in AGGREGATES
    lo, hi = _edge(w.lo), _edge(w.hi)
    if flip:
        lo, hi = -hi if w.hi.kind != UNBOUNDED_AFTER else Window.unboundedPreceding, -lo
    spec = Window.partitionBy(*w.partition)
    if w.order:
        spec = spec.orderBy(*_order(w, flip))
    spec = spec.rowsBetween(lo, hi) if w.unit == "rows" else spec.rangeBetween(lo, hi)
    return df.withColumn(name, _function(fn, args).over(spec))


def _edge(b: Bound):
    if b.kind == UNBOUNDED_BEFORE:
        return Window.unboundedPreceding
    if b.kind == UNBOUNDED_AFTER:
        return Window.unboundedFollowing
    if b.kind == CURRENT:
        return 0
    return -b.offset if b.kind == "preceding" else b.offset


def _quote(x: str) -> str:
    return "`" + x.replace("`", "``") + "`"


def interval_text(x: str) -> str:
    n, unit = x.split()
    return f"INTERVAL '{n}' {unit.rstrip('s').upper()}"


def in_days(w: WindowDef, month_days: int | None) -> WindowDef:
    """Months of the bounds as so many days each, if that is asked."""

    def plain(b: Bound) -> Bound:
        if month_days and isinstance(b.offset, str) and not b.column and b.offset.split()[1].startswith("month"):
            return replace(b, offset=f"{int(b.offset.split()[0]) * month_days} day")
        return b

    return replace(w, lo=plain(w.lo), hi=plain(w.hi))


def range_sql(fn: str, args, w: WindowDef, month_days) -> str:
    w = in_days(w, month_days)

    def edge(b: Bound) -> str:
        if b.kind in (UNBOUNDED_BEFORE, UNBOUNDED_AFTER, CURRENT):
            return b.kind.upper()
        return f"{interval_text(b.offset) if isinstance(b.offset, str) else b.offset} {b.kind.upper()}"

    x = "1" if not args or args[0] == "*" else _quote(args[0])
    call = f"nth_value({x}, {args[1]})" if fn == "nth_value" else f"{fn}({x})"
    part = f"PARTITION BY {', '.join(map(_quote, w.partition))} " if w.partition else ""
    (c, down), = w.order
    way = "DESC NULLS LAST" if down else "ASC NULLS FIRST"
    return f"{call} OVER ({part}ORDER BY {_quote(c)} {way} RANGE BETWEEN {edge(w.lo)} AND {edge(w.hi)})"


def _rank(df: DataFrame, name: str, fn: str, args, w: WindowDef) -> DataFrame:
    order = _order(w) or [F.lit(1)]
    spec = Window.partitionBy(*w.partition).orderBy(*order)
    if fn in ("lag", "lead"):
        x, offset, default = (*args, *(1, None)[len(args) - 1 :])[:3]
        if isinstance(offset, str):
            return _shifted(df, name, fn, x, offset, default, w)
        make = F.lag if fn == "lag" else F.lead
        return df.withColumn(name, make(F.col(x), offset, default).over(spec))
    if fn == "ntile":
        if isinstance(args[0], int):
            return df.withColumn(name, F.ntile(args[0]).over(spec).cast("long"))
        # A number of buckets per row: from the row's number and the partition's size.
        n = F.count(F.lit(1)).over(Window.partitionBy(*w.partition))
        df = df.withColumn("_i", F.row_number().over(spec).cast("long") - 1).withColumn("_n", n)
        b = _quote(args[0])
        q, r = f"(_n div {b})", f"(_n % {b})"
        out = F.expr(f"if(_i < {r} * ({q} + 1), _i div ({q} + 1), {r} + (_i - {r} * ({q} + 1)) div greatest({q}, 1)) + 1")
        return df.withColumn(name, out.cast("long")).drop("_i", "_n")
    make = {"row_number": F.row_number, "rank": F.rank, "dense_rank": F.dense_rank, "percent_rank": F.percent_rank, "cume_dist": F.cume_dist}[fn]
    return df.withColumn(name, make().over(spec))


def _shifted(df, name, fn, x, offset, default, w):
    """LAG/LEAD by a column's offset: an equi-join on the row's number within its partition."""
    spec = Window.partitionBy(*w.partition).orderBy(*_order(w) or [F.lit(1)])
    rows = df.withColumn("_i", F.row_number().over(spec).cast("long"))
    sign = -1 if fn == "lag" else 1
    rows = rows.withColumn("_j", F.col("_i") + sign * F.col(offset))
    other = rows.select(*[F.col(c).alias(f"_p{i}") for i, c in enumerate(w.partition)], F.col("_i").alias("_k"), F.col(x).alias("_v"), F.lit(True).alias("_hit"))
    on = F.col("_j") == F.col("_k")
    for i, c in enumerate(w.partition):
        on = on & F.col(c).eqNullSafe(F.col(f"_p{i}"))
    out = rows.join(other, on, "left")
    return out.select(*df.columns, F.when(F.col("_hit"), F.col("_v")).otherwise(F.lit(default)).alias(name))


def _offset(b: Bound) -> Column:
    """Checked offset: negative or NULL bounds raise when a row has one."""
    if not b.column:
        return F.lit(b.offset)
    c = F.col(b.offset)
    return F.when(c.isNull() | (c < 0), F.raise_error(F.lit("window bounds must not be negative or NULL")).cast("bigint")).otherwise(c)


def _by_position(df: DataFrame, calls: dict[str, tuple], w: WindowDef) -> DataFrame:
    """Frames whose bounds are columns: each frame becomes a range of positions in its ordered partition, for all calls over the window at once.

    COUNT, SUM and AVG are differences of prefix sums, FIRST, LAST and NTH_VALUE one look-up, MIN and MAX two look-ups among
    extremes of doubling spans; all are equi-joins on (partition, position) with one numbered table, which is checkpointed, as several joins read it.
    """
    spec = Window.partitionBy(*w.partition).orderBy(*(_order(w) or [F.lit(1)]))
    total = Window.partitionBy(*w.partition)
    rows = df.withColumn("_i", F.row_number().over(spec).cast("long")).withColumn("_n", F.count(F.lit(1)).over(total))
    keys = [f"_p{i}" for i in range(len(w.partition))]
    rows = rows.withColumns({k: F.col(c) for k, c in zip(keys, w.partition, strict=True)})
    if w.unit == "rows":
        rows = rows.withColumn("_a", _place(w.lo, F.col("_i"), F.lit(1), F.col("_n"))).withColumn("_b", _place(w.hi, F.col("_i"), F.lit(1), F.col("_n")))
    else:
        if w.unit == "groups":
            rows = rows.withColumn("_key", F.dense_rank().over(spec).cast("double"))
        else:
            c, down = w.order[0] if w.order else (None, False)
            rows = rows.withColumn("_key", (F.col(c).cast("double") * (-1 if down else 1)) if c else F.lit(0.0))
        rows = _search(rows.withColumn("_ka", _key(w.lo)).withColumn("_kb", _key(w.hi)), keys)
    rows = rows.withColumn("_a", F.greatest("_a", F.lit(1))).withColumn("_b", F.least("_b", F.col("_n")))
    empty = F.col("_a") > F.col("_b")
    numbered = Window.partitionBy(*w.partition).orderBy("_i")  # ties must fall as they did in the numbering
    run = numbered.rowsBetween(Window.unboundedPreceding, 0)
    look: dict[str, set[str]] = {}  # which helper columns are read at which position
    finish: dict[str, Column] = {}
    made: set[str] = set()

    def make(name: str, column: Column) -> str:
        nonlocal rows
        if name not in made:
            made.add(name)
            rows = rows.withColumn(name, column)
        return name

    def at(position: str, column: str) -> Column:
        look.setdefault(position, set()).add(column)
        return F.col(f"{position}{column}")

    make("_before", F.col("_a") - 1)
    levels = None
    for name, (fn, args) in calls.items():
        x = None if not args or args[0] == "*" else args[0]
        value = F.lit(1) if x is None else F.col(x)
        if fn in ("count", "sum", "avg"):
            c = make(f"_c_{x}", F.count(value).over(run))
            count = F.when(empty, F.lit(0)).otherwise(F.coalesce(at("_b", c), F.lit(0)) - F.coalesce(at("_before", c), F.lit(0))).cast("long")
            if fn == "count":
                finish[name] = count
            else:
                s = make(f"_s_{x}", F.coalesce(F.sum(value).over(run), F.lit(0)))
                difference = F.coalesce(at("_b", s), F.lit(0)) - F.coalesce(at("_before", s), F.lit(0))
                finish[name] = F.when(count > 0, difference if fn == "sum" else difference / count)
        elif fn in ("first_value", "last_value", "nth_value"):
            v = make(f"_v_{x}", value)
            if fn == "nth_value":
                k = F.col("_a") + (F.col(args[1]) if isinstance(args[1], str) else F.lit(args[1])) - 1
                where = make(f"_at_{args[1]}", F.when(k <= F.col("_b"), k))
            else:
                where = "_a" if fn == "first_value" else "_b"
            finish[name] = F.when(~empty, at(where, v))
        elif fn in ("min", "max"):
            best = F.least if fn == "min" else F.greatest
            if levels is None:
                levels = (rows.agg(F.max(F.col("_b") - F.col("_a") + 1)).first()[0] or 1).bit_length()
            head = f"_{fn}_{x}_"
            make(f"{head}0", value)
            for j in range(1, levels):
                make(f"{head}{j}", best(F.col(f"{head}{j - 1}"), F.lead(f"{head}{j - 1}", 1 << (j - 1)).over(numbered)))
            spans = make(f"{head}all", F.array(*[f"{head}{j}" for j in range(levels)]))
            make("_j", F.when(~empty, F.floor(F.log2((F.col("_b") - F.col("_a") + 1).cast("double"))).cast("int")))
            make("_second", F.col("_b") - F.expr("cast(pow(2, _j) as bigint)") + 1)
            finish[name] = F.when(~empty, best(F.try_element_at(at("_a", spans), F.col("_j") + 1), F.try_element_at(at("_second", spans), F.col("_j") + 1)))
        else:
            raise WindowError(f"{fn} with a bound per row is not supported")
    rows = settle(rows)
    out = rows
    for position, columns in look.items():
        other = rows.select(*[F.col(k).alias(f"_o{i}") for i, k in enumerate(keys)], F.col("_i").alias("_at"), *[F.col(c).alias(f"{position}{c}") for c in sorted(columns)])
        on = F.col(position) == F.col("_at")
        for i, k in enumerate(keys):
            on = on & F.col(k).eqNullSafe(F.col(f"_o{i}"))
        out = out.join(other, on, "left").drop("_at", *[f"_o{i}" for i in range(len(keys))])
    return out.select(*df.columns, *[c.alias(n) for n, c in finish.items()])


def _place(b: Bound, i: Column, first: Column, last: Column) -> Column:
    if b.kind == UNBOUNDED_BEFORE:
        return first.cast("long")
    if b.kind == UNBOUNDED_AFTER:
        return last.cast("long")
    if b.kind == CURRENT:
        return i.cast("long")
    return (i - _offset(b) if b.kind == "preceding" else i + _offset(b)).cast("long")


def _key(b: Bound) -> Column:
    if b.kind == UNBOUNDED_BEFORE:
        return F.lit(float("-inf"))
    if b.kind == UNBOUNDED_AFTER:
        return F.lit(float("inf"))
    if b.kind == CURRENT:
        return F.col("_key")
    return F.col("_key") - _offset(b) if b.kind == "preceding" else F.col("_key") + _offset(b)


def _search(rows: DataFrame, keys: list[str]) -> DataFrame:
    """Positions of key bounds: rows and probes in one ordered pass per partition; a probe sees how many rows come before it."""
    rows = settle(rows.withColumn("_row", F.monotonically_increasing_id()))
    real = rows.select(*keys, F.col("_key").alias("_at"), F.lit(1).alias("_kind"), F.lit(None).cast("long").alias("_row"), F.lit(1).alias("_one"))
    low = rows.select(*keys, F.col("_ka").alias("_at"), F.lit(0).alias("_kind"), "_row", F.lit(0).alias("_one"))
    high = rows.select(*keys, F.col("_kb").alias("_at"), F.lit(2).alias("_kind"), "_row", F.lit(0).alias("_one"))
    order = Window.partitionBy(*keys).orderBy(F.col("_at").asc_nulls_first(), "_kind").rowsBetween(Window.unboundedPreceding, 0)
    seen = real.union(low).union(high).withColumn("_seen", F.sum("_one").over(order)).where("_kind <> 1")
    ends = seen.groupBy("_row").agg(F.max(F.when(F.col("_kind") == 0, F.col("_seen") + 1)).alias("_a"), F.max(F.when(F.col("_kind") == 2, F.col("_seen"))).alias("_b"))
    return rows.join(ends, "_row").drop("_row")


def _excluding(df: DataFrame, name: str, fn: str, args, w: WindowDef, month_days) -> DataFrame:
    """COUNT, SUM and AVG: the whole frame less the row or its peers. MIN and MAX of EXCLUDE CURRENT ROW over ROWS: the two frames around it."""
    plain = replace(w, exclude="no others")
    if fn not in ("count", "sum", "avg"):
        if w.exclude == "current row" and w.unit == "rows" and fn in ("min", "max"):
            best = F.least if fn == "min" else F.greatest
            parts = [Call(fn, args, replace(plain, hi=preceding(1)))] if w.lo.kind in (UNBOUNDED_BEFORE, "preceding") else []
            parts += [Call(fn, args, replace(plain, lo=following(1)))] if w.hi.kind in (UNBOUNDED_AFTER, "following") else []
            for k, c in enumerate(parts):
                df = _one(df, f"_e{k}", c.fn, c.args, c.over, month_days)
            found = [F.col(f"_e{k}") for k in range(len(parts))]
            out = best(*found) if len(found) > 1 else found[0] if found else F.lit(None)
            return df.withColumn(name, out).drop(*[f"_e{k}" for k in range(len(parts))])
        raise WindowError(f"EXCLUDE {w.exclude.upper()} is not supported for {fn} over {w.unit.upper()}")
    kinds = [b.kind for b in (w.lo, w.hi)]
    if kinds[0] == "following" or kinds[1] == "preceding":
        raise WindowError("exclusion from a frame that does not hold the current row")
    x = args[0] if args and args[0] != "*" else None
    df = df.withColumn("_v", F.col(x) if x else F.lit(1))
    df = _one(df, "_fs", "sum", ("_v",), plain, month_days)
    df = _one(df, "_fc", "count", ("_v",), plain, month_days)
    own_s, own_c = F.coalesce("_v", F.lit(0)), F.col("_v").isNotNull().cast("long")
    if w.exclude == "current row":
        cut_s, cut_c = own_s, own_c
    else:
        # Peers inside the frame: all of them for RANGE and GROUPS, those in reach for ROWS.
        peers = tuple(c for c, _ in w.order)
        if w.unit == "rows":
            inner = replace(plain, partition=(*w.partition, *peers))
        else:
            inner = WindowDef((*w.partition, *peers), (), "range", preceding(), following())
        df = _one(df, "_ps", "sum", ("_v",), inner, month_days)
        df = _one(df, "_pc", "count", ("_v",), inner, month_days)
        cut_s, cut_c = F.coalesce("_ps", F.lit(0)), F.col("_pc")
        if w.exclude == "ties":
            cut_s, cut_c = cut_s - own_s, cut_c - own_c
    count = F.col("_fc") - cut_c
    total = F.coalesce("_fs", F.lit(0)) - cut_s
    out = {"count": count, "sum": F.when(count > 0, total), "avg": F.when(count > 0, total / count)}[fn]
    return df.withColumn(name, out).drop("_v", "_fs", "_fc", "_ps", "_pc")


def ordered_output(df: DataFrame, w: WindowDef) -> DataFrame:
    """Rows sorted as partitioning implies: keys ascending, in the direction that ORDER BY gives where it names them. A range shuffle, so opt-in."""
    ways = dict(w.order)
    keys = [(c, ways.get(c, False)) for c in w.partition] + [(c, d) for c, d in w.order if c not in w.partition]
    return df.orderBy(*[F.col(c).desc_nulls_last() if d else F.col(c).asc_nulls_first() for c, d in keys])
