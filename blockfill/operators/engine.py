"""Where the matrix lives: in one numpy array, or in rows of a DataFrame.

Both give the same few steps, on which sign vectors, decomposition and recovery are written once:

* ``start(R)``: the sum of the rows of E = X - X R R^T (all signs +1);
* ``score(R, s, prior)``: with z = sign(E s): z^T E, and how many signs differ from those of ``prior``;
* ``gainers(R, s, most)``: the rows of E whose flip would raise the centroid value most, and their signs;
* ``apply(P)``, ``solve(R, damping)``: missing cells become those of X P, or what the known cells of their row imply; the norm of the change.

Since E s = X w for w = s - R R^T s, the sign of a row is the side of a plane that it lies on. A look at all rows (``Watched``) brings back, for some
directions at once, the signed sums and the few rows near the plane; for any direction close enough all other rows keep their sides, so the steps of
the sign search that stay there are settled from the near rows alone, with the same signs. A round then costs about one look instead of
several passes a component.

In memory, small matrices go without that: a component's part is taken off E once and signs are kept from pass to pass. In the distributed form rows never move: a step broadcasts a few m-vectors and brings back one partial sum a
partition. Rows without holes never change and are stored once; for the others up to ``REPLAY`` changes are done again in the scan that
computes the next sum, then they are checkpointed.
"""

from __future__ import annotations

import pickle
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.tables import settle

REPLAY, CANDIDATES = 5, 256


@dataclass
class Step:
    total: np.ndarray  # z^T E
    changed: int  # signs that differ from those of the step before


def residual(x: np.ndarray, r: np.ndarray | None) -> np.ndarray:
    return x if r is None or not r.size else x - (x @ r) @ r.T


def signs(p: np.ndarray) -> np.ndarray:
    return np.where(p >= 0, 1.0, -1.0)


def best_rows(e: np.ndarray, p: np.ndarray, own: np.ndarray, most: int) -> np.ndarray:
    """Places of the rows that gain most by a flip, best first, given p = E s and their squared norms."""
    gain = own - np.abs(p)
    near = np.flatnonzero(gain > 0)
    if len(near) > most:
        near = near[np.argpartition(-gain[near], most)[:most]]
    return near[np.argsort(-gain[near], kind="stable")]


def solved(x: np.ndarray, miss: np.ndarray, p: np.ndarray, damping: float) -> np.ndarray:
    """For P = R R^T, the missing cells of a row that its known cells imply: (I - P_MM) x_M = P_MO x_O, once per missing pattern."""
    out = x.copy()
    patterns, which = np.unique(miss, axis=0, return_inverse=True)
    which = which.reshape(-1)
    for k, pat in enumerate(patterns):
        if not pat.any():
            continue
        rows, cells = np.flatnonzero(which == k), np.flatnonzero(pat)
        a = np.eye(len(cells)) - p[np.ix_(pat, pat)]
        if pat.all() or np.linalg.cond(a) > 1e8:
            new = x[rows] @ p[:, pat]
        else:
            new = np.linalg.solve(a, (x[rows][:, ~pat] @ p[np.ix_(~pat, pat)]).T).T
        old = x[np.ix_(rows, cells)]
        out[np.ix_(rows, cells)] = old + damping * (new - old)
    return out


def changed(x: np.ndarray, miss: np.ndarray, change: tuple[np.ndarray, float | None]) -> np.ndarray:
    """The rows after one change: (P, None) for the plain step, (P, damping) for the solved one."""
    p, damping = change
    if damping is not None:
        return solved(x, miss, p, damping)
    out, cols = x.copy(), np.flatnonzero(miss.any(0))
    out[:, cols] = np.where(miss[:, cols], x @ p[:, cols], x[:, cols])
    return out


@dataclass
class Near:
    """What all rows say of the unit directions around ``u``: rows other than ``rows`` lie on one side of all planes up to ``reach`` from it."""

    u: np.ndarray
    total: np.ndarray  # all rows, each with its sign for u, added up
    rows: np.ndarray
    reach: float


@dataclass
class Look:
    """Rows seen so far, for the columns of ``u``.

    ``half`` and its inverse ``whiten`` are square roots of X^T X / n, so that |x (v - u)| <= |x whiten| |half (v - u)|: lengths by which few rows are near
    whatever the component. Of more than ``most`` near rows a direction keeps the nearest and a shorter reach."""

    u: np.ndarray
    whiten: np.ndarray
    reach: np.ndarray
    most: int
    was: np.ndarray | None = None
    slice: int = 2048

    def __post_init__(self):
        m, k = self.u.shape
        self.totals, self.reach, self.differ, self.n, self.big = np.zeros((k, m)), np.array(self.reach, float), 0, 0, 0.0
        self._rows: list[list[np.ndarray]] = [[] for _ in range(k)]
        self._held = np.zeros(k, int)

    def add(self, x: np.ndarray, sizes: tuple[np.ndarray, float] | None = None) -> None:
        whites, big = sizes or lengths(x, self.whiten)
        self.n, self.big = self.n + len(x), max(self.big, big)
        k = len(self.reach)
        for at in range(0, len(x), self.slice):
            part, white = x[at : at + self.slice], whites[at : at + self.slice]
            p = self.u.T @ part.T
            z = np.where(p >= 0, 1.0, -1.0)
            self.totals += z @ part
            if self.was is not None:
                self.differ += int(np.count_nonzero((p[0] >= 0) != (part @ self.was >= 0)))
            close = np.flatnonzero(np.abs(p, out=p) <= self.reach[:, None] * white)
            if not len(close):
                continue
            cuts = np.searchsorted(close, np.arange(k + 1) * len(part))
            for j in range(k):
                if cuts[j] < cuts[j + 1]:
                    self._rows[j].append(part[close[cuts[j] : cuts[j + 1]] - j * len(part)])
                    self._held[j] += cuts[j + 1] - cuts[j]
                    if self._held[j] > 2 * self.most:
                        self._cut(j)

    def _cut(self, j: int) -> None:
        rows = np.concatenate(self._rows[j])
        if len(rows) > self.most:
            white = rows @ self.whiten
            far = np.abs(rows @ self.u[:, j]) / np.sqrt(np.einsum("ij,ij->i", white, white))
            bound = np.partition(far, self.most)[self.most]
            rows, self.reach[j] = rows[far < bound], bound * (1 - 1e-9)
        self._rows[j], self._held[j] = [rows], len(rows)

    def rows(self) -> list[np.ndarray]:
        for j in range(len(self.reach)):
            if self._rows[j]:
                self._cut(j)
        return [r[0] if r else np.zeros((0, len(self.u))) for r in self._rows]

    def told(self) -> tuple:
        rows = self.rows()
        return self.totals, rows, self.reach, self.differ, self.n, self.big


def lengths(x: np.ndarray, whiten: np.ndarray) -> tuple[np.ndarray, float]:
    """|x whiten| by row, -1 for rows of zeros, which add nothing and are near nothing; and the largest |x|^2 / |x whiten|."""
    white = x @ whiten
    white = np.sqrt(np.einsum("ij,ij->i", white, white))
    real = white > 0
    big = float((np.einsum("ij,ij->i", x, x)[real] / white[real]).max(initial=0.0))
    return np.where(real, white, -1.0), big


NEAR_BYTES, FIRST_REACH, MOST_REACH = 8 << 20, 0.02, 0.5


class Watched:
    """The sign search by looks. Needs ``m``, ``_gram()``, ``_look(u, reach, most, was)`` and ``_score``, ``_gainers`` over all rows."""

    def _blank(self):
        self._half = None
        self._reaches: dict[int, float] = {}
        self._ahead: dict[int, np.ndarray] = {}
        self._found: list[Near] = []
        self._n, self._big = 0, 0.0

    def _metric(self):
        if self._half is None:
            values, vectors = np.linalg.eigh(self._gram())
            top = float(values.max(initial=0.0))
            root = np.sqrt(np.maximum(values, 1e-12 * top)) if top > 0 else np.ones(len(values))
            self._half, self._whiten = (vectors * root) @ vectors.T, (vectors / root) @ vectors.T

    def _unit(self, r, s) -> tuple[np.ndarray, float]:
        w = s if r is None or not r.size else s - r @ (r.T @ s)
        size = float(np.linalg.norm(self._half @ w))
        return (w / size if size > 1e-12 * float(np.linalg.norm(self._half @ s)) else w * 0.0), size

    def _room(self, a: Near, v: np.ndarray) -> float:
        """How much further than v the sides of all other rows are known; below 0, they are not."""
        return a.reach * (1 - 1e-9) - 1e-12 - float(np.linalg.norm(self._half @ (v - a.u)))

    def _most(self, k: int) -> int:
        return int(max(64, min(NEAR_BYTES, 8 * NEAR_BYTES // max(k, 1)) // (8 * self.m)))

    def _see(self, js: list[int], us: list[np.ndarray], was=None) -> Step:
        """A look along ``us``, the directions of components ``js``, kept until the matrix changes."""
        u, most = np.column_stack(us), self._most(len(us))
        told = self._look(u, np.array([self._reaches.get(j, FIRST_REACH) for j in js]), most, was)
        return self._keep(js, us, most, told)

    def _keep(self, js, us, most, told) -> Step:
        totals, rows, reach, differ, self._n, self._big = told
        for i, (j, v) in enumerate(zip(js, us, strict=True)):
            self._found.append(Near(v, totals[i], rows[i], float(reach[i])))
            self._reaches[j] = float(min(MOST_REACH, max(1e-9, reach[i] * min(4.0, 0.7 * most / max(len(rows[i]), 1)))))
        return Step(totals[0], differ)

    def _around(self, *vs) -> Near | None:
        return next((a for a in reversed(self._found) if all(self._room(a, v) > 0 for v in vs)), None)

    def _moved(self):
        """The matrix has changed: looks are void, their directions are where the next ones start."""
        self._found = []

    def score(self, r, s, prior=None) -> Step:
        self._metric()
        (v, size), (was, before) = self._unit(r, s), (None, 1.0) if prior is None else self._unit(r, prior)
        if not v.any() or was is not None and not was.any():
            return self._score(r, s, prior)
        j = 0 if r is None else r.shape[1]
        near = self._around(v) if was is None else self._around(v, was)
        if near is None:
            others = [] if self._found else sorted(i for i in self._ahead if i != j)
            step = self._see([j, *others], [v, *(self._ahead[i] for i in others)], was)
            total, differ = step.total, step.changed
        else:
            side = signs(near.rows @ v)
            total = near.total + (side - signs(near.rows @ near.u)) @ near.rows
            differ = 0 if was is None else int(np.count_nonzero(side != signs(near.rows @ was)))
        self._ahead[j] = v
        return Step(total if r is None or not r.size else total - r @ (r.T @ total), self._n if was is None else differ)

    def gainers(self, r, s, most=CANDIDATES) -> tuple[np.ndarray, np.ndarray]:
        self._metric()
        v, size = self._unit(r, s)
        # A row gains if |e s| < |e|^2, that is |x v| size < |x|^2 at most: only near rows, where big <= room size.
        near = next((a for a in reversed(self._found) if self._room(a, v) * size >= self._big), None) if v.any() else None
        if near is None:
            return self._gainers(r, s, most)
        e = residual(near.rows, r)
        p = e @ s
        at = best_rows(e, p, np.einsum("ij,ij->i", e, e), most)
        return e[at], signs(p[at])


LOOK_ROWS = 10_000


class Local(Watched):
    """The whole matrix in memory. From ``LOOK_ROWS`` rows on, signs are found by looks."""

    def __init__(self, x: np.ndarray, miss: np.ndarray):
        self.x, self.miss, self.passes = np.array(x, float), miss, 0
        self.m = self.x.shape[1]
        self._holed, self._cols = np.flatnonzero(miss.any(1)), np.flatnonzero(miss.any(0))
        self._holes = miss[np.ix_(self._holed, self._cols)]
        self._watch = len(self.x) >= LOOK_ROWS
        self._blank()
        self._forget()

    def _gram(self):
        return self.x.T @ self.x / len(self.x)

    def _most(self, k: int) -> int:
        return max(512, len(self.x) // 12)

    def _look(self, u, reach, most, was=None):
        if self._sizes is None:
            self._sizes = lengths(self.x, self._whiten)
        look = Look(u, self._whiten, reach, most, was)
        look.add(self.x, self._sizes)
        return look.told()

    def _forget(self):
        self._r = self._e = self._own = self._signs = self._sizes = None

    def left(self, r) -> np.ndarray:
        """E for ``r``; a column more than before costs one product."""
        r = np.zeros((self.m, 0)) if r is None else r
        if self._e is not None and self._r.shape == r.shape and np.array_equal(self._r, r):
            return self._e
        k = r.shape[1]
        if self._e is not None and self._r.shape[1] == k - 1 and np.array_equal(self._r, r[:, : k - 1]):
            self._e = self._e - np.outer(self._e @ r[:, -1], r[:, -1])
        else:
            self._e = residual(self.x, r)
        self._r, self._own, self._signs = r, None, None
        return self._e

    def start(self, r):
        self.passes += 1
        if self._watch:
            total = self.x.sum(0)
            return total if r is None or not r.size else total - r @ (r.T @ total)
        return self.left(r).sum(0)

    def score(self, r, s, prior=None) -> Step:
        self.passes += 1
        return super().score(r, s, prior) if self._watch else self._score(r, s, prior)

    def _score(self, r, s, prior=None) -> Step:
        e = self.left(r)
        z = signs(e @ s)
        if prior is None:
            differ = len(e)
        else:
            known = self._signs is not None and self._signs[0] is prior
            differ = int(np.count_nonzero(z != (self._signs[1] if known else signs(e @ prior))))
        self._signs = (s, z)
        return Step(z @ e, differ)

    def gainers(self, r, s, most=CANDIDATES) -> tuple[np.ndarray, np.ndarray]:
        return super().gainers(r, s, most) if self._watch else self._gainers(r, s, most)

    def _gainers(self, r, s, most=CANDIDATES) -> tuple[np.ndarray, np.ndarray]:
        e = self.left(r)
        if self._own is None:
            self._own = np.einsum("ij,ij->i", e, e)
        p = e @ s
        at = best_rows(e, p, self._own, most)
        return e[at], signs(p[at])

    def _change(self, step: tuple) -> float:
        old = self.x[self._holed]
        new = changed(old, self.miss[self._holed], step)
        self.x[self._holed] = new
        self._forget()
        self._moved()
        return float(np.linalg.norm(new - old))

    def apply(self, p: np.ndarray) -> float:
        """Only columns that have holes are computed."""
        old = self.x[self._holed]
        part = old[:, self._cols]
        new = np.where(self._holes, old @ p[:, self._cols], part)
        old[:, self._cols] = new
        self.x[self._holed] = old
        self._forget()
        self._moved()
        return float(np.linalg.norm(new - part))

    def solve(self, r: np.ndarray, damping: float = 1.0) -> float:
        return self._change((r @ r.T, damping))


@dataclass
class Distributed(Watched):
    """Rows (ts, x, miss, o) of a DataFrame; ``o`` is carried along: known values, or hidden ones to be judged by.

    They are stored as blocks, one row for each batch with its numbers as bytes, so that a scan does not take arrays apart."""

    rows: DataFrame
    m: int
    applied: list[tuple] = field(default_factory=list)
    passes: int = 0

    def __post_init__(self):
        rows = self.rows if "o" in self.rows.columns else self.rows.withColumn("o", F.col("x"))
        self._schema = rows.select("ts", "x", "miss", "o").schema
        both = settle(dealt(blocks(rows.select("ts", "x", "miss", "o"), self.m)))
        self.fixed, self.df = both.where("not holed"), settle(both.where("holed"))
        self._blank()

    def _scan(self, start, fold, end, shape: str, fixed: bool = True) -> DataFrame:
        """``fold(state, x, miss, o, moved)`` over the blocks of a task, after replaying what was applied; then its rows ``end(state)``, of ``shape``."""
        applied, m = list(self.applied), self.m

        def run(batches):
            state = start()
            for batch in batches:
                for x, miss, o in zip(*(batch.column(c) for c in range(3)), strict=True):
                    x, miss, o = unblock(x, m), unblock(miss, m, bool), unblock(o, m) if o.is_valid else None
                    moved = 0.0
                    if applied and miss.any():
                        for step in applied:
                            old, x = x, changed(x, miss, step)
                        moved = float(((x - old) ** 2).sum())
                    state = fold(state, x, miss, o, moved)
            yield end(state)

        self.passes += 1
        read = self.df.union(self.fixed) if fixed else self.df
        # What judges (``o``) is read where all rows are not.
        return read.select("x", "miss", (F.lit(None).cast("binary") if fixed else F.col("o")).alias("o")).mapInArrow(run, shape)

    def _total(self, work, width: int, fixed: bool = True) -> np.ndarray:
        """The sum of all partial vectors, added up by Spark place by place."""

        def end(total):
            return pa.record_batch([pa.array([total.tolist()], pa.list_(pa.float64()))], names=["v"])

        partials = self._scan(lambda: np.zeros(width), lambda total, *a: total + work(*a), end, "v array<double>", fixed)
        out = np.zeros(width)
        for r in partials.select(F.posexplode("v").alias("i", "v")).groupBy("i").agg(F.sum("v").alias("v")).collect():
            out[r.i] = r.v
        return out

    def _gram(self):
        m = self.m
        got = self._total(lambda x, miss, o, moved: np.append((x.T @ x).reshape(-1), len(x)), m * m + 1)
        return got[:-1].reshape(m, m) / max(got[-1], 1.0)

    def _looked(self, u, reach, most, was=None) -> tuple[tuple, float]:
        """A look at all rows, and the sum of squares of the last change. Each task may keep its part of ``most`` near rows."""
        whiten, tasks = self._whiten, self.df.sparkSession.sparkContext.defaultParallelism

        def start():
            return Look(u, whiten, reach, max(64, most // tasks), was), [0.0]

        def fold(state, x, miss, o, moved):
            state[0].add(x)
            state[1][0] += moved
            return state

        def end(state):
            return pa.record_batch([pa.array([pickle.dumps((state[0].told(), state[1][0]))], pa.binary())], names=["v"])

        got = [pickle.loads(r.v) for r in self._scan(start, fold, end, "v binary").collect()]
        looks = [g for g, _ in got if g[4]]
        k = u.shape[1]
        if not looks:
            return (np.zeros((k, self.m)), [np.zeros((0, self.m))] * k, np.array(reach), 0, 0, 0.0), 0.0
        rows = [np.concatenate([g[1][i] for g in looks]) for i in range(k)]
        told = sum(g[0] for g in looks), rows, np.min([g[2] for g in looks], axis=0), sum(g[3] for g in looks), sum(g[4] for g in looks), max(g[5] for g in looks)
        return told, sum(moved for _, moved in got)

    def _look(self, u, reach, most, was=None):
        return self._looked(u, reach, most, was)[0]

    def start(self, r):
        return self._total(lambda x, miss, o, moved: residual(x, r).sum(0), self.m)

    def _score(self, r, s, prior=None) -> Step:
        def work(x, miss, o, moved):
            e = residual(x, r)
            z = signs(e @ s)
            return np.append(z @ e, len(e) if prior is None else np.count_nonzero(z != signs(e @ prior)))

        got = self._total(work, self.m + 1)
        return Step(got[: self.m], int(got[self.m]))

    def _gainers(self, r, s, most=CANDIDATES) -> tuple[np.ndarray, np.ndarray]:
        def fold(found, x, miss, o, moved):
            e = residual(x, r)
            p, own = e @ s, np.einsum("ij,ij->i", e, e)
            found += [np.concatenate([[own[i] - abs(p[i])], e[i]]) for i in best_rows(e, p, own, most)]
            return sorted(found, key=lambda v: -v[0])[:most]

        def end(found):
            return pa.record_batch([pa.array([v.tolist() for v in found], pa.list_(pa.float64()))], names=["v"])

        top = self._scan(list, fold, end, "v array<double>").orderBy(F.desc(F.col("v")[0]), "v").limit(most).collect()
        e = np.array([t.v[1:] for t in top]).reshape(len(top), self.m)
        return e, signs(e @ s)

    def _change(self, step: tuple) -> float:
        """The change and, in the same scan, a look along the directions that the next round starts from."""
        self.applied.append(step)
        self._moved()
        js = sorted(self._ahead)
        if js:
            us, most = [self._ahead[j] for j in js], self._most(len(js))
            told, size = self._looked(np.column_stack(us), np.array([self._reaches.get(j, FIRST_REACH) for j in js]), most)
            self._keep(js, us, most, told)
        else:
            size = self._total(lambda x, miss, o, moved: np.array([moved]), 1, fixed=False)[0]
        if len(self.applied) >= REPLAY:
            self.df, self.applied = settle(self._holed()), []
        return float(np.sqrt(size))

    def apply(self, p: np.ndarray) -> float:
        return self._change((p, None))

    def solve(self, r: np.ndarray, damping: float = 1.0) -> float:
        return self._change((r @ r.T, damping))

    def error(self) -> float:
        """Root mean square difference between x and ``o`` over missing cells that have one."""

        def work(x, miss, o, moved):
            judged = miss & ~np.isnan(o)
            return np.array([((x - o)[judged] ** 2).sum(), judged.sum()])

        total, n = self._total(work, 2, fixed=False)
        return float(np.sqrt(total / n)) if n else 0.0

    def _holed(self) -> DataFrame:
        """The blocks with holes, with all that was applied."""
        applied, m = list(self.applied), self.m
        if not applied:
            return self.df

        def run(batches):
            for batch in batches:
                filled = []
                for x, miss in zip(batch.column(1), batch.column(2), strict=True):
                    x, miss = unblock(x, m), unblock(miss, m, bool)
                    for step in applied:
                        x = changed(x, miss, step)
                    filled.append(x.tobytes())
                yield pa.record_batch([batch.column(0), pa.array(filled, pa.binary()), *(batch.column(i) for i in (2, 3, 4))], names=batch.schema.names)

        return self.df.mapInArrow(run, self.df.schema)

    def filled(self) -> DataFrame:
        """Rows with all that was applied."""
        return unblocked(self._holed().union(self.fixed), self._schema, self.m)

    def sample(self, most: int = 20_000) -> np.ndarray:
        """At most about ``most`` rows, for a first guess that passes over all rows then correct."""
        rows = unblocked(self.df.union(self.fixed), self._schema, self.m).select("x")
        got = rows.sample(min(1.0, most / max(rows.count(), 1)), seed=5).limit(2 * most).toPandas()["x"]
        return np.array([*got], float).reshape(len(got), self.m)


BLOCK_BYTES = 1 << 20


def blocks(rows: DataFrame, m: int) -> DataFrame:
    """Rows (ts, x, miss, o) as blocks: (ts array, x, miss, o as bytes, holed), rows with and without holes apart."""
    kind = rows.schema["ts"].dataType.simpleString()
    size = max(1, BLOCK_BYTES // (8 * m))

    def run(batches):
        for batch in batches:
            for at in range(0, batch.num_rows, size):
                part = batch.slice(at, size)
                x, miss, o = (matrix(part.column(i), m) for i in (1, 2, 3))
                miss, o, x = miss.astype(bool), np.asarray(o, float), np.asarray(x, float)
                holes = miss.any(1)
                for holed in (False, True):
                    here = np.flatnonzero(holes == holed)
                    if len(here):
                        ts = pa.ListArray.from_arrays(pa.array([0, len(here)], pa.int32()), part.column(0).take(pa.array(here)))
                        yield pa.record_batch([ts, *(pa.array([a[here].tobytes()], pa.binary()) for a in (x, miss, o)), pa.array([holed])], names=["ts", "x", "miss", "o", "holed"])

    return rows.mapInArrow(run, f"ts array<{kind}>, x binary, miss binary, o binary, holed boolean")


def dealt(df: DataFrame) -> DataFrame:
    """Blocks dealt out evenly: the ranges of time that they come in are few."""
    spark = df.sparkSession
    return df.repartition(max(spark.sparkContext.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions"))))


def unblock(value, m: int, kind=float) -> np.ndarray:
    return np.frombuffer(value.as_buffer(), kind).reshape(-1, m)


def unblocked(df: DataFrame, schema, m: int) -> DataFrame:
    """Blocks as rows (ts, x, miss, o)."""

    def run(batches):
        for batch in batches:
            for i in range(batch.num_rows):
                ts = batch.column(0).slice(i, 1).flatten()
                x, o = (unblock(batch.column(c)[i], m).reshape(-1) for c in (1, 3))
                at = pa.array(np.arange(0, len(x) + 1, m, dtype=np.int32))
                lists = [pa.ListArray.from_arrays(at, pa.array(v)) for v in (x, unblock(batch.column(2)[i], m, bool).reshape(-1), o)]
                yield pa.record_batch([ts, *lists], names=["ts", "x", "miss", "o"])

    return df.select("ts", "x", "miss", "o").mapInArrow(run, schema)


def matrix(column: pa.Array, m: int) -> np.ndarray:
    return np.asarray(column.flatten().to_numpy(zero_copy_only=False)).reshape(-1, m)
