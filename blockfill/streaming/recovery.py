"""Recovery on streams.

A batch job stores the series, their moments and the basis R. On the stream, events are averaged per series and grid slot under a
watermark; a slot is closed once the watermark passes it. A closed slot is one row of m cells: the missing ones are solved from the known
ones, (I - P_MM) x_M = P_MO x_O with P = R R^T, and fall back to the last known value where the system is near singular or no cell is known. Late
events beyond the watermark are dropped by Spark. R is refitted by running the batch job again.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.decompose import cd
from ..operators.engine import Local
from ..operators.panel import Panel
from ..operators.recover import interpolated, recover_array
from ..sources.tables import event_stream, shared_folder


@dataclass
class Basis:
    series: tuple[str, ...]
    mean: np.ndarray
    sd: np.ndarray
    r: np.ndarray

    def solve(self, x: np.ndarray, last: np.ndarray) -> np.ndarray:
        """One row with NaN holes, in the series' own units."""
        z = (x - self.mean) / self.sd
        miss = np.isnan(z)
        if not miss.any():
            return x
        if miss.all():
            return np.where(np.isnan(last), self.mean, last)
        p = self.r @ self.r.T
        a = np.eye(int(miss.sum())) - p[np.ix_(miss, miss)]
        if np.linalg.cond(a) > 1e6:
            return np.where(miss, np.where(np.isnan(last), self.mean, last), x)
        z[miss] = np.linalg.solve(a, p[np.ix_(miss, ~miss)] @ z[~miss])
        return z * self.sd + self.mean


def fit(p: Panel, k: int) -> Basis:
    """The basis of a repaired history (bounded: it is gathered on the driver)."""
    x = p.df.orderBy(p.ts).select(*p.cols).toPandas().to_numpy(float)
    full, _ = recover_array(x, k=k)
    mean, sd = full.mean(0), full.std(0, ddof=1)
    sd = np.where(sd > 0, sd, 1.0)
    z = interpolated((full - mean) / sd)
    return Basis(p.cols, mean, sd, cd(Local(z, np.zeros(z.shape, bool)), k).r)


def slots(events: DataFrame, key: str, value: str, slot: str, delay: str) -> DataFrame:
    """(slot, key, value): means of closed slots, in append mode."""
    w = events.withWatermark("ts", delay)
    return w.groupBy(F.window("ts", slot).alias("w"), F.col(key).alias("key")).agg(F.avg(value).alias("value")).select(F.col("w.start").alias("slot"), "key", "value")


def tumbling(events: DataFrame, key: str, slot: str, delay: str) -> DataFrame:
    w = events.withWatermark("ts", delay)
    return w.groupBy(F.window("ts", slot).alias("w"), key).agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("slot"), key, "n")


def recover_stream(events: DataFrame, basis: Basis, key: str, value: str, slot: str, delay: str, out: str, checkpoint: str, once: bool = False):
    """Starts the query: each micro-batch's closed slots are pivoted, repaired and appended to Parquet under ``out``, one folder a batch, so a replayed batch
    replaces its own rows. The last known values come from what the batches before have written, so a restarted query goes on where it was."""
    names = list(basis.series)
    shape = "slot timestamp, " + ", ".join(f"`{c}` double" for c in names)

    def repair(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        last = np.full(len(names), np.nan)
        if earlier := [f"{out}/batch={n}" for n in _written(spark, out) if n < number]:
            row = spark.read.schema(shape).parquet(*earlier).orderBy(F.desc("slot")).first()
            last = np.array([np.nan if row is None or row[c] is None else row[c] for c in names], float)

        def fill(frame: pd.DataFrame) -> pd.DataFrame:
            frame = frame.sort_values("slot").reset_index(drop=True)
            known, rows = last.copy(), []
            for x in frame[names].to_numpy(float):
                x = basis.solve(x, known)
                known = np.where(np.isnan(x), known, x)
                rows.append(x)
            frame[names] = np.array(rows).reshape(len(frame), len(names))
            return frame

        wide = batch.groupBy("slot").pivot("key", names).agg(F.first("value"))
        wide.groupBy().applyInPandas(fill, shape).write.mode("overwrite").parquet(f"{out}/batch={number}")

    writer = slots(events, key, value, slot, delay).writeStream.outputMode("append").option("checkpointLocation", checkpoint).foreachBatch(repair)
    return (writer.trigger(availableNow=True) if once else writer).start()


def _written(spark, out: str) -> list[int]:
    """Numbers of the batches that have a folder."""
    jvm = spark.sparkContext._jvm
    at = jvm.org.apache.hadoop.fs.Path(out)
    fs = at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    if not fs.exists(at):
        return []
    return sorted(int(str(f.getPath().getName()).split("=")[1]) for f in fs.listStatus(at) if "batch=" in str(f.getPath().getName()))


def late_rows(query) -> int:
    """Events that came after their slot was closed, and were left out, so far."""
    return sum(int(o.get("numRowsDroppedByWatermark", 0)) for p in query.recentProgress for o in p["stateOperators"])


def replay(spark, path: str, history: Panel, key: str, value: str, slot: str, delay: str, k: int = 2) -> DataFrame:
    """A folder of events as a stream until it is used up: the repaired slots."""
    basis = fit(history, k)
    place = shared_folder(spark, "stream")
    query = recover_stream(event_stream(spark, path), basis, key, value, slot, delay, f"{place}/out", f"{place}/state", once=True)
    query.awaitTermination()
    return spark.read.schema("slot timestamp, " + ", ".join(f"`{c}` double" for c in basis.series)).parquet(f"{place}/out/*")


def last_value_stream(events: DataFrame, key: str, value: str):
    """The last value of each key so far, carried across micro-batches by keyed state: (key, value, n)."""
    from pyspark.sql.streaming.state import GroupStateTimeout

    def carry(names, frames, state):
        last, n = state.get if state.exists else (None, 0)
        for f in frames:
            f = f.sort_values("ts")
            known = f[value].dropna()
            n += len(f)
            last = float(known.iloc[-1]) if len(known) else last
        state.update((last, n))
        yield pd.DataFrame({key: [names[0]], "value": [last], "n": [n]})

    kind = events.schema[key].dataType.simpleString()
    return events.select(key, "ts", value).groupBy(key).applyInPandasWithState(carry, f"{key} {kind}, value double, n long", "last double, n long", "update", GroupStateTimeout.NoTimeout)
