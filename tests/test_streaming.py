"""Streams give what the batch gives on complete input."""

import time

import numpy as np
from pyspark.sql import functions as F

from blockfill.sources.tables import event_stream
from blockfill.streaming.recovery import Basis, last_value_stream, recover_stream, tumbling


def events(spark, path):
    df = spark.range(0, 400).select(
        (F.expr("TIMESTAMP_NTZ'2024-01-01' + make_dt_interval(0, 0, cast(id as int))")).alias("ts"), F.when(F.col("id") % 2 == 0, "a").otherwise("b").alias("kind"), (F.col("id") * 1.0).alias("value")
    )
    df.where("value < 200").coalesce(1).write.parquet(path)
    df.where("value >= 200").coalesce(1).write.mode("append").parquet(path)
    return df


def drain(query):
    query.processAllAvailable()
    time.sleep(0.1)
    query.stop()


def test_tumbling_matches_batch(spark, tmp_path):
    df = events(spark, f"{tmp_path}/in")
    q = tumbling(event_stream(spark, f"{tmp_path}/in"), "kind", "1 hour", "10 minutes").writeStream.outputMode("append").format("memory").queryName("t1").option("checkpointLocation", f"{tmp_path}/c1").start()
    drain(q)
    got = {(str(r.slot), r.kind): r.n for r in spark.table("t1").collect()}
    want = {(str(r.w.start), r.kind): r.n for r in df.groupBy(F.window("ts", "1 hour").alias("w"), "kind").agg(F.count(F.lit(1)).alias("n")).collect()}
    assert got and all(want[k] == n for k, n in got.items()) and len(got) >= len(want) - 4


def test_state_and_recovery(spark, tmp_path):
    events(spark, f"{tmp_path}/in")
    q = last_value_stream(event_stream(spark, f"{tmp_path}/in"), "kind", "value").writeStream.outputMode("update").format("memory").queryName("t2").option("checkpointLocation", f"{tmp_path}/c2").start()
    drain(q)
    assert {r.kind: r.value for r in spark.table("t2").groupBy("kind").agg(F.max("value").alias("value")).collect()} == {"a": 398.0, "b": 399.0}
    basis = Basis(("a", "b", "c"), np.zeros(3), np.ones(3), np.ones((3, 1)) / np.sqrt(3))
    q = recover_stream(event_stream(spark, f"{tmp_path}/in"), basis, "kind", "value", "1 hour", "10 minutes", f"{tmp_path}/out", f"{tmp_path}/c3")
    drain(q)
    rows = spark.read.parquet(f"{tmp_path}/out").toPandas()
    assert len(rows) and rows[["a", "b", "c"]].notna().all().all() and np.allclose(rows.c, (rows.a + rows.b) / 2)
