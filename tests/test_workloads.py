"""What the experiments run."""

from pyspark.sql import functions as F

from blockfill import workloads
from blockfill.operators.panel import Panel
from blockfill.sources import panels


def test_scaling_runs_only_what_its_slopes_need(spark, monkeypatch):
    cols = tuple(f"s{j}" for j in range(12))
    df = spark.range(1, 41).select(F.expr("TIMESTAMP_NTZ'2010-01-01 00:00:00' + make_dt_interval(0, 0, cast(id as int))").alias("ts"), *[F.sin(F.col("id") * (j + 1)).alias(c) for j, c in enumerate(cols)])
    asked = []

    def run(name, truth, plan, missing, chosen=workloads.RIVALS, n=None):
        asked.append((name, len(truth.cols)))
        return [(name, n, len(truth.cols), missing, a, 0.1, 1.0 + len(truth.cols), 0, 1.0, 1.0) for a in chosen]

    monkeypatch.setattr(panels, "mixed_panel", lambda *a, **b: Panel(df, "ts", cols))
    monkeypatch.setattr(panels, "mixed_rows", lambda *a: 40)
    monkeypatch.setattr(workloads, "run", run)
    assert workloads.scaling(spark, "").count() == 4
    assert [x for x in asked if x[0] != "length"] == [("range 1.0", m) for m in (4, 6, 9, 12)]
