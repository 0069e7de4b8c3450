"""Windows without PARTITION BY: by ranges of the key, the same as in one partition."""

import random

import pandas as pd
import pytest
from pyspark.sql import functions as F

from blockfill.plans.windows import Call, apply, parse

RANKS = [(f, (), "") for f in ("row_number", "rank", "dense_rank", "percent_rank", "cume_dist")] + [("ntile", (7,), "")]
GROWING = [(f, ("v",), w) for f in ("sum", "avg", "min", "prod", "first_value", "last_value") for w in ("", "ROWS UNBOUNDED PRECEDING")]
CLOSED = [("sum", ("v",), w) for w in ("ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING", "GROUPS UNBOUNDED PRECEDING")] + [("max", ("v",), w) for w in ("ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING", "RANGE BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING")]
SLIDING = [("sum", ("v",), "ROWS BETWEEN 3 PRECEDING AND 2 FOLLOWING"), ("first_value", ("v",), "ROWS BETWEEN 5 PRECEDING AND 2 PRECEDING"), ("count", ("v",), "ROWS BETWEEN 1 FOLLOWING AND 4 FOLLOWING")]
SHIFTS = [("lag", ("v",), ""), ("lag", ("v", 3, -1), ""), ("lead", ("v", 2), "")]
RANGES = [("sum", ("v",), "RANGE BETWEEN 9 PRECEDING AND 4 FOLLOWING"), ("min", ("v",), "RANGE BETWEEN 20 PRECEDING AND 5 PRECEDING")]
GROUPS = [("sum", ("v",), "GROUPS BETWEEN 1 PRECEDING AND 2 FOLLOWING"), ("count", ("v",), "RANGE BETWEEN CURRENT ROW AND CURRENT ROW")]
TIMES = [("avg", ("v",), "RANGE BETWEEN INTERVAL '7' DAY PRECEDING AND CURRENT ROW"), ("sum", ("v",), "RANGE BETWEEN INTERVAL '1' MONTH PRECEDING AND INTERVAL '2' MONTH FOLLOWING")]
CASES = [("i", RANKS + GROWING), ("name DESC, i", RANKS[:4] + CLOSED), ("i DESC", SLIDING[:2] + SHIFTS[1:2]), ("tie, i", SLIDING[2:] + SHIFTS[::2]), ("i", RANGES), ("i DESC", RANGES), ("tie", GROUPS + [RANKS[1], RANKS[3]]), ("ts", TIMES)]


@pytest.fixture(scope="module")
def rows(spark):
    rng = random.Random(2)
    out = []
    for k in range(160):
        i = None if k < 2 else 3 * k + rng.randrange(2)
        out.append((i, rng.randrange(9), f"common prefix {rng.randrange(40):02d}", float(rng.randrange(12)), None if rng.random() < 0.1 else rng.randrange(1, 4)))
    df = spark.createDataFrame(out, "i int, tie int, name string, x double, v int")
    return df.withColumn("ts", F.expr("TIMESTAMP_NTZ'2020-01-29' + make_dt_interval(i div 3)")).withColumn("one", F.lit(1)).cache()


def table(df, calls):
    got = df.select("i", "tie", "name", *calls).toPandas().astype({"i": float})
    return got.sort_values(list(got.columns)).reset_index(drop=True)


@pytest.mark.parametrize("order, texts", CASES)
def test_same_as_one_partition(rows, order, texts):
    # NULL keys are two peers: functions that tell peers apart are compared on the rows that have a key.
    df = rows if order in ("tie", "ts") else rows.where("i is not null")
    calls = lambda part: {f"c{k}": Call(fn, a, parse(f"{part}ORDER BY {order} {f}".strip())) for k, (fn, a, f) in enumerate(texts)}
    want = table(apply(df, calls("PARTITION BY one ")), calls(""))
    got = table(apply(df, calls(""), chunks=6), calls(""))
    pd.testing.assert_frame_equal(got, want, check_dtype=False, rtol=1e-9)


def test_no_single_partition_in_the_plan(rows):
    calls = {"a": Call("avg", ("v",), parse("ORDER BY ts RANGE BETWEEN INTERVAL '7' DAY PRECEDING AND CURRENT ROW")), "b": Call("row_number", (), parse("ORDER BY i")), "c": Call("prod", ("v",), parse("ORDER BY i ROWS 9 PRECEDING"))}
    plan = apply(rows, calls, chunks=6)._jdf.queryExecution().executedPlan().toString()
    # One-row-a-chunk tables are brought together; the rows themselves are not.
    for part in plan.split("Exchange SinglePartition")[1:]:
        assert "HashAggregate(keys=[_chunk" in part[:600] or "ObjectHashAggregate(keys=[_chunk" in part[:600] or "SortAggregate(key=[_chunk" in part[:600]
