"""Connected components of an edge table, by Spark joins and aggregates only."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import release, settle


def components(edges: DataFrame, most_rounds: int = 40, rough: bool = False) -> DataFrame:
    """(node, component) for every node of ``edges(a, b)``; the component is its least node.

    Every round hangs larger neighbours, then smaller ones, on the least neighbour, until nothing moves; the number of
    rounds grows with the logarithm of the longest path. Least neighbours come from aggregates that combine before the
    shuffle, so a node with very many edges is no hot group there; joins on it are split by adaptive execution.
    ``rough``: one round only, which is exact for stars and may leave longer paths in parts.
    """
    links = settle(edges.select(F.greatest("a", "b").alias("hi"), F.least("a", "b").alias("lo")).where("hi != lo").distinct())
    mark = None
    for _ in range(most_rounds):
        both = links.select(F.col("hi").alias("u"), F.col("lo").alias("v")).union(links.select(F.col("lo").alias("u"), F.col("hi").alias("v")))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        large = both.where("v > u").join(least, "u").select(F.col("v").alias("hi"), F.col("m").alias("lo"))
        least = large.groupBy("hi").agg(F.min("lo").alias("m"))
        small = large.join(least, "hi").select(F.explode(F.array(F.struct("hi", F.col("m").alias("lo")), F.struct(F.col("lo").alias("hi"), F.col("m").alias("lo")))).alias("e"))
        links = settle(small.select("e.hi", "e.lo").where("hi != lo").distinct())
        del both, least, large, small
        if rough:
            links = links.groupBy("hi").agg(F.min("lo").alias("lo"))
            break
        release(edges.sparkSession)
        now = links.agg(F.count(F.lit(1)), F.sum(F.xxhash64("hi", "lo").cast("decimal(38,0)"))).first()
        if now == mark:
            break
        mark = now
    else:
        raise RuntimeError("components did not settle")
    roots = links.select(F.col("lo").alias("node")).distinct().select("node", F.col("node").alias("component"))
    return links.select(F.col("hi").alias("node"), F.col("lo").alias("component")).union(roots)
