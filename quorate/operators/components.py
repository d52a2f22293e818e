"""Connected components of an edge table, by alternating star contractions.

Each round rewires every node to the least node it can see, first over its larger neighbours, then over its smaller
ones. Groups are only ever reduced to a minimum, with partial aggregation before the shuffle, so a node with very
many edges is no single task's burden; the round count grows with the logarithm of the longest path. The edge table
is stored between rounds, which keeps plans short and survives lost executors.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from quorate.runtime import Scratch


def _mark(edges: DataFrame) -> tuple:
    row = edges.agg(F.count("*").alias("n"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)")).alias("h")).first()
    return row["n"], row["h"]


def components(edges: DataFrame, scratch: Scratch) -> DataFrame:
    """(node, component) for every node of ``edges`` (a, b); component is the least node reachable.

    Loops and repeated edges do no harm. Nulls must be filtered out before. An empty table gives an empty one.
    """
    now = scratch.save(edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "edges")
    mark = _mark(now)
    while mark[0]:
        both = now.unionByName(now.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        large = both.where("b > a").join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b").distinct()
        step = scratch.save(large, "large")
        lowest = step.groupBy("a").agg(F.min("b").alias("m"))
        moved = step.join(lowest, "a").where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b"))
        small = moved.unionByName(lowest.select("a", F.col("m").alias("b"))).where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct()
        after = scratch.save(small, "small")
        scratch.free(step)
        scratch.free(now)
        fresh = _mark(after)
        now = after
        if fresh == mark:
            break
        mark = fresh
    return now.select(F.col("a").alias("node"), F.col("b").alias("component")).unionByName(now.select(F.col("b").alias("node"), F.col("b").alias("component")).distinct())
