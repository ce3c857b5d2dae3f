"""Connected components of an edge table by alternating large and small stars, all on DataFrames."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common


#: Edges for each partition of a round's checkpoints, so that few edges don't leave a file for each of many partitions.
PART_EDGES = 50_000


def _settled(edges: DataFrame) -> bool:
    """Whether edges (u > v) are stars: every u has one v, and no v is a u."""
    ends = edges.select(F.col("u").alias("node"), F.lit(1).alias("up")).unionByName(edges.select(F.col("v").alias("node"), F.lit(0).alias("up")))
    return not ends.groupBy("node").agg(F.sum("up").alias("up"), F.min("up").alias("least")).where("up > 1 or up = 1 and least = 0").agg(F.count("*")).first()[0]


def components(edges: DataFrame, most_rounds: int = 60) -> DataFrame:
    """id, component (the smallest id reachable) of every node of edges (a, b); a node without an edge has no row.

    Edges may repeat, run either way, or join a node to itself; null ends are ignored.  Rounds grow with the logarithm
    of the longest path; each ends in a checkpoint, so a lost executor costs one round.
    """
    e = edges.where("a is not null and b is not null and a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct()
    e = common.cut(e)
    parts = max(e.sparkSession.sparkContext.defaultParallelism, -(-e.count() // PART_EDGES))
    for _ in range(most_rounds):
        if _settled(e):
            break
        both = e.unionByName(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        # cut before the join: then both sides are plain exchanges, and a star's centre can be split among tasks
        least = common.cut(both.groupBy("u").agg(F.min("v").alias("m")).select(F.col("u").alias("k"), F.least("u", "m").alias("m")).coalesce(parts))
        large = both.join(least, F.col("u") == F.col("k")).where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        lower = common.cut(large.groupBy("u").agg(F.min("v").alias("m")).select(F.col("u").alias("k"), "m").coalesce(parts))
        joined = large.join(lower, F.col("u") == F.col("k"))
        small = joined.where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(lower.select(F.col("k").alias("u"), F.col("m").alias("v")))
        e = common.cut(small.distinct().coalesce(parts))
    else:
        raise RuntimeError(f"components are still changing after {most_rounds} rounds")
    return e.select(F.col("u").alias("id"), F.col("v").alias("component")).unionByName(e.select(F.col("v").alias("id"), F.col("v").alias("component")).distinct())
