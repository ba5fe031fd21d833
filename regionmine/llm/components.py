"""Connected components by alternating star contractions, as joins and minima."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common


def smallest_reachable(edges: DataFrame) -> DataFrame:
    """node, root for every node on an edge (columns u, v, any order): root is the smallest node
    that can be reached. Each round hangs neighbours under minima (large stars, then small
    stars); rounds are few, logarithmic in practice. Every round is a written table, so no
    lineage grows and lost executors cost one round. Minima are written before they are joined:
    both sides of a join are then plain tables, and Spark can split the partition of a hub. Nothing
    of the graph reaches the driver but a count and a checksum a round; only small minima are broadcast."""
    start = common.marker()
    now = common.written(_down(edges), "edges")
    seen = _signature(now)
    while seen[0]:
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = common.written(both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m")), "minima")
        large = common.written(_down(both.where("v > u").join(common.by_shuffle(least), "u").select(F.col("v").alias("u"), F.col("m").alias("v"))), "large")
        # a node's own minimum keeps it attached where all its neighbours are larger
        low = common.written(large.groupBy("u").agg(F.min("v").alias("m")), "minima")
        small = large.join(common.by_shuffle(low), "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        now = common.written(_down(small.unionByName(low.select("u", F.col("m").alias("v")))), "edges")
        new = _signature(now)
        common.discard(now.sparkSession, start, now)
        if new == seen:
            break
        seen = new
    stars = now.select(F.col("u").alias("node"), F.col("v").alias("root"))
    return stars.unionByName(now.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct())


def _down(edges: DataFrame) -> DataFrame:
    return edges.where("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct()


def _signature(edges: DataFrame) -> tuple:
    return tuple(edges.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())
