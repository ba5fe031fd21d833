"""Solvers as SQL plans, without Python: ranges by running sums, rectangles by pairs of rows."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.measures import gain


def range_max_gain(hist: DataFrame, theta, keys: tuple = ("task",)) -> DataFrame:
    """keys, lo, hi, gain, n, h of the run of largest gain of each list. Lists of different keys
    are solved in parallel; one list is a few hundred buckets."""
    order = W.partitionBy(*keys).orderBy("b")
    run = order.rowsBetween(W.unboundedPreceding, W.currentRow)
    g = hist.withColumn("g", gain("n", "h", theta))
    sums = g.select(*keys, "b", "g", F.sum("g").over(run).alias("s"), F.sum("n").over(run).alias("sn"), F.sum("h").over(run).alias("sh"), F.col("n"), F.col("h"))
    start = F.struct((F.col("s") - F.col("g")).alias("s"), F.col("b").alias("lo"), (F.col("sn") - F.col("n")).alias("n"), (F.col("sh") - F.col("h")).alias("h"))
    least = sums.withColumn("m", F.min(start).over(run))
    answer = F.struct(F.col("m.lo").alias("lo"), F.col("b").alias("hi"), (F.col("s") - F.col("m.s")).alias("gain"), (F.col("sn") - F.col("m.n")).alias("n"), (F.col("sh") - F.col("m.h")).alias("h"))
    best = least.groupBy(*keys).agg(F.max_by(answer, F.struct(F.col("s") - F.col("m.s"), F.col("sn") - F.col("m.n"), -F.col("m.lo"))).alias("r"))
    return best.select(*keys, "r.*")


def range_pairs(hist: DataFrame, keys: tuple = ("task",)) -> DataFrame:
    """All runs of each list with their sums: the quadratic baseline, a self join."""
    run = W.partitionBy(*keys).orderBy("b").rowsBetween(W.unboundedPreceding, W.currentRow)
    s = hist.select(*keys, "b", "n", "h", F.sum("n").over(run).alias("sn"), F.sum("h").over(run).alias("sh"))
    a = s.select(*keys, F.col("b").alias("lo"), (F.col("sn") - F.col("n")).alias("n0"), (F.col("sh") - F.col("h")).alias("h0"))
    z = s.select(*[F.col(k).alias(f"_{k}") for k in keys], F.col("b").alias("hi"), "sn", "sh")
    on = F.col("lo") <= F.col("hi")
    for k in keys:
        on = on & (F.col(k) == F.col(f"_{k}"))
    return a.join(z, on).select(*keys, "lo", "hi", (F.col("sn") - F.col("n0")).alias("n"), (F.col("sh") - F.col("h0")).alias("h"))


def rect_lines(grid: DataFrame, rows: int) -> DataFrame:
    """task, r1, r2, b, n, h: the grid collapsed to one list of columns for each pair of rows, as
    differences of each column's running sums: a row a pair and column, no more."""
    every = grid.select("task", "bx").distinct().crossJoin(F.broadcast(grid.sparkSession.range(rows).select(F.col("id").cast("int").alias("by"))))
    filled = every.join(grid.select("task", "bx", "by", "n", "h"), ["task", "bx", "by"], "left").na.fill(0, ["n", "h"])
    run = W.partitionBy("task", "bx").orderBy("by").rowsBetween(W.unboundedPreceding, W.currentRow)
    sums = filled.select("task", "bx", "by", F.sum("n").over(run).alias("n"), F.sum("h").over(run).alias("h"))
    low = sums.select("task", "bx", (F.col("by") + 1).alias("r1"), F.col("n").alias("n0"), F.col("h").alias("h0")).unionByName(every.select("task", "bx").distinct().select("task", "bx", F.lit(0).alias("r1"), F.lit(0).cast("bigint").alias("n0"), F.lit(0).cast("bigint").alias("h0")))
    high = sums.select(F.col("task").alias("t"), F.col("bx").alias("b"), F.col("by").alias("r2"), "n", "h")
    met = (F.col("task") == F.col("t")) & (F.col("bx") == F.col("b")) & (F.col("r1") <= F.col("r2"))
    return low.join(high, met).select("task", "r1", "r2", "b", (F.col("n") - F.col("n0")).alias("n"), (F.col("h") - F.col("h0")).alias("h"))


def rect_max_gain(grid: DataFrame, theta, rows: int) -> DataFrame:
    """Rectangle of largest gain of each grid: the run solver over all pairs of rows at once."""
    best = range_max_gain(rect_lines(grid, rows), theta, ("task", "r1", "r2"))
    return best.groupBy("task").agg(F.max_by(F.struct("lo", "hi", "r1", "r2", "gain", "n", "h"), F.struct("gain", "n", -F.col("lo"), -F.col("r1"))).alias("r")).select("task", "r.*")
