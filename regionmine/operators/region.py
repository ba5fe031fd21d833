"""Regions as sets of cells and as predicates on rows."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.conditions import in_region
from .bucketing import bucket_of


def predicate(region, a: str, b: str, cuts: dict) -> Column:
    """Rows inside a region: bounds on the raw attributes, which scans can use, and the cell test."""
    inside = in_region(bucket_of(a, cuts[a]), bucket_of(b, cuts[b]), region)
    for attr, lo, hi in ((a, region[0][0], region[-1][0]), (b, min(r[1] for r in region), max(r[2] for r in region))):
        c = cuts[attr]
        if lo > 0:
            inside = inside & (F.col(attr) >= F.lit(float(c[lo - 1])))
        if hi < len(c):
            inside = inside & (F.col(attr) < F.lit(float(c[hi])))
    return F.coalesce(inside, F.lit(False))


def members(df: DataFrame, region, a: str, b: str, cuts: dict) -> DataFrame:
    return df.where(predicate(region, a, b, cuts))


def non_members(df: DataFrame, region, a: str, b: str, cuts: dict) -> DataFrame:
    return df.where(~predicate(region, a, b, cuts))


def cells(found: DataFrame) -> DataFrame:
    """task, bx, by of every cell of every region."""
    return found.select("task", F.explode("intervals").alias("i")).select("task", "i.bx", F.explode(F.sequence("i.lo", "i.hi")).alias("by"))


def inside_join(assigned: DataFrame, a: str, b: str, found: DataFrame, how: str = "left_semi") -> DataFrame:
    """Rows inside (left_semi) or outside (left_anti) the regions, by a join with their cells."""
    c = cells(found).select("bx", "by").distinct()
    return assigned.join(F.broadcast(c), (F.col(f"b_{a}") == c["bx"]) & (F.col(f"b_{b}") == c["by"]), how)


def union(x: DataFrame, y: DataFrame) -> DataFrame:
    return cells(x).union(cells(y)).distinct()


def intersect(x: DataFrame, y: DataFrame) -> DataFrame:
    return cells(x).intersect(cells(y))


def except_(x: DataFrame, y: DataFrame) -> DataFrame:
    return cells(x).exceptAll(cells(y))


def recount(df: DataFrame, region, a: str, b: str, objective: Column, cuts: dict) -> DataFrame:
    """Support, hits and confidence from the rows; they equal the grid's sums."""
    from ..functions.measures import rule_stats

    return rule_stats(df, predicate(region, a, b, cuts), objective)


def first_region(found: DataFrame) -> list[tuple[int, int, int]] | None:
    row = found.first()
    return None if row is None or row["intervals"] is None else [tuple(i) for i in row["intervals"]]


def to_json(found: DataFrame) -> DataFrame:
    return found.select(F.to_json(F.struct("*")).alias("json"))


def smooth(region):
    """Ablation: each column's interval moved to the median of its neighbours' ends. Gain is no
    longer best."""
    out = []
    for k, (c, _, _) in enumerate(region):
        near = region[max(0, k - 1) : k + 2]
        lo, hi = (sorted(x[i] for x in near)[len(near) // 2] for i in (1, 2))
        out.append((c, min(lo, hi), max(lo, hi)))
    return out


def save(found: DataFrame, path: str) -> None:
    found.write.mode("overwrite").partitionBy("task").parquet(path)


def smoothed(found: DataFrame, grid: DataFrame) -> DataFrame:
    """The regions with n and h of their smoothed outlines (smooth_n, smooth_h), by the grid's cells."""

    def near(end: str):
        at = lambda k: F.slice(F.transform("intervals", lambda i: i[end]), F.greatest(k, F.lit(1)), F.when(k < 1, 2).otherwise(3))
        return F.transform("intervals", lambda i, k: F.element_at(F.array_sort(at(k)), F.floor(F.size(at(k)) / 2).cast("int") + 1))

    ends = found.withColumns({"_lo": near("lo"), "_hi": near("hi")})
    moved = ends.select("task", F.explode(F.transform("intervals", lambda i, k: F.struct(i["bx"].alias("bx"), F.get("_lo", k).alias("x"), F.get("_hi", k).alias("y")))).alias("i"))
    moved = moved.select(F.col("task").alias("of"), F.col("i.bx").alias("column"), F.least("i.x", "i.y").alias("lo"), F.greatest("i.x", "i.y").alias("hi"))
    inside = grid.join(moved, (F.col("task") == F.col("of")) & (F.col("bx") == F.col("column")) & F.col("by").between(F.col("lo"), F.col("hi")))
    sums = inside.groupBy("of").agg(F.sum("n").alias("smooth_n"), F.sum("h").alias("smooth_h"))
    return found.join(sums, found["task"] == sums["of"], "left").drop("of")
