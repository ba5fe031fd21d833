"""Baselines: Boolean rules, threshold cells, unions of column ranges, binarised targets."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.measures import gain
from .native import range_max_gain


def boolean_rules(baskets: DataFrame, key: str, item: str, min_support: int, min_confidence: float, max_len: int = 3) -> DataFrame:
    """items => target with at least the support and confidence, level by level.

    ``baskets`` has one row a (key, item). Level 1 counts items; level k joins the keys' frequent
    items into ascending k-sets, so a set is formed once, and counts them.
    """
    rows = baskets.select(F.col(key).alias("key"), F.col(item).alias("item")).where("key is not null and item is not null").distinct()
    counts = rows.groupBy("item").agg(F.count("*").alias("n")).where(F.col("n") >= min_support)
    rows = rows.join(counts.select("item"), "item", "left_semi")
    level = rows.select("key", F.array("item").alias("items"))
    frequent = counts.select(F.array("item").alias("items"), "n")
    rules = None
    for _ in range(2, max_len + 1):
        grown = level.join(rows, "key").where(F.element_at("items", -1) < F.col("item")).select("key", F.concat("items", F.array("item")).alias("items"))
        held = grown.groupBy("items").agg(F.count("*").alias("n")).where(F.col("n") >= min_support)
        sets = held.select("items", "n", F.explode("items").alias("target")).withColumn("lhs", F.array_remove("items", F.col("target")))
        found = sets.join(frequent.select(F.col("items").alias("lhs"), F.col("n").alias("support")), "lhs").select(F.array_join("lhs", "&").alias("lhs"), "target", "support", F.col("n").alias("hit"), (F.col("n") / F.col("support")).alias("confidence"))
        found = found.where(F.col("confidence") >= min_confidence)
        rules = found if rules is None else rules.unionByName(found)
        level, frequent = grown.join(held.select("items"), "items", "left_semi"), held
    return rules


def fp_growth_rules(baskets: DataFrame, key: str, item: str, min_support: float, min_confidence: float) -> DataFrame:
    """The same rules by the library's frequent-pattern trees, as a cross-check."""
    from pyspark.ml.fpm import FPGrowth

    sets = baskets.groupBy(key).agg(F.collect_set(item).alias("items"))
    return FPGrowth(itemsCol="items", minSupport=min_support, minConfidence=min_confidence).fit(sets).associationRules


def rect_naive(grid: DataFrame, theta) -> DataFrame:
    """The rectangle of largest gain by trying all of them, cell by cell; a task a grid."""
    from ..kernels import rects
    from . import mine

    def solve(task, n, h):
        found = rects.naive(n, h, theta)
        st = mine.stamp(n, h, found)
        return [(task, "rect", "max_gain", str(theta), "found", mine._intervals(found), *st, mine._decimal(mine.gain(st, mine.fraction(theta))), 1)]

    return mine.solve_all(grid, solve, mine.REGION)


def cell_threshold(grid: DataFrame, theta) -> DataFrame:
    """All cells with confidence at least theta: often scattered."""
    return grid.where((F.col("n") > 0) & (gain("n", "h", theta) >= 0))


def column_union(grid: DataFrame, theta) -> DataFrame:
    """The best range of each column by itself: often disconnected."""
    return range_max_gain(grid.withColumnRenamed("by", "b"), theta, ("task", "bx"))


def binarised(target: str, cut: float) -> Column:
    """A numeric target as Boolean: loses all but the side of the cut."""
    return F.col(target) >= F.lit(cut)


def ml_tree(df: DataFrame, attrs: list[str], target: str, depth: int = 4, numeric: bool = False):
    """The library's one-attribute cut tree, for comparison."""
    from pyspark.ml.feature import VectorAssembler
    from pyspark.ml.regression import DecisionTreeRegressor
    from pyspark.ml.classification import DecisionTreeClassifier

    rows = VectorAssembler(inputCols=attrs, outputCol="features").transform(df.select(*[F.col(a).cast("double") for a in attrs], F.col(target).cast("double").alias("label")))
    kind = DecisionTreeRegressor if numeric else DecisionTreeClassifier
    model = kind(featuresCol="features", labelCol="label", maxDepth=depth).fit(rows)
    return model, model.transform(rows)


def pairs(attrs: list[str]) -> list[tuple[str, str]]:
    return list(combinations(attrs, 2))
