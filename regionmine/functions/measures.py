"""Support, confidence, gain, lift and impurity, over rows and as column arithmetic."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..kernels.core import fraction
from .conditions import is_true


def rule_stats(df: DataFrame, lhs, rhs, base=None) -> DataFrame:
    """total, support, hit, share, confidence, base_rate, lift of lhs => rhs, in one scan."""
    rows = df if base is None else df.where(is_true(base))
    a, b = is_true(lhs), is_true(rhs)
    counts = rows.agg(F.count("*").alias("total"), F.count_if(a).alias("support"), F.count_if(a & b).alias("hit"), F.count_if(b).alias("_hits"))
    conf, rate = F.try_divide(F.col("hit"), F.col("support")), F.try_divide(F.col("_hits"), F.col("total"))
    return counts.select("total", "support", "hit", F.try_divide("support", "total").alias("share"), conf.alias("confidence"), rate.alias("base_rate"), F.try_divide(conf, rate).alias("lift"))


def gain(n, h, theta) -> Column:
    """q*h - p*n for theta = p/q."""
    t = fraction(theta)
    n, h = (F.col(x) if isinstance(x, str) else x for x in (n, h))
    return F.lit(t.denominator) * h - F.lit(t.numerator) * n


def entropy(p: Column) -> Column:
    """Binary entropy in bits; 0 at 0 and 1."""
    term = lambda x: F.when(x > 0, -x * F.log2(x)).otherwise(F.lit(0.0))
    return term(p) + term(1 - p)


def impurity(p: Column, kind: str = "entropy") -> Column:
    return entropy(p) if kind == "entropy" else 2 * p * (1 - p) if kind == "gini" else p * (1 - p)


def split_impurity(n: Column, h: Column, total: Column, hits: Column, kind: str = "entropy") -> Column:
    """Mean impurity of inside (n, h) and outside of a table of total rows with hits."""
    side = lambda a, b: F.coalesce(a * impurity(F.try_divide(b, a), kind), F.lit(0.0))
    return F.try_divide(side(n, h) + side(total - n, hits - h), total)


def side_stats(df: DataFrame, condition, target, also=None) -> DataFrame:
    """Rows, mean, variance of a numeric target inside and outside a condition, and its
    correlation with another column."""
    y = F.col(target) if isinstance(target, str) else target
    out = [F.count("*").alias("n"), F.avg(y).alias("mean"), F.var_pop(y).alias("variance")]
    if also is not None:
        out.append(F.corr(y, F.col(also)).alias("corr"))
    return df.groupBy(is_true(condition).alias("inside")).agg(*out)


def confidence_cube(df: DataFrame, lhs, rhs, dims: list[str], rollup: bool = False) -> DataFrame:
    """Support, hits and confidence of a rule by every combination (or prefix) of dimensions."""
    a, b = is_true(lhs), is_true(rhs)
    grouped = df.rollup(*dims) if rollup else df.cube(*dims)
    out = grouped.agg(F.grouping_id().alias("level"), F.count_if(a).alias("support"), F.count_if(a & b).alias("hit"))
    return out.withColumn("confidence", F.try_divide("hit", "support"))


def positive_bound(grid: DataFrame, theta) -> DataFrame:
    """task, bound: the sum of positive cell gains, which no region's gain exceeds."""
    g = gain("n", "h", theta)
    return grid.groupBy("task").agg(F.sum(F.when(g > 0, g).otherwise(0)).alias("bound"))


def roughness(region) -> float:
    """Perimeter over that of the bounding box: 1 for a rectangle, more for a notched shape."""
    cells = {(c, r) for c, a, b in region for r in range(a, b + 1)}
    edge = sum((c + dc, r + dr) not in cells for c, r in cells for dc, dr in ((1, 0), (-1, 0), (0, 1), (0, -1)))
    width, height = region[-1][0] - region[0][0] + 1, max(b for _, _, b in region) - min(a for _, a, _ in region) + 1
    return edge / (2 * (width + height))


def stability(n, one, other) -> float:
    """Support-weighted Jaccard similarity of two regions on a grid."""
    cells = [{(c, r) for c, a, b in x for r in range(a, b + 1)} for x in (one, other)]
    weight = lambda s: sum(int(n[c, r]) for c, r in s)
    whole = weight(cells[0] | cells[1])
    return weight(cells[0] & cells[1]) / whole if whole else 1.0


def gap(approximate: tuple, exact: tuple) -> float:
    """Support that the hull answer lacks of the exact one, as a share."""
    return 1 - approximate[0] / exact[0] if exact and exact[0] else 0.0
