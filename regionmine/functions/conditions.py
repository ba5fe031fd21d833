"""Conditions on rows: primitive ones and their conjunctions, as columns."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F


def _col(c) -> Column:
    return F.col(c) if isinstance(c, str) else c


def is_true(c) -> Column:
    return F.coalesce(_col(c).cast("boolean"), F.lit(False))


def negate(c) -> Column:
    """The condition does not hold; null conditions do not hold, so their negation does."""
    return ~is_true(c)


def equals(c, value) -> Column:
    return F.coalesce(_col(c) == F.lit(value), F.lit(False))


def in_range(c, low=None, high=None, closed: str = "both") -> Column:
    """low <= c <= high; an open end with closed "left", "right" or "neither"; no bound if None."""
    x, out = _col(c), F.lit(True)
    if low is not None:
        out = out & ((x >= low) if closed in ("both", "left") else (x > low))
    if high is not None:
        out = out & ((x <= high) if closed in ("both", "right") else (x < high))
    return F.coalesce(out & x.isNotNull(), F.lit(False))


def in_set(c, values) -> Column:
    return F.coalesce(_col(c).isin(list(values)), F.lit(False))


def like(c, pattern: str) -> Column:
    return F.coalesce(_col(c).like(pattern), F.lit(False))


def in_region(bx, by, region) -> Column:
    """Bucket pair inside a region of (column, low, high): a bounding box that scans can push
    down, then one lookup of the column's interval."""
    if not region:
        return F.lit(False)
    x, y = _col(bx), _col(by)
    first, last = region[0][0], region[-1][0]
    lows, highs = F.array(*[F.lit(a) for _, a, _ in region]), F.array(*[F.lit(b) for _, _, b in region])
    box = x.between(first, last) & y.between(min(a for _, a, _ in region), max(b for _, _, b in region))
    at = (x - first).cast("int")
    return F.coalesce(box & (y >= F.get(lows, at)) & (y <= F.get(highs, at)), F.lit(False))


def all_of(*conditions) -> Column:
    return reduce(lambda a, b: a & b, map(is_true, conditions), F.lit(True))
