"""Mining of grids: each task's grid is solved by one Python call; tasks run in parallel.

Results have the columns of ``REGION``: task, cls, objective, param, status ("found" or "none"),
intervals (bx, lo, hi), n, h, gain (q*h - p*n for a theta = p/q), calls (solver calls).
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..kernels import exact, hull, ranges, rects, splits, xmono
from ..kernels.core import fraction, gain, stamp, weights
from .bucketing import make_cuts
from .grid import build, dense

INTERVALS = "array<struct<bx:int,lo:int,hi:int>>"
REGION = f"task string, cls string, objective string, param string, status string, intervals {INTERVALS}, n bigint, h bigint, gain decimal(38,0), calls int"
CORNER = f"task string, rank int, n bigint, h bigint, slope string, intervals {INTERVALS}"
SPLIT = f"task string, kind string, cls string, impurity double, intervals {INTERVALS}, n bigint, h double, calls int"


def _intervals(region):
    return [(int(c), int(a), int(b)) for c, a, b in region] if region is not None else None


def _arrays(pdf: pd.DataFrame, shape=None) -> tuple[np.ndarray, np.ndarray]:
    return tuple(dense(pdf["bx"], pdf["by"], pdf["n"], pdf["h"], shape=shape))


def solve_all(grid: DataFrame, solve, schema: str) -> DataFrame:
    """``solve(task, n, h)`` gives the rows of one grid. A grid is at most a million cells, however
    large the data; the shuffle by task moves cells only."""
    from decimal import Decimal  # noqa: F401

    from pyspark.sql.types import _parse_datatype_string

    names = _parse_datatype_string(schema).fieldNames()

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        n, h = _arrays(pdf)
        return pd.DataFrame(solve(pdf["task"].iloc[0], n, h), columns=names)

    return grid.select("task", "bx", "by", "n", "h").groupBy("task").applyInPandas(run, schema)


def find(n, h, objective: str, cls: str = "xmono", theta=None, least: int | None = None, kernel: str | None = None, search: str = "chord", side: str = "upper", share=None):
    """(region, solver calls) on one grid. widest and purest are exact for ranges and rectangles
    and hull answers for x-monotone and orthoconvex regions. ``share`` gives the least support as
    a share of all tuples."""
    if share is not None:
        s = fraction(share)
        least = max(1, -(-int(n.sum()) * s.numerator // s.denominator))
    own = h if side == "upper" else -h
    if objective == "max_gain":
        t = fraction(theta)
        return hull.solve(n, own, t if side == "upper" else -t, cls, kernel), 1
    if cls == "range":
        r = ranges.widest(n[:, 0], h[:, 0], theta) if objective == "widest" else ranges.purest(n[:, 0], h[:, 0], least)
        return (None if r is None else [(c, 0, 0) for c in range(r[0], r[1] + 1)]), 1
    if cls == "rect":
        return rects.best(n, h, objective, theta, least), 1
    s = hull.Searcher(n, h, cls)
    b = hull.widest(s, theta, search) if objective == "widest" else hull.purest(s, least, search)
    return (None if b.meets is None else b.meets.region), s.calls


def regions(grid: DataFrame, objective: str, cls: str = "xmono", theta=None, least: int | None = None, share=None, kernel: str | None = None, search: str = "chord", side: str = "upper") -> DataFrame:
    """The best region of every grid. Grids without a qualifying region give status "none"."""
    param = str(theta if objective != "purest" else (share if share is not None else least))

    def solve(task, n, h):
        region, calls = find(n, h, objective, cls, theta, least, kernel, search, side, share)
        n_in, h_in = stamp(n, h, region)
        return [(task, cls, objective, param, "none" if region is None else "found", _intervals(region), n_in, h_in, _decimal(gain((n_in, h_in), fraction(theta)) if theta is not None else None), calls)]

    return solve_all(grid, solve, REGION)


def _decimal(x):
    from decimal import Decimal

    return None if x is None else Decimal(int(x))


def hull_corners(grid: DataFrame, cls: str = "xmono", side: str = "upper") -> DataFrame:
    """All hull corners of every grid, by falling support; slope is where the corner was found."""

    def solve(task, n, h):
        s = hull.Searcher(n, h, cls, side)
        return [(task, k, c.stamp[0], s.hits(c), str(c.slope), _intervals(c.region)) for k, c in enumerate(hull.corners(s))]

    return solve_all(grid, solve, CORNER)


def hull_bracket(grid: DataFrame, objective: str, cls: str = "xmono", theta=None, least=None, search: str = "chord") -> DataFrame:
    """The two neighbouring corners around the unseen exact optimum: stamps of the one that meets
    the threshold and the one that fails, and the bound on the exact support."""

    def solve(task, n, h):
        s = hull.Searcher(n, h, cls)
        b = hull.widest(s, theta, search) if objective == "widest" else hull.purest(s, least, search)
        a, z = (c.stamp if c else (None, None) for c in (b.meets, b.fails))
        bound = b.best_support(fraction(theta)) if theta is not None else None
        return [(task, objective, a[0], a[1], z[0], z[1], bound, s.calls)]

    return solve_all(grid, solve, "task string, objective string, n bigint, h bigint, fail_n bigint, fail_h bigint, bound double, calls int")


def sweep(grid: DataFrame, thetas: list[str], cls: str = "xmono") -> DataFrame:
    """The region of largest gain for each of many thresholds, from one list of corners."""

    def solve(task, n, h):
        s = hull.Searcher(n, h, cls)
        return [(task, cls, "max_gain", str(t), "found", _intervals(c.region), c.stamp[0], c.stamp[1], _decimal(gain(c.stamp, t)), s.calls) for t, c in hull.sweep(s, thetas)]

    return solve_all(grid, solve, REGION)


def sweep_join(corners: DataFrame, thetas: DataFrame) -> DataFrame:
    """The same as a join of corners with a table of thresholds (p, q): the corner with the largest
    q*h - p*n for each task and threshold."""
    scored = corners.crossJoin(F.broadcast(thetas)).withColumn("gain", F.col("q") * F.col("h") - F.col("p") * F.col("n"))
    return scored.groupBy("task", "p", "q").agg(F.max(F.struct("gain", "n", "h")).alias("m")).select("task", "p", "q", "m.gain", "m.n", "m.h")


def lookup(corners: DataFrame, thetas: DataFrame) -> DataFrame:
    """The corner of largest gain for each threshold p/q as a range join: a corner is best between
    the slopes of the hull's edges on its two sides, so a new threshold needs no search."""
    from pyspark.sql import Window

    w = Window.partitionBy("task").orderBy(F.col("n").desc())
    edges = corners.select("task", "n", "h", *[f(c).over(w).alias(f"{k}_{c}") for c in ("n", "h") for k, f in (("wide", F.lag), ("steep", F.lead))])
    above = F.col("wide_n").isNull() | (F.col("p") * (F.col("wide_n") - F.col("n")) >= F.col("q") * (F.col("wide_h") - F.col("h")))
    below = F.col("steep_n").isNull() | (F.col("p") * (F.col("n") - F.col("steep_n")) < F.col("q") * (F.col("h") - F.col("steep_h")))
    return edges.join(F.broadcast(thetas), above & below).select("task", "p", "q", "n", "h")


def collected(corners: DataFrame) -> DataFrame:
    """task, corners: all corners of a grid in one row, by rising support."""
    return corners.groupBy("task").agg(F.array_sort(F.collect_list(F.struct("n", "h", "slope"))).alias("corners"))


def refined(grid: DataFrame, theta, factor="1/2", rounds: int = 3, cls: str = "xmono") -> DataFrame:
    def solve(task, n, h):
        b = hull.refine(n, h, theta, factor, rounds, cls)
        st = b.meets.stamp if b.meets else (0, 0)
        return [(task, cls, "widest", str(theta), "found" if b.meets else "none", _intervals(b.meets.region) if b.meets else None, *st, _decimal(gain(st, fraction(theta))), b.calls)]

    return solve_all(grid, solve, REGION)


def exact_stamps(grid: DataFrame, objective: str, theta=None, least: int | None = None) -> DataFrame:
    """Exact widest or purest x-monotone stamps (small grids and tables)."""

    def solve(task, n, h):
        st = exact.solve(n, h, objective, theta, least)
        return [(task, objective, *(st or (None, None)))]

    return solve_all(grid, solve, "task string, objective string, n bigint, h bigint")


def secondary(task: str, n, h, k: int, objective: str, cls: str, theta, least, mode: str) -> list[tuple]:
    """(task, rank, intervals, n, h) of up to k regions of one grid; see ``top_k``."""
    out, gone = [], np.zeros(n.shape, bool)
    for rank in range(k):
        live_n, live_h = np.where(gone, 0, n), np.where(gone, 0, h)
        if objective == "max_gain" and mode == "forbid":
            w = weights(live_n, live_h, fraction(theta)).astype(np.float64)
            w[gone] = -4.0 * np.abs(w).sum() - 1
            region = xmono.best(w) if cls == "xmono" else rects.best_sum(w) if cls == "rect" else hull.orthoconvex.best(w)
            if any(gone[c, a : b + 1].any() for c, a, b in region):
                break
        else:
            region, _ = find(live_n, live_h, objective, cls, theta, least)
            if region is None:
                break
        st = stamp(live_n, live_h, region)
        if st[0] == 0 or (theta is not None and gain(st, fraction(theta)) <= 0 and rank):
            break
        out.append((task, rank, _intervals(region), *st))
        for c, a, b in region:
            gone[c, a : b + 1] = True
    return out


def top_k(grid: DataFrame, k: int, objective: str = "max_gain", cls: str = "xmono", theta=None, least=None, mode: str = "forbid") -> DataFrame:
    """Secondary regions: find one, delete it, search again, up to k times. ``forbid`` gives the
    deleted cells a ruinous gain, so regions never share a cell; ``zero`` empties them, so that a
    later region may cross them."""
    return solve_all(grid, lambda task, n, h: secondary(task, n, h, k, objective, cls, theta, least, mode), f"task string, rank int, intervals {INTERVALS}, n bigint, h bigint")


def best_splits(grid: DataFrame, kind: str = "entropy", cls: str = "orthoconvex", side: str = "both", strategy: str = "enumerate") -> DataFrame:
    """The split of least impurity of every grid. For a numeric target the grid's ``h`` is the sum
    of y, and a column ``syy`` gives the squares."""
    numeric = "syy" in grid.columns
    cols = ["task", "bx", "by", "n", "h", *(["syy"] if numeric else [])]

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        n, h = dense(pdf["bx"], pdf["by"], pdf["n"], pdf["h"])
        square = float(pdf["syy"].sum()) if numeric else None
        v, region, st, calls = splits.best(n, h, kind, cls, side, strategy, square)
        return pd.DataFrame([(pdf["task"].iloc[0], kind, cls, v, _intervals(region), st[0], float(st[1]), calls)], columns=["task", "kind", "cls", "impurity", "intervals", "n", "h", "calls"])

    return grid.select(cols).groupBy("task").applyInPandas(run, SPLIT)


def best_pair(split: DataFrame) -> DataFrame:
    """The pair of attributes whose split has the least impurity."""
    return split.groupBy("kind", "cls").agg(F.min_by(F.struct("task", "impurity", "intervals", "n", "h"), F.struct("impurity", "task")).alias("b")).select("kind", "cls", "b.*")


def mine(df: DataFrame, a: str, b: str, objective_column: Column, objective: str = "max_gain", cls: str = "xmono", n: int = 20, method: str = "sketch", where: Column | None = None, **params) -> DataFrame:
    """From rows to a rule: bucket two attributes, count, and find the region."""
    rows = df if where is None else df.where(where)
    cuts = make_cuts(rows, [a, b], n, method)
    return regions(build(rows, a, b, {"c": objective_column}, cuts), objective, cls, **params)


def top_rules(found: DataFrame, k: int, by: str = "gain") -> DataFrame:
    return found.where("status = 'found'").orderBy(F.col(by).desc(), "task", "param").limit(k)


def diff_rules(old: DataFrame, new: DataFrame) -> DataFrame:
    """Cells gained and lost between two results."""
    cells = lambda d: d.select("task", F.explode("intervals").alias("i")).select("task", "i.bx", F.explode(F.sequence("i.lo", "i.hi")).alias("by"))
    a, b = cells(old), cells(new)
    return b.exceptAll(a).withColumn("change", F.lit("gained")).unionByName(a.exceptAll(b).withColumn("change", F.lit("lost")))
