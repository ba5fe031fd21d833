"""The region whose inside/outside split has least impurity. Impurity is concave in the stamp, so
the best split of a class lies on its hull; both hulls are searched by default, because the
outside of a region is not itself a region of the class."""

from __future__ import annotations

import math
from fractions import Fraction

import numpy as np

from . import hull
from .core import gain

KINDS = ("entropy", "gini", "variance")


def entropy(p: float) -> float:
    return 0.0 if p <= 0 or p >= 1 else -p * math.log2(p) - (1 - p) * math.log2(1 - p)


def node_impurity(n: float, h: float, kind: str, square: float | None = None) -> float:
    """Of n tuples with h hits; for a numeric target h and ``square`` are sums of y and y * y."""
    if n <= 0:
        return 0.0
    p = h / n
    if square is not None:
        return max(square / n - p * p, 0.0)
    return entropy(p) if kind == "entropy" else 2 * p * (1 - p) if kind == "gini" else p * (1 - p)


def split_impurity(total: tuple, inside: tuple, kind: str, square: float | None = None) -> float:
    """Mean impurity of inside and outside by size. For a numeric target: the within variance,
    from the total's square sum and both means."""
    (N, H), (n, h) = total, inside
    if square is not None:
        out = square / N
        for a, b in ((n, h), (N - n, H - h)):
            out -= (b * b / a) / N if a else 0.0
        return max(out, 0.0)
    return (n * node_impurity(n, h, kind) + (N - n) * node_impurity(N - n, H - h, kind)) / N if N else 0.0


def best(n: np.ndarray, h: np.ndarray, kind: str = "entropy", cls: str = "orthoconvex", side: str = "both", strategy: str = "enumerate", square: float | None = None):
    """(impurity, region, stamp, solver calls). ``bound`` skips the part of the hull between two
    corners if even the crossing of their tangents would not beat the best split so far."""
    total = int(n.sum()), h.sum().item()
    found, calls = None, 0

    for one in ("upper", "lower") if side == "both" else (side,):
        s = hull.Searcher(n, h, cls, one)

        def consider(c: hull.Corner) -> None:
            nonlocal found
            st = (c.stamp[0], s.hits(c))
            v = split_impurity(total, st, kind, square)
            if found is None or v < found[0] - 1e-15:
                found = v, c.region, st

        if strategy == "enumerate":
            for c in hull.corners(s):
                consider(c)
        else:
            a, b = s.ends()
            consider(a)
            consider(b)
            stack = [(a, b)]
            while stack:
                a, b = stack.pop()
                if a.stamp[0] <= b.stamp[0] or (_crossing_loses(s, a, b, total, kind, square, found[0])):
                    continue
                c = s.between(a, b)
                if c is not None:
                    consider(c)
                    stack += [(a, c), (c, b)]
        calls += s.calls
    return (*found, calls)


def _crossing_loses(s, a, b, total, kind, square, best_so_far) -> bool:
    """Whether the corner above the edge that both tangents leave cannot win. Only if it is itself
    a possible stamp is its impurity a bound."""
    if a.slope == b.slope:
        return False
    ga, gb = gain(a.stamp, a.slope) / Fraction(a.slope.denominator), gain(b.stamp, b.slope) / Fraction(b.slope.denominator)
    x = float((ga - gb) / (b.slope - a.slope))
    y = float(ga + a.slope * Fraction(x))
    y = y if s.side == "upper" else -y
    N, H = total
    if square is None and not (0 <= y <= x and 0 <= H - y <= N - x):
        return False
    if not 0 < x < N:
        return False
    return split_impurity(total, (x, y), kind, square) >= best_so_far


def best_cut(n: np.ndarray, h: np.ndarray, kind: str = "entropy", square: float | None = None):
    """(impurity, last bucket inside, stamp) of the best one-attribute cut of a bucket list."""
    total = n.sum().item(), h.sum().item()
    u, v = np.cumsum(n).tolist(), np.cumsum(h).tolist()
    options = [(split_impurity(total, (u[i], v[i]), kind, square), i, (u[i], v[i])) for i in range(len(u) - 1) if 0 < u[i] < total[0]]
    return min(options, default=(node_impurity(*total, kind, square), len(u) - 1, total))
