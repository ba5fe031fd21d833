"""Exact widest and purest x-monotone regions, pseudo-polynomial in the number of tuples.

``solve`` fills, column by column, the most hits of a region that ends in an interval [s, t] with
exactly k tuples, as arrays over k; ``pareto`` keeps, for each last interval, the stamps that no
other beats. Both list the same frontier of (support, hits).
"""

from __future__ import annotations

from fractions import Fraction

import numpy as np

from .core import fraction

MOST_WORK = 200_000_000
NONE = -1


def frontier(n: np.ndarray, h: np.ndarray) -> np.ndarray:
    """Most hits for each exact support 0..M; -1 where no region has it."""
    columns, rows = n.shape
    total = int(n.sum())
    if columns * rows * rows * (total + 1) > MOST_WORK:
        raise ValueError("grid and tuples too large for the exact solver")
    best = np.full(total + 1, NONE, np.int64)

    def shifted(x: np.ndarray, by: int, plus: int) -> np.ndarray:
        out = np.full_like(x, NONE)
        part = x[: len(x) - by]
        out[by:] = np.where(part >= 0, part + plus, NONE)
        return out

    held = None  # held[s][t]: most hits of regions up to the last column whose last interval holds [s, t]
    for c in range(columns):
        un, uh = n[c].tolist(), h[c].tolist()
        f = [[None] * rows for _ in range(rows)]
        for s in range(rows):
            for t in range(s, rows):
                alone = np.full(total + 1, NONE, np.int64)
                alone[sum(un[s : t + 1])] = sum(uh[s : t + 1])
                cell = alone
                if held is not None:
                    # previous intervals that touch [s, t]: those that hold t, and with t left out those that touch [s, t-1]
                    cell = np.maximum(cell, shifted(held[t][t], sum(un[s : t + 1]), sum(uh[s : t + 1])))
                if t > s:
                    cell = np.maximum(cell, shifted(f[s][t - 1], un[t], uh[t]))
                f[s][t] = cell
                best = np.maximum(best, cell)
        held = [[None] * rows for _ in range(rows)]
        for size in range(rows, 0, -1):
            for s in range(rows - size + 1):
                t = s + size - 1
                cell = f[s][t]
                if s > 0:
                    cell = np.maximum(cell, held[s - 1][t])
                if t < rows - 1:
                    cell = np.maximum(cell, held[s][t + 1])
                held[s][t] = cell
    return best


def pareto(n: np.ndarray, h: np.ndarray) -> set[tuple[int, int]]:
    """Stamps of all regions such that no region of equal support has more hits."""
    columns, rows = n.shape
    spans = [(s, t) for s in range(rows) for t in range(s, rows)]
    last: dict = {}
    out: dict[int, int] = {}
    for c in range(columns):
        now = {}
        for s, t in spans:
            a, b = int(n[c, s : t + 1].sum()), int(h[c, s : t + 1].sum())
            own = {a: b}
            for (x, y), held in last.items():
                if x <= t and s <= y:
                    for k, v in held.items():
                        if own.get(k + a, NONE) < v + b:
                            own[k + a] = v + b
            now[(s, t)] = own
            for k, v in own.items():
                out[k] = max(out.get(k, NONE), v)
        last = now
    return set(out.items())


def widest_undominated(n: np.ndarray, h: np.ndarray, theta) -> tuple[int, int] | None:
    """Exact stamp of the widest region, by stamps alone: for each last interval only those that no
    other beats in both tuples and gain are kept, as all extensions add the same to both. The work
    goes by the number of such stamps, not of tuples."""
    n, h, t = np.asarray(n), np.asarray(h), fraction(theta)
    spans = [(s, e) for s in range(n.shape[1]) for e in range(s, n.shape[1])]
    best, last = None, {}
    for c in range(n.shape[0]):
        now = {}
        for s, e in spans:
            a, b = int(n[c, s : e + 1].sum()), int(h[c, s : e + 1].sum())
            found = {(a, b)} | {(k + a, v + b) for (x, y), held in last.items() if x <= e and s <= y for k, v in held}
            kept, top = [], None
            for k, v in sorted(found, reverse=True):
                g = t.denominator * v - t.numerator * k
                if top is None or g > top:
                    kept.append((k, v))
                    top = g
                if k > 0 and g >= 0 and (best is None or (k, v) > best):
                    best = (k, v)
            now[(s, e)] = kept
        last = now
    return best


def solve(n, h, objective: str, theta=None, least: int | None = None) -> tuple[int, int] | None:
    """Exact stamp of the widest (theta) or purest (least support) region; None if none qualifies."""
    best = frontier(np.asarray(n), np.asarray(h))
    k = np.arange(len(best))
    if objective == "widest":
        t = fraction(theta)
        ok = (best >= 0) & (k > 0) & (t.denominator * best >= t.numerator * k)
        return (int(k[ok].max()), int(best[k[ok].max()])) if ok.any() else None
    ok = (best >= 0) & (k >= max(1, least))
    if not ok.any():
        return None
    top = max(k[ok].tolist(), key=lambda i: (Fraction(int(best[i]), i), i))
    return top, int(best[top])


def hardness_grid(sizes: list[int], weight: int = 1) -> tuple[np.ndarray, np.ndarray]:
    """A grid on which the exact objectives answer subset sum: row 0 of each column has ``weight``
    tuples that all meet the objective, row 1 as many as the column's number and none that do;
    any subset of row 1 together with row 0 is x-monotone."""
    n = np.array([[weight, s] for s in sizes], np.int64)
    h = np.array([[weight, 0] for _ in sizes], np.int64)
    return n, h
