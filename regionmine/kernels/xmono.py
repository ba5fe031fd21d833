"""Best x-monotone region: connected, each column cut one interval or nothing.

``value(r)`` of a column is the largest weight of a region that ends in this column and holds its
row r. With the running least prefix ``lo`` and the running largest suffix end ``hi`` the best
interval over rows r and q weighs hi(max) - lo(min), so the choice of q parts into a maximum of
carry + hi over q >= r and one of carry - lo over q <= r: running maxima, linear in the cells.
The kernels "monotone" (row maxima of totally monotone triangles by row halving and column
elimination) and "dense" (the whole matrix) give the same values.
"""

from __future__ import annotations

import numpy as np

from .core import running, running_back


def best(w: np.ndarray, kernel: str = "scan", axis: str = "x"):
    """Region of largest weight. ``axis="y"`` solves the transposed grid; its triples are
    (row, low column, high column)."""
    if axis == "y":
        w = w.T
    choose = {"scan": _scan, "monotone": _monotone, "dense": _dense}[kernel]
    steps, value, top = [], np.zeros(w.shape[1], w.dtype), None
    for c, column in enumerate(w):
        total = np.concatenate((np.zeros(1, w.dtype), np.cumsum(column)))
        lo, lo_at = running(total[:-1], np.minimum)
        hi, hi_at = running_back(total[1:])
        carry = np.maximum(value, 0) if c else np.zeros_like(value)
        linked = (value > 0) if c else np.zeros(len(value), bool)
        value, q = choose(carry, lo, hi)
        r = np.arange(len(q))
        steps.append((np.where(linked[q], q, -1), lo_at[np.minimum(r, q)], hi_at[np.maximum(r, q)]))
        k = int(np.argmax(value))
        if top is None or value[k] > top[0]:
            top = value[k], c, k
    _, c, r = top
    region = []
    while r >= 0:
        q, a, b = steps[c]
        region.append((c, int(a[r]), int(b[r])))
        c, r = c - 1, int(q[r])
    return region[::-1]


def _scan(carry, lo, hi):
    up, up_at = running_back(carry + hi)
    down, down_at = running(carry - lo)
    from_up, from_down = up - lo, hi + down
    take = from_up >= from_down
    return np.where(take, from_up, from_down), np.where(take, up_at, down_at)


def _dense(carry, lo, hi):
    i = np.arange(len(lo))
    matrix = carry[None, :] + hi[np.maximum.outer(i, i)] - lo[np.minimum.outer(i, i)]
    q = matrix.argmax(axis=1)
    return matrix[i, q], q


def _monotone(carry, lo, hi):
    size = len(lo)
    ch, cl, l, h = (carry + hi).tolist(), (carry - lo).tolist(), lo.tolist(), hi.tolist()
    floor = min(min(ch), min(cl)) - max(l) + min(h) - 1
    upper = lambda i, j: ch[j] - l[i] if j >= i else floor - (i - j)
    lower = lambda i, j: cl[j] + h[i] if j <= i else floor - (j - i)
    a, b = row_maxima(size, size, upper), row_maxima(size, size, lower)
    value, q = [], []
    for i in range(size):
        x, y = upper(i, a[i]), lower(i, b[i])
        value.append(max(x, y))
        q.append(a[i] if x >= y else b[i])
    return np.array(value, carry.dtype), np.array(q)


def row_maxima(rows: int, columns: int, entry) -> list[int]:
    """Places of the row maxima of a totally monotone matrix given by a function; the work is
    linear in rows + columns. Columns that cannot hold a maximum of the rows at hand are
    eliminated, every other row is solved, and the rows between are searched between their
    neighbours' places."""
    out = [0] * rows

    def solve(chosen: list[int], open_columns: list[int]) -> None:
        if not chosen:
            return
        stack: list[int] = []
        for j in open_columns:
            while stack and entry(chosen[len(stack) - 1], stack[-1]) < entry(chosen[len(stack) - 1], j):
                stack.pop()
            if len(stack) < len(chosen):
                stack.append(j)
        solve(chosen[1::2], stack)
        place = {j: k for k, j in enumerate(stack)}
        at = 0
        for k in range(0, len(chosen), 2):
            last = place[out[chosen[k + 1]]] if k + 1 < len(chosen) else len(stack) - 1
            i = chosen[k]
            out[i] = max((stack[m] for m in range(at, last + 1)), key=lambda j: (entry(i, j), -j))
            at = last

    solve(list(range(rows)), list(range(columns)))
    return out
