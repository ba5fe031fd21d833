"""Best axis-parallel rectangles: every pair of rows collapses the grid to one line of columns,
where the runs of ``ranges`` answer."""

from __future__ import annotations

import numpy as np

from . import ranges
from .core import fraction, weights


def _region(c, d, r, s):
    return [(k, r, s) for k in range(c, d + 1)]


def best_sum(w: np.ndarray):
    """Rectangle of largest weight; for one low row all high rows together."""
    columns, rows = w.shape
    below = np.concatenate((np.zeros((columns, 1), w.dtype), np.cumsum(w, axis=1)), axis=1)
    best = None
    for r in range(rows):
        lines = (below[:, r + 1 :] - below[:, [r]]).T  # one line for each high row
        total = np.concatenate((np.zeros((len(lines), 1), w.dtype), np.cumsum(lines, axis=1)), axis=1)
        score = total[:, 1:] - np.minimum.accumulate(total[:, :-1], axis=1)
        k = int(np.argmax(score))
        if best is None or score.flat[k] > best[0]:
            best = score.flat[k], r, r + k // columns, lines[k // columns]
    c, d = ranges.best_run(best[3])
    return _region(c, d, best[1], best[2])


def best(n, h, objective: str, theta=None, least: int | None = None):
    """max_gain or widest (theta), purest (least support); None if no rectangle qualifies."""
    if objective == "max_gain":
        return best_sum(weights(n, h, fraction(theta)))
    columns, rows = n.shape
    sums = [np.concatenate((np.zeros((columns, 1), x.dtype), np.cumsum(x, axis=1)), axis=1) for x in (n, h)]
    found, key = None, None
    for r in range(rows):
        for s in range(r, rows):
            a, b = (x[:, s + 1] - x[:, r] for x in sums)
            run = ranges.widest(a, b, theta) if objective == "widest" else ranges.purest(a, b, least)
            if run is None:
                continue
            u, v = int(a[run[0] : run[1] + 1].sum()), int(b[run[0] : run[1] + 1].sum())
            k = (u, v) if objective == "widest" else (v / u, u)
            if key is None or k > key:
                found, key = _region(*run, r, s), k
    return found


def naive(n, h, theta):
    """Largest gain over all rectangles one by one, cell by cell: the slow baseline."""
    t = fraction(theta)
    g = (t.denominator * h - t.numerator * n).tolist()
    columns, rows = n.shape
    best = None
    for c in range(columns):
        for d in range(c, columns):
            for r in range(rows):
                for s in range(r, rows):
                    v = sum(g[i][j] for i in range(c, d + 1) for j in range(r, s + 1))
                    if best is None or v > best[0]:
                        best = v, c, d, r, s
    return _region(*best[1:])
