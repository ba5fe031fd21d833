"""Best orthoconvex region: every column and every row cut is one interval.

From left to right the interval of a column first widens, may then shift up only or down only, and
at last narrows. Values over intervals [s, t] of a column, one array a phase: W (holds the
previous interval), U (both ends at or above the previous ones), D (both at or below), N (held by
the previous interval); the intervals always overlap. A phase may follow itself or an earlier
one: U and D follow W, N follows any. With prefix sums the best predecessor is a running maximum
over one or two ends, so a column costs a few array operations on rows x rows.

Only one column's arrays are kept, and those of every k-th column; tracing back recomputes the
columns between.
"""

from __future__ import annotations

import math

import numpy as np

PHASES = "WUDN"
MOST_ROWS = 500


def _cum(x, axis, back=False):
    return np.flip(np.maximum.accumulate(np.flip(x, axis), axis=axis), axis) if back else np.maximum.accumulate(x, axis=axis)


class _Columns:
    def __init__(self, w: np.ndarray) -> None:
        self.w, rows = w, w.shape[1]
        i = np.arange(rows)
        self.valid = i[:, None] <= i[None, :]
        self.low = -(1 << 61) if w.dtype.kind == "i" else -np.inf

    def sums(self, c: int) -> np.ndarray:
        total = np.concatenate((np.zeros(1, self.w.dtype), np.cumsum(self.w[c])))
        return np.where(self.valid, total[None, 1:] - total[:-1, None], self.low)

    def mask(self, x):
        return np.where(self.valid, x, self.low)

    def start(self) -> np.ndarray:
        rows = self.w.shape[1]
        return np.full((4, rows, rows), self.low, self.w.dtype)

    def sources(self, last: np.ndarray) -> list[np.ndarray]:
        """What each phase may follow, by previous interval."""
        w, u, d, n = last
        return [w, np.maximum(w, u), np.maximum(w, d), np.maximum(np.maximum(w, u), np.maximum(d, n))]

    def step(self, last: np.ndarray, c: int) -> np.ndarray:
        g, (w, u, d, n) = self.sums(c), self.sources(last)
        inside = self.mask(_cum(_cum(w, 0, True), 1))
        risen = self.mask(_cum(self.mask(_cum(u, 0)), 1))
        fallen = self.mask(_cum(self.mask(_cum(d, 1, True)), 0, True))
        around = self.mask(_cum(_cum(n, 0), 1, True))
        out = np.stack([np.maximum(inside, 0), risen, fallen, np.maximum(around, 0)])
        return self._add(out, g)

    def _add(self, out, g):
        reachable = out > (self.low >> 1 if self.w.dtype.kind == "i" else self.low)
        return np.where(reachable & self.valid, out + np.where(self.valid, g, 0), self.low)


def best(w: np.ndarray):
    """Region of largest weight."""
    columns, rows = w.shape
    if rows > MOST_ROWS:
        raise ValueError(f"{rows} rows; orthoconvex regions are solved for at most {MOST_ROWS}")
    m = _Columns(w)
    every = max(1, math.isqrt(columns))
    held, now, top = {}, m.start(), None
    for c in range(columns):
        if c % every == 0:
            held[c] = now
        now = m.step(now, c)
        k = int(np.argmax(now))
        if top is None or now.flat[k] > top[0]:
            top = now.flat[k], c, *(int(x) for x in np.unravel_index(k, now.shape))
    value, c, phase, s, t = top
    region: list[tuple[int, int, int]] = []
    first, block = None, []
    while True:
        region.append((c, s, t))
        if c == 0:
            break
        if first is None or c - 1 < first:
            first = (c - 1) // every * every
            block, state = [], held[first]
            for k in range(first, c):
                state = m.step(state, k)
                block.append(state)
        last = block[c - 1 - first]
        rest = value - w[c, s : t + 1].sum()
        found = _before(last, phase, s, t, rest, w.dtype.kind)
        if found is None:
            break
        phase, s, t, value = found
        c -= 1
    return region[::-1]


def _before(last, phase, s, t, rest, kind):
    """Phase, interval and value of the predecessor that leaves ``rest``; None at the start."""
    if phase in (0, 3) and rest <= 0:
        return None
    rows = last.shape[1]
    a, b, c, d = ((s, t, s, t), (0, s, s, t), (s, t, t, rows - 1), (0, s, t, rows - 1))[phase]
    options = ((0,), (0, 1), (0, 2), (0, 1, 2, 3))[phase]
    part = last[list(options), a : b + 1, c : d + 1]
    if kind == "i":
        hit = part == rest
    else:  # sums of floats: the nearest value, or the start if nothing is nearer than that
        off = np.abs(part - rest)
        if phase in (0, 3) and abs(rest) <= off.min():
            return None
        hit = off == off.min()
    k, i, j = (int(x) for x in np.argwhere(hit)[0])
    return options[k], a + i, c + j, part[k, i, j]
