"""Best runs of consecutive buckets: largest gain, largest support, largest confidence."""

from __future__ import annotations

from fractions import Fraction

import numpy as np

from .core import fraction, running, weights


def best_run(w: np.ndarray, kernel: str = "linear") -> tuple[int, int]:
    """Ends of the run of largest sum."""
    return {"linear": _linear, "quadratic": _quadratic, "cubic": _cubic, "divide": _divide}[kernel](w)


def _linear(w):
    total = np.concatenate(([0], np.cumsum(w)))
    least, at = running(total[:-1], np.minimum)
    end = int(np.argmax(total[1:] - least))
    return int(at[end]), end


def _quadratic(w):
    best = None
    for s in range(len(w)):
        sums = np.cumsum(w[s:])
        t = int(np.argmax(sums))
        if best is None or sums[t] > best[0]:
            best = sums[t], s, s + t
    return best[1], best[2]


def _cubic(w):
    best = None
    for s in range(len(w)):
        for t in range(s, len(w)):
            v = sum(w[s : t + 1].tolist())
            if best is None or v > best[0]:
                best = v, s, t
    return best[1], best[2]


def _divide(w):
    """Best run within either half or across the middle."""
    w = w.tolist()

    def solve(a, b):  # (value, start, end) over w[a:b]
        if b - a == 1:
            return w[a], a, a
        m = (a + b) // 2
        left, right = solve(a, m), solve(m, b)
        reach = []
        for span in (range(m - 1, a - 1, -1), range(m, b)):
            run, best, at = 0, None, None
            for i in span:
                run += w[i]
                if best is None or run > best:
                    best, at = run, i
            reach.append((best, at))
        across = reach[0][0] + reach[1][0], reach[0][1], reach[1][1]
        return max((left, right, across), key=lambda x: x[0])

    _, s, t = solve(0, len(w))
    return s, t


def max_gain(n, h, theta, kernel: str = "linear") -> tuple[int, int]:
    return best_run(weights(n, h, fraction(theta)), kernel)


def widest(n, h, theta) -> tuple[int, int] | None:
    """Largest support with confidence at least theta; None if no run has it. Only strict minima
    of the cumulative gain are worth starting at; ends are walked from the right, each start is
    settled once."""
    t = fraction(theta)
    g = np.concatenate(([0], np.cumsum(t.denominator * h - t.numerator * n))).tolist()
    u = np.concatenate(([0], np.cumsum(n))).tolist()
    starts = []
    for i, v in enumerate(g[:-1]):
        if not starts or v < g[starts[-1]]:
            starts.append(i)
    best = None
    for j in range(len(n), 0, -1):
        while starts and (starts[-1] >= j or g[starts[-1]] <= g[j]):
            i = starts.pop()
            if i < j and (best is None or u[j] - u[i] > best[0] or (u[j] - u[i] == best[0] and (i, j) < best[1:])) and u[j] > u[i]:
                best = u[j] - u[i], i, j
    return None if best is None else (best[1], best[2] - 1)


def purest(n, h, least: int) -> tuple[int, int] | None:
    """Largest confidence with support at least ``least`` (>= 1), of those the largest support;
    None if there is none. Steepest chord between cumulative points at that distance: starts
    enter a lower convex chain, and its front moves on while the next one is as steep."""
    u = np.concatenate(([0], np.cumsum(n))).tolist()
    v = np.concatenate(([0], np.cumsum(h))).tolist()
    chain: list[int] = []
    front, enter, best = 0, 0, None
    for j in range(1, len(u)):
        while enter < j and u[j] - u[enter] >= least:
            k = enter
            while len(chain) - front >= 2 and (v[chain[-1]] - v[chain[-2]]) * (u[k] - u[chain[-1]]) >= (v[k] - v[chain[-1]]) * (u[chain[-1]] - u[chain[-2]]):
                chain.pop()
            if len(chain) > front and u[chain[-1]] == u[k]:
                chain.pop()
            chain.append(k)
            enter += 1
        while len(chain) - front >= 2 and (v[j] - v[chain[front + 1]]) * (u[j] - u[chain[front]]) > (v[j] - v[chain[front]]) * (u[j] - u[chain[front + 1]]):
            front += 1
        if len(chain) > front:
            i = chain[front]
            key = Fraction(v[j] - v[i], u[j] - u[i]), u[j] - u[i]
            if best is None or key > best[0]:
                best = key, i, j
    return None if best is None else (best[1], best[2] - 1)
