"""Regions whose stamps (support, hits) are corners of the upper convex hull of all stamps.

Maximising hits - slope * support touches the hull at a corner, so corners can be asked for by
slope without listing regions. As the slope rises the support of the corner falls and its
confidence rises; a threshold is then met by search over slopes. ``side="lower"`` does the same
for the lower hull (regions poor in hits).
"""

from __future__ import annotations

from dataclasses import dataclass, field
from fractions import Fraction

import numpy as np

from . import orthoconvex, ranges, rects, xmono
from .core import fraction, gain, stamp, weights

CLASSES = ("range", "rect", "xmono", "orthoconvex")


def solve(n: np.ndarray, h: np.ndarray, theta: Fraction, cls: str = "xmono", kernel: str | None = None):
    """Region of largest gain. For ``range`` the grid has one row."""
    w = weights(n, h, theta)
    if cls == "range":
        a, b = ranges.best_run(w[:, 0], kernel or "linear")
        return [(c, 0, 0) for c in range(a, b + 1)]
    if cls == "rect":
        return rects.best_sum(w)
    if cls == "orthoconvex":
        return orthoconvex.best(w)
    if cls == "xmono":
        return xmono.best(w, kernel or "scan")
    raise ValueError(f"class is one of {CLASSES}, not {cls}")


@dataclass
class Corner:
    stamp: tuple
    region: list
    slope: Fraction


@dataclass
class Searcher:
    """Solves one grid for slopes, remembers and counts the solutions."""

    n: np.ndarray
    h: np.ndarray
    cls: str = "xmono"
    side: str = "upper"
    calls: int = 0
    known: dict = field(default_factory=dict)

    def __post_init__(self) -> None:
        self.n = np.asarray(self.n)
        sign = 1 if self.side == "upper" else -1
        self.own = np.asarray(self.h) * sign
        self.total = int(self.n.sum())
        filled = self.n > 0
        rates = self.own[filled] / self.n[filled] if filled.any() else np.zeros(1)
        # the least and the largest rate of a cell bound all slopes of the hull
        self.low, self.high = Fraction(float(rates.min())).limit_denominator(1 << 20) - Fraction(1, 1 << 19), Fraction(float(rates.max())).limit_denominator(1 << 20) + Fraction(1, 1 << 19)
        if self.side == "upper" and self.own.dtype.kind != "f" and (self.own <= self.n).all():
            self.low, self.high = Fraction(0), Fraction(1)

    def at(self, slope: Fraction) -> Corner:
        if slope not in self.known:
            self.calls += 1
            region = solve(self.n, self.own, slope, self.cls)
            self.known[slope] = Corner(stamp(self.n, self.own, region), region, slope)
        return self.known[slope]

    def ends(self) -> tuple[Corner, Corner]:
        """The corner of largest support and the one of steepest slope."""
        return self.at(self.low), self.at(self.high)

    def peak(self) -> Corner:
        """The corner of largest confidence: ask at the confidence of the last answer until no
        region gains. Steeper corners exist, but beyond this one confidence falls again."""
        slope = Fraction(int(self.own.sum()), max(1, self.total))
        while True:
            c = self.at(slope)
            if c.stamp[0] == 0 or gain(c.stamp, slope) <= 0:
                return c
            slope = Fraction(c.stamp[1], c.stamp[0])

    def between(self, a: Corner, b: Corner) -> Corner | None:
        """A corner strictly above the chord of two corners, if there is one."""
        (n1, h1), (n2, h2) = a.stamp, b.stamp
        if n1 == n2:
            return None
        slope = Fraction(h1 - h2) / (n1 - n2) if isinstance(h1, int) else Fraction((h1 - h2) / (n1 - n2))
        c = self.at(slope)
        chord, top = gain(a.stamp, slope), gain(c.stamp, slope)
        slack = 0 if isinstance(h1, int) else 1e-9 * max(1.0, abs(chord))
        if c.stamp in (a.stamp, b.stamp) or top <= chord + slack:
            return None
        return c

    def hits(self, c: Corner):
        return c.stamp[1] if self.side == "upper" else -c.stamp[1]


def corners(s: Searcher) -> list[Corner]:
    """All hull corners by falling support: each chord is split at the corner above it."""
    a, b = s.ends()

    def inner(a: Corner, b: Corner) -> list[Corner]:
        c = s.between(a, b)
        return [] if c is None else [*inner(a, c), c, *inner(c, b)]

    out = [a] if a.stamp == b.stamp or a.stamp[0] == b.stamp[0] else [a, *inner(a, b), b]
    # stamps on a chord are no corners
    kept: list[Corner] = []
    for c in out:
        while len(kept) >= 2:
            (n1, h1), (n2, h2), (n3, h3) = kept[-2].stamp, kept[-1].stamp, c.stamp
            if (h1 - h2) * (n2 - n3) < (h2 - h3) * (n1 - n2):
                break
            kept.pop()
        kept.append(c)
    # an empty region can end the hull of a grid with empty cells; it is no rule
    return [c for c in kept if c.stamp[0] > 0] or kept[:1]


@dataclass
class Bracket:
    """Two neighbouring corners on either side of a threshold; ``meets`` satisfies it."""

    meets: Corner | None
    fails: Corner | None
    calls: int
    steps: int = 0

    def best_support(self, theta: Fraction) -> float | None:
        """Upper bound on the support of any region with confidence theta: where the chord meets
        the line hits = theta * support."""
        if self.meets is None or self.fails is None:
            return None if self.meets is None else float(self.meets.stamp[0])
        (n1, h1), (n2, h2) = self.meets.stamp, self.fails.stamp
        slope = Fraction(h2 - h1, n2 - n1)
        return float((h1 - slope * n1) / (theta - slope)) if theta != slope else float(n2)


def search(s: Searcher, meets, search: str = "chord") -> Bracket:
    """Narrow the pair of corners (larger support, steeper slope) whose members ``meets`` tells
    apart. ``chord`` asks at the slope of the pair's chord, ``bisect`` halves the interval of
    slopes, until nothing lies above the chord."""
    wide, steep = s.ends()[0], s.peak()
    good = [meets(wide.stamp), meets(steep.stamp)]
    if good[0] == good[1]:
        return Bracket(wide, None, s.calls) if good[0] else Bracket(None, steep, s.calls)
    low, high, steps = wide.slope, steep.slope, 0
    while True:
        steps += 1
        c = None
        if search == "bisect" and high - low > Fraction(1, max(1, s.total) ** 2):
            c = s.at((low + high) / 2)
            if c.stamp in (wide.stamp, steep.stamp):
                low, high = (c.slope, high) if c.stamp == wide.stamp else (low, c.slope)
                if s.between(wide, steep) is None:
                    break
                continue
        else:
            c = s.between(wide, steep)
        if c is None:
            break
        if meets(c.stamp) == good[0]:
            wide, low = c, c.slope
        else:
            steep, high = c, c.slope
    return Bracket(wide if good[0] else steep, steep if good[0] else wide, s.calls, steps)


def confident(theta: Fraction):
    return lambda st: gain(st, theta) >= 0


def widest(s: Searcher, theta, how: str = "chord") -> Bracket:
    """Hull region of largest support with confidence at least theta."""
    b = search(s, confident(fraction(theta)), how)
    return Bracket(None, b.fails, b.calls, b.steps) if b.meets is not None and b.meets.stamp[0] == 0 else b


def purest(s: Searcher, least: int, how: str = "chord") -> Bracket:
    """Hull region of largest confidence with support at least ``least``. Among corners that are
    large enough the steepest has the best confidence."""
    steep = s.peak()
    if steep.stamp[0] >= least:
        return Bracket(steep, None, s.calls)
    return search(s, lambda st: st[0] >= least, how)


def sweep(s: Searcher, thetas) -> list[tuple[Fraction, Corner]]:
    """The region of largest gain for each threshold, from one list of corners: it only changes
    at the slopes of the hull's edges."""
    held = corners(s)
    out = []
    for t in map(fraction, thetas):
        out.append((t, max(held, key=lambda c: (gain(c.stamp, t), c.stamp[0]))))
    return out


def refine(n: np.ndarray, h: np.ndarray, theta, factor=Fraction(1, 2), rounds: int = 3, cls: str = "xmono") -> Bracket:
    """Closer to the exact widest region where the hull answer is poor: hits inside the answer are
    damped and the search run again, up to ``rounds`` times; the widest answer that is confident
    on the true grid stays."""
    t, f = fraction(theta), fraction(factor)
    s = Searcher(n, h, cls)
    best = widest(s, t)
    damped, calls = np.array(h, dtype=np.int64) * f.denominator, s.calls
    scale_n = np.asarray(n, dtype=np.int64) * f.denominator
    last = best
    for _ in range(rounds):
        if last.meets is None:
            break
        for c, a, b in last.meets.region:
            damped[c, a : b + 1] = damped[c, a : b + 1] * f.numerator // f.denominator
        again = Searcher(scale_n, damped, cls)
        last = widest(again, t)
        calls += again.calls
        for c in again.known.values():
            true = stamp(np.asarray(n), np.asarray(h), c.region)
            if true[0] and confident(t)(true) and (best.meets is None or true[0] > best.meets.stamp[0]):
                best = Bracket(Corner(true, c.region, c.slope), best.fails, calls)
    best.calls = calls
    return best


def density(held: list[Corner]) -> float:
    """Largest gap between neighbouring stamps on the hull, as a share of its extent."""
    if len(held) < 2:
        return 0.0
    span_n = held[0].stamp[0] - held[-1].stamp[0] or 1
    span_h = abs(held[0].stamp[1] - held[-1].stamp[1]) or 1
    return max(max((a.stamp[0] - b.stamp[0]) / span_n, abs(a.stamp[1] - b.stamp[1]) / span_h) for a, b in zip(held, held[1:]))
