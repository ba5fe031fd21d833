"""Weights, stamps and thresholds shared by the solvers."""

from __future__ import annotations

from fractions import Fraction

import numpy as np

LIMIT = 1 << 62


def fraction(theta) -> Fraction:
    """A threshold as an exact fraction: text like "1/3" or "0.4", a Fraction, an int, or a float
    by its shortest decimal."""
    return theta if isinstance(theta, Fraction) else Fraction(str(theta))


def weights(n: np.ndarray, h: np.ndarray, theta: Fraction) -> np.ndarray:
    """Cell gains q*h - p*n, scaled so that of equal gains the larger support wins; floats of the
    same order where integers would not fit."""
    p, q = theta.numerator, theta.denominator
    total, size = int(n.sum()), int(np.abs(h).sum())
    bound = q * size + abs(p) * total
    if h.dtype.kind == "f":
        return h - float(theta) * n
    if bound * (total + 1) + total < LIMIT:
        return (q * h - p * n) * (total + 1) + n
    if bound < LIMIT:
        return q * h - p * n
    return h.astype(np.float64) - float(theta) * n


def stamp(n: np.ndarray, h: np.ndarray, region) -> tuple:
    """(support, hits) of a region."""
    if region is None:
        return 0, 0
    s = sum(n[c, a : b + 1].sum() for c, a, b in region)
    t = sum(h[c, a : b + 1].sum() for c, a, b in region)
    return int(s), (float(t) if h.dtype.kind == "f" else int(t))


def gain(s: tuple, theta: Fraction):
    """q*h - p*n of a stamp."""
    return theta.denominator * s[1] - theta.numerator * s[0]


def running(x: np.ndarray, pick=np.maximum) -> tuple[np.ndarray, np.ndarray]:
    """Running best from the left and the first place that attains it."""
    best = pick.accumulate(x)
    fresh = np.concatenate(([True], best[1:] != best[:-1]))
    return best, np.maximum.accumulate(np.where(fresh, np.arange(len(x)), 0))


def running_back(x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The same from the right, with the last place that attains it."""
    best, at = running(x[::-1])
    return best[::-1], len(x) - 1 - at[::-1]
