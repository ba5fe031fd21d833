"""Solvers against enumeration of all regions of small grids."""

from fractions import Fraction as Fr

import numpy as np
import pytest

from regionmine.kernels import exact, hull, orthoconvex, ranges, rects, splits, xmono
from regionmine.kernels.core import gain, stamp, weights
from regionmine.sources.synth import shape, spiral, spiral_order


def regions(columns, rows, ortho=False):
    spans = [(a, b) for a in range(rows) for b in range(a, rows)]
    out = []

    def grow(region):
        out.append(list(region))
        if region[-1][0] + 1 < columns:
            for a, b in spans:
                if a <= region[-1][2] and b >= region[-1][1]:
                    grow([*region, (region[-1][0] + 1, a, b)])

    for c in range(columns):
        for a, b in spans:
            grow([(c, a, b)])

    def rows_too(region):
        for r in range(rows):
            at = [c for c, a, b in region if a <= r <= b]
            if at and at[-1] - at[0] + 1 != len(at):
                return False
        return True

    return [r for r in out if rows_too(r)] if ortho else out


def random_grid(rng, shape_):
    n = rng.integers(0, 7, shape_)
    return n, (rng.random(shape_) * (n + 1)).astype(np.int64)


SHAPES = [(1, 1), (1, 5), (5, 1), (3, 4), (4, 4)]


@pytest.mark.parametrize("size", SHAPES)
def test_max_gain_equals_enumeration(size):
    rng = np.random.default_rng(sum(size))
    x, o = regions(*size), regions(*size, True)
    for _ in range(15):
        n, h = random_grid(rng, size)
        w = weights(n, h, Fr(int(rng.integers(0, 11)), 10))
        value = lambda r: sum(w[c, a : b + 1].sum() for c, a, b in r)
        for kernel in ("scan", "monotone", "dense"):
            assert value(xmono.best(w, kernel)) == max(map(value, x))
        best = orthoconvex.best(w)
        assert value(best) == max(map(value, o)) and best in o
        box = [w[a : b + 1, c : d + 1].sum() for a in range(size[0]) for b in range(a, size[0]) for c in range(size[1]) for d in range(c, size[1])]
        assert value(rects.best_sum(w)) == max(box)
        assert value_t(w, xmono.best(w, axis="y")) == value_t(w, xmono.best(w.T))


def value_t(w, region):
    return sum(w.T[c, a : b + 1].sum() for c, a, b in region)


def test_class_order_and_bound():
    rng = np.random.default_rng(5)
    for _ in range(20):
        n, h = random_grid(rng, (8, 8))
        g = 2 * h - n
        value = lambda r: sum(g[c, a : b + 1].sum() for c, a, b in r)
        v = [value(hull.solve(n, h, Fr(1, 2), c)) for c in ("rect", "orthoconvex", "xmono")]
        assert v[0] <= v[1] <= v[2] <= max(g.max(), np.maximum(g, 0).sum())


def test_ranges_equal_all_pairs():
    rng = np.random.default_rng(1)
    for _ in range(300):
        size = int(rng.integers(1, 12))
        n, h = random_grid(rng, size)
        t, z = Fr(int(rng.integers(0, 11)), 10), int(rng.integers(1, 15))
        runs = [(int(n[s : e + 1].sum()), int(h[s : e + 1].sum())) for s in range(size) for e in range(s, size)]
        at = lambda r: (int(n[r[0] : r[1] + 1].sum()), int(h[r[0] : r[1] + 1].sum()))
        for k in ("linear", "quadratic", "cubic", "divide"):
            assert gain(at(ranges.max_gain(n, h, t, k)), t) == max(gain(x, t) for x in runs)
        wide = [u for u, v in runs if u and v * t.denominator >= t.numerator * u]
        found = ranges.widest(n, h, t)
        assert (max(wide) if wide else None) == (at(found)[0] if found else None)
        pure = [Fr(v, u) for u, v in runs if u >= z]
        found = ranges.purest(n, h, z)
        assert (max(pure) if pure else None) == (Fr(at(found)[1], at(found)[0]) if found else None)


def test_hull_and_exact():
    rng = np.random.default_rng(2)
    x = regions(3, 3)
    for _ in range(25):
        n, h = random_grid(rng, (3, 3))
        n[0, 0] += 1
        stamps = {stamp(n, h, r) for r in x}
        assert exact.pareto(n, h) == {(k, max(v for m, v in stamps if m == k)) for k, _ in stamps}
        assert {(k, int(v)) for k, v in enumerate(exact.frontier(n, h)) if v >= 0} == exact.pareto(n, h)
        corners = [c.stamp for c in hull.corners(hull.Searcher(n, h))]
        for a, b, c in zip(corners, corners[1:], corners[2:]):
            assert (a[1] - b[1]) * (b[0] - c[0]) < (b[1] - c[1]) * (a[0] - b[0])
        for t in (Fr(1, 10), Fr(1, 2), Fr(9, 10)):
            good = [c for c in corners if gain(c, t) >= 0]
            best = exact.solve(n, h, "widest", t)
            for how in ("chord", "bisect"):
                b = hull.widest(hull.Searcher(n, h), t, how)
                assert (b.meets.stamp if b.meets else None) == (max(good) if good else None)
                if b.meets:
                    assert b.meets.stamp[0] <= best[0] <= b.best_support(t) + 1e-9
            again = hull.refine(n, h, t)
            if good:
                assert max(good)[0] <= again.meets.stamp[0] <= best[0]
        total = (int(n.sum()), int(h.sum()))
        for kind in ("entropy", "gini"):
            a, b = (splits.best(n, h, kind, "xmono", "both", s) for s in ("enumerate", "bound"))
            least = min(splits.split_impurity(total, s, kind) for s in stamps)
            assert abs(a[0] - least) < 1e-9 and abs(b[0] - least) < 1e-9


def test_worked_examples():
    assert [gain(s, Fr(3, 8)) / 8 for s in ((150, 95), (200, 100), (350, 170))] == [38.75, 25, 38.75]
    n = np.full((13, 1), 50)
    h = np.array([0, 39, 38, 0, 0, 24, 30, 24, 0, 20, 20, 20, 20]).reshape(-1, 1)
    assert [c.stamp for c in hull.corners(hull.Searcher(n, h, "range"))] == [(650, 235), (600, 235), (100, 77), (50, 39)]
    a, b = ranges.widest(n[:, 0], h[:, 0], "1/2")
    assert n[a : b + 1].sum() == 150
    assert round(splits.split_impurity((2072, 1036), (969, 797), "gini"), 4) == 0.3173
    assert round(splits.split_impurity((2072, 1036), (969, 797), "entropy"), 4) == 0.7169
    assert [splits.entropy(p) for p in (0, 0.5, 1)] == [0, 1, 0]
    square = 157 * (1118 + 391**2) + 227 * (1489 + 278**2)
    within = splits.split_impurity((384, 157 * 391 + 227 * 278), (157, 157 * 391), "variance", square)
    assert round(within) == 1337


def test_hardness_instance_answers_subset_sum():
    n, h = exact.hardness_grid([3, 5, 9, 14])
    best = exact.frontier(n, h)
    # row 0 of all four columns and a subset of row 1 that sums to 17 = 3 + 14
    assert best[4 + 17] == 4 and best[4 + 16] < 4


def test_spiral_and_shapes():
    o = spiral_order(5)
    assert sorted(o.ravel()) == list(range(1, 26)) and o[2, 2] == 25
    n, h = spiral(50)
    assert abs(h.sum() / n.sum() - 1 / 3) < 0.01
    for name in ("rectangle", "triangle", "plus"):
        n, h = shape(name)
        found = hull.solve(n, h, Fr(1, 2), {"rectangle": "rect", "triangle": "xmono", "plus": "orthoconvex"}[name])
        assert stamp(n, h, found) == (int(n[h == 90].sum()), int(h[h == 90].sum()))
