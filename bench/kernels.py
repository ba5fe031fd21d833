"""Time of the solvers against the number of cells on the spiral grid, and the slope in logs.

    python bench/kernels.py > kernels.json
"""

from __future__ import annotations

import json
import os
import sys
import time

import numpy as np

sys.path.insert(0, os.path.dirname(os.path.dirname(os.path.abspath(__file__))))

from regionmine.kernels import hull  # noqa: E402
from regionmine.operators import mine  # noqa: E402
from regionmine.sources.synth import spiral  # noqa: E402


def seconds(run) -> float:
    best = []
    for _ in range(2):
        began = time.perf_counter()
        run()
        best.append(time.perf_counter() - began)
    return min(best)


def slope(sizes: list[int], times: list[float]) -> float:
    return round(float(np.polyfit(np.log([s * s for s in sizes]), np.log(times), 1)[0]), 2)


def main() -> None:
    cases = {
        **{f"xmono max gain, theta {t}": ([100, 200, 400, 700, 1000], dict(objective="max_gain", theta=t)) for t in ("1/10", "1/2", "9/10")},
        **{f"hull purest, support {s}": ([20, 40, 60, 80, 100], dict(objective="purest", share=s)) for s in ("1/10", "1/2", "9/10")},
        **{f"hull widest, confidence {t}": ([20, 40, 60, 80, 100], dict(objective="widest", theta=t)) for t in ("1/2", "7/10", "9/10")},
        **{f"rect purest, support {s}": ([20, 40, 60, 80], dict(objective="purest", share=s, cls="rect")) for s in ("1/10", "1/2", "9/10")},
        **{f"rect widest, confidence {t}": ([20, 40, 60, 80], dict(objective="widest", theta=t, cls="rect")) for t in ("1/2", "7/10", "9/10")},
        "orthoconvex max gain": ([20, 40, 80, 120], dict(objective="max_gain", theta="1/2", cls="orthoconvex")),
    }
    out = {}
    for name, (sizes, options) in cases.items():
        times = [seconds(lambda g=spiral(s): mine.find(*g, **options)) for s in sizes]
        out[name] = {"sizes": sizes, "seconds": [round(t, 4) for t in times], "slope": slope(sizes, times)}
    corners = {s: len(hull.corners(hull.Searcher(*spiral(s)))) for s in (10, 20, 30, 40)}
    out["hull corners"] = {"sizes": list(corners), "count": list(corners.values()), "slope": slope(list(corners), list(corners.values()))}
    print(json.dumps(out, indent=1))


if __name__ == "__main__":
    main()
