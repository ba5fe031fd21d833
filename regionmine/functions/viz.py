"""Grids as pictures: brightness shows how many tuples, redness how many meet the condition."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def raw_rgb(grid: DataFrame) -> DataFrame:
    """(hits, misses, 0) as red and green, scaled by the largest cell to 0..255."""
    most = F.max("n").over(W.partitionBy("task"))
    part = lambda x: F.floor(x * 255 / most).cast("int")
    return grid.select("task", "bx", "by", part(F.col("h")).alias("r"), part(F.col("n") - F.col("h")).alias("g"), F.lit(0).alias("b"))


def scaled_rgb(grid: DataFrame, gamma: float = 0.7, mode: str = "rank") -> DataFrame:
    """Low base rates stay visible: hue from the confidence over twice the base rate, brightness
    from the rank or the logarithm of n."""
    w = W.partitionBy("task")
    base = F.sum("h").over(w) / F.sum("n").over(w)
    red = F.pow(F.least(F.try_divide(F.col("h") / F.col("n"), 2 * base), F.lit(1.0)), F.lit(gamma))
    light = F.percent_rank().over(w.orderBy("n")) if mode == "rank" else F.log1p("n") / F.max(F.log1p("n")).over(w)
    light = F.lit(0.25) + 0.75 * light
    part = lambda x: F.floor(F.coalesce(x, F.lit(0.0)) * light * 255).cast("int")
    return grid.select("task", "bx", "by", part(red).alias("r"), part(1 - red).alias("g"), F.lit(0).alias("b"))


def outline(region) -> list[tuple[tuple[int, int], tuple[int, int]]]:
    """Unit edges between a cell inside and one outside."""
    cells = {(c, r) for c, a, b in region for r in range(a, b + 1)}
    sides = {(1, 0): ((1, 0), (1, 1)), (-1, 0): ((0, 0), (0, 1)), (0, 1): ((0, 1), (1, 1)), (0, -1): ((0, 0), (1, 0))}
    return sorted(((c + p[0], r + p[1]), (c + q[0], r + q[1])) for c, r in cells for d, (p, q) in sides.items() if (c + d[0], r + d[1]) not in cells)


def to_ppm(colours: DataFrame) -> str:
    """One grid as a plain pixmap, low rows at the bottom (a grid that the driver can draw)."""
    cells = {(x["bx"], x["by"]): (x["r"], x["g"], x["b"]) for x in colours.collect()}
    width, height = max(c for c, _ in cells) + 1, max(r for _, r in cells) + 1
    lines = [" ".join(map(str, sum((cells.get((c, r), (0, 0, 0)) for c in range(width)), ()))) for r in range(height - 1, -1, -1)]
    return "\n".join(["P3", f"{width} {height}", "255", *lines, ""])


def to_svg(colours: DataFrame, region=None, caption: str = "", size: int = 16) -> str:
    cells = {(x["bx"], x["by"]): (x["r"], x["g"], x["b"]) for x in colours.collect()}
    width, height = max(c for c, _ in cells) + 1, max(r for _, r in cells) + 1
    out = [f'<svg xmlns="http://www.w3.org/2000/svg" width="{width * size}" height="{height * size + 20}">']
    out += [f'<rect x="{c * size}" y="{(height - 1 - r) * size}" width="{size}" height="{size}" fill="rgb{rgb}"/>' for (c, r), rgb in sorted(cells.items())]
    for (a, b), (c, d) in outline(region or []):
        out.append(f'<line x1="{a * size}" y1="{(height - b) * size}" x2="{c * size}" y2="{(height - d) * size}" stroke="white" stroke-width="2"/>')
    return "\n".join([*out, f'<text x="2" y="{height * size + 15}" font-size="12">{caption}</text>', "</svg>"])


def caption(support: int, total: int, hits: int) -> str:
    return f"support {support / total:.1%}, confidence {hits / support:.1%}" if support and total else "no region"
