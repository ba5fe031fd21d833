"""Generated grids: the spiral of the experiments, planted shapes and the hardness instance."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..kernels.exact import hardness_grid


def spiral_order(size: int) -> np.ndarray:
    """1 .. size*size along a spiral from a corner to the centre, ring by ring."""
    out = np.zeros((size, size), np.int64)
    step, a, b = 1, 0, size - 1
    while a <= b:
        ring = [(a, r) for r in range(a, b + 1)] + [(c, b) for c in range(a + 1, b + 1)]
        if a < b:
            ring += [(b, r) for r in range(b - 1, a - 1, -1)] + [(c, a) for c in range(b - 1, a, -1)]
        for c, r in ring:
            out[c, r] = step
            step += 1
        a, b = a + 1, b - 1
    return out


def spiral(size: int, seed: int = 1) -> tuple[np.ndarray, np.ndarray]:
    """n uniform in [size**2, 2 * size**2], h along the spiral."""
    n = np.random.default_rng(seed).integers(size * size, 2 * size * size + 1, (size, size))
    return n, spiral_order(size)


def shape(name: str, size: int = 12, inside: int = 90, outside: int = 10, n: int = 100) -> tuple[np.ndarray, np.ndarray]:
    """A grid with a planted region of high confidence."""
    c, r = np.meshgrid(np.arange(size), np.arange(size), indexing="ij")
    k = size // 3
    masks = {
        "rectangle": (c >= k) & (c < 2 * k) & (r >= k) & (r < 2 * k + 1),
        "triangle": r <= c,
        "plus": ((c >= k) & (c < 2 * k)) | ((r >= k) & (r < 2 * k)),
        "comb": (r < k) | ((c % 2 == 0) & (r < 2 * k)),
        "blobs": ((c < k) & (r < k)) | ((c >= size - k) & (r >= size - k)),
    }
    full = np.full((size, size), n, np.int64)
    return full, np.where(masks[name], inside, outside).astype(np.int64)


def hardness(spark: SparkSession, sizes: list[int]) -> DataFrame:
    from ..operators.grid import from_arrays

    return from_arrays(spark, *hardness_grid(sizes), task="hardness")


def along_spiral(cells: DataFrame, size: int) -> DataFrame:
    """The cells with ``step``: their place on the spiral of ``spiral_order``."""
    order = F.array(*[F.lit(int(x)) for x in spiral_order(size).ravel()])
    return cells.withColumn("step", F.get(order, F.col("bx") * size + F.col("by")))


class SpiralSource(DataSource):
    """spark.read.format("spiral").option("n", N): task, bx, by, n, h; up to eight partitions of columns."""

    @classmethod
    def name(cls) -> str:
        return "spiral"

    def schema(self) -> str:
        return "task string, bx int, by int, n bigint, h bigint"

    def reader(self, schema):
        return _SpiralReader(int(self.options.get("n", 20)), int(self.options.get("seed", 1)))


class _SpiralReader(DataSourceReader):
    def __init__(self, size: int, seed: int) -> None:
        self.size, self.seed = size, seed

    def partitions(self):
        parts = min(8, self.size)
        return [InputPartition((self.size * k // parts, self.size * (k + 1) // parts)) for k in range(parts)]

    def read(self, partition):
        n, h = spiral(self.size, self.seed)
        for c in range(*partition.value):
            for r in range(self.size):
                yield f"spiral{self.size}", c, r, int(n[c, r]), int(h[c, r])


def register(spark: SparkSession) -> None:
    spark.dataSource.register(SpiralSource)
