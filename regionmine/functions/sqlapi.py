"""The solvers in SQL: scalar and aggregate functions, table functions, and views."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import Row

from ..kernels import ranges
from ..kernels.core import fraction, gain, stamp
from ..operators import mine
from ..operators.grid import dense


def bucket_of(value: pd.Series, cuts: pd.Series) -> pd.Series:
    """Number of cuts at or below the value; null for null and NaN."""
    import numpy as np

    return pd.Series([None if pd.isna(v) else int(np.searchsorted(np.asarray(c), v, side="right")) for v, c in zip(value, cuts)], dtype="Int32")


def in_region(bx: pd.Series, by: pd.Series, intervals: pd.Series) -> pd.Series:
    return pd.Series([any(i["bx"] == x and i["lo"] <= y <= i["hi"] for i in cells) for x, y, cells in zip(bx, by, intervals)])


def max_gain_range(b: pd.Series, n: pd.Series, h: pd.Series, p: pd.Series, q: pd.Series) -> int:
    """Largest q*h - p*n of a run of buckets (an aggregate; buckets in any order)."""
    order = b.argsort()
    n, h = n.iloc[order].to_numpy(), h.iloc[order].to_numpy()
    t = fraction(f"{p.iloc[0]}/{q.iloc[0]}")
    s, e = ranges.max_gain(n, h, t)
    return int(gain((int(n[s : e + 1].sum()), int(h[s : e + 1].sum())), t)) * int(q.iloc[0]) // t.denominator


class _ByTask:
    """Rows of one partition (task) are gathered; the grid is solved at the end."""

    def __init__(self) -> None:
        self.rows: list = []
        self.args: tuple = ()

    def eval(self, row: Row, *args):
        self.rows.append((row["task"], row["bx"], row["by"], row["n"], row["h"]))
        self.args = args

    def grid(self):
        t = pd.DataFrame(self.rows, columns=["task", "bx", "by", "n", "h"])
        return t["task"].iloc[0], *dense(t["bx"], t["by"], t["n"], t["h"])


class MaxGainRegion(_ByTask):
    def eval(self, row: Row, p: int, q: int, cls: str):
        super().eval(row, p, q, cls)

    def terminate(self):
        if self.rows:
            task, n, h = self.grid()
            p, q, cls = self.args
            region, _ = mine.find(n, h, "max_gain", cls, fraction(f"{p}/{q}"))
            st = stamp(n, h, region)
            yield task, [(int(a), int(b), int(c)) for a, b, c in region], *st, int(q * st[1] - p * st[0])


class HullRegions(_ByTask):
    def eval(self, row: Row, cls: str):
        super().eval(row, cls)

    def terminate(self):
        if self.rows:
            task, n, h = self.grid()
            for k, c in enumerate(mine.hull.corners(mine.hull.Searcher(n, h, self.args[0]))):
                yield task, k, *c.stamp


class TopRegions(_ByTask):
    def eval(self, row: Row, k: int, p: int, q: int, cls: str):
        super().eval(row, k, p, q, cls)

    def terminate(self):
        if self.rows:
            task, n, h = self.grid()
            k, p, q, cls = self.args
            for _, rank, intervals, *st in mine.secondary(task, n, h, k, "max_gain", cls, fraction(f"{p}/{q}"), None, "forbid"):
                yield task, rank, intervals, int(st[0]), int(st[1])


class BestSplit(_ByTask):
    def eval(self, row: Row, kind: str, cls: str):
        super().eval(row, kind, cls)

    def terminate(self):
        if self.rows:
            task, n, h = self.grid()
            v, _, st, _ = mine.splits.best(n, h, *self.args)
            yield task, float(v), int(st[0]), int(st[1])


def register(spark: SparkSession) -> None:
    """bucket_of, in_region, max_gain_range; and over TABLE(grid) PARTITION BY (task): max_gain_region(p, q, cls), hull_regions(cls),
    top_regions(k, p, q, cls), best_split(kind, cls)."""
    spark.udf.register("bucket_of", F.pandas_udf(bucket_of, "int"))
    spark.udf.register("in_region", F.pandas_udf(in_region, "boolean"))
    spark.udf.register("max_gain_range", F.pandas_udf(max_gain_range, "bigint"))
    spark.udtf.register("max_gain_region", F.udtf(MaxGainRegion, returnType="task string, intervals array<struct<bx:int,lo:int,hi:int>>, n bigint, h bigint, gain bigint"))
    spark.udtf.register("hull_regions", F.udtf(HullRegions, returnType="task string, rank int, n bigint, h bigint"))
    spark.udtf.register("top_regions", F.udtf(TopRegions, returnType="task string, rank int, intervals array<struct<bx:int,lo:int,hi:int>>, n bigint, h bigint"))
    spark.udtf.register("best_split", F.udtf(BestSplit, returnType="task string, impurity double, n bigint, h bigint"))


def views(cells: DataFrame, rules: DataFrame | None = None, stamps: DataFrame | None = None, nodes: DataFrame | None = None) -> None:
    for name, df in (("cells", cells), ("rules", rules), ("stamps", stamps), ("tree_nodes", nodes)):
        if df is not None:
            df.createOrReplaceTempView(name)
