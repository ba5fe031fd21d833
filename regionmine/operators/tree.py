"""Decision and regression trees whose nodes are region splits.

Level by level: one scan counts the grids of all open nodes and attribute pairs, all grids are
solved in parallel, and the best split of each node comes to the driver (at most 2**depth rows).
Rows are bucket ids; the node of a row is looked up in the splits so far where it is counted,
without a join or a shuffle of rows. With a ``store`` the bucket ids are written once and levels
read them instead of the table.
"""

from __future__ import annotations

import json
from dataclasses import asdict, dataclass, field

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.conditions import in_region, is_true
from ..kernels import hull, splits
from .baselines import pairs as all_pairs
from .bucketing import bucket_of, make_cuts
from .grid import bucket_ids, count_cells, dense, set_names


@dataclass
class Node:
    node: int
    parent: int
    side: str
    depth: int
    n: int
    h: float
    square: float | None = None
    attr_x: str | None = None
    attr_y: str | None = None
    intervals: list = field(default_factory=list)
    leaf: bool = True

    @property
    def rate(self) -> float:
        return self.h / self.n if self.n else 0.0

    @property
    def variance(self) -> float:
        return max(self.square / self.n - self.rate**2, 0.0) if self.square is not None and self.n else self.rate * (1 - self.rate)


@dataclass
class Tree:
    nodes: list[Node]
    cuts: dict
    numeric: bool = False

    def expression(self, of) -> Column:
        """Leaf of a row, as nested conditions; ``of`` gives the bucket column of an attribute."""
        by = {n.node: n for n in self.nodes}

        def walk(node: Node) -> Column:
            if node.leaf:
                return F.lit(node.node)
            if node.attr_y is None:
                inside = F.coalesce(of(node.attr_x).between(node.intervals[0][0], node.intervals[-1][0]), F.lit(False))
            else:
                inside = in_region(of(node.attr_x), of(node.attr_y), node.intervals)
            return F.when(inside, walk(by[2 * node.node])).otherwise(walk(by[2 * node.node + 1]))

        return walk(by[1])

    def predict(self, df: DataFrame) -> DataFrame:
        """The rows with ``leaf`` and ``prediction`` (rate or mean of the leaf). Buckets of the used
        attributes are columns of their own first, so that conditions stay small."""
        used = {a for n in self.nodes if not n.leaf for a in (n.attr_x, n.attr_y) if a}
        taken = {c.lower() for c in df.columns}
        names = {a: next(f"_{'_' * i}bucket_{a}" for i in range(9) if f"_{'_' * i}bucket_{a}".lower() not in taken) for a in used}
        values = F.create_map(*[x for n in self.nodes if n.leaf for x in (F.lit(n.node), F.lit(float(n.rate)))])
        rows = df.withColumns({names[a]: bucket_of(a, self.cuts[a]) for a in used}) if used else df
        rows = rows.withColumn("leaf", self.expression(lambda a: F.col(names[a])))
        return rows.withColumn("prediction", F.element_at(values, F.col("leaf"))).drop(*names.values())

    def evaluate(self, df: DataFrame, target) -> DataFrame:
        """rows, error: share of wrong sides of 1/2, or mean squared error for a numeric target."""
        y = F.col(target) if isinstance(target, str) else target
        scored = self.predict(df)
        wrong = F.pow(y.cast("double") - F.col("prediction"), F.lit(2.0)) if self.numeric else ((F.col("prediction") >= 0.5) != is_true(y)).cast("double")
        return scored.agg(F.count("*").alias("rows"), F.avg(wrong).alias("error"))

    def table(self, spark: SparkSession) -> DataFrame:
        rows = [(n.node, n.parent, n.side, n.depth, n.attr_x, n.attr_y, [tuple(map(int, i)) for i in n.intervals], int(n.n), float(n.h), float(n.rate), float(n.variance), n.leaf) for n in self.nodes]
        return spark.createDataFrame(rows, "node int, parent int, side string, depth int, attr_x string, attr_y string, intervals array<struct<bx:int,lo:int,hi:int>>, n bigint, h double, mean double, var double, leaf boolean")

    def save(self, spark: SparkSession, path: str) -> None:
        text = json.dumps({"nodes": [asdict(n) for n in self.nodes], "cuts": self.cuts, "numeric": self.numeric}, default=lambda x: x.item())
        spark.createDataFrame([(text,)], "value string").coalesce(1).write.mode("overwrite").text(path)


def load(spark: SparkSession, path: str) -> Tree:
    x = json.loads(spark.read.text(path, wholetext=True).first()[0])
    return Tree([Node(**n | {"intervals": [tuple(i) for i in n["intervals"]]}) for n in x["nodes"]], x["cuts"], x["numeric"])


class _Open:
    """Places of the open nodes of the rows, from dicts of bucket arrays (-1: none)."""

    def __init__(self, nodes: list[Node], wanted: list[int], sizes: dict) -> None:
        self.count = len(wanted)
        self.place = {node: k for k, node in enumerate(wanted)}
        self.splits = []
        for n in sorted((n for n in nodes if not n.leaf), key=lambda n: n.node):
            # one more row and column, all outside, for buckets of -1
            table = np.zeros((sizes[n.attr_x] + 1, (sizes[n.attr_y] if n.attr_y else 1) + 1), bool)
            for c, lo, hi in n.intervals:
                table[c, lo : hi + 1] = True
            self.splits.append((n.node, n.attr_x, n.attr_y, table))

    def __call__(self, ids: dict) -> np.ndarray:
        node = np.ones(len(next(iter(ids.values()))), np.int64)
        for number, x, y, table in self.splits:
            at = np.nonzero(node == number)[0]
            inside = table[ids[x][at], ids[y][at] if y else 0]
            node[at] = 2 * number + ~inside
        out = np.full(len(node), -1, np.int64)
        for number, k in self.place.items():
            out[node == number] = k
        return out


def fit(df: DataFrame, attrs: list[str], target, split: str = "region", cls: str = "orthoconvex", impurity: str = "entropy", side: str = "both", strategy: str = "bound",
        purity: float = 0.9, max_depth: int = 4, min_rows: int = 50, buckets: int = 10, cuts: dict | None = None, cut_method: str = "sketch", numeric: bool = False, min_gain: float = 1e-9, store: str | None = None) -> Tree:
    """``split``: region (pairs of attributes, class ``cls``), range (one attribute, a run of
    buckets) or cut (one attribute, one threshold). Nodes stop when a class reaches ``purity``, at
    the depth, or below the rows. Cut points are global, so bucketed rows serve every level.
    ``store`` is a path that driver and executors share, for the bucketed rows."""
    cuts = cuts or make_cuts(df, attrs, buckets, cut_method)
    sizes = {a: len(cuts[a]) + 1 for a in attrs}
    y = F.col(target) if isinstance(target, str) else target
    value = y.cast("double") if numeric else is_true(y).cast("byte")
    rows = bucket_ids(df, attrs, cuts, _y=value).where(F.col("_y").isNotNull())
    if store:
        rows.write.mode("overwrite").parquet(store)
        rows = df.sparkSession.read.parquet(store)
    rows = rows.withColumn("_yy", F.col("_y").cast("double") * F.col("_y").cast("double"))
    total = rows.agg(F.count("*"), F.sum(F.col("_y").cast("double")), F.sum("_yy")).first()
    root = Node(1, 0, "root", 0, total[0], total[1] or 0, float(total[2] or 0) if numeric else None)
    nodes, now = [root], [root]
    sets = [(a,) for a in attrs] if split != "region" else all_pairs(attrs)
    while open_nodes := [n for n in now if _open(n, purity, max_depth, min_rows, numeric)]:
        wanted = [n.node for n in open_nodes]
        cells = count_cells(rows, sets, sizes, ["_y", "_yy"] if numeric else ["_y"], _Open(nodes, wanted, sizes))
        squares = F.col("_yy") if numeric else F.col("_y")
        cells = cells.select(F.element_at(F.array(*map(F.lit, wanted)), F.col("node") + 1).alias("node"), set_names(sets).alias("pair"), "bx", "by", "n", (F.col("_y") if numeric else F.col("_y").cast("bigint")).alias("h"), squares.alias("sq"))
        found = _solve(cells, split, cls, impurity, side, strategy, numeric)
        best = {r["node"]: r["b"] for r in found.groupBy("node").agg(F.min_by(F.struct("*"), F.struct("impurity", "pair")).alias("b")).collect()}
        now = []
        for node in open_nodes:
            b = best.get(node.node)
            before = node.variance if numeric else splits.node_impurity(node.n, node.h, impurity)
            if b is None or not 0 < b["n"] < node.n or before - b["impurity"] <= min_gain:
                continue
            pair = b["pair"].split(",")
            node.leaf, node.attr_x, node.attr_y = False, pair[0], pair[1] if len(pair) > 1 else None
            node.intervals = [tuple(i) for i in b["intervals"]]
            squares = (b["sq"], node.square - b["sq"]) if numeric else (None, None)
            now += [Node(2 * node.node, node.node, "inside", node.depth + 1, b["n"], b["h"], squares[0]), Node(2 * node.node + 1, node.node, "outside", node.depth + 1, node.n - b["n"], node.h - b["h"], squares[1])]
        nodes += now
    return Tree(nodes, cuts, numeric)


def _open(n: Node, purity: float, max_depth: int, min_rows: int, numeric: bool) -> bool:
    pure = n.variance <= 1e-12 if numeric else max(n.rate, 1 - n.rate) >= purity
    return n.depth < max_depth and n.n >= min_rows and not pure


def _solve(cells: DataFrame, split: str, cls: str, impurity: str, side: str, strategy: str, numeric: bool) -> DataFrame:
    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        n, h, sq = dense(pdf["bx"], pdf["by"], pdf["n"], pdf["h"], pdf["sq"])
        square = float(sq.sum()) if numeric else None
        if split == "cut":
            v, last, st = splits.best_cut(n[:, 0], h[:, 0], impurity, square)
            region = [(c, 0, 0) for c in range(last + 1)]
        else:
            v, region, st, _ = splits.best(n, h, impurity, "range" if split == "range" else cls, side, strategy, square)
        inside = float(sum(sq[c, a : b + 1].sum() for c, a, b in region))
        return pd.DataFrame([(pdf["node"].iloc[0], pdf["pair"].iloc[0], v, [tuple(map(int, r)) for r in region], int(st[0]), float(st[1]), inside)], columns=["node", "pair", "impurity", "intervals", "n", "h", "sq"])

    return cells.groupBy("node", "pair").applyInPandas(run, "node int, pair string, impurity double, intervals array<struct<bx:int,lo:int,hi:int>>, n bigint, h double, sq double")


def compare(df: DataFrame, attrs: list[str], target, key: str, folds: int = 5, kinds: tuple = ("region", "cut"), numeric: bool = False, held: int | None = None, **options) -> dict[str, float]:
    """Mean held-out error of each kind of tree over hash folds, and mean number of leaves. With
    ``held`` only so many of the folds are held out in turn."""
    out = {}
    fold = F.pmod(F.xxhash64(key), F.lit(folds))
    for kind in kinds:
        errors, leaves = [], []
        for k in range(held or folds):
            tree = fit(df.where(fold != k), attrs, target, split=kind, numeric=numeric, **options)
            errors.append(tree.evaluate(df.where(fold == k), target).first()["error"])
            leaves.append(sum(n.leaf for n in tree.nodes))
        out[kind], out[f"{kind}_leaves"] = float(np.mean(errors)), float(np.mean(leaves))
    return out


__all__ = ["Node", "Tree", "fit", "load", "compare", "hull"]
