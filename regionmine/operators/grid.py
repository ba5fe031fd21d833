"""Grids of counts: ``task, bx, by, n, h`` (sparse). All mining works on them; they are additive."""

from __future__ import annotations

from itertools import combinations

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.conditions import is_true
from .bucketing import bucket_of

SCHEMA = "task string, bx int, by int, n bigint, h bigint"
#: Pairs up to which rows are copied for grouping sets by default, and attributes that a grouping
#: id has bits for.
SETS, MOST_GROUPED = 6, 60
#: Cut points of all attributes up to which buckets are found by generated comparisons.
COMPARED = 256
#: Counters that a task holds at a time (8 bytes each).
CELLS = 1 << 24


def _hits(objectives: dict) -> list[Column]:
    return [F.count_if(is_true(c)).alias(f"h_{k}") for k, c in objectives.items()]


def _long(counts: DataFrame, prefix: Column, objectives: dict) -> DataFrame:
    """One row a cell and objective; the task name is prefix=>objective."""
    cells = F.explode(F.array(*[F.struct(F.concat(prefix, F.lit("=>" + k)).alias("task"), F.col(f"h_{k}").alias("h")) for k in objectives]))
    return counts.select(cells.alias("o"), "bx", "by", "n").select("o.task", "bx", "by", "n", "o.h")


def histogram(df: DataFrame, attr: str, objectives: dict, cuts: dict) -> DataFrame:
    """task, b, n, h: one attribute's buckets."""
    rows = df.withColumn("bx", bucket_of(attr, cuts[attr])).where("bx is not null")
    counts = rows.groupBy("bx").agg(F.count("*").alias("n"), *_hits(objectives)).withColumn("by", F.lit(0))
    return _long(counts, F.lit(attr), objectives).select("task", F.col("bx").alias("b"), "n", "h")


def build(df: DataFrame, a: str, b: str, objectives: dict, cuts: dict) -> DataFrame:
    """One pair of attributes. A scan of the used columns, partial sums a task, and a shuffle of
    cells, not rows."""
    rows = df.withColumns({"bx": bucket_of(a, cuts[a]), "by": bucket_of(b, cuts[b])}).where("bx is not null and by is not null")
    counts = rows.groupBy("bx", "by").agg(F.count("*").alias("n"), *_hits(objectives))
    return _long(counts, F.lit(f"{a},{b}"), objectives)


def build_all(df: DataFrame, attrs: list[str], objectives: dict, cuts: dict, pairs: list | None = None, method: str = "auto") -> DataFrame:
    """All pairs of attributes and all objectives. ``gsets`` is one aggregation by grouping sets,
    which copies each row once a pair and allows 60 attributes; ``dense`` counts in Arrow batches
    (see ``build_dense``) and has no such bounds. ``auto`` takes grouping sets for a few pairs."""
    pairs = pairs or list(combinations(attrs, 2))
    used = list(dict.fromkeys(x for p in pairs for x in p))
    if method == "dense" or (method == "auto" and (len(pairs) > SETS or len(used) > MOST_GROUPED)):
        return build_dense(df, attrs, objectives, cuts, pairs)
    rows = df.select(*[bucket_of(a, cuts[a]).alias(f"b_{a}") for a in used], *[is_true(c).alias(f"o_{k}") for k, c in objectives.items()])
    cols = [f"b_{x}" for x in used]
    sets = [[f"b_{a}", f"b_{b}"] for a, b in pairs]
    counts = rows.groupingSets([[F.col(c) for c in s] for s in sets], *cols).agg(
        F.grouping_id().alias("gid"), F.count("*").alias("n"), *[F.count_if(F.col(f"o_{k}")).alias(f"h_{k}") for k in objectives]
    )
    ids = {_grouping_id(cols, s): pair for s, pair in zip(sets, pairs)}
    found = F.element_at(F.create_map(*[x for g, (a, b) in ids.items() for x in (F.lit(g).cast("bigint"), F.array(F.lit(a), F.lit(b)))]), F.col("gid").cast("bigint"))
    by_name = F.create_map(*[x for c in cols for x in (F.lit(c[2:]), F.col(c))])
    named = counts.withColumn("pair", found).withColumns({"bx": F.element_at(by_name, F.col("pair")[0]), "by": F.element_at(by_name, F.col("pair")[1])}).where("bx is not null and by is not null")
    return _long(named, F.array_join("pair", ","), objectives)


def _grouping_id(columns: list[str], kept: list[str]) -> int:
    return int("".join("0" if c in kept else "1" for c in columns), 2)


def bucket_ids(df: DataFrame, attrs: list[str], cuts: dict, **values) -> DataFrame:
    """The rows as small columns: bucket ids (-1 for none) and the values given. With very many cut
    points comparisons would outgrow generated code; then they are searched in Arrow batches."""
    if sum(len(cuts[a]) for a in attrs) <= COMPARED:
        return df.select(*[F.coalesce(bucket_of(a, cuts[a]), F.lit(-1)).cast("short").alias(a) for a in attrs], *[v.alias(k) for k, v in values.items()])
    import pyarrow as pa
    from pyspark.sql.types import ShortType, StructField, StructType

    raw = df.select(*[F.col(a).cast("double").alias(a) for a in attrs], *[v.alias(k) for k, v in values.items()])
    schema = StructType([StructField(f.name, ShortType()) if f.name in attrs else f for f in raw.schema])
    edges = {a: np.asarray(cuts[a], np.float64) for a in attrs}

    def run(batches):
        for batch in batches:
            columns = []
            for name, column in zip(batch.schema.names, batch.columns):
                if name in edges:
                    x = column.to_numpy(zero_copy_only=False)
                    column = pa.array(np.where(np.isnan(x), -1, np.searchsorted(edges[name], x, side="right")).astype(np.int16))
                columns.append(column)
            yield pa.RecordBatch.from_arrays(columns, names=batch.schema.names)

    return raw.mapInArrow(run, schema)


def count_cells(rows: DataFrame, sets: list[tuple], sizes: dict, sums: list[str], nodes=None) -> DataFrame:
    """node, k (place in ``sets``), bx, by, n and a sum for each column of ``sums``, by bincount over
    Arrow batches: a task holds the cells of a block of sets, at most CELLS, counts all its rows and
    emits the cells that are not empty, to be summed. Rows are never copied or shuffled; a block is
    a scan, and blocks are few. ``sets`` are pairs of attributes or single ones of ``bucket_ids``.
    ``nodes`` maps a dict of bucket arrays to node numbers below ``nodes.count``; rows of negative
    nodes are left out."""
    import pyarrow as pa

    live = nodes.count if nodes else 1
    space = [live * sizes[s[0]] * (sizes[s[1]] if len(s) > 1 else 1) for s in sets]
    blocks, held = [[]], 0
    for k, size in enumerate(space):
        if blocks[-1] and held + size * (1 + len(sums)) > CELLS:
            blocks.append([])
            held = 0
        blocks[-1].append(k)
        held += size * (1 + len(sums))
    schema = "node int, k int, bx int, by int, n bigint" + "".join(f", {c} double" for c in sums)
    names = ["node", "k", "bx", "by", "n", *sums]

    def counter(block):
        def run(batches):
            n = {k: np.zeros(space[k], np.int64) for k in block}
            totals = {k: np.zeros((len(sums), space[k])) for k in block}
            for batch in batches:
                ids = {a: batch.column(a).to_numpy(zero_copy_only=False).astype(np.int64) for a in sizes}
                weights = [batch.column(c).to_numpy(zero_copy_only=False).astype(np.float64) for c in sums]
                node = nodes(ids) if nodes else np.zeros(batch.num_rows, np.int64)
                inside = node >= 0
                if not inside.all():
                    ids, weights, node = {a: x[inside] for a, x in ids.items()}, [w[inside] for w in weights], node[inside]
                for k in block:
                    s = sets[k]
                    ok = ids[s[0]] >= 0
                    cell = node * sizes[s[0]] + ids[s[0]]
                    if len(s) > 1:
                        ok &= ids[s[1]] >= 0
                        cell = cell * sizes[s[1]] + ids[s[1]]
                    every = ok.all()
                    cell = cell if every else cell[ok]
                    n[k] += np.bincount(cell, minlength=space[k])
                    for i, w in enumerate(weights):
                        totals[k][i] += np.bincount(cell, weights=w if every else w[ok], minlength=space[k])
            for k in block:
                at = np.nonzero(n[k])[0]
                if not len(at):
                    continue
                high = sizes[sets[k][1]] if len(sets[k]) > 1 else 1
                rest = at // high
                columns = [rest // sizes[sets[k][0]], np.full(len(at), k), rest % sizes[sets[k][0]], at % high]
                yield pa.RecordBatch.from_arrays([*[pa.array(c.astype(np.int32)) for c in columns], pa.array(n[k][at]), *[pa.array(t[at]) for t in totals[k]]], names=names)

        return run

    out = None
    for block in blocks:
        part = rows.mapInArrow(counter(block), schema)
        out = part if out is None else out.unionByName(part)
    return out.groupBy("node", "k", "bx", "by").agg(F.sum("n").alias("n"), *[F.sum(c).alias(c) for c in sums])


def set_names(sets: list[tuple]):
    """Column of the attributes of ``count_cells``' sets, joined by commas."""
    return F.element_at(F.array(*[F.lit(",".join(s)) for s in sets]), F.col("k") + 1)


def build_dense(df: DataFrame, attrs: list[str], objectives, cuts: dict, pairs: list | None = None) -> DataFrame:
    """Any number of pairs and objectives by ``count_cells``. A single objective instead of a dict
    gives tasks named by the pair alone."""
    pairs = pairs or list(combinations(attrs, 2))
    named = objectives if isinstance(objectives, dict) else {"": objectives}
    hits = {f"h_{k}": is_true(c).cast("byte") for k, c in named.items()}
    sizes = {a: len(cuts[a]) + 1 for a in dict.fromkeys(x for p in pairs for x in p)}
    counts = count_cells(bucket_ids(df, list(sizes), cuts, **hits), pairs, sizes, list(hits))
    counts = counts.select(set_names(pairs).alias("pair"), "bx", "by", "n", *[F.col(h).cast("bigint").alias(h) for h in hits])
    if isinstance(objectives, dict):
        return _long(counts, F.col("pair"), objectives)
    return counts.select(F.col("pair").alias("task"), "bx", "by", "n", F.col("h_").alias("h"))


def build_numeric(df: DataFrame, a: str, b: str, target, cuts: dict) -> DataFrame:
    """task, bx, by, n, sy, syy: counts and sums of a numeric target and its squares."""
    y = F.col(target) if isinstance(target, str) else target
    rows = df.select(bucket_of(a, cuts[a]).alias("bx"), bucket_of(b, cuts[b]).alias("by"), y.cast("double").alias("y")).where("bx is not null and by is not null and y is not null")
    return rows.groupBy("bx", "by").agg(F.count("*").alias("n"), F.sum("y").alias("sy"), F.sum(F.col("y") * F.col("y")).alias("syy")).select(F.lit(f"{a},{b}").alias("task"), "bx", "by", "n", "sy", "syy")


def merge(*grids: DataFrame) -> DataFrame:
    out = grids[0]
    for g in grids[1:]:
        out = out.unionByName(g)
    return out.groupBy("task", "bx", "by").agg(F.sum("n").alias("n"), F.sum("h").alias("h"))


def from_arrays(spark: SparkSession, n: np.ndarray, h: np.ndarray, task: str = "grid") -> DataFrame:
    rows = [(task, c, r, int(n[c, r]), int(h[c, r])) for c in range(n.shape[0]) for r in range(n.shape[1])]
    return spark.createDataFrame(rows, SCHEMA)


def dense(bx, by, *values, shape=None) -> list[np.ndarray]:
    """Cells as [column, row] arrays, empty cells 0."""
    bx, by = np.asarray(bx), np.asarray(by)
    shape = shape or (int(bx.max()) + 1, int(by.max()) + 1)
    out = []
    for v in values:
        v = np.asarray(v)
        x = np.zeros(shape, v.dtype if v.dtype.kind == "f" else np.int64)
        x[bx, by] = v
        out.append(x)
    return out


def write(grid: DataFrame, path: str) -> None:
    grid.write.mode("overwrite").partitionBy("task").parquet(path)


def read(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path).select("task", "bx", "by", "n", "h")


def pivot(grid: DataFrame, value: str, columns: list[int]) -> DataFrame:
    """A grid as a matrix for display, one column a bucket of the first attribute."""
    return grid.groupBy("by").pivot("bx", columns).agg(F.first(value))


def pair_list(spark: SparkSession, attrs: list[str]) -> DataFrame:
    """Unordered pairs of attributes (a list that the driver holds)."""
    one = spark.createDataFrame([(i, a) for i, a in enumerate(attrs)], "i int, a string")
    return one.alias("x").join(F.broadcast(one.alias("y")), F.col("x.i") < F.col("y.i")).select(F.col("x.a").alias("a"), F.col("y.a").alias("b"))
