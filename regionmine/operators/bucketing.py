"""Ordered disjoint buckets of near-equal counts."""

from __future__ import annotations

from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

METHODS = ("exact", "sketch", "sample", "width", "given")


def _numeric(c: str) -> Column:
    """The attribute as double; NaN counts as null, null rows are in no bucket."""
    x = F.col(c).cast("double")
    return F.when(~F.isnan(x), x)


def value_starts(df: DataFrame, attrs: list[str]) -> tuple[DataFrame, dict[int, int], DataFrame]:
    """(k, v, n, before: distinct values of the k-th attribute, their counts, and the rows with
    smaller values; rows of each attribute; the kept table, to be freed).

    One value histogram of all attributes in one scan, ranges of which are summed each in its task;
    only the totals of ranges (partitions x attributes numbers) are added up in one place. No task
    sorts all values."""
    stacked = F.explode(F.array(*[F.struct(F.lit(k).alias("k"), _numeric(a).alias("v")) for k, a in enumerate(attrs)]))
    hist = df.select(stacked.alias("x")).select("x.k", "x.v").where("v is not null").groupBy("k", "v").agg(F.count("*").alias("n"))
    parts = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    # kept, so that both uses see the same ranges
    ranged = hist.repartitionByRange(parts, "k", "v").withColumn("part", F.spark_partition_id()).persist(StorageLevel.MEMORY_AND_DISK)
    totals = {(r["k"], r["part"]): r["n"] for r in ranged.groupBy("k", "part").agg(F.sum("n").alias("n")).collect()}
    rows: dict[int, int] = {}
    bases = []
    for k, part in sorted(totals):
        bases.append((k, part, rows.get(k, 0)))
        rows[k] = rows.get(k, 0) + totals[k, part]
    base = F.lit(0).cast("bigint")
    if bases:
        base = F.element_at(F.create_map(*[x for k, part, n in bases for x in (F.lit(f"{k} {part}"), F.lit(n).cast("bigint"))]), F.concat_ws(" ", "k", "part"))
    own = F.coalesce(F.sum("n").over(W.partitionBy("part", "k").orderBy("v").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    return ranged.select("k", "v", "n", (own + base).alias("before")), rows, ranged


def make_cuts(df: DataFrame, attrs: list[str], n: int, method: str = "exact", error: float = 0.001, fraction: float = 0.01, given: dict | None = None, seed: int = 7) -> dict[str, list[float]]:
    """For each attribute the lower bounds of buckets 1, 2, ...; at most n - 1 numbers each.

    exact: a value's bucket is floor(rows before it * n / rows), so equal values share a bucket.
    sketch: mergeable quantile summaries in one scan for all attributes. sample: exact on a
    sample. width: equal widths. given: as handed in.
    """
    if method == "given":
        return {a: sorted(given[a]) for a in attrs}
    if method == "width":
        ends = df.agg(*[f(_numeric(a)).alias(f"{k}_{a}") for a in attrs for k, f in (("lo", F.min), ("hi", F.max))]).first()
        return {a: [] if ends[f"lo_{a}"] is None else [ends[f"lo_{a}"] + (ends[f"hi_{a}"] - ends[f"lo_{a}"]) * i / n for i in range(1, n)] for a in attrs}
    if method == "sketch":
        probed = df.select(*[_numeric(a).alias(a) for a in attrs]).approxQuantile(attrs, [i / n for i in range(1, n)], error)
        return {a: sorted(set(q)) for a, q in zip(attrs, probed)}
    if method == "sample":
        return make_cuts(df.sample(fraction=fraction, seed=seed), attrs, n, "exact")
    if method != "exact":
        raise ValueError(f"method is one of {METHODS}, not {method}")
    starts, rows, held = value_starts(df, attrs)
    total = F.element_at(F.array(*[F.lit(max(rows.get(k, 0), 1)) for k in range(len(attrs))]), F.col("k") + 1)
    bucket = F.floor(F.col("before") * n / total).cast("int")
    firsts = starts.select("k", bucket.alias("b"), "v").groupBy("k", "b").agg(F.min("v").alias("v")).orderBy("k", "b").collect()  # at most n rows an attribute
    held.unpersist()
    return {a: [r["v"] for r in firsts if r["k"] == k and r["b"] > 0] for k, a in enumerate(attrs)}


def bucket_of(c: str, cuts: list[float]) -> Column:
    """Bucket of a value: the number of cuts at or below it, by a balanced tree of comparisons
    (log2 of the cuts are evaluated). Null and NaN stay null."""
    x = F.col(c).cast("double")

    def tree(lo: int, hi: int) -> Column:
        if lo == hi:
            return F.lit(lo)
        mid = (lo + hi) // 2
        return F.when(x >= F.lit(float(cuts[mid])), tree(mid + 1, hi)).otherwise(tree(lo, mid))

    return F.when(x.isNotNull() & ~F.isnan(x), tree(0, len(cuts)))


def assign(df: DataFrame, cuts: dict[str, list[float]]) -> DataFrame:
    """The rows with a column ``b_<attr>`` for each attribute."""
    return df.withColumns({f"b_{a}": bucket_of(a, c) for a, c in cuts.items()})


def assign_join(df: DataFrame, attr: str, cuts: list[float]) -> DataFrame:
    """The same by a range join with the bucket table, for very many cuts."""
    inf = float("inf")
    edges = df.sparkSession.createDataFrame([(i, float(a), float(b)) for i, (a, b) in enumerate(zip([-inf, *cuts], [*cuts, inf]))], f"b_{attr} int, lo double, hi double")
    x = _numeric(attr)
    return df.join(F.broadcast(edges), (x >= F.col("lo")) & ((x < F.col("hi")) | (F.col("hi") == inf)), "left").drop("lo", "hi")


def rank_bucket(attr: str, n: int, partition: list[str] | None = None) -> Column:
    """Tie-safe bucket as a window expression. Without a partition one task sorts everything: for
    small tables and groups only."""
    over = W.partitionBy(*partition) if partition else W.partitionBy()
    return F.floor((F.rank().over(over.orderBy(attr)) - 1) * n / F.count("*").over(over)).cast("int")


def as_map(cuts: dict[str, list[float]]) -> Column:
    return F.map_from_arrays(F.array(*map(F.lit, cuts)), F.array(*[F.array(*map(F.lit, map(float, c))) for c in cuts.values()]))
