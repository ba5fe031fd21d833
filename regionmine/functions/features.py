"""Derived attributes and relations of the experiments."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..sources.tables import join_dimension, load


def customer_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row a customer: balance, days between first and last order (0 without orders), whether
    an urgent order is over 250,000, number and mean price of orders."""
    o = load(spark, sf_dir, "orders")
    by = o.groupBy("o_custkey").agg(
        F.datediff(F.max("o_orderdate"), F.min("o_orderdate")).alias("tenure"),
        F.count_if((F.col("o_orderpriority") == "1-URGENT") & (F.col("o_totalprice") > 250000)).alias("urgent"),
        F.count("*").alias("orders"), F.avg("o_totalprice").alias("mean_price"),
    )
    c = load(spark, sf_dir, "customer")
    joined = c.join(by, c["c_custkey"] == by["o_custkey"], "left")
    return joined.select("c_custkey", "c_acctbal", "c_nationkey", "c_mktsegment", F.coalesce("tenure", F.lit(0)).alias("tenure"), (F.coalesce("urgent", F.lit(0)) > 0).alias("urgent"), F.coalesce("orders", F.lit(0)).alias("orders"), F.coalesce("mean_price", F.lit(0.0)).alias("mean_price"))


def weekly(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row a week of order dates: ten measures and revenue in whole cents."""
    o, items = load(spark, sf_dir, "orders"), load(spark, sf_dir, "lineitem")
    rows = join_dimension(items, o, items["l_orderkey"] == o["o_orderkey"], strategy="merge")
    week = F.floor(F.datediff("o_orderdate", F.lit("1995-01-01")) / 7).cast("int")
    cents = F.round(F.col("l_extendedprice") * (1 - F.col("l_discount")) * 100).cast("long")
    return rows.groupBy(week.alias("week")).agg(
        F.min(F.month("o_orderdate")).alias("month"), F.min(F.year("o_orderdate")).alias("year"), F.count("*").alias("items"), F.countDistinct("o_orderkey").alias("orders"),
        F.countDistinct("o_custkey").alias("customers"), F.avg("l_quantity").alias("mean_qty"), F.avg("l_discount").alias("mean_discount"), F.avg("l_tax").alias("mean_tax"),
        F.max("l_extendedprice").alias("max_price"), F.sum(cents).alias("revenue_cents"),
    )


def lags(df: DataFrame, order: str, cols: list[str], partition: str | None = None) -> DataFrame:
    """Previous value and change of each column."""
    w = (W.partitionBy(partition) if partition else W.partitionBy()).orderBy(order)
    return df.withColumns({k: v for c in cols for k, v in ((f"prev_{c}", F.lag(c).over(w)), (f"change_{c}", F.col(c) - F.lag(c).over(w)))})


def trailing(df: DataFrame, key: str, ts: str, value: str, days: int = 7) -> DataFrame:
    """Sum of the value over the days up to each row."""
    seconds = F.unix_timestamp(F.col(ts).cast("timestamp"))
    w = W.partitionBy(key).orderBy(seconds).rangeBetween(-days * 86400, 0)
    return df.withColumn(f"trailing_{value}", F.sum(value).over(w))


def asof(df: DataFrame, key: str, ts: str, kind: str, wanted: str, tie: str) -> DataFrame:
    """For each row the time of the key's latest row of the wanted kind up to it."""
    w = W.partitionBy(key).orderBy(ts, tie).rowsBetween(W.unboundedPreceding, W.currentRow)
    return df.withColumn("asof_ts", F.last(F.when(F.col(kind) == wanted, F.col(ts)), ignorenulls=True).over(w))


def interval_pairs(a: DataFrame, b: DataFrame, key: str, ts: str, minutes: int) -> DataFrame:
    """Rows of b at most some minutes after a row of a with the same key. Time buckets join the
    two, so a key with very many rows is spread over its buckets."""
    width = minutes * 60
    left = a.select(F.col(key).alias("k"), F.col(ts).alias("ts_a")).withColumn("bucket", F.explode(F.array(*[F.floor(F.unix_timestamp(F.col("ts_a").cast("timestamp")) / width) + i for i in (0, 1)])))
    right = b.select(F.col(key).alias("k"), F.col(ts).alias("ts_b")).withColumn("bucket", F.floor(F.unix_timestamp(F.col("ts_b").cast("timestamp")) / width))
    near = (F.col("ts_b") >= F.col("ts_a")) & (F.col("ts_b") <= F.col("ts_a") + F.expr(f"interval {minutes} minutes"))
    return left.join(right, ["k", "bucket"]).where(near).select("k", "ts_a", "ts_b")


def text(df: DataFrame, column: str = "text") -> DataFrame:
    return df.withColumns({"n_words": F.regexp_count(column, F.lit(r"[^ \t\n\r]+")), "n_length": F.length(column)})


def pages(df: DataFrame) -> DataFrame:
    return df.select("page_id", F.length("html").alias("html_length"), F.regexp_count("html", F.lit("<a ")).alias("links"), F.col("url").contains("/en/").alias("english"))


def props(df: DataFrame) -> DataFrame:
    return df.withColumn("k", F.get_json_object("props", "$.k").cast("int"))


def unnest_dims(df: DataFrame, column: str = "embedding", dims: int = 64) -> DataFrame:
    """Vector components as columns e0, e1, ..."""
    return df.select("*", *[F.element_at(column, i + 1).cast("double").alias(f"e{i}") for i in range(dims)])


#: Rows of one class that may be ranked in one task.
RANKED = 1_000_000


def balanced(df: DataFrame, target: Column, key: str) -> DataFrame:
    """As many rows of one class as of the other: the larger is thinned by the hash of its key.
    Hashes are cut into ranges and the ranges counted, again inside the range in which the wanted
    count falls, until that range is small; only its rows are ranked, and ties go by key."""
    marked = df.withColumn("_c", target).where(F.col("_c").isNotNull()).withColumn("_h", F.xxhash64(key))
    sizes = {r["_c"]: r["count"] for r in marked.groupBy("_c").count().collect()}
    if len(sizes) < 2:
        return marked.drop("_c", "_h").limit(0)
    small = min(sizes.values())
    parts = []
    for c, n in sizes.items():
        rows = marked.where(F.col("_c") == F.lit(c))
        if n == small:
            parts.append(rows)
            continue
        low, high, wanted, held = -(1 << 63), 1 << 63, small, n
        while held > RANKED and high - low > 4096:
            width = (high - low) // 4096
            inside = rows.where(F.col("_h").between(F.lit(low), F.lit(high - 1)))
            cut = F.floor((F.col("_h") / 2 - F.lit(low) / 2) / F.lit(width / 2)).cast("int")
            counts = dict(inside.groupBy(cut.alias("k")).count().collect())  # at most 4,097 numbers
            edges = dict(inside.groupBy(cut.alias("k")).agg(F.min("_h")).collect())
            for k in sorted(counts):
                if wanted <= counts[k]:
                    later = [edges[j] for j in sorted(edges) if j > k]
                    low, high, held = edges[k], later[0] if later else high, counts[k]
                    break
                wanted -= counts[k]
        ranked = rows.where(F.col("_h").between(F.lit(low), F.lit(high - 1))).withColumn("_r", F.row_number().over(W.partitionBy("_c").orderBy("_h", key)))
        parts.append(rows.where(F.col("_h") < F.lit(low)).unionByName(ranked.where(F.col("_r") <= wanted).drop("_r")))
    out = parts[0]
    for part in parts[1:]:
        out = out.unionByName(part)
    return out.drop("_c", "_h")


def fraction(df: DataFrame, share: float, seed: int = 7) -> DataFrame:
    return df.sample(fraction=share, seed=seed)


def stratified(df: DataFrame, column: str, shares: dict, seed: int = 7) -> DataFrame:
    return df.sampleBy(column, shares, seed)


def derive(df: DataFrame, spec: dict) -> DataFrame:
    """New columns from SQL expressions."""
    return df.withColumns({k: F.expr(v) if isinstance(v, str) else v for k, v in spec.items()})
