"""Input tables: the star schema, its denormalised relation, and other file formats."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Dimensions of at most this many rows are broadcast; larger ones are joined by a shuffle.
BROADCAST_ROWS = 1_000_000


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read(spark: SparkSession, path: str, fmt: str, schema=None, **options) -> DataFrame:
    """CSV, JSON, ORC or Parquet; a schema saves a pass of inference over the data."""
    reader = spark.read.format(fmt).options(**options)
    return (reader.schema(schema) if schema else reader).load(path)


def small(df: DataFrame, rows: int = BROADCAST_ROWS) -> bool:
    """Whether a side has at most ``rows`` rows, by Parquet counts."""
    return df.count() <= rows


def join_dimension(facts: DataFrame, dim: DataFrame, on, how: str = "inner", strategy: str = "auto") -> DataFrame:
    """``broadcast`` only for a side whose size is checked, else ``merge`` or ``hash`` joins."""
    if strategy == "auto":
        return facts.join(F.broadcast(dim) if small(dim) else dim, on, how)
    if strategy == "broadcast":
        if not small(dim):
            raise ValueError("dimension too large to broadcast")
        return facts.join(F.broadcast(dim), on, how)
    return facts.join(dim.hint({"merge": "merge", "hash": "shuffle_hash"}[strategy]), on, how)


def wide(spark: SparkSession, sf_dir: str, strategy: str = "auto") -> DataFrame:
    """One row a line item with its order, customer, part and supplier; nation and region names of
    the customer. Scans read only the columns a query uses."""
    t = lambda name: load(spark, sf_dir, name)
    items = t("lineitem")
    orders = join_dimension(items, t("orders"), items["l_orderkey"] == F.col("o_orderkey"), strategy="merge" if strategy == "auto" else strategy)
    with_customer = join_dimension(orders, t("customer"), F.col("o_custkey") == F.col("c_custkey"), strategy=strategy)
    with_part = join_dimension(with_customer, t("part"), F.col("l_partkey") == F.col("p_partkey"), strategy=strategy)
    with_supplier = join_dimension(with_part, t("supplier"), F.col("l_suppkey") == F.col("s_suppkey"), strategy=strategy)
    places = t("nation").join(F.broadcast(t("region")), F.col("n_regionkey") == F.col("r_regionkey"))
    return with_supplier.join(F.broadcast(places), F.col("c_nationkey") == F.col("n_nationkey"))
