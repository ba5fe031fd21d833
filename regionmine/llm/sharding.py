"""Shards by a Feistel permutation with cycle walking over global row numbers.

Rows in doc_id order have the numbers 0..N-1. A keyed permutation of these numbers is the shuffle;
of a permuted number p the shard is p mod S and the slot p div S, so shard sizes differ by at most
one, slots have no gaps, and anyone who knows N, S, the key and a row's number can compute its
place, or from a place its row, without looking at other rows.

The network works on pairs (left, right) with left < A, right < B and A * B just over N: each
round adds a keyed hash of one half to the other, modulo that half's size. Numbers of N and more
walk on along their cycle until they come below N. Fewer than A numbers are too large, so walks
are short; the steps needed are computed exactly from those numbers before use.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common

ROUNDS = 6
LAW = "rows"


def halves(n: int) -> tuple[int, int]:
    a = max(1, math.isqrt(max(n - 1, 0)) + 1)
    return a, max(1, -(-n // a))


def _once(number: Column, n: int, key: int, back: bool = False) -> Column:
    """One pass through the network. Halves are kept in a small array and rounds folded over, so
    the expression stays linear in the number of rounds."""
    a, b = halves(n)
    order = range(ROUNDS - 1, -1, -1) if back else range(ROUNDS)

    def turn(state: Column, k: Column) -> Column:
        even = k % 2 == 0
        left, right = F.element_at(state, 1), F.element_at(state, 2)
        hashed = F.xxhash64(F.when(even, right).otherwise(left), k, F.lit(key))
        to_left, to_right = F.pmod(hashed, F.lit(a)), F.pmod(hashed, F.lit(b))
        sign = F.lit(-1 if back else 1)
        moved_left, moved_right = F.pmod(left + sign * to_left, F.lit(a)), F.pmod(right + sign * to_right, F.lit(b))
        return F.array(F.when(even, moved_left).otherwise(left), F.when(even, right).otherwise(moved_right))

    low = number % F.lit(a)
    start = F.array(low, F.call_function("div", number - low, F.lit(a)))
    state = F.aggregate(F.array(*map(F.lit, order)), start.cast("array<bigint>"), turn)
    return F.transform(F.array(state), lambda s: F.element_at(s, 1) + F.element_at(s, 2) * F.lit(a))[0]


def walk_length(spark: SparkSession, n: int, key: int, back: bool = False) -> int:
    """Most steps that a number below n takes to come below n again: one more than the longest
    run of too large numbers. There are fewer than sqrt(n) + 1 of them; they are walked as rows."""
    a, b = halves(n)
    if a * b == n:
        return 1
    steps = 4
    while True:
        # only those that some number below n leads to: others may lie on cycles of their own
        over = spark.range(n, a * b).where(_once(F.col("id"), n, key, not back) < n)
        over = over.select(_walk(F.col("id"), n, key, steps, back).alias("p"))
        if over.where(F.col("p") >= n).limit(1).count() == 0:
            return steps + 1
        steps *= 2


def _walk(number: Column, n: int, key: int, steps: int, back: bool) -> Column:
    """Up to ``steps`` passes, stopping below n; the first pass is always taken."""
    first = _once(number, n, key, back)
    if steps == 1:
        return first
    return F.aggregate(F.sequence(F.lit(2), F.lit(steps)), first, lambda p, _: F.when(p < n, p).otherwise(_once(p, n, key, back)))


def permuted(spark: SparkSession, number: Column, n: int, key: int = 0, back: bool = False) -> Column:
    """The permutation of 0..n-1 under ``key``, or with ``back`` its inverse, as an expression."""
    return _walk(number, n, key, walk_length(spark, n, key, back), back) if n > 1 else number


def global_row_numbers(rows: DataFrame, order: list[str], name: str = "row-numbers") -> DataFrame:
    """The rows with ``row_number`` long, gapless from 0 in the given order (ties by all columns).

    Ranges of the order are sorted each in its task and written; only the row count of each range
    passes through the driver, so no task sees more than its range.
    """
    spark = rows.sparkSession
    files = int(spark.conf.get("spark.sql.shuffle.partitions"))
    by = [*order, *(c for c in rows.columns if c not in order)]
    local = rows.repartitionByRange(files, *by).sortWithinPartitions(*by).withColumn("_at", F.monotonically_increasing_id())
    table = common.written(local, name)
    counts = dict(table.groupBy(F.shiftright("_at", 33)).count().collect())
    starts, total = [], 0
    for k in range(max(counts, default=0) + 1):
        starts.append(total)
        total += counts.get(k, 0)
    start = F.element_at(F.lit(starts).cast("array<bigint>"), (F.shiftright("_at", 33) + 1).cast("int"))
    return table.withColumn("row_number", start + F.col("_at").bitwiseAND(F.lit((1 << 33) - 1))).drop("_at")


def assign(docs: DataFrame, shards: int = 8, key: int = 20_240_601) -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot, grown_shard, row_number. Null text has size 1
    and the checksum of no bytes. Rows that repeat a doc_id are rows like others; an empty table
    gives an empty result."""
    spark = docs.sparkSession
    text = F.coalesce(F.col("text"), F.lit(""))
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), (F.octet_length(text) + 1).cast("long").alias("size"), F.crc32(text.cast("binary")).alias("text_crc32"))
    numbered = global_row_numbers(rows, ["doc_id"])
    n = numbered.count()
    place = numbered.withColumn("place", permuted(spark, F.col("row_number"), n, key))
    return place.select(
        "doc_id", "size", "text_crc32", F.lit(LAW).alias("law"), (F.col("place") % shards).cast("int").alias("shard"),
        F.expr(f"place div {shards}").alias("slot"), F.lit(None).cast("int").alias("grown_shard"), "row_number",
    )


def row_number_at(spark: SparkSession, shard: Column, slot: Column, n: int, shards: int = 8, key: int = 20_240_601) -> Column:
    """The global row number that lies in a slot of a shard: the inverse of ``assign``."""
    return permuted(spark, slot * shards + shard, n, key, back=True)
