"""Benchmark decontamination: SimHash of item-sized windows, multi-index Hamming blocks, and exact
weighted-shingle similarity. DataFrame functions only.

Texts are lower-cased and cut into words at anything but letters and digits; shingles are five
words. A window is as many shingles as an item has (a shorter document is one window). Windows of
every size at every place of every document would be thousands a document, so those that cannot
reach the similarity are left out first, without loss: of w and m shingles at least 4 (w + m) / 9
must be in common, so a window needs that many shingles that occur in benchmark items of its size.
No item is looked up there; that is left to the fingerprints.

Every remaining window gets a 64-bit SimHash (each shingle weighs as often as it occurs). It is cut
into BLOCKS blocks; two fingerprints at most RADIUS bits apart differ by at most REACH bits in one
block at least. Items are laid out under all blocks within REACH of their own, so an equality join
on (size, block, bits) finds all of them. Pairs within the radius are then verified by the weighted
Jaccard similarity of their shingles. A window of similarity just 0.8 lies within the radius with
a probability of about 0.95, more similar ones with more, copies always.

Results go by text (two 64-bit hashes), not by doc_id: repeated or null doc_ids are judged by
their own texts, and equal texts are judged once. Items of fewer than five words hold no shingle
and match nothing, like null and empty texts.
"""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import common

SHINGLE = 5
SIMILARITY = 0.8
BLOCKS, REACH = 5, 2
#: The largest distance at which one block is sure to differ by REACH or less.
RADIUS = BLOCKS * (REACH + 1) - 1
#: Most rows of fixed width (under 40 bytes each) that are broadcast, and most longs of arrays in
#: broadcast rows; benchmark shingles go in blocks of so many rows, other tables by a shuffle.
SHIPPED, SHIPPED_LONGS = 200_000, 2_000_000


def words(text: Column) -> Column:
    return F.array_remove(F.split(F.lower(F.coalesce(text, F.lit(""))), r"[^\p{L}\p{N}]+"), "")


def shingles(w: Column, size: int = SHINGLE) -> Column:
    """Hashes of all runs of ``size`` words, in order; empty if there are fewer."""

    def cut(w: Column) -> Column:
        each = lambda i: F.xxhash64(*[F.get(w, i + k) for k in range(size)])
        return F.when(F.size(w) >= size, F.transform(F.sequence(F.lit(0), F.size(w) - size), each)).otherwise(F.array().cast("array<bigint>"))

    return common.bound(w, cut)


def simhash(hashes: Column) -> Column:
    """A bit is set if it is set in over half of the hashes, repeats counted."""
    bit = lambda h, b: F.call_function("getbit", h, b).cast("int")

    def vote(hs: Column) -> Column:
        votes = lambda b: F.aggregate(hs, F.lit(0), lambda a, h: a + bit(h, b))
        set_bit = lambda acc, b: acc.bitwiseOR(F.call_function("shiftleft", F.lit(1).cast("bigint"), b))
        return F.aggregate(F.sequence(F.lit(0), F.lit(63)), F.lit(0).cast("bigint"), lambda acc, b: F.when(2 * votes(b) > F.size(hs), set_bit(acc, b)).otherwise(acc))

    return common.bound(hashes, vote)


def block_edges(blocks: int = BLOCKS) -> list[tuple[int, int]]:
    cuts = [64 * i // blocks for i in range(blocks + 1)]
    return list(zip(cuts, cuts[1:]))


def block_bits(fp: Column, blocks: int = BLOCKS) -> Column:
    """The bits of each block, as evenly wide as they go."""
    return F.array(*[F.shiftrightunsigned(fp, a).bitwiseAND(F.lit((1 << (b - a)) - 1)) for a, b in block_edges(blocks)])


def near_bits(fp: Column, blocks: int = BLOCKS, reach: int = REACH) -> Column:
    """(block, bits) of all blocks with at most ``reach`` bits turned: an array a fingerprint."""

    def around(k: int, a: int, b: int) -> Column:
        turned = [sum(1 << x for x in c) for r in range(reach + 1) for c in combinations(range(b - a), r)]
        flips = F.array(*[F.lit(t).cast("bigint") for t in turned])
        own = F.shiftrightunsigned(fp, a).bitwiseAND(F.lit((1 << (b - a)) - 1))
        return F.transform(flips, lambda t: F.struct(F.lit(k).alias("block"), own.bitwiseXOR(t).alias("bits")))

    return F.concat(*[around(k, a, b) for k, (a, b) in enumerate(block_edges(blocks))])


def weighted_jaccard(a: Column, b: Column) -> Column:
    """Of two lists of shingles with repeats. Without repeats the common ones are an intersection."""
    times = lambda s, x: F.size(F.filter(s, lambda y: y == x))
    counted = F.aggregate(F.array_distinct(b), F.lit(0), lambda n, x: n + F.least(times(a, x), times(b, x)))
    plain = (F.size(F.array_distinct(a)) == F.size(a)) & (F.size(F.array_distinct(b)) == F.size(b))
    both = F.when(plain, F.size(F.array_intersect(a, b))).otherwise(counted)
    return common.bound(both, lambda c: c / (F.size(a) + F.size(b) - c))


def _least(w: Column, m: Column) -> Column:
    """Shingles that lists of w and m must share to be 4/5 similar."""
    return F.ceil(4 * (w + m) / 9).cast("int")


def _starts(marks: Column, w: Column, m: Column, total: Column) -> Column:
    """Starts of the windows of w of ``total`` shingles that hold enough of the marked places. The
    starts whose first marked place is the i-th one run from the place after the one before."""
    need = _least(w, m)

    def of(i: Column) -> Column:
        before = F.when(i > 0, F.get(marks, i - 1) + 1).otherwise(0)
        lo = F.greatest(before, F.get(marks, i + need - 1) - w + 1, F.lit(0))
        hi = F.least(F.get(marks, i), total - w)
        return F.when(lo <= hi, F.sequence(lo, hi)).otherwise(F.array().cast("array<int>"))

    return F.when(F.size(marks) >= need, F.flatten(F.transform(F.sequence(F.lit(0), F.size(marks) - need), of))).otherwise(F.array().cast("array<int>"))


def _shipped(df: DataFrame, rows: int) -> DataFrame:
    return F.broadcast(df) if rows <= SHIPPED else df


def windows(docs: DataFrame, items: DataFrame) -> DataFrame:
    """k1, k2, m, start, window_sh, fp: the windows of distinct texts that may reach the similarity
    with an item of m shingles. ``items`` has the column item_sh."""
    places = items.select(F.size("item_sh").alias("m"), F.explode("item_sh").alias("h")).distinct()
    places = common.written(places, "benchmark-shingles")
    text = F.coalesce(F.col("text"), F.lit(""))
    base = docs.select(*common.text_key(text), F.col("text"))
    each = base.select("k1", "k2", shingles(words(F.col("text"))).alias("sh")).select("k1", "k2", F.size("sh").alias("total"), F.posexplode("sh").alias("p", "h"))
    parts = max(1, -(-places.count() // SHIPPED))
    laid = None
    for k in range(parts):
        block = places if parts == 1 else places.where(F.pmod("h", F.lit(parts)) == k)
        found = each.join(F.broadcast(block), "h").select("k1", "k2", "m", "total", "p")
        laid = found if laid is None else laid.unionByName(found)
    laid = laid.groupBy("k1", "k2", "m").agg(F.max("total").alias("total"), F.sort_array(F.collect_set("p")).alias("marks"))
    w = F.least("m", "total")
    laid = laid.where(F.size("marks") >= _least(w, F.col("m")))
    laid = laid.select("k1", "k2", "m", w.alias("w"), _starts(F.col("marks"), w, F.col("m"), F.col("total")).alias("starts")).where(F.size("starts") > 0)
    laid = common.written(laid.groupBy("k1", "k2").agg(F.collect_list(F.struct("m", "w", "starts")).alias("laid")), "laid")
    # only texts with a window are cut into shingles again
    wanted = _shipped(laid.select("k1", "k2"), laid.count())
    texts = base.join(wanted, ["k1", "k2"], "left_semi").select("k1", "k2", shingles(words(F.col("text"))).alias("sh")).dropDuplicates(["k1", "k2"])
    texts = common.written(texts, "texts").join(laid, ["k1", "k2"])
    cut = F.flatten(F.transform("laid", lambda x: F.transform(x["starts"], lambda s: F.struct(x["m"].alias("m"), s.alias("start"), F.slice("sh", s + 1, x["w"]).alias("window_sh")))))
    return texts.select("k1", "k2", F.explode(cut).alias("x")).select("k1", "k2", "x.*").withColumn("fp", simhash(F.col("window_sh")))


def matches(docs: DataFrame, benchmark: DataFrame, similarity: float = SIMILARITY) -> DataFrame:
    """k1, k2, item_id, start, distance, similarity: verified windows, by text. ``start`` counts
    words of the text."""
    start = common.marker()
    items = benchmark.select(F.col("item_id").cast("long").alias("item_id"), shingles(words(F.col("text"))).alias("item_sh"))
    items = common.written(items.where(F.size("item_sh") > 0).withColumn("item_fp", simhash(F.col("item_sh"))), "items")
    laid = common.written(windows(docs, items), "windows")
    prints = items.select("item_id", F.size("item_sh").alias("item_m"), "item_fp").distinct()
    near = prints.select("item_id", "item_m", "item_fp", F.explode(near_bits(F.col("item_fp"))).alias("x")).select("item_id", "item_m", "item_fp", F.col("x.block").alias("near_block"), F.col("x.bits").alias("near_bits"))
    # windows of one content are one fingerprint here, however many documents hold it
    own = laid.select("m", "fp").distinct().select("m", "fp", F.posexplode(block_bits(F.col("fp"))).alias("block", "bits"))
    met = (F.col("m") == F.col("item_m")) & (F.col("block") == F.col("near_block")) & (F.col("bits") == F.col("near_bits"))
    distance = F.bit_count(F.col("fp").bitwiseXOR(F.col("item_fp")))
    layout = common.written(near, "item-blocks")
    pairs = own.join(_shipped(layout, layout.count()), met & (distance <= RADIUS)).select(F.col("m").alias("pair_m"), F.col("fp").alias("pair_fp"), "item_id", distance.alias("distance")).distinct()
    pairs = common.written(pairs, "pairs")
    longs = items.agg(F.sum(F.size("item_sh") + 4)).first()[0] or 0
    lists = items.select(F.col("item_id").alias("list_id"), "item_sh")
    lists = F.broadcast(lists) if longs <= SHIPPED_LONGS else lists
    scored = laid.join(_shipped(pairs, pairs.count()), (F.col("m") == F.col("pair_m")) & (F.col("fp") == F.col("pair_fp")))
    scored = scored.join(lists, F.col("item_id") == F.col("list_id")).where(F.size("item_sh") == F.col("m"))
    scored = scored.select("k1", "k2", "item_id", "start", "distance", weighted_jaccard(F.col("window_sh"), F.col("item_sh")).alias("similarity"))
    scored = common.written(scored.where(F.col("similarity") >= similarity), "matches")
    common.discard(docs.sparkSession, start, scored)
    return scored


def judge(docs: DataFrame, benchmark: DataFrame, **options) -> DataFrame:
    """doc_id, contaminated, item_ids, best_similarity: one row per document row."""
    found = matches(docs, benchmark, **options).groupBy(F.col("k1").alias("bad_1"), F.col("k2").alias("bad_2")).agg(
        F.sort_array(F.collect_set("item_id")).alias("item_ids"), F.max("similarity").alias("best_similarity")
    )
    found = common.written(found, "verdicts")
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), *common.text_key(F.coalesce(F.col("text"), F.lit(""))))
    joined = rows.join(_shipped(found, _size(found)), (F.col("k1") == F.col("bad_1")) & (F.col("k2") == F.col("bad_2")), "left")
    return joined.select(
        "doc_id", F.col("item_ids").isNotNull().alias("contaminated"), F.coalesce("item_ids", F.array().cast("array<bigint>")).alias("item_ids"),
        F.coalesce("best_similarity", F.lit(0.0)).alias("best_similarity"),
    )


def _size(verdicts: DataFrame) -> int:
    """Rows, each item of a verdict counted as one."""
    return verdicts.agg(F.sum(1 + F.size("item_ids"))).first()[0] or 0


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, **options) -> DataFrame:
    """The documents without a verified window; all their columns."""
    bad = common.written(matches(docs, benchmark, **options).select(F.col("k1").alias("bad_1"), F.col("k2").alias("bad_2")).distinct(), "contaminated")
    k1, k2 = common.text_key(F.coalesce(docs["text"], F.lit("")))
    return docs.join(_shipped(bad, bad.count()), (k1 == bad["bad_1"]) & (k2 == bad["bad_2"]), "left_anti")
