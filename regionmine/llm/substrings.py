"""Exact substring de-duplication by truncated suffix arrays and longest previous factors.

A window is a string of L bytes. A window is repeated if it starts anywhere else, in the same or
another document; bytes that repeated windows cover are removed (``mode="all"``), or only those of
windows with an earlier start, in order of doc_id and place (``mode="later"``, keeps the first).

No machine can sort the suffixes of a corpus, so windows are first brought together by content. In
every window the least k-gram by hash is its anchor; equal windows have equal anchors at equal
places. The windows of one anchor lie in its context, the bytes within a window's reach. Anchors
with equal contexts are counted by hash alone: there every window is repeated, and this covers
the inside of copies. Only anchors that share the gram but not the context, at the ends of copies,
need bytes: their distinct contexts are dealt into buckets by gram, and a bucket's contexts, end to
end, are sorted as suffixes (prefix doubling, truncated at L). There the longest previous factor
of a window is its longer common prefix with the nearest windows before and after it in suffix
order that have a smaller position (``previous_factors``); it is repeated earlier exactly if this
reaches L. The same with larger positions tells whether it is repeated later, for "all".

A gram with very many distinct contexts is not gathered: its windows are hashed one by one and
counted with map-side sums, an exact way that splits by content. What a join needs of a group is
written first, so both sides are plain tables and Spark can split the partition of a hot gram.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common

LENGTH, GRAM = 200, 48
#: Distinct contexts of one gram that are gathered (about 2 MB); more are counted window by window.
GATHERED = 6144
BUCKET_BYTES = 1 << 20

_BASES = (0x9E3779B97F4A7C15, 0xD6E8FEB86659FD93)


class _Powers:
    """Powers of an odd base and of its inverse modulo 2 ** 64, as far as asked for."""

    def __init__(self, base: int) -> None:
        self.base, self.back, self.n = base, pow(base, -1, 1 << 64), 0
        self.up = self.down = np.zeros(0, np.uint64)

    def grow(self, n: int) -> None:
        if n > self.n:
            self.n = max(n, 2 * self.n, 1 << 16)
            for name, b in (("up", self.base), ("down", self.back)):
                x = np.full(self.n, b, np.uint64)
                x[0] = 1
                setattr(self, name, np.multiply.accumulate(x))


_POWERS = tuple(map(_Powers, _BASES))


def prefix_hashes(data: np.ndarray, which: int) -> np.ndarray:
    p = _POWERS[which]
    p.grow(len(data) + 1)
    return np.concatenate((np.zeros(1, np.uint64), np.cumsum((data.astype(np.uint64) + np.uint64(1)) * p.up[: len(data)], dtype=np.uint64)))


def range_hashes(prefix: np.ndarray, start: np.ndarray, end: np.ndarray, which: int) -> np.ndarray:
    """Hashes of data[start:end], mixed; equal for equal bytes wherever they stand."""
    x = (prefix[end] - prefix[start]) * _POWERS[which].down[start]
    x ^= x >> np.uint64(31)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(29)
    x += (end - start).astype(np.uint64)
    return x


def anchors(data: np.ndarray, length: int, gram: int) -> tuple[np.ndarray, ...]:
    """Place of each anchor, first and last window start that it stands for, gram hash and
    context hash. Of equal least grams in a window the leftmost is taken."""
    n = len(data)
    if n < length:
        none = np.zeros(0, np.int64)
        return none, none, none, none, none
    prefix = prefix_hashes(data, 0)
    at = np.arange(n - gram + 1)
    grams = range_hashes(prefix, at, at + gram, 0)
    low = (1 << 21) - 1
    key = grams & np.uint64((1 << 64) - 1 - low) | (at & low).astype(np.uint64)
    width, reach = length - gram + 1, 1
    while 2 * reach <= width:
        key = np.minimum(key[:-reach], key[reach:])
        reach *= 2
    starts = n - length + 1
    key = np.minimum(key[:starts], key[width - reach : width - reach + starts])
    window = np.arange(starts)
    place = window + (((key & np.uint64(low)).astype(np.int64) - window) & low)
    first = np.nonzero(np.concatenate(([True], place[1:] != place[:-1])))[0]
    last = np.concatenate((first[1:], [starts])) - 1
    place = place[first]
    begin, end = context_bounds(place, n, length, gram)
    context = range_hashes(prefix_hashes(data, 1), begin, end, 1) + (place - begin).astype(np.uint64)
    return place, first, last, grams[place].view(np.int64), context.view(np.int64)


def context_bounds(place, n, length: int, gram: int):
    return np.maximum(place - (length - gram), 0), np.minimum(place + length, n)


def truncated_ranks(data: np.ndarray, length: int) -> np.ndarray:
    """For each place its rank, in suffix order, by its first ``length`` bytes: the number of places
    with smaller strings, so equal strings share a rank. Places too near the end are ranked as if
    zeros followed. Prefix doubling; a string that is alone with its first bytes has its rank, and
    only the others are sorted on."""
    n = len(data)
    wide = np.zeros(n + 8, np.uint64)
    wide[:n] = data
    packed = np.zeros(n, np.uint64)
    for i in range(8):
        packed = packed << np.uint64(8) | wide[i : i + n]
    if length < 8:
        packed >>= np.uint64(8 * (8 - length))
    order = np.argsort(packed)
    key = packed[order]
    rank, reach = np.empty(n, np.int64), min(8, length)
    fresh = np.concatenate(([True], key[1:] != key[:-1])) if n else np.zeros(0, bool)
    rank[order] = np.maximum.accumulate(np.where(fresh, np.arange(n), 0)) if n else rank
    open_places = order[~(fresh & np.concatenate((fresh[1:], [True])))] if n else order
    while reach < length and len(open_places):
        step = min(reach, length - reach)
        at = open_places + step
        ahead = np.where(at < n, rank[np.minimum(at, n - 1)] + 1, 0)
        group = rank[open_places]
        order = np.argsort(key := group * (n + 2) + ahead)
        places, key, group = open_places[order], key[order], group[order]
        here = np.arange(len(places))
        first = np.maximum.accumulate(np.where(np.concatenate(([True], group[1:] != group[:-1])), here, 0))
        fresh = np.concatenate(([True], key[1:] != key[:-1]))
        rank[places] = group + np.maximum.accumulate(np.where(fresh, here, 0)) - first
        open_places, reach = places[~(fresh & np.concatenate((fresh[1:], [True])))], reach + step
    return rank


def _reaching_back(place: np.ndarray, lcp: np.ndarray, levels: int, of: np.ndarray) -> np.ndarray:
    """For the entries ``of`` the common prefix with the nearest entry before of smaller place (0 if
    none): blocks of entries with larger places are stepped over by powers of two, least common
    prefix on the way."""
    prefix = lcp[of]
    near = np.maximum(of - 1, 0)
    far = np.nonzero((prefix > 0) & (place[near] > place[of]))[0]  # the neighbour does for the others
    prefix[(of == 0) | (place[near] == place[of])] = 0
    if not len(far):
        return prefix
    smallest, shared = [place], [lcp]
    for k in range(levels):
        for held in (smallest, shared):
            x = held[-1].copy()
            np.minimum(x[1 << k :], held[-1][: -(1 << k)], out=x[1 << k :])
            held.append(x)
    own, at, found = place[of[far]], of[far] - 1, prefix[far]
    for k in reversed(range(levels + 1)):
        here = np.maximum(at, 0)
        over = (at - (1 << k) >= -1) & (smallest[k][here] > own) & (found > 0)
        found[over] = np.minimum(found[over], shared[k][here[over]])
        at[over] -= 1 << k
    found[(at < 0) | (place[np.maximum(at, 0)] >= own)] = 0
    prefix[far] = found
    return prefix


def previous_factors(place: np.ndarray, lcp: np.ndarray, of: np.ndarray | None = None) -> np.ndarray:
    """Longest previous factor of each suffix, or of the entries ``of``. ``place`` holds the suffixes'
    positions in suffix order, ``lcp`` each one's common prefix with the one before it: the longer
    prefix shared with the nearest smaller position on either side."""
    n = len(place)
    of = np.arange(n) if of is None else of
    if not len(of):
        return np.zeros(0, np.int64)
    # no block needs to span more than a stretch of suffixes with anything in common
    edges = np.nonzero(np.concatenate((lcp <= 0, [True])))[0]
    levels = int(np.diff(np.concatenate(([0], edges))).max()).bit_length()
    back = lcp.copy()
    back[0] = 0
    ahead = np.concatenate((lcp[1:], [0]))[::-1]
    before = _reaching_back(place, back, levels, of)
    after = _reaching_back(np.ascontiguousarray(place[::-1]), np.ascontiguousarray(ahead), levels, n - 1 - of)
    return np.maximum(before, after)


def repeated_starts(rank: np.ndarray, place: np.ndarray, length: int, all_copies: bool) -> np.ndarray:
    """Whether each window is repeated at a smaller place, or at any other one. ``rank`` is that of
    its bytes in truncated suffix order: windows of one rank share ``length`` bytes, and no more
    are asked for; others share less."""
    order = np.argsort(rank, kind="stable")
    same = np.concatenate(([False], rank[order][1:] == rank[order][:-1])) if len(rank) else np.zeros(0, bool)
    used = same | np.concatenate((same[1:], [False])) if len(rank) else same
    order, lcp = order[used], np.where(same[used], length, 0)
    reach = previous_factors(place[order], lcp)
    if all_copies:  # what is not repeated earlier may be repeated later
        first = np.nonzero(reach < length)[0]
        reach[first] = previous_factors(-place[order], lcp, first)
    out = np.zeros(len(rank), bool)
    out[order] = reach >= length
    return out


def _flagged_spans(starts: np.ndarray, flags: np.ndarray, owner: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Runs of flagged consecutive window starts: owner, first, last."""
    s, o = starts[flags], owner[flags]
    if not len(s):
        return o, s, s
    new = np.concatenate(([True], (o[1:] != o[:-1]) | (s[1:] != s[:-1] + 1)))
    at = np.nonzero(new)[0]
    return o[at], s[at], s[np.concatenate((at[1:], [len(s)])) - 1]


def _solve_bucket(length: int, all_copies: bool):
    def solve(table: pa.Table) -> pa.Table:
        t = {n: table.column(n).combine_chunks() for n in table.schema.names}
        texts = t["context"].to_pylist()
        first, last, begin = (t[c].to_numpy(zero_copy_only=False).astype(np.int64) for c in ("first", "last", "begin"))
        base = np.concatenate(([0], np.cumsum([len(x) for x in texts])))[:-1]
        rank = truncated_ranks(np.frombuffer(b"".join(texts), np.uint8), length)
        count = last - first + 1
        owner = np.repeat(np.arange(len(texts)), count)
        offset = np.arange(int(count.sum())) - np.repeat(np.cumsum(count) - count, count)
        starts = first[owner] + offset
        doc, tag, place = (t[c].to_numpy(zero_copy_only=False).astype(np.int64) for c in ("doc_id", "tag", "first"))
        order = np.empty(len(texts), np.int64)
        order[np.lexsort((place, tag, doc))] = np.arange(len(texts))
        flags = repeated_starts(rank[base[owner] + starts - begin[owner]], order[owner] << 32 | starts, length, all_copies)
        o, a, b = _flagged_spans(starts, flags, owner)
        return pa.table({"doc_id": t["doc_id"].take(pa.array(o)), "tag": t["tag"].take(pa.array(o)), "start": pa.array(a, pa.int32()), "end": pa.array(b + length, pa.int32())})

    return solve


#: Set in the tag of rows without a doc_id, whose doc_id is 0 here.
_NO_ID = 1 << 62


def _rows(docs: DataFrame) -> DataFrame:
    """doc_id (0 for null), tag (of the text, and of whether there is a doc_id), text."""
    tag = F.shiftrightunsigned(F.xxhash64("text"), 2)
    tag = F.when(F.col("doc_id").isNull(), tag.bitwiseOR(F.lit(_NO_ID))).otherwise(tag)
    return common.text_of(docs).select(F.coalesce("doc_id", F.lit(0)).alias("doc_id"), tag.alias("tag"), "text")


def repeated_spans(docs: DataFrame, mode: str = "all", length: int = LENGTH, gram: int = GRAM, gathered: int = GATHERED) -> DataFrame:
    """doc_id, tag, start, end: byte spans that repeated windows cover, overlapping as they come.
    ``tag`` tells texts of one doc_id apart, and rows without a doc_id (0 here) from others. Rows
    with equal doc_id and text count as copies of each other in "all"; in "later" they stand at one
    place and are kept or cut alike."""
    if mode not in ("all", "later"):
        raise ValueError(f"mode is all or later, not {mode}")
    rows, since = _rows(docs), common.marker()
    spark = docs.sparkSession

    def find():
        def work(part):
            out = {c: [] for c in ("gram", "context", "doc_id", "tag", "place", "first", "last")}
            for doc, tag, text in zip(part["doc_id"], part["tag"], part["text"]):
                place, first, last, g, c = anchors(np.frombuffer(text.encode(), np.uint8), length, gram)
                m = len(place)
                for name, x in zip(out, (g, c, np.full(m, doc), np.full(m, tag), place, first, last)):
                    out[name].append(x)
            kind = lambda n: np.int64 if n in ("gram", "context", "doc_id", "tag") else np.int32
            return {n: pa.array(np.concatenate(x).astype(kind(n)) if x else np.zeros(0, kind(n))) for n, x in out.items()}

        return work

    found = common.written(common.arrow_map(rows, find, "gram long, context long, doc_id long, tag long, place int, first int, last int"), "anchors")
    repeated = common.written(found.groupBy("gram").agg(F.count("*").alias("n")).where("n > 1").select("gram"), "repeated-grams")
    shared = common.written(found.join(repeated, "gram", "left_semi"), "shared-anchors")
    common.discard(spark, since, shared)
    at = F.struct("doc_id", "tag", "place", "first", "last")
    classes = common.written(shared.groupBy("gram", "context").agg(F.count("*").alias("times"), F.min(at).alias("rep")), "contexts")
    per_gram = common.written(classes.groupBy("gram").agg(F.count("*").alias("contexts")).where("contexts > 1"), "grams")
    # inside copies: the context itself is repeated
    inside = shared.join(classes.where("times > 1"), ["gram", "context"])
    if mode == "later":
        inside = inside.where(F.struct("doc_id", "tag", "place") != F.struct("rep.doc_id", "rep.tag", "rep.place"))
    inside = common.written(inside.select("doc_id", "tag", F.col("first").alias("start"), (F.col("last") + length).alias("end")), "inside")
    # at the ends of copies: the gram is repeated, with other contexts
    edges = common.written(classes.join(per_gram, "gram").select("gram", "contexts", "times", "rep.*"), "edges")
    common.discard(spark, since, inside, edges)
    marks = edges.groupBy("doc_id", "tag").agg(F.collect_list(F.struct("gram", "contexts", "times", "place", "first", "last")).alias("marks"))
    tagged = rows.join(marks, ["doc_id", "tag"]).dropDuplicates(["doc_id", "tag"])

    def cut():
        def work(part):
            out = {c: [] for c in ("gram", "contexts", "times", "doc_id", "tag", "first", "last", "begin", "context")}
            for doc, tag, text, own in zip(part["doc_id"], part["tag"], part["text"], part["marks"]):
                raw = text.encode()
                for m in own:
                    b, e = max(m["place"] - (length - gram), 0), min(m["place"] + length, len(raw))
                    for name, x in zip(out, (m["gram"], m["contexts"], m["times"], doc, tag, m["first"], m["last"], b, raw[b:e])):
                        out[name].append(x)
            return out

        return work

    schema = "gram long, contexts long, times long, doc_id long, tag long, first int, last int, begin int, context binary"
    contexts = common.written(common.arrow_map(tagged.select("doc_id", "tag", "text", "marks"), cut, schema), "edge-contexts")
    common.discard(spark, since, inside, contexts)
    few = contexts.where(F.col("contexts") <= gathered)
    size = few.agg(F.sum(F.length("context"))).first()[0] or 0
    buckets = max(1, size // BUCKET_BYTES)
    solved = few.groupBy(F.pmod("gram", F.lit(buckets)).alias("bucket")).applyInArrow(_solve_bucket(length, mode == "all"), "doc_id long, tag long, start int, end int")
    # a gram with very many contexts: window by window
    many = contexts.where(F.col("contexts") > gathered).select("doc_id", "tag", "times", "begin", "context", F.explode(F.sequence("first", "last")).alias("start"))
    window = F.substring(F.col("context"), F.col("start") - F.col("begin") + 1, F.lit(length))
    many = many.select("doc_id", "tag", "times", "start", F.xxhash64(window).alias("w"), F.crc32(window).alias("v"))
    heads = many.groupBy("w", "v").agg(F.sum("times").alias("n"), F.min(F.struct("doc_id", "tag", "start")).alias("head")).where("n > 1")
    many = many.join(common.written(heads, "heads"), ["w", "v"])
    if mode == "later":
        many = many.where(F.struct("doc_id", "tag", "start") != F.col("head"))
    many = many.select("doc_id", "tag", "start", (F.col("start") + length).alias("end"))
    spans = common.written(inside.unionByName(solved).unionByName(many), "spans")
    common.discard(spark, since, spans)
    return spans


def remove_repeats(docs: DataFrame, mode: str = "all", length: int = LENGTH, gram: int = GRAM) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept (the bytes that remain, end to end): one row per
    row of ``docs``. Null text is empty; a null doc_id stays null and is a document of its own text."""
    spans = repeated_spans(docs, mode, length, gram).groupBy("doc_id", "tag").agg(F.collect_list(F.struct("start", "end")).alias("spans"))
    rows = _rows(docs).join(common.written(spans, "spans-by-text"), ["doc_id", "tag"], "left")

    def make():
        def work(part):
            out = {c: [] for c in ("doc_id", "n_bytes", "n_removed", "n_spans", "kept")}
            for doc, text, spans in zip(part["doc_id"], part["text"], part["spans"]):
                raw, kept, at, runs = text.encode(), [], 0, 0
                for a, b in sorted((s["start"], s["end"]) for s in spans or ()):
                    if a > at or not runs:
                        kept.append(raw[at:a])
                        runs += 1
                    at = max(at, b)
                kept.append(raw[at:])
                left = b"".join(kept)
                for name, x in zip(out, (doc, len(raw), len(raw) - len(left), runs, left)):
                    out[name].append(x)
            return out

        return work

    doc_id = F.when(F.col("tag").bitwiseAND(F.lit(_NO_ID)) == 0, F.col("doc_id")).alias("doc_id")
    return common.arrow_map(rows.select(doc_id, "text", "spans"), make, "doc_id long, n_bytes long, n_removed long, n_spans long, kept binary")
