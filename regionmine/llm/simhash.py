"""SimHash near-duplicate groups by a segment-popcount embedding.

A fingerprint is 64 bits. It is cut into 32 segments of two bits; the bit count of each segment
(0, 1 or 2) is one coordinate. The Manhattan distance of two such points never exceeds the
Hamming distance of the fingerprints, so a range join over the points finds every linked pair.
Counts are kept in unary ("00", "01", "11"), packed in one long: then the Manhattan distance is
the bit count of an exclusive or.

The grid: coordinates are dealt to blocks. Points within distance r differ in at most r of the
blocks, so they agree in all others: for each choice of r blocks to leave out there is a table
whose cells are the coordinates of the other blocks. More blocks mean more tables and much
narrower cells; ``choose_blocks`` takes enough for the number of points.

Equal fingerprints are one node from the start, so exact copies never meet in pairs. Of groups
only the classes are wanted, so a cell's nodes are first compared with its smallest and its
largest; only members that this has not brought together meet one another (``connected``).

``keep_one`` removes near copies of 0.8 Jaccard similarity over five-word shingles. Such pairs
lie 10 of 64 bits apart, too far for a complete search in 64 bits: tables of the whole corpus would
grow in number with it. There the corpus is first parted by shared shingles: a part holds the texts
whose least shingle by one of ANCHORS hashes is the same, so a text lies in ANCHORS parts however
many texts there are, and a pair of similarity 0.8 misses them all in one case of 600. Inside a part
the range join goes on as above, with a fingerprint of four words of 64 bits, so that the point has
128 bit counts: pairs pass the Manhattan and then the Hamming distance. A part in which too many
texts stay apart (a passage that many share) is cut by tables whose cells are the counts of segments
chosen at random. Links are then verified exactly on the shingles (see ``similar_links``).

Null text counts as empty; texts without words have fingerprint zero and link like others.
"""

from __future__ import annotations

import math
from collections.abc import Callable
from functools import reduce
from itertools import combinations

import numpy as np
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import common
from .components import smallest_reachable

SEED = 42
RADIUS = 4
SHINGLE = 4

#: Of ``keep_one``: words a shingle; similarity 4/5 as the share 4/9 of both sizes that is common.
SIMILAR_SHINGLE = 5
COMMON, SIZES = 9, 4
#: Words of its fingerprint, share of bits by which a pair of similarity 0.8 differs on average
#: (the angle whose cosine is 8/9, over pi), and the share of such pairs that must share a cell.
WORDS, APART, RECALL = 4, math.acos(8 / 9) / math.pi, 0.98
#: Chance neighbours of a point in a cell, about, by which the segments of a table are counted.
NEIGHBOURS = 12
#: Hashes of which a set's least are its parts; nodes of a part that stay apart from its lowest class and are
#: compared one by one, at most; and chance neighbours of a point in a cell where there are more.
ANCHORS, CROWD, CROWD_NEIGHBOURS = 4, 1024, 256
#: Rounds of the tables of crowds, at most; cells a round, unless these are too few.
ROUNDS, CELLS = 4, 8_000_000
#: Longs of the sketch of a set, and of the one that goes with every cell.
SKETCH, FOLDED = 16, 4
#: Bits that a similar pair differs by in one word and in all words, at most: means plus 3.5
#: standard deviations; of unlike pairs one in some hundreds passes the first, none the second.
WORD_RADIUS = round(64 * APART + 3.5 * math.sqrt(64 * APART * (1 - APART)))
WIDE_RADIUS = round(64 * WORDS * APART + 3.5 * math.sqrt(64 * WORDS * APART * (1 - APART)))
#: Most ids (16 bytes each) that are broadcast; more are joined by a shuffle.
SHIPPED = 50_000


def shingle_hashes(text: str, size: int) -> np.ndarray:
    """XXH64 of the runs of ``size`` lower-cased (A-Z only) words, in order, with repeats; a
    shorter text is one run, a text without words has none."""
    words = text.encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return np.zeros(0, np.uint64)
    line = b" ".join(words)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    starts = np.concatenate(([0], ends[:-1] + 1))
    width = min(size, len(words))
    digest = xxhash.xxh64_intdigest
    spans = zip(starts[: len(words) - width + 1].tolist(), ends[width - 1 :].tolist())
    return np.fromiter((digest(line[a:b], SEED) for a, b in spans), np.uint64, len(words) - width + 1)


def majority(hashes: np.ndarray, block: int = 1 << 16) -> int:
    """64 bits, each set if it is set in over half of the hashes."""
    votes = np.zeros(64, np.int64)
    for at in range(0, len(hashes), block):
        part = np.ascontiguousarray(hashes[at : at + block]).view(np.uint8).reshape(-1, 8)
        votes += np.unpackbits(part, axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * votes > len(hashes), bitorder="little").view("<u8")[0])


def fingerprint(text: str, size: int = SHINGLE) -> int:
    """64-bit SimHash of the lower-cased (A-Z only) words, shingles counted with repeats."""
    return majority(shingle_hashes(text, size))


def wide_fingerprint(hashes: np.ndarray, words: int = WORDS) -> list[int]:
    """``words`` SimHashes of 64 bits; all but the first mix the hashes anew."""
    out = []
    for k in range(words):
        out.append(majority(mixed(hashes, 0x9E3779B97F4A7C15 + 2 * k) if k else hashes))
    return out


def mixed(h: np.ndarray, multiplier: int) -> np.ndarray:
    """The hashes, hashed anew."""
    h = (h ^ (h >> np.uint64(31))) * np.uint64(multiplier)
    h = (h ^ (h >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)
    return h ^ (h >> np.uint64(32))


def anchors(hashes: np.ndarray) -> list[int]:
    """The least of a set of hashes by each of ANCHORS hash functions: two sets agree in each with the
    probability of their similarity. The empty set has zeros."""
    return [_signed(int(mixed(hashes, 0xD6E8FEB86659FD93 + 2 * k).min())) if len(hashes) else 0 for k in range(ANCHORS)]


def fingerprints(docs: DataFrame, size: int = SHINGLE) -> DataFrame:
    """doc_id, fp (the fingerprint as a signed long)."""

    def make():
        def work(rows):
            return {"doc_id": rows["doc_id"], "fp": np.array([fingerprint(t, size) for t in rows["text"]], np.uint64).view(np.int64)}

        return work

    return common.arrow_map(common.text_of(docs), make, "doc_id long, fp long")


HALF = 0x5555555555555555


def unary_counts(fp: str = "fp") -> Column:
    """The point of a fingerprint: 32 two-bit counts in unary, packed in one long."""
    return _unary(F.col(fp))


def _unary(x: Column) -> Column:
    high, half = F.shiftrightunsigned(x, 1), F.lit(HALF)
    some, both = x.bitwiseOR(high).bitwiseAND(half), x.bitwiseAND(high).bitwiseAND(half)
    return some.bitwiseOR(F.shiftleft(both, 1))


def _signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def choose_blocks(n: int, radius: int = RADIUS) -> int:
    """Blocks of coordinates by the number of points: twice the radius, or as many as leave a point a
    sixteenth of a chance neighbour in a cell (two coordinates agree in 3 of 8 cases), so that cells
    of three and more are copies, not chance, and their number grows with the points."""
    blocks = 2 * radius
    while blocks < 32 and n * 0.375 ** (32 * (blocks - radius) / blocks) > 1 / 16:
        blocks += 1
    return blocks


def tables(blocks: int, radius: int = RADIUS) -> list[int]:
    """Masks over the packed coordinates, one a table: all blocks but ``radius`` of them."""
    parts = [sum(3 << 2 * int(s) for s in part) for part in np.array_split(np.arange(32), blocks)]
    return [_signed(sum(x)) for x in combinations(parts, blocks - radius)]


def cells(points: DataFrame, masks: list[int], point: str = "fp") -> DataFrame:
    """node, cell (of the table and the coordinates that it keeps) for every point and table."""
    t = unary_counts(point)
    each = F.array(*[F.xxhash64(F.lit(k), t.bitwiseAND(F.lit(m))) for k, m in enumerate(masks)])
    return points.select(F.col(point).alias("node"), F.explode(each).alias("cell"))


def _linked(radius: int) -> Callable[[Column, Column], Column]:
    """Whether two fingerprints link: the embedding's lower bound, then the exact distance."""

    def near(a: Column, b: Column) -> Column:
        return (F.bit_count(_unary(a).bitwiseXOR(_unary(b))) <= radius) & (F.bit_count(a.bitwiseXOR(b)) <= radius)

    return near


def links(points: DataFrame, radius: int = RADIUS, blocks: int | None = None) -> DataFrame:
    """All pairs a < b of distinct fingerprints at most ``radius`` bits apart (column ``fp`` in;
    ``a``, ``b`` out, each pair once)."""
    laid = cells(points, tables(blocks or choose_blocks(points.count(), radius), radius))
    a, b = laid.select(F.col("node").alias("a"), "cell"), laid.select(F.col("node").alias("b"), F.col("cell").alias("other"))
    met = (F.col("cell") == F.col("other")) & (F.col("a") < F.col("b"))
    return a.join(common.by_shuffle(b), met & _linked(radius)(F.col("a"), F.col("b"))).select("a", "b").distinct()


def connected(laid: DataFrame, near: Callable[[Column, Column], Column], verify: Callable[[DataFrame], DataFrame] | None = None, points: DataFrame | None = None, known: DataFrame | None = None, crowd: int | None = None) -> DataFrame | tuple[DataFrame, DataFrame]:
    """Links u, v of nodes that join all nodes which near pairs of a cell join.

    ``laid`` has cell, node and, if it is not the node, mark: what ``near`` compares; ``points`` is the written table
    of nodes with their marks. ``verify`` keeps the true ones of
    pairs a, b. ``known`` has links u, v found before; then ``laid`` has the root that they give each
    node, and no pair of one root is made. First every node meets the smallest and the largest of its cells; then only the
    nodes of a cell that are not connected by that meet one another: those of the smallest root, which is that of a large
    group if there is one, meet the others only. So a group of copies takes
    about two comparisons a node and cell, and no pair of different components is left out. Sides
    of joins are written tables and none but small ones are broadcast: a cell with very many nodes can be split between tasks,
    and the driver holds no large table.

    With ``crowd``, cells of which more than so many nodes stay apart from those of the smallest root are left to the
    caller: the result is then a pair, the links and the written table of such cells' nodes (crowd, members, node). Their
    smallest and largest nodes are done.
    """
    start = common.marker()
    # without a mark the nodes themselves are compared
    sole = points is None
    shown = [c for c in ("node", "mark", "root") if c in laid.columns]
    mark = "node" if sole else "mark"
    by = "node" if known is None else "root"
    ends = laid.groupBy("cell").agg(F.min("node").alias("least"), F.max("node").alias("most"), F.min(by).alias("low"), F.max(by).alias("high"))
    ends = common.written(ends.where("low < high").select(F.col("cell").alias("shared"), "least", "most"), "cells")
    source = ends
    if sole:
        ends = ends.withColumns({p: F.struct(F.col(p).alias("node")) for p in ("least", "most")})
    else:
        for p in ("least", "most"):
            other = points.select(F.struct("node", *shown[1:]).alias("point"))
            ends = common.written(ends.join(common.by_shuffle(other, points), F.col(p) == F.col("point.node")).withColumn(p, F.col("point")).drop("point"), "cells")

    # only pairs that are near come out as rows
    def hit(p: str) -> Column:
        other = F.col(f"{p}.node") != F.col("node")
        if known is not None:
            other = other & (F.col(f"{p}.root") != F.col("root"))
        return F.when(other & near(F.col(f"{p}.{mark}"), F.col(mark)), F.col(f"{p}.node"))

    inner = (F.col("node") != F.col("least.node")) & (F.col("node") != F.col("most.node"))
    met = laid.join(common.by_shuffle(ends, source), F.col("cell") == F.col("shared")).select("cell", *shown, hit("least").alias("first"), hit("most").alias("last"), inner.alias("inner"))
    met = common.written(met.where("inner or first is not null or last is not null"), "met")
    star = met.select(F.explode(F.array_compact(F.array("first", "last"))).alias("p"), "node")
    star = star.select(F.least("p", "node").alias("a"), F.greatest("p", "node").alias("b")).distinct()
    star = common.written(verify(common.written(star, "near")) if verify else star, "links")
    edges = star.select(F.col("a").alias("u"), F.col("b").alias("v"))
    roots = common.written(smallest_reachable(edges if known is None else edges.unionByName(known)), "roots")
    carried = [c for c in shown if c != "root"]
    inner = met.where("inner").select("cell", *carried)
    inner = inner.join(common.by_shuffle(roots.withColumnRenamed("node", "known"), roots), F.col("node") == F.col("known"), "left").select("cell", *carried, F.coalesce("root", "node").alias("root"))
    inner = common.written(inner, "inner")
    mixed = inner.groupBy("cell").agg(F.min("root").alias("low"), F.max("root").alias("high")).where("low < high")
    mixed = common.written(mixed.select(F.col("cell").alias("shared"), "low"), "mixed")
    inner = common.written(inner.join(common.by_shuffle(mixed), inner["cell"] == mixed["shared"]).select("cell", *carried, "root", (F.col("root") == F.col("low")).alias("lowest")), "unlike")
    left = []
    if crowd is not None:
        crowds = inner.groupBy(F.col("cell").alias("crowd")).agg(F.count("*").alias("members"), F.count_if(~F.col("lowest")).alias("apart"))
        crowds = common.written(crowds.where(F.col("apart") > crowd).drop("apart"), "crowds")
        together = inner["cell"] == crowds["crowd"]
        left = [common.written(inner.join(common.by_shuffle(crowds), together).select("crowd", "members", "node"), "crowded")]
        inner = common.written(inner.join(common.by_shuffle(crowds), together, "left_anti"), "unlike")
    x, y = (inner.select(*[F.col(c).alias(s if c == "node" else f"{c}_{s}") for c in inner.columns]) for s in "ab")
    met_once = F.col("lowest_b") | (F.col("a") < F.col("b"))
    unlike = (F.col("cell_a") == F.col("cell_b")) & (F.col("root_a") != F.col("root_b")) & met_once & near(*[F.col(s if sole else f"mark_{s}") for s in "ab"])
    rest = x.where("not lowest_a").join(common.by_shuffle(y, inner), unlike).select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()
    rest = common.written(verify(common.written(rest, "near")) if verify else rest, "links")
    common.discard(laid.sparkSession, start, star, rest, *left)
    edges = edges.unionByName(rest.select(F.col("a").alias("u"), F.col("b").alias("v")))
    return (edges, *left) if left else edges


def _spread(nodes: DataFrame) -> DataFrame:
    """The nodes dealt anew: each gives many cells, and a small table lies in few files."""
    return nodes.repartition(int(nodes.sparkSession.conf.get("spark.sql.shuffle.partitions")))


def near_duplicate_groups(docs: DataFrame, radius: int = RADIUS, size: int = SHINGLE, blocks: int | None = None) -> DataFrame:
    """doc_id, fp, component_id: one row per document.

    component_id is the smallest doc_id reachable over links, itself included. Repeated doc_ids
    keep their rows; rows without a doc_id link like others (a class of such rows only has a null
    component_id); an empty table gives an empty result.
    """
    prints = common.written(fingerprints(docs, size), "fingerprints")
    nodes = common.written(prints.groupBy("fp").agg(F.min("doc_id").alias("least")), "nodes")
    laid = cells(_spread(nodes), tables(blocks or choose_blocks(nodes.count(), radius), radius))
    roots = common.written(smallest_reachable(connected(laid, _linked(radius))), "roots")
    classed = nodes.join(common.by_shuffle(roots), nodes["fp"] == roots["node"], "left").select("fp", F.coalesce("root", "fp").alias("root"), "least")
    ids = common.written(classed.groupBy("root").agg(F.min("least").alias("component_id")), "classes")
    classed = common.written(classed.select("fp", "root").join(common.by_shuffle(ids), "root").select(F.col("fp").alias("class_fp"), "component_id"), "components")
    return prints.join(common.by_shuffle(classed), prints["fp"] == classed["class_fp"]).select("doc_id", "fp", "component_id")


def chosen_bits(n: int, words: int = WORDS, recall: float = RECALL, neighbours: int = NEIGHBOURS, least: int = 6) -> list[list[int]]:
    """The bits of the segments of each table of the wide point: as many segments, ``least`` at least, as leave ``neighbours`` of
    n points in a cell by chance (two random counts agree in 3 of 8 cases), and so many tables that a
    pair of similarity 0.8 shares a cell with probability ``recall``, even if only segments without
    any turned bit counted as equal."""
    width = max(least, round(math.log(max(n / neighbours, 2)) / math.log(8 / 3)))
    count = math.ceil(math.log(1 - recall) / math.log(1 - (1 - APART) ** (2 * width)))
    rng = np.random.default_rng(SEED)
    return [[b for s in sorted(rng.choice(32 * words, width, replace=False).tolist()) for b in (2 * s, 2 * s + 1)] for _ in range(count)]


def rounds(tables: list[list[int]], n: int) -> list[list[tuple[int, list[int]]]]:
    """The tables of n points with their numbers, dealt to rounds in equal parts, so that the cells of one
    part only are held at a time."""
    numbered = list(enumerate(tables))
    cuts = np.linspace(0, len(tables), min(ROUNDS, max(1, -(-n * len(tables) // CELLS))) + 1).astype(int).tolist()
    return [numbered[a:b] for a, b in zip(cuts, cuts[1:]) if a < b]


def similar_points(nodes: DataFrame, roots: DataFrame, *extra: Column) -> DataFrame:
    """node, mark (for ``alike``), root (the node itself, where ``roots`` has none) and what else is asked for of ``nodes`` with detail."""
    d = F.col("detail")
    folded = [reduce(Column.bitwiseXOR, [d["sketch"][j] for j in range(k, SKETCH, FOLDED)]).alias(f"s{k}") for k in range(FOLDED)]
    mark = F.struct(d["n"].alias("n"), *[d["words"][k].alias(f"w{k}") for k in range(WORDS)], *folded).alias("mark")
    placed = nodes.join(common.by_shuffle(roots.withColumnRenamed("node", "known"), roots), F.col("node") == F.col("known"), "left")
    return common.written(placed.select("node", mark, F.coalesce("root", "node").alias("root"), *extra), "points")


def anchored(points: DataFrame) -> DataFrame:
    """cell (a part: place and value of the anchor), node, mark and root of every point and anchor."""
    each = [F.xxhash64(F.lit(k), F.col("anchors")[k]) for k in range(ANCHORS)]
    return points.select("node", F.explode(F.array(*each)).alias("cell"), "mark", "root")


def similar_cells(points: DataFrame, tables: list[tuple[int, list[int]]]) -> DataFrame:
    """cell (of the table, the counts of its segments and, if there is one, the crowd), node, mark and root of every point and table."""
    within = [F.col(c) for c in points.columns if c == "crowd"]
    counts = F.array(*[_unary(F.col("mark")[f"w{k}"]) for k in range(WORDS)]).alias("counts")
    each = [F.xxhash64(F.lit(k), *within, *_bits_of("counts", bits)) for k, bits in tables]
    return _spread(points.select("*", counts)).select("node", F.explode(F.array(*each)).alias("cell"), "mark", "root")


def _bits_of(words: str, bits: list[int]) -> list[Column]:
    """The words of a point, masked to the bits."""
    of = {}
    for b in bits:
        of[b // 64] = of.get(b // 64, 0) | 1 << b % 64
    return [F.col(words)[k].bitwiseAND(F.lit(_signed(m))) for k, m in sorted(of.items())]


def shingle_sets(docs: DataFrame, size: int) -> DataFrame:
    """node, n, sh: each distinct set of shingles (sorted hashes) once."""

    def make():
        def work(rows):
            sets = [np.unique(shingle_hashes(t, size)) for t in rows["text"]]
            return {"node": [node_of(s) for s in sets], "n": [len(s) for s in sets], "sh": [s.view(np.int64) for s in sets]}

        return work

    return common.arrow_map(common.text_of(docs), make, "node long, n long, sh array<long>").dropDuplicates(["node"])


def node_of(hashes: np.ndarray) -> int:
    """One signed number for a set of shingles: equal sets are one node."""
    return _signed(xxhash.xxh64_intdigest(hashes.tobytes(), SEED + 1))


def sketch(hashes: np.ndarray, longs: int = SKETCH) -> np.ndarray:
    """Parities of the counts of hashes in 64 * ``longs`` buckets: sets that differ in k shingles have
    sketches that differ in at most k bits."""
    odd = np.bincount((hashes % np.uint64(64 * longs)).astype(np.int64), minlength=64 * longs) & 1
    return np.packbits(odd.astype(bool), bitorder="little").view(np.int64)


def alike(a: Column, b: Column) -> Column:
    """Whether a pair with marks n (size of the set), w0, w1, ... (words) and s0, s1, ... (folded sketch) can be
    similar: sizes and sketches exclude no similar pair; points, whose distance is the lesser one, and
    fingerprints next to none."""
    turned = lambda f: sum((F.bit_count(f(a[f"w{k}"]).bitwiseXOR(f(b[f"w{k}"]))) for k in range(WORDS)), F.lit(0))
    sized = (5 * a["n"] >= 4 * b["n"]) & (5 * b["n"] >= 4 * a["n"])
    sketched = 9 * sum((F.bit_count(a[f"s{k}"].bitwiseXOR(b[f"s{k}"])) for k in range(FOLDED)), F.lit(0)) <= a["n"] + b["n"]
    return _linked(WORD_RADIUS)(a["w0"], b["w0"]) & sized & sketched & (turned(_unary) <= WIDE_RADIUS) & (turned(lambda x: x) <= WIDE_RADIUS)


def possible(a: Column, b: Column) -> Column:
    """Whether sketches leave a pair with details n and sketch possible; they exclude no similar pair."""
    return 9 * sum((F.bit_count(a["sketch"][k].bitwiseXOR(b["sketch"][k])) for k in range(SKETCH)), F.lit(0)) <= a["n"] + b["n"]


def similar_rows(docs: DataFrame, size: int = SIMILAR_SHINGLE) -> DataFrame:
    """doc_id, k1, k2 (hashes of the text), node (of the set of shingles), and detail: n (its size),
    words (fingerprint), sketch, anchors."""
    keyed = common.text_of(docs, *common.text_key(F.coalesce(F.col("text"), F.lit(""))))

    def make():
        def work(rows):
            out = {c: rows[c] for c in ("doc_id", "k1", "k2")} | {"node": [], "detail": []}
            for t in rows["text"]:
                h = shingle_hashes(t, size)
                distinct = np.unique(h)
                out["node"].append(node_of(distinct))
                out["detail"].append({"n": len(distinct), "words": [_signed(w) for w in wide_fingerprint(h)], "sketch": sketch(distinct), "anchors": anchors(distinct)})
            return out

        return work

    return common.arrow_map(keyed, make, "doc_id long, k1 long, k2 long, node long, detail struct<n:long,words:array<long>,sketch:array<long>,anchors:array<long>>")


def crowd_levels(crowded: DataFrame) -> list[tuple[DataFrame, list[list[int]]]]:
    """The nodes of crowds (crowd, members, node) by the size of the crowd, in steps of eight, with the tables for that size."""
    level = F.ceil(F.log(F.col("members") / CROWD_NEIGHBOURS) / F.log(F.lit(8.0))).cast("int")
    found = sorted(r[0] for r in crowded.select(level).distinct().collect())
    return [(crowded.where(level == k), chosen_bits(CROWD_NEIGHBOURS * 8 ** max(k, 1), neighbours=CROWD_NEIGHBOURS, least=1)) for k in found]


def similar_links(docs: DataFrame, rows: DataFrame, size: int = SIMILAR_SHINGLE) -> DataFrame:
    """Links u, v that join the nodes of ``similar_rows`` whose sets of shingles are 0.8 similar.

    Candidates share an anchor, so a pair of just 0.8 is found with probability 0.998, more similar ones with more, and lie
    within WORD_RADIUS in the first word and WIDE_RADIUS in all, points and then fingerprints; each is then verified on
    the shingles. Copies often meet through others. Where an anchor is shared by a crowd, candidates share the
    anchor and a cell of some table, with probability 0.8 * RECALL for each anchor. The tables come in rounds: what one
    has connected is not compared in those that follow.
    """
    nodes = common.written(rows.groupBy("node").agg(F.first("detail").alias("detail"), F.min("doc_id").alias("first_id")), "nodes")

    def sides(pairs: DataFrame, of: DataFrame, *columns: str) -> DataFrame:
        for s in "ab":
            pairs = pairs.join(common.by_shuffle(of.select(F.col("node").alias(s), *[F.col(c).alias(f"{c}_{s}") for c in columns]), of), s)
        return pairs

    def of_pairs(pairs: DataFrame, which: DataFrame) -> DataFrame:
        used = common.written(pairs.select(F.col("a").alias("node")).unionByName(pairs.select(F.col("b").alias("node"))).distinct(), "used")
        return which.join(common.by_shuffle(used), "node", "left_semi")

    def verify(pairs: DataFrame) -> DataFrame:
        if pairs.isEmpty():
            return pairs
        some = common.written(of_pairs(pairs, nodes), "some")
        pairs = common.written(sides(pairs, some, "detail").where(possible(F.col("detail_a"), F.col("detail_b"))).select("a", "b"), "candidates")
        if pairs.isEmpty():
            return pairs
        wanted = common.written(of_pairs(pairs, some).select(F.col("first_id").alias("wanted_id")).distinct(), "wanted")
        found = F.broadcast(wanted) if wanted.count() <= SHIPPED else common.by_shuffle(wanted)
        sets = common.written(shingle_sets(docs.join(found, docs["doc_id"].cast("long") == wanted["wanted_id"], "left_semi"), size), "sets")
        both = F.size(F.array_intersect("sh_a", "sh_b"))
        return sides(pairs, sets, "n", "sh").where(COMMON * both >= SIZES * (F.col("n_a") + F.col("n_b"))).select("a", "b")

    start, none = common.marker(), nodes.where("false").select("node", F.col("node").alias("root"))
    points = similar_points(nodes, none, F.col("detail")["anchors"].alias("anchors"))
    links, crowded = connected(anchored(points), alike, verify, points, none.select(F.col("node").alias("u"), F.col("root").alias("v")), CROWD)
    known = common.written(smallest_reachable(links), "roots")
    common.discard(nodes.sparkSession, start, known, crowded)
    start = common.marker()
    for members, bits in crowd_levels(crowded):
        for tables in rounds(bits, members.count()):
            used = common.written(members.select("node").distinct(), "used")
            points = similar_points(nodes.join(common.by_shuffle(used), "node", "left_semi"), known)
            placed = common.written(members.select("crowd", F.col("node").alias("member")).join(common.by_shuffle(points), F.col("member") == F.col("node")).drop("member"), "members")
            links = known.select(F.col("node").alias("u"), F.col("root").alias("v")).where("u <> v")
            links = links.unionByName(connected(similar_cells(placed, tables), alike, verify, points, links))
            known = common.written(smallest_reachable(links), "roots")
            common.discard(nodes.sparkSession, start, known)
    return known.select(F.col("node").alias("u"), F.col("root").alias("v")).where("u <> v")


def keep_one(docs: DataFrame, size: int = SIMILAR_SHINGLE) -> DataFrame:
    """The documents, one of each group of near copies: the row with the smallest doc_id. Of equal
    rows one stays; rows that share a doc_id but not the text are told apart by hashes of the text.
    Rows without a doc_id all stay."""
    known = docs.where(F.col("doc_id").isNotNull())
    rows = common.written(similar_rows(known, size), "similar-rows")
    roots = common.written(smallest_reachable(similar_links(known, rows, size)), "roots")
    held = rows.groupBy("node", "doc_id", "k1", "k2").agg(F.count("*").alias("times"))
    held = held.join(common.by_shuffle(roots.withColumnRenamed("node", "known"), roots), F.col("node") == F.col("known"), "left")
    first = F.min(F.struct("doc_id", "k1", "k2", "times")).alias("one")
    kept = held.groupBy(F.coalesce("root", "node").alias("root")).agg(first)
    kept = common.written(kept.select(F.col("one.doc_id").alias("kept_id"), F.col("one.k1").alias("kept_1"), F.col("one.k2").alias("kept_2"), (F.col("one.times") > 1).alias("repeats")), "kept")
    repeats = common.written(kept.where("repeats"), "repeats")
    k1, k2 = common.text_key(F.coalesce(docs["text"], F.lit("")))

    def chosen(which: DataFrame) -> DataFrame:
        same = (known["doc_id"].cast("long") == which["kept_id"]) & (k1 == which["kept_1"]) & (k2 == which["kept_2"])
        return known.join(common.by_shuffle(which, repeats if which is repeats else kept), same, "left_semi")

    alone = chosen(kept.where("not repeats"))
    # rows that agree in doc_id and text: whichever comes first, other columns and all
    key = common.unused(docs, "text_key")
    repeated = chosen(repeats).withColumn(key, F.struct(*common.text_key(F.coalesce(F.col("text"), F.lit(""))))).dropDuplicates(["doc_id", key]).drop(key)
    return alone.unionByName(repeated).unionByName(docs.where(F.col("doc_id").isNull()))

