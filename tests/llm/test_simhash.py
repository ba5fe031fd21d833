"""Near copies by SimHash against brute force over all pairs."""

import random

import numpy as np
from pyspark.sql import functions as F

import corpus_pipeline
from regionmine.llm import simhash


def shingles(text, size=5):
    words = (text or "").encode().lower().split()
    return {tuple(words[i : i + size]) for i in range(max(1, len(words) - size + 1))} if words else set()


def alike(x, y):
    return x == y or 5 * len(x & y) >= 4 * len(x | y)


def brute_kept(texts):
    """Smallest doc_id of each group of 0.8 similar texts."""
    sets, root = {d: shingles(t) for d, t in texts.items()}, {d: d for d in texts}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    order = sorted(texts)
    for i, a in enumerate(order):
        for b in order[i + 1 :]:
            if alike(sets[a], sets[b]):
                p, q = sorted((find(a), find(b)))
                root[q] = p
    return {find(d) for d in texts}


def edited(rng, words, n):
    out = list(words)
    for at in rng.sample(range(len(out)), n):
        out[at] = f"new{rng.randrange(10**6)}"
    return out


def family(seed, bases=12, each=7):
    rng = random.Random(seed)
    out = []
    for _ in range(bases):
        words = [f"w{rng.randrange(5000)}" for _ in range(rng.choice([6, 9, 15, 30, 60, 120, 300]))]
        out += [" ".join(edited(rng, words, rng.randint(0, 1 + len(words) // 30))) for _ in range(each)]
        out.append(" ".join(words[: rng.randint(len(words) // 2, len(words))]))
    rng.shuffle(out)
    return {i: t for i, t in enumerate(out)} | {900: "", 901: None, 902: "one", 903: "One", 904: "one two"}


def test_recall_by_similarity():
    """Share of pairs that meet in a cell and lie within both radii, by similarity of their sets.
    Tables as for a quarter of a million texts."""
    rng = np.random.default_rng(1)
    tables = simhash.chosen_bits(250_000)
    masks = [np.array([sum(1 << b % 64 for b in bits if b // 64 == k) for k in range(simhash.WORDS)], np.uint64) for bits in tables]
    met = {0.8: [], 0.85: [], 0.9: [], 0.95: []}
    for _ in range(1200):
        n = int(rng.choice([40, 80, 150, 300]))
        a = rng.integers(0, 1 << 63, n).astype(np.uint64) * 2 + rng.integers(0, 2, n).astype(np.uint64)
        low = float(rng.choice(list(met)))
        other = round(n * (1 - low) / (1 + low))
        b = np.concatenate((a[other:], rng.integers(0, 1 << 63, other).astype(np.uint64) * 2))
        x, y = (np.array(simhash.wide_fingerprint(s), np.uint64) for s in (a, b))
        apart = [int(w).bit_count() for w in x ^ y]
        share = any(((x ^ y) & m == 0).all() for m in masks)
        met[low].append(share and apart[0] <= simhash.WORD_RADIUS and sum(apart) <= simhash.WIDE_RADIUS)
    rates = {k: float(np.mean(v)) for k, v in met.items()}
    assert rates[0.8] >= 0.9 and rates[0.85] >= 0.97 and rates[0.9] >= 0.99 and rates[0.95] == 1, rates


def test_blocks_grow_with_points():
    assert [simhash.choose_blocks(n) for n in (10, 300_000, 10_000_000, 1_000_000_000)] == sorted(simhash.choose_blocks(n) for n in (10, 300_000, 10_000_000, 1_000_000_000))
    assert len(simhash.tables(5)) == 5 and len(simhash.tables(7)) == 35


def test_stage_keeps_one_of_each_similar_group(spark, sf):
    """Pairs over 0.8 go however far their fingerprints lie apart; pairs below it stay however near."""
    texts = family(2)
    df = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    pairs = [(simhash.fingerprint(texts[a], 5) ^ simhash.fingerprint(texts[b], 5)).bit_count() for a in range(96) for b in range(a) if 5 * len(shingles(texts[a]) & shingles(texts[b])) >= 4 * len(shingles(texts[a]) | shingles(texts[b]))]
    assert max(pairs) > 7
    kept = [r["doc_id"] for r in corpus_pipeline.one_of_each_group(spark, df, sf).collect()]
    want = brute_kept(texts)
    assert len(kept) == len(set(kept)) and set(kept) >= want
    # a pair of just 0.8 shares a cell with probability RECALL
    assert len(set(kept) - want) <= (1 - simhash.RECALL) * 2 * (len(texts) - len(want))


def test_stage_on_whole_table(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    got = {r["doc_id"] for r in corpus_pipeline.one_of_each_group(spark, docs, sf).collect()}
    assert got == brute_kept({r["doc_id"]: r["text"] for r in docs.collect()})


def test_large_groups_and_odd_rows(spark):
    rng = random.Random(3)
    words = [f"w{i}" for i in range(200)]
    many = [(i, " ".join(edited(rng, words, 1))) for i in range(300)] + [(None, "no id"), (None, "no id"), (7, "another text of a repeated id"), (400, None)]
    df = spark.createDataFrame(many, "doc_id long, text string").withColumn("node", F.lit("extra"))
    kept = simhash.keep_one(df)
    assert kept.columns == df.columns
    assert sorted(str(r["doc_id"]) for r in kept.collect()) == ["0", "400", "7", "None", "None"]
    known = df.where("doc_id is not null")
    links = simhash.similar_links(known, simhash.similar_rows(known))
    assert links.count() < 6000  # all pairs are 44,850
    assert simhash.keep_one(df.limit(0)).count() == 0


def test_rows_are_told_apart_by_text(spark):
    """Rows that share a doc_id keep their own texts; of equal rows one stays."""
    a, b = "the first text has these words", "quite another one stands over here"
    for order in ([(1, b), (5, b), (5, a)], [(5, a), (5, b), (1, b)]):
        df = spark.createDataFrame(order, "doc_id long, text string").repartition(1)
        assert sorted((r["doc_id"], r["text"]) for r in simhash.keep_one(df).collect()) == [(1, b), (5, a)]
    same = spark.createDataFrame([(3, a, "x"), (3, a, "y"), (3, a, "x")], "doc_id long, text string, text_key string")
    assert [(r["doc_id"], r["text"]) for r in simhash.keep_one(same).collect()] == [(3, a)]


def test_odd_rows_keep_one(spark):
    df = spark.createDataFrame([(0, None), (1, ""), (3, "\n"), (5, "x y"), (5, "another text of a repeated id"), (90, "x y"), (None, "no id")], "doc_id long, text string")
    kept = sorted((str(r["doc_id"]), r["text"]) for r in simhash.keep_one(df).collect() if r["doc_id"])
    assert kept == [("5", "another text of a repeated id"), ("5", "x y")]
    assert simhash.keep_one(df).count() == 4


def test_near_fingerprints_of_unlike_texts_stay(spark):
    """One shingle has nearly all votes: fingerprints agree, the sets of shingles do not."""
    a, b = "a " * 400, "a " * 400 + "e f g h i j k l m n o p"
    x, y = simhash.fingerprint(a, 5), simhash.fingerprint(b, 5)
    assert (x ^ y).bit_count() <= simhash.RADIUS and not alike(shingles(a), shingles(b))
    df = spark.createDataFrame([(1, a), (2, b), (3, a)], "doc_id long, text string")
    assert sorted(r["doc_id"] for r in simhash.keep_one(df).collect()) == [1, 2]


def test_no_table_of_the_groups_is_broadcast(spark, monkeypatch):
    """Joins of tables that are not SMALL go by shuffles at Spark's own broadcast threshold (F1)."""
    rng, plans = random.Random(8), []
    rows = []
    for g in range(12):
        words = [f"w{rng.randrange(400)}" for _ in range(60)]
        rows += [(10 * g + k, " ".join(words[:k] + [f"x{k}"] + words[k + 1 :])) for k in range(3)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    written = simhash.common.written
    shown = lambda df: plans.append(df._jdf.queryExecution().executedPlan().toString()) or df
    monkeypatch.setattr(simhash.common, "written", lambda df, name: written(shown(df), name))
    monkeypatch.setattr(simhash.common, "SMALL", 0, raising=False)
    found = shown(simhash.near_duplicate_groups(docs))
    assert found.count() == len(rows) and len(plans) > 10
    assert any("SortMergeJoin" in p for p in plans) and not [p for p in plans if "Broadcast" in p]


def test_a_worker_forgets_the_encoder_of_another_operator(spark):
    """What a Python worker remembers goes when it starts a task that does not ask for it, so that
    operators of a pipeline do not add up in a worker's memory."""
    from regionmine.llm import common

    docs = spark.createDataFrame([(i, "text") for i in range(8)], "doc_id long, text string")

    def seen(*keys):
        def make():
            from regionmine.llm import common

            for k in keys:
                common.held(list, k)

            def work(rows):
                return {"doc_id": rows["doc_id"], "kept": [sorted(args[0] for _, args in common._kept)] * len(rows["doc_id"])}

            return work

        return [r["kept"] for r in common.arrow_map(docs, make, "doc_id long, kept array<string>").collect()]

    assert seen("a", "b") == seen("a", "b") == [["a", "b"]] * 8
    assert seen("b") == [["b"]] * 8 and seen() == [[]] * 8


def test_near_copies_meet_by_counts_of_segments(spark):
    """Cells of keep_one's tables are bit counts of two-bit segments: texts whose bits are swapped within
    segments share them all; the exact distance of the fingerprints tells them apart (F7)."""
    rng = random.Random(5)
    words = [rng.getrandbits(64) for _ in range(simhash.WORDS)]
    odd = 0x5555555555555555
    swapped = [(w & odd) << 1 | w >> 1 & odd for w in words]
    other = [w ^ odd for w in words]  # every count changes
    rows = [(k, (10, [simhash._signed(w) for w in ws], [0] * simhash.SKETCH)) for k, ws in enumerate((words, swapped, other))]
    nodes = spark.createDataFrame(rows, "node long, detail struct<n:long,words:array<long>,sketch:array<long>>")
    points = simhash.similar_points(nodes, nodes.where("false").select("node", F.col("node").alias("root")))
    laid = simhash.similar_cells(points, list(enumerate(simhash.chosen_bits(1000))))
    cells = {k: {r["cell"] for r in laid.where(F.col("node") == k).collect()} for k in range(3)}
    assert len(cells[0]) == len(simhash.chosen_bits(1000)) and cells[0] == cells[1] and not cells[0] & cells[2]
    a, b = points.select(F.col("node").alias("a"), F.col("mark").alias("x")), points.select(F.col("node").alias("b"), F.col("mark").alias("y"))
    found = {(r["a"], r["b"]) for r in a.crossJoin(b).where(simhash.alike(F.col("x"), F.col("y"))).collect()}
    assert found == {(0, 0), (1, 1), (2, 2)}


def test_connected_copies_are_not_compared_again(spark, monkeypatch):
    """A group of near copies: pairs that an earlier round has connected are not made in a later one."""
    rng, made, written = random.Random(9), [], simhash.common.written
    words = [f"w{i}" for i in range(200)]
    docs = spark.createDataFrame([(i, " ".join(edited(rng, words, 2))) for i in range(400)], "doc_id long, text string")

    def counted(df, name):
        out = written(df, name)
        made.extend([out.count()] if name == "candidates" else [])
        return out

    monkeypatch.setattr(simhash.common, "written", counted)
    monkeypatch.setattr(simhash, "CELLS", 20_000, raising=False)
    assert [r["doc_id"] for r in simhash.keep_one(docs).collect()] == [0]
    # two comparisons a node and cell in the first round of eight tables, next to none later
    assert sum(made) < 2 * 8 * 400 and sum(made[2:]) < 400, made


def test_cells_of_a_text_do_not_grow_with_the_corpus(spark, monkeypatch):
    """A text lies in ANCHORS parts and few cells of crowds, not in tables that grow with the number of
    texts (pipeline)."""
    rng, laid, connected = random.Random(11), [], simhash.connected
    texts = [" ".join(f"w{rng.randrange(5000)}" for _ in range(30)) for _ in range(600)]
    docs = spark.createDataFrame([(i, t) for i, t in enumerate(texts + [t + " end" for t in texts[:50]])], "doc_id long, text string")
    monkeypatch.setattr(simhash, "connected", lambda cells, *a, **b: laid.append(cells.count()) or connected(cells, *a, **b))
    assert sorted(r["doc_id"] for r in simhash.keep_one(docs).collect()) == list(range(600))
    assert sum(laid) <= 4 * 650, laid


def test_crowds_that_share_a_passage(spark, monkeypatch):
    """Many unlike texts share a passage and so a part: near copies among them are found by tables of
    segments, without all pairs of the part (pipeline)."""
    rng = random.Random(12)
    passage = [f"p{i}" for i in range(60)]
    texts = {i: " ".join(passage + [f"w{rng.randrange(5000)}" for _ in range(60)]) for i in range(150)}
    texts |= {1000 + i: " ".join(edited(rng, texts[i].split(), 1)) for i in range(0, 150, 5)}
    crowds, connected = [], simhash.connected

    def seen(cells, *a, **b):
        out = connected(cells, *a, **b)
        crowds.extend([out[1].count()] if isinstance(out, tuple) else [])
        return out

    monkeypatch.setattr(simhash, "connected", seen)
    monkeypatch.setattr(simhash, "CROWD", 20, raising=False)
    monkeypatch.setattr(simhash, "CROWD_NEIGHBOURS", 4, raising=False)
    kept = {r["doc_id"] for r in simhash.keep_one(spark.createDataFrame(list(texts.items()), "doc_id long, text string")).collect()}
    assert kept == brute_kept(texts) and len(kept) == 150
    assert crowds and crowds[0] > 100, crowds


def test_units_encoded_in_runs(monkeypatch):
    """The pipeline's encoder hands on at most so many new units at once; ids stay the same (pipeline)."""
    from regionmine.llm import bpe, queries

    texts, sizes, solve = [" ".join(f"w{i * k}x" for i in range(40)) for k in (1, 7)] + ["", " \n a  b"], [], bpe.Codec._solve
    whole = [x.tolist() for x in bpe.codec_of(queries.RANKS, queries.PATTERN).encode(texts)]
    monkeypatch.setattr(bpe.Codec, "_solve", lambda self, units: sizes.append(len(units)) or solve(self, units))
    runs = [x.tolist() for x in bpe.codec_of(queries.RANKS, queries.PATTERN, 9).encode(texts)]
    assert runs == whole and max(sizes) <= 9
