"""The experiments on the given tables and on generated grids. Each returns rows (workload, task,
param, objective, cls, n, h, conf, gain, seconds, calls)."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import features, measures
from ..kernels import exact, hull
from ..kernels.core import fraction, gain, stamp
from ..operators import baselines, grid, mine, tree
from ..operators.bucketing import make_cuts
from ..sources import synth
from ..sources.tables import join_dimension, load, wide

SCHEMA = "workload string, task string, param string, objective string, cls string, n bigint, h double, conf double, gain double, seconds double, calls int"


def _rows(spark: SparkSession, rows: list[tuple]) -> DataFrame:
    return spark.createDataFrame([(w, t, str(p), o, c, int(n), float(h), (float(h) / int(n) if n else None), None if g is None else float(g), float(s), int(k)) for w, t, p, o, c, n, h, g, s, k in rows], SCHEMA)


def _named(found: DataFrame, workload: str) -> DataFrame:
    h = F.col("h").cast("double")
    return found.select(F.lit(workload).alias("workload"), "task", "param", "objective", "cls", "n", h.alias("h"), F.try_divide(h, F.col("n")).alias("conf"), F.col("gain").cast("double").alias("gain"), F.lit(None).cast("double").alias("seconds"), "calls")


SIDE = 20


def w1(spark, d):
    """Balance and tenure => an urgent large order."""
    c, n = features.customer_profile(spark, d), SIDE
    g = grid.build(c, "c_acctbal", "tenure", {"urgent": F.col("urgent")}, make_cuts(c, ["c_acctbal", "tenure"], n))
    rate = c.agg(F.avg(F.col("urgent").cast("int"))).first()[0] or 0.0
    above = str(round(min(1.0, rate * 1.1), 3))
    out = [mine.regions(g, "max_gain", cls, theta=above) for cls in ("rect", "xmono", "orthoconvex")] + [mine.regions(g, "widest", "xmono", theta=above), mine.regions(g, "purest", "xmono", share="1/10")]
    return _union([_named(x, "w1") for x in out])


def _union(frames: list[DataFrame]) -> DataFrame:
    out = frames[0]
    for f in frames[1:]:
        out = out.unionByName(f)
    return out


def _triangle(spark, d, n=None):
    items = load(spark, d, "lineitem")
    n = n or SIDE
    return grid.build(items, "l_quantity", "l_extendedprice", {"gold": F.expr("l_extendedprice > 2000 * l_quantity and l_returnflag <> 'N'")}, make_cuts(items, ["l_quantity", "l_extendedprice"], n))


def w2(spark, d):
    """A triangle in the plane: x-monotone regions fit it, rectangles do not."""
    g = _triangle(spark, d)
    return _union([_named(mine.regions(g, "max_gain", cls, theta="1/2"), "w2") for cls in ("rect", "xmono", "orthoconvex")])


def w3(spark, d):
    """Ranges of balance => segment, all three objectives."""
    c = load(spark, d, "customer")
    h = grid.histogram(c, "c_acctbal", {"building": F.col("c_mktsegment") == "BUILDING"}, make_cuts(c, ["c_acctbal"], 50))
    line = h.select("task", F.col("b").alias("bx"), F.lit(0).alias("by"), "n", "h")
    out = [mine.regions(line, "max_gain", "range", theta="1/5"), mine.regions(line, "widest", "range", theta="11/50"), mine.regions(line, "widest", "range", theta="2/5"), mine.regions(line, "purest", "range", least=200)]
    return _union([_named(x, "w3") for x in out])


def _timed(task: str, n, h, objective: str, cls: str, param: str) -> tuple:
    """One solve with its seconds, as a row without the workload."""
    share, theta = (param, None) if objective == "purest" else (None, param)
    began = time.perf_counter()
    region, calls = mine.find(n, h, objective, cls, theta=theta, share=share)
    seconds = time.perf_counter() - began
    st = stamp(n, h, region)
    g = None if theta is None else float(gain(st, fraction(theta)))
    return task, param, objective, cls, int(st[0]), float(st[1]), (float(st[1]) / st[0] if st[0] else None), g, seconds, int(calls)


TIMED = SCHEMA.split(", ", 1)[1]


def _spirals(spark: SparkSession, sizes: list[int], cases: list[tuple]) -> DataFrame:
    """Every (objective, param, class) on spiral grids of every size: a Spark task a case, which
    makes its grid and solves it."""
    names = TIMED.replace("task string, ", "").split(", ")

    def solve(batches):
        import pandas as pd

        for pdf in batches:
            rows = [_timed(f"spiral{r.size_}", *synth.spiral(r.size_), r.objective, r.cls, r.param) for r in pdf.itertuples()]
            yield pd.DataFrame(rows, columns=["task", *[x.split()[0] for x in names]])

    every = [(i, size, *case) for i, (size, case) in enumerate((size, case) for size in sizes for case in cases)]
    rows = spark.createDataFrame(every, "i int, size_ int, objective string, param string, cls string")
    return rows.repartitionByRange(len(every), "i").mapInPandas(solve, TIMED)


def _lineitem_grids(spark, d, sizes: list[int], cases: list[tuple]) -> DataFrame:
    """The same on grids of line items; each grid is counted once and solved by a task a case."""
    import pandas as pd

    items, out = load(spark, d, "lineitem"), []
    attrs = ["l_extendedprice", "l_shipdate_day"]
    items = items.withColumn("l_shipdate_day", F.datediff("l_shipdate", F.lit("1995-01-01")))
    for size in sizes:
        g = grid.build(items, *attrs, {f"dear{size}": F.expr("l_extendedprice > 2000 * l_quantity")}, make_cuts(items, attrs, size, "sketch"))
        cells = g.crossJoin(F.broadcast(spark.createDataFrame(cases, "objective string, param string, cls string")))

        def solve(pdf: pd.DataFrame) -> pd.DataFrame:
            n, h = grid.dense(pdf["bx"], pdf["by"], pdf["n"], pdf["h"])
            one = pdf.iloc[0]
            return pd.DataFrame([_timed(one["task"], n, h, one["objective"], one["cls"], one["param"])], columns=[x.split()[0] for x in TIMED.split(", ")])

        out.append(cells.groupBy("task", "objective", "param", "cls").applyInPandas(solve, TIMED))
    return _union(out)


def _sized(workload: str, sizes: list[int], cases: list[tuple], real: list[int] = ()):
    """``cases``: (objective, params, classes); ``real``: sizes of grids of line items."""
    each = [(objective, p, cls) for objective, params, classes in cases for p in params for cls in classes]

    def query(spark, d):
        found = _spirals(spark, sizes, each)
        if real:
            found = found.unionByName(_lineitem_grids(spark, d, list(real), each))
        return found.select(F.lit(workload).alias("workload"), *[x.split()[0] for x in TIMED.split(", ")])

    return query


SHARES, CONFIDENCES = ("1/10", "1/2", "9/10"), ("1/2", "7/10", "9/10")
SIDES = [20, 40, 60, 80, 100]
w5 = _sized("w5", SIDES, [("purest", SHARES, ["rect"])], [20, 60])
w6 = _sized("w6", SIDES, [("widest", CONFIDENCES, ["rect"])], [20, 60])
w8 = _sized("w8", [20, 50, 100, 200, 500, 1000], [("max_gain", ("1/10", "1/2", "9/10"), ["xmono"])])
w9 = _sized("w9", SIDES, [("purest", SHARES, ["xmono"]), ("widest", CONFIDENCES, ["xmono"])], [20, 60])
w10 = _sized("w10", SIDES, [("purest", ("1/2",), ["rect", "xmono"]), ("widest", ("7/10",), ["rect", "xmono"])], [20, 60])


def w4(spark, d):
    """Grids of line items by price and ship date, 5 to 100 a side: tuples, hits and confidence."""
    items = load(spark, d, "lineitem").withColumn("ship_day", F.datediff("l_shipdate", F.lit("1995-01-01")))
    attrs, out = ["l_extendedprice", "ship_day"], []
    for size in (5, 20, 50, 100):
        g = grid.build(items, *attrs, {"dear": F.expr("l_extendedprice > 2000 * l_quantity")}, make_cuts(items, attrs, size))
        sums = g.groupBy("task").agg(F.sum("n").alias("n"), F.sum("h").alias("h"))
        out.append(_named(sums.select(F.concat("task", F.lit(f"#{size}")).alias("task"), F.lit(str(size)).alias("param"), F.lit("all").alias("objective"), F.lit("grid").alias("cls"), "n", "h", F.lit(None).alias("gain"), F.lit(0).alias("calls")), "w4"))
    return _union(out)


def w7(spark, d):
    """Number of hull regions (param) and how dense their stamps lie (conf), on the spiral, on line
    items and on customers and orders. One task a grid."""
    synth.register(spark)
    grids = [spark.read.format("spiral").option("n", size).load() for size in (10, 20, 40)]
    c = features.customer_profile(spark, d)
    grids += [_triangle(spark, d), _triangle(spark, d, 40), grid.build(c, "c_acctbal", "tenure", {"urgent": F.col("urgent")}, make_cuts(c, ["c_acctbal", "tenure"], SIDE))]

    def solve(task, n, h):
        began = time.perf_counter()
        s = hull.Searcher(n, h)
        held = hull.corners(s)
        return [("w7", task, str(len(held)), "corners", "xmono", int(n.sum()), float(h.sum()), hull.density(held), None, time.perf_counter() - began, s.calls)]

    each = [g.withColumn("task", F.concat("task", F.lit(f"#{i}"))) for i, g in enumerate(grids)]
    return mine.solve_all(_union(each), solve, SCHEMA).withColumn("task", F.split("task", "#")[0])


#: Two shapes apart from each other.
BLOBS = "((l_quantity <= 17 and l_extendedprice < 35000) or (l_quantity > 34 and l_extendedprice > 70000)) and l_returnflag <> 'N'"


def w11(spark, d):
    """Secondary regions of two blobs in the plane of line items, and a sweep of 101 thresholds."""
    items, attrs = load(spark, d, "lineitem"), ["l_quantity", "l_extendedprice"]
    g = grid.build(items, *attrs, {"blobs": F.expr(BLOBS)}, make_cuts(items, attrs, 12))
    top = mine.top_k(g, 3, theta="1/2").select("task", F.col("rank").cast("string").alias("param"), F.lit("secondary").alias("objective"), F.lit("xmono").alias("cls"), "n", "h", (2 * F.col("h") - F.col("n")).alias("gain"), F.lit(1).alias("calls"))
    return _named(top, "w11").unionByName(_named(mine.sweep(g, [f"{k}/100" for k in range(101)]), "w11"))


def w12(spark, d):
    """Vectors: all 2,016 pairs of 64 dimensions, weak and planted targets. Best pair by Gini, then
    a region tree of two levels over all pairs and a tree of cuts, on balanced classes; error on a
    fifth of the rows that neither tree saw."""
    e = features.unnest_dims(load(spark, d, "embeddings"))
    dims = [f"e{i}" for i in range(64)]
    cuts = make_cuts(e, dims, 8, "sketch")
    out = []
    for name, target in (("label", F.col("label") < 5), ("planted", F.col("e0") + F.col("e1") > 0)):
        rows = features.balanced(e.withColumn("good", target), F.col("good"), "vec_id")
        held = F.pmod(F.xxhash64("vec_id"), F.lit(5)) == 0
        for kind, options in (("region", {"cls": "xmono"}), ("cut", {})):
            t = tree.fit(rows.where(~held), dims, F.col("good"), split=kind, impurity="gini", cuts=cuts, max_depth=2, purity=0.95, **options)
            root, (total, error) = t.nodes[0], t.evaluate(rows.where(held), F.col("good")).first()
            leaf = next((n for n in t.nodes if n.node == 2), root)
            out.append(("w12", f"{name}:{kind}:{root.attr_x},{root.attr_y}", f"leaves {sum(n.leaf for n in t.nodes)}", "error", "xmono" if kind == "region" else "cut", leaf.n, leaf.h, error, 0, 0))
    return _rows(spark, out)


def _trees(spark, workload: str, rows: DataFrame, attrs: list[str], target, key: str, numeric=False, **options):
    out = []
    found = tree.compare(rows, attrs, target, key, numeric=numeric, **options)
    total = rows.count()
    for kind in ("region", "cut"):
        out.append((workload, kind, f"leaves {found[kind + '_leaves']:.1f}", "error", kind, total, 0, found[kind], 0, 0))
    return _rows(spark, out)


def w12b(spark, d):
    """Customers by profile => a share of returned items in the top tenth: held-out error of region
    trees and of cut trees over five folds."""
    c = features.customer_profile(spark, d)
    o, items = load(spark, d, "orders"), load(spark, d, "lineitem")
    bought = join_dimension(items, o, items["l_orderkey"] == o["o_orderkey"], strategy="merge").groupBy(F.col("o_custkey").alias("k")).agg(
        F.count("*").alias("items"), F.avg("l_discount").alias("mean_discount"), F.avg(F.when(F.col("l_returnflag") == "R", 1.0).otherwise(0.0)).alias("returned")
    )
    c = c.join(bought, c["c_custkey"] == bought["k"])
    top = c.agg(F.percentile_approx("returned", 0.9, 10_000)).first()[0]
    c = c.withColumn("top", F.col("returned") >= F.lit(top))
    return _trees(spark, "w12b", c, ["tenure", "mean_price", "orders", "items", "mean_discount", "c_acctbal"], F.col("top"), "c_custkey", max_depth=2, purity=0.97)


def w13(spark, d):
    """Weeks: held-out squared error of regression trees on revenue (millions) from ten measures."""
    w = features.weekly(spark, d).withColumn("y", F.col("revenue_cents") / 1e8)
    return _trees(spark, "w13", w, ["week", "month", "year", "items", "orders", "customers", "mean_qty", "mean_discount", "mean_tax", "max_price"], "y", "week", True, max_depth=2, buckets=8)


def w13b(spark, d):
    """Parts: a sawtooth target, where regions beat cuts."""
    return _trees(spark, "w13b", load(spark, d, "part"), ["p_partkey", "p_size"], "p_retailprice", "p_partkey", True, max_depth=2)


def w14(spark, d):
    """Basket rules between part types and brands of an order."""
    items, part = load(spark, d, "lineitem"), load(spark, d, "part")
    joined = join_dimension(items, part, items["l_partkey"] == part["p_partkey"])
    baskets = joined.select("l_orderkey", F.explode(F.array("p_type", "p_brand")).alias("item"))
    r = baselines.boolean_rules(baskets, "l_orderkey", "item", max(1, load(spark, d, "orders").count() // 50), 0.4, 3)
    return r.select(F.lit("w14").alias("workload"), F.concat_ws("=>", "lhs", "target").alias("task"), F.lit("0.4").alias("param"), F.lit("boolean").alias("objective"), F.lit("rule").alias("cls"), F.col("support").alias("n"), F.col("hit").cast("double").alias("h"), F.col("confidence").alias("conf"), F.lit(None).cast("double").alias("gain"), F.lit(None).cast("double").alias("seconds"), F.lit(None).cast("int").alias("calls"))


def conditions(spark: SparkSession, d: str) -> dict:
    """Some forty conditions on the wide relation: flags, segments, priorities, statuses, regions,
    part types and brands, and two derived ones."""
    out = {f"flag{v}": F.col("l_returnflag") == v for v in "ANR"} | {f"status{v}": F.col("l_linestatus") == v for v in "FO"} | {f"order{v}": F.col("o_orderstatus") == v for v in "FOP"}
    for table, column in (("customer", "c_mktsegment"), ("orders", "o_orderpriority"), ("region", "r_name"), ("part", "p_type"), ("part", "p_brand")):
        # a fixed, small domain of each column
        values = [r[0] for r in load(spark, d, table).select(column).where(F.col(column).isNotNull()).distinct().orderBy(column).limit(12).collect()]
        out |= {f"{column[2:]}{i}": F.col(column) == v for i, v in enumerate(values)}
    return out | {"dear": F.col("l_extendedprice") > 2000 * F.col("l_quantity"), "late": F.datediff("l_shipdate", "o_orderdate") > 60}


def w15(spark, d):
    """Many attributes and conditions over the wide relation: every pair of twelve attributes, every
    condition, the twenty regions of largest gain."""
    day = lambda c: F.datediff(c, F.lit("1995-01-01"))
    rows = wide(spark, d).withColumns({"ship_day": day("l_shipdate"), "order_day": day("o_orderdate"), "unit_price": F.try_divide("l_extendedprice", "l_quantity")})
    attrs = ["l_quantity", "l_extendedprice", "l_discount", "l_tax", "o_totalprice", "c_acctbal", "p_size", "p_retailprice", "s_acctbal", "ship_day", "order_day", "unit_price"]
    g = grid.build_all(rows, attrs, conditions(spark, d), make_cuts(rows, attrs, 10, "sketch"))
    return mine.top_rules(_named(mine.regions(g, "max_gain", "xmono", theta="1/2").where("gain > 0"), "w15").withColumn("status", F.lit("found")), 20).drop("status")


def w16(spark, d):
    """Other tables: documents, conversations, pages, events."""
    docs = features.text(load(spark, d, "documents").join(load(spark, d, "labels"), "doc_id"))
    talk = features.text(load(spark, d, "conversations"))
    pages = features.pages(load(spark, d, "pages"))
    events = load(spark, d, "events").withColumn("hour", F.hour("ts"))
    items = features.text(load(spark, d, "benchmark"))
    lengths = grid.histogram(items, "n_words", {"long": F.col("n_length") > 200}, make_cuts(items, ["n_words"], 6))
    out = [lengths.select(F.lit("w16").alias("workload"), F.concat("task", F.lit("#"), "b").alias("task"), F.lit(None).cast("string").alias("param"), F.lit("histogram").alias("objective"), F.lit("range").alias("cls"), "n", F.col("h").cast("double").alias("h"), F.try_divide(F.col("h").cast("double"), F.col("n")).alias("conf"), *[F.lit(None).cast("double").alias(c) for c in ("gain", "seconds")], F.lit(0).alias("calls"))]
    for rows, a, b, name, target, n in ((docs, "n_chars", "n_words", "toxic", F.col("toxic") == 1, 6), (docs, "n_chars", "n_words", "quality", F.col("quality") == 1, 6), (talk, "turn", "n_length", "user", F.col("role") == "user", 8), (pages, "html_length", "links", "en", F.col("english"), 5), (events, "hour", "value", "purchase", F.col("event_type") == "purchase", 8)):
        out.append(_named(mine.regions(grid.build(rows, a, b, {name: target}, make_cuts(rows, [a, b], n)), "max_gain", "xmono", theta="1/2"), "w16"))
    return _union(out)


def w17(spark, d):
    """Ranges of balance: the exact widest one beside the hull corners that a search would see, each corner with
    its gain at 1/5. Splits of customers by balance and nation under two impurities, and of parts by the
    variance of their price that is left."""
    c, p = load(spark, d, "customer"), load(spark, d, "part")
    target = {"building": F.col("c_mktsegment") == "BUILDING"}
    h = grid.histogram(c, "c_acctbal", target, make_cuts(c, ["c_acctbal"], 13))
    line = h.select("task", F.col("b").alias("bx"), F.lit(0).alias("by"), "n", "h")
    out = [_named(mine.regions(line, "widest", "range", theta="1/5"), "w17")]
    corners = mine.hull_corners(line, "range").select("task", F.concat(F.lit("corner"), "rank").alias("param"), F.lit("corners").alias("objective"), F.lit("range").alias("cls"), "n", "h", (5 * F.col("h") - F.col("n")).alias("gain"), F.lit(1).alias("calls"))
    out.append(_named(corners, "w17"))
    attrs, sized = ["c_acctbal", "c_nationkey"], ["p_partkey", "p_size"]
    plane = grid.build(c, *attrs, target, make_cuts(c, attrs, 8))
    prices = grid.build_numeric(p, *sized, F.round(F.col("p_retailprice") * 10), make_cuts(p, sized, 10)).select("task", "bx", "by", "n", F.col("sy").cast("long").alias("h"), "syy")
    for g, kind in ((plane, "gini"), (plane, "entropy"), (prices, "variance")):
        split = mine.best_splits(g, kind, "orthoconvex")
        out.append(_named(split.select("task", F.col("kind").alias("param"), F.lit("split").alias("objective"), "cls", "n", "h", F.col("impurity").alias("gain"), "calls"), "w17"))
    return _union(out)


def approximation_gap(spark, d):
    """How far hull answers fall short of exact ones, over all customers on a small grid."""
    c = load(spark, d, "customer")
    g = grid.build(c, "c_acctbal", "c_nationkey", {"c": F.col("c_mktsegment") == "BUILDING"}, make_cuts(c, ["c_acctbal", "c_nationkey"], 4))
    theta = "1/4"

    def solve(task, n, h):
        return [(task, (exact.widest_undominated(n, h, theta) or (None,))[0])]

    best = mine.solve_all(g, solve, "task string, exact_n bigint")
    found = mine.regions(g, "widest", theta=theta).withColumn("n", F.when(F.col("status") == "found", F.col("n")))
    return found.join(best, "task").select("task", "n", "exact_n", F.round(1 - F.coalesce("n", F.lit(0)) / F.col("exact_n"), 6).alias("gap"))


def stability_under_sampling(spark, d):
    """Similarity of the regions of a class found on half samples and on all rows."""
    items = load(spark, d, "lineitem")
    cuts = make_cuts(items, ["l_quantity", "l_extendedprice"], 8)
    c = F.expr("l_extendedprice > 2000 * l_quantity and l_returnflag <> 'N'")

    def arrays(rows):
        p = grid.build(rows, "l_quantity", "l_extendedprice", {"c": c}, cuts).toPandas()  # 64 cells
        return grid.dense(p["bx"], p["by"], p["n"], p["h"], shape=(8, 8))

    n, h = arrays(items)
    half = arrays(items.where(F.pmod(F.xxhash64("l_orderkey"), F.lit(2)) == 0))
    rows = []
    for cls in ("rect", "xmono", "orthoconvex"):
        one, other = (mine.find(a, b, "max_gain", cls, theta="1/2")[0] for a, b in ((n, h), half))
        rows.append((cls, float(measures.stability(n, one, other)), float(measures.roughness(one))))
    return spark.createDataFrame(rows, "cls string, stability double, roughness double")


def queries() -> dict:
    named = {k: v for k, v in globals().items() if k[0] == "w" and k[1:2].isdigit()}
    return dict(sorted(named.items(), key=lambda x: (int("".join(filter(str.isdigit, x[0]))), x[0]))) | {"approximation_gap": approximation_gap, "stability_under_sampling": stability_under_sampling}


