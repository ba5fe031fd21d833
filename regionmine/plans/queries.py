"""The queries of the engine: each method, variant, baseline, measure and surrounding operator on
the given tables, over whole tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import conditions as C
from ..functions import features, measures, viz
from ..operators import baselines, grid, mine, native, region, tree
from ..operators.bucketing import assign, assign_join, make_cuts
from ..sources import synth
from ..sources.tables import load

TRIANGLE = "l_extendedprice > 2000 * l_quantity and l_returnflag <> 'N'"
QTY, PRICE = "l_quantity", "l_extendedprice"
REGION = [(0, 0, 2), (1, 1, 4), (2, 2, 6), (3, 3, 7)]


def _items(spark, d):
    return load(spark, d, "lineitem")


def _qty_grid(spark, d, n=8, objectives=None):
    items = _items(spark, d)
    cuts = make_cuts(items, [QTY, PRICE], n)
    return grid.build(items, QTY, PRICE, objectives or {"c": F.expr(TRIANGLE)}, cuts), cuts, items


def _tiny_grid(spark, d):
    """customer: 4 x 4 buckets of balance and nation, BUILDING segment."""
    c = load(spark, d, "customer")
    cuts = make_cuts(c, ["c_acctbal", "c_nationkey"], 4)
    return grid.build(c, "c_acctbal", "c_nationkey", {"c": F.col("c_mktsegment") == "BUILDING"}, cuts)


def _balance(spark, d, n=50):
    c = load(spark, d, "customer")
    return grid.histogram(c, "c_acctbal", {"c": F.col("c_mktsegment") == "BUILDING"}, make_cuts(c, ["c_acctbal"], n))


def _line(hist: DataFrame) -> DataFrame:
    return hist.select("task", F.col("b").alias("bx"), F.lit(0).alias("by"), "n", "h")


def _region():
    """A region as text: column:low-high, by column."""
    part = lambda i: F.concat_ws("", i["bx"].cast("string"), F.lit(":"), i["lo"].cast("string"), F.lit("-"), i["hi"].cast("string"))
    return F.array_join(F.transform("intervals", part), " ").alias("region")


def _found(regions: DataFrame) -> DataFrame:
    """The regions that were found: where none qualifies the SQL has no row."""
    return regions.where("status = 'found'")


def _rect(found: DataFrame) -> DataFrame:
    """The corners of a rectangle, its support and hits."""
    first, last = F.element_at("intervals", 1), F.element_at("intervals", -1)
    return found.select(first["bx"].alias("c1"), last["bx"].alias("c2"), first["lo"].alias("r1"), first["hi"].alias("r2"), "n", "h")


def _line_ends(found: DataFrame) -> DataFrame:
    return found.select(F.element_at("intervals", 1)["bx"].alias("lo"), F.element_at("intervals", -1)["bx"].alias("hi"), "n", "h")


def rule_stats_bool(spark, d):
    return measures.rule_stats(_items(spark, d), C.equals("l_linestatus", "F"), C.equals("l_returnflag", "R"))


def rule_stats_range(spark, d):
    return measures.rule_stats(_items(spark, d), C.in_range(QTY, 10, 30), C.equals("l_returnflag", "R"))


def rule_stats_rect(spark, d):
    return measures.rule_stats(_items(spark, d), C.all_of(C.in_range(QTY, 10, 30), C.in_range(PRICE, 20000, 60000)), C.equals("l_returnflag", "R"), base=C.negate(C.equals("l_linestatus", "X")))


def rule_stats_region(spark, d):
    _, cuts, items = _qty_grid(spark, d)
    return region.recount(items, REGION, QTY, PRICE, F.expr(TRIANGLE), cuts)


def histogram_qty(spark, d):
    items = _items(spark, d)
    return grid.histogram(items, QTY, {"c": F.expr(TRIANGLE)}, make_cuts(items, [QTY], 8)).select("b", "n", "h")


def grid_qty_price(spark, d):
    return _qty_grid(spark, d)[0].select("bx", "by", "n", "h")


ATTRS = ["l_quantity", "l_extendedprice", "l_discount", "l_tax"]
OBJECTIVES = {"r": "l_returnflag = 'R'", "f": "l_linestatus = 'F'"}


def grid_pairs_gsets(spark, d):
    items = _items(spark, d)
    return grid.build_all(items, ATTRS, {k: F.expr(v) for k, v in OBJECTIVES.items()}, make_cuts(items, ATTRS, 6), method="gsets")


def grid_pairs_dense(spark, d):
    items = _items(spark, d)
    return grid.build_dense(items, ATTRS, F.expr(OBJECTIVES["r"]), make_cuts(items, ATTRS, 6))


def grid_numeric_part(spark, d):
    p = load(spark, d, "part").withColumn("y", F.round(F.col("p_retailprice") * 10))
    return grid.build_numeric(p, "p_partkey", "p_size", "y", make_cuts(p, ["p_partkey", "p_size"], 6)).select("bx", "by", "n", "sy", "syy")


def grid_merged(spark, d):
    items = _items(spark, d)
    cuts = make_cuts(items, [QTY, PRICE], 8)
    parts = [grid.build(items.where(w), QTY, PRICE, {"c": F.expr(TRIANGLE)}, cuts) for w in ("l_tax < 0.04", "l_tax >= 0.04")]
    return grid.merge(*parts).select("bx", "by", "n", "h")


def bucket_join(spark, d):
    items = _items(spark, d)
    cuts = make_cuts(items, [QTY], 8)
    return assign_join(items, QTY, cuts[QTY]).groupBy(F.col(f"b_{QTY}").alias("b")).agg(F.count("*").alias("n"))


def grid_pivot(spark, d):
    return grid.pivot(_qty_grid(spark, d)[0], "n", list(range(8))).select("by", *[F.col(str(i)).alias(f"c{i}") for i in range(8)])


def range_gain(spark, d):
    return native.range_max_gain(_balance(spark, d), "1/5").select("gain", "n", "h")


def range_gain_quadratic(spark, d):
    p = native.range_pairs(_balance(spark, d)).withColumn("gain", measures.gain("n", "h", "1/5"))
    return p.agg(F.max_by(F.struct("gain", "n", "h"), F.struct("gain", "n")).alias("r")).select("r.*")


def _range_kernel(kernel):
    def query(spark, d):
        return mine.regions(_line(_balance(spark, d)), "max_gain", "range", theta="1/5", kernel=kernel).select("n", "h", F.col("gain").cast("long").alias("gain"))

    return query


def range_widest(spark, d):
    return _line_ends(_found(mine.regions(_line(_balance(spark, d)), "widest", "range", theta="11/50")))


def range_purest(spark, d):
    return _line_ends(_found(mine.regions(_line(_balance(spark, d)), "purest", "range", least=200)))


def rect_gain(spark, d):
    found = native.rect_max_gain(_qty_grid(spark, d)[0], "1/2", 8)
    return found.select(F.col("lo").alias("c1"), F.col("hi").alias("c2"), "r1", "r2", "n", "h")


def rect_gain_kernel(spark, d):
    return _rect(mine.regions(_qty_grid(spark, d)[0], "max_gain", "rect", theta="1/2"))


def rect_gain_naive(spark, d):
    return _rect(baselines.rect_naive(_qty_grid(spark, d)[0], "1/2"))


def rect_widest(spark, d):
    return _rect(_found(mine.regions(_qty_grid(spark, d)[0], "widest", "rect", theta="3/5")))


def rect_purest(spark, d):
    return _rect(_found(mine.regions(_qty_grid(spark, d)[0], "purest", "rect", share="1/10")))


def _xmono(kernel=None, theta="1/2", side="upper", cls="xmono"):
    def query(spark, d):
        found = mine.regions(_qty_grid(spark, d)[0], "max_gain", cls, theta=theta, kernel=kernel, side=side)
        return found.select(_region(), "n", "h", (2 * F.col("h") - F.col("n")).alias("gain"))

    return query


def xmono_gain_y(spark, d):
    flipped = _qty_grid(spark, d)[0].select("task", F.col("by").alias("bx"), F.col("bx").alias("by"), "n", "h")
    return mine.regions(flipped, "max_gain", theta="1/2").select(_region(), "n", "h", (2 * F.col("h") - F.col("n")).alias("gain"))


def xmono_smoothed(spark, d):
    """The region of largest gain and what is left of the gain once its outline is smoothed."""
    g = _qty_grid(spark, d)[0]
    return region.smoothed(mine.regions(g, "max_gain", theta="1/2"), g).select("n", "h", "smooth_n", "smooth_h")


def xmono_binarised(spark, d):
    """A numeric target cut in two and mined as a condition: the naive way, for comparison."""
    p = load(spark, d, "part")
    attrs = ["p_partkey", "p_size"]
    g = grid.build(p, *attrs, {"dear": baselines.binarised("p_retailprice", 950.0)}, make_cuts(p, attrs, 8))
    return mine.regions(g, "max_gain", theta="1/2").select("n", "h", (2 * F.col("h") - F.col("n")).alias("gain"))


def _sweep_qty(cls):
    def query(spark, d):
        return mine.sweep(_qty_grid(spark, d)[0], THETAS, cls).select(_percent(), (50 * F.col("h")).alias("h50"), "n").select("p", (F.col("h50") - F.col("p") * F.col("n")).alias("gain"))

    return query


def _percent():
    return F.expr("cast(cast(split(param, '/')[0] as int) * 50 div cast(coalesce(try_element_at(split(param, '/'), 2), '1') as int) as int)").alias("p")


def xmono_exact_widest(spark, d):
    return mine.exact_stamps(_tiny_grid(spark, d), "widest", theta="1/4").where("n is not null").select("n", "h")


def xmono_exact_purest(spark, d):
    return mine.exact_stamps(_tiny_grid(spark, d), "purest", least=60).where("n is not null").select("n", "h")


def hull_vertices(spark, d):
    return mine.hull_corners(_tiny_grid(spark, d)).select("n", "h")


def hull_widest(spark, d):
    return _found(mine.regions(_tiny_grid(spark, d), "widest", theta="9/40")).select("n", "h")


def hull_widest_bisect(spark, d):
    return _found(mine.regions(_tiny_grid(spark, d), "widest", theta="9/40", search="bisect")).select("n", "h")


def hull_purest(spark, d):
    return _found(mine.regions(_tiny_grid(spark, d), "purest", share="1/4")).select("n", "h")


def hull_bracket(spark, d):
    return mine.hull_bracket(_tiny_grid(spark, d), "widest", theta="9/40").where("n is not null and fail_n is not null").select("n", "h", "fail_n", "fail_h")


THETAS = [f"{k}/50" for k in range(51)]


def hull_sweep(spark, d):
    found = mine.sweep(_tiny_grid(spark, d), THETAS)
    return found.select(_percent(), "n", "h").select("p", (50 * F.col("h") - F.col("p") * F.col("n")).alias("gain"))


def hull_sweep_join(spark, d):
    thetas = spark.createDataFrame([(k, 50) for k in range(51)], "p int, q int")
    return mine.sweep_join(mine.hull_corners(_tiny_grid(spark, d)), thetas).select("p", F.col("gain").cast("long").alias("gain"))


def hull_lookup(spark, d):
    thetas = spark.createDataFrame([(k, 50) for k in range(51)], "p int, q int")
    return mine.lookup(mine.hull_corners(_tiny_grid(spark, d)), thetas).select("p", (50 * F.col("h") - F.col("p") * F.col("n")).alias("gain"))


def hull_collected(spark, d):
    rows = mine.collected(mine.hull_corners(_tiny_grid(spark, d)))
    return rows.select(F.array_join(F.transform("corners", lambda c: F.concat_ws("/", c["h"].cast("string"), c["n"].cast("string"))), " ").alias("corners"))


def hull_refined(spark, d):
    return mine.refined(_tiny_grid(spark, d), "9/40").select("status", "n", "h")


def orthoconvex_gain(spark, d):
    return mine.regions(_tiny_grid(spark, d), "max_gain", "orthoconvex", theta="1/5").select(F.col("gain").cast("long").alias("gain"))


def orthoconvex_gain_qty(spark, d):
    return _xmono(cls="orthoconvex")(spark, d)


def orthoconvex_widest(spark, d):
    return _found(mine.regions(_qty_grid(spark, d)[0], "widest", "orthoconvex", theta="3/5")).select("n", "h")


def orthoconvex_purest(spark, d):
    return _found(mine.regions(_qty_grid(spark, d)[0], "purest", "orthoconvex", share="1/10")).select("n", "h")


def xmono_widest_qty(spark, d):
    return _found(mine.regions(_qty_grid(spark, d)[0], "widest", theta="3/5")).select("n", "h")


def xmono_purest_qty(spark, d):
    return _found(mine.regions(_qty_grid(spark, d)[0], "purest", share="1/10")).select("n", "h")


#: Two shapes apart from each other.
TWO = "((l_quantity <= 20 and l_extendedprice < 30000) or (l_quantity > 35 and l_extendedprice > 55000)) and l_returnflag <> 'N'"


def secondary_top3(spark, d):
    g = _qty_grid(spark, d, objectives={"c": F.expr(TWO)})[0]
    return mine.top_k(g, 3, theta="1/2").select("rank", _region(), "n", "h")


def secondary_zero(spark, d):
    g = _qty_grid(spark, d, objectives={"c": F.expr(TWO)})[0]
    return mine.top_k(g, 3, theta="1/2", mode="zero").select("rank", "n", "h")


def cell_threshold(spark, d):
    return baselines.cell_threshold(_qty_grid(spark, d)[0], "1/2").select("bx", "by", "n", "h")


def column_union(spark, d):
    return baselines.column_union(_qty_grid(spark, d)[0], "1/2").select("bx", "gain")


def positive_bound(spark, d):
    return measures.positive_bound(_qty_grid(spark, d)[0], "1/2").select("bound")


def _split(kind, strategy="enumerate"):
    def query(spark, d):
        return mine.best_splits(_tiny_grid(spark, d), kind, "xmono", "both", strategy).select(F.round("impurity", 9).alias("impurity"))

    return query


def split_variance(spark, d):
    p = load(spark, d, "part").withColumn("y", F.round(F.col("p_retailprice") * 10))
    g = grid.build_numeric(p, "p_partkey", "p_size", "y", make_cuts(p, ["p_partkey", "p_size"], 10)).select("task", "bx", "by", "n", F.col("sy").cast("long").alias("h"), "syy")
    rows = p.agg(F.count("*").alias("rows"))
    found = mine.best_splits(g, "variance", "orthoconvex").crossJoin(F.broadcast(rows))
    return found.select(F.round("impurity", 6).alias("impurity"), F.least(F.col("n"), F.col("rows") - F.col("n")).alias("smaller"))


def best_pair(spark, d):
    items = _items(spark, d)
    grids = grid.build_all(items, ATTRS, {"f": F.expr(TRIANGLE)}, make_cuts(items, ATTRS, 8))
    found = mine.best_pair(mine.best_splits(grids, "gini", "xmono"))
    return found.select("task", F.round("impurity", 9).alias("impurity"), F.least(F.col("n"), F.lit(items.count()) - F.col("n")).alias("smaller"))


def measures_columns(spark, d):
    g = _qty_grid(spark, d)[0]
    total = g.agg(F.sum("n").alias("rows"), F.sum("h").alias("hits"))
    return g.crossJoin(F.broadcast(total)).select("bx", "by", *[F.round(measures.split_impurity(F.col("n"), F.col("h"), F.col("rows"), F.col("hits"), k), 9).alias(k) for k in ("entropy", "gini", "variance")])


def _tree(**options):
    def query(spark, d):
        items = _items(spark, d)
        cuts = make_cuts(items, ATTRS[:3], 8)
        options.setdefault("max_depth", 2)
        # a split and its complement are as pure as each other: sides are not told apart
        return tree.fit(items, ATTRS[:3], F.expr(TRIANGLE), cuts=cuts, **options).table(spark).select("depth", "n", F.col("h").cast("long").alias("h"), "leaf")

    return query


def cut_tree_root(spark, d):
    items = _items(spark, d)
    t = tree.fit(items, [QTY], F.expr(TRIANGLE), split="cut", cuts=make_cuts(items, [QTY], 8), max_depth=1, impurity="gini")
    return t.table(spark).select("node", "n", F.col("h").cast("long").alias("h"))


def tree_predict_counts(spark, d):
    items = _items(spark, d)
    t = tree.fit(items, [QTY, PRICE], F.expr(TRIANGLE), cuts=make_cuts(items, [QTY, PRICE], 8), max_depth=2, cls="xmono")
    return t.predict(items).groupBy("leaf").agg(F.count("*").alias("rows"), F.round(F.avg("prediction"), 9).alias("prediction"))


def regtree_nodes(spark, d):
    p = load(spark, d, "part")
    attrs = ["p_partkey", "p_size"]
    return tree.fit(p, attrs, "p_retailprice", cuts=make_cuts(p, attrs, 10), numeric=True, max_depth=2).table(spark).select("node", "side", "depth", "n", F.round("mean", 6).alias("mean"), "leaf")


def regtree_range_nodes(spark, d):
    p = load(spark, d, "part").withColumn("y", F.round(F.col("p_retailprice") * 10))
    attrs = ["p_partkey", "p_size"]
    t = tree.fit(p, attrs, "y", split="range", cuts=make_cuts(p, attrs, 10), numeric=True, max_depth=2)
    return t.table(spark).select("depth", "n", F.round("mean", 6).alias("mean"), "leaf")


def boolean_rules(spark, d):
    items, part = load(spark, d, "lineitem"), load(spark, d, "part")
    baskets = items.join(F.broadcast(part) if part.count() <= 1_000_000 else part, items["l_partkey"] == part["p_partkey"])
    n = load(spark, d, "orders").count()
    return baselines.boolean_rules(baskets, "l_orderkey", "p_type", max(1, n // 20), 0.3, 2).select("lhs", "target", "support", "hit", F.round("confidence", 9).alias("confidence"))


def raw_rgb(spark, d):
    return viz.raw_rgb(_qty_grid(spark, d)[0]).drop("task")


def scaled_rgb(spark, d):
    return viz.scaled_rgb(_qty_grid(spark, d)[0]).drop("task")


def weekly_rollup(spark, d):
    w = features.weekly(spark, d)
    return w.select("week", "month", "year", "items", "orders", "customers", F.round("mean_qty", 6).alias("mean_qty"), "max_price", "revenue_cents")


def customer_profile(spark, d):
    return features.customer_profile(spark, d).select("c_custkey", "tenure", "urgent", "orders")


def credit_balanced(spark, d):
    e = features.unnest_dims(load(spark, d, "embeddings"), dims=2).withColumn("good", F.col("e0") + F.col("e1") > 0)
    return features.balanced(e, F.col("good"), "vec_id").groupBy("good").agg(F.count("*").alias("n"))


def events_windows(spark, d):
    e = load(spark, d, "events").withColumns({"bx": F.hour("ts"), "by": F.floor(F.col("value") / 100).cast("int"), "day": F.date_format("ts", "yyyy-MM-dd")})
    return e.groupBy("day", "bx", "by").agg(F.count("*").alias("n"), F.count_if(F.col("event_type") == "purchase").alias("h"))


def events_sessions(spark, d):
    e = load(spark, d, "events").withColumn("t", F.col("ts").cast("timestamp"))
    s = e.groupBy("user_id", F.session_window("t", "6 hours")).agg(F.count("*").alias("n"))
    return s.groupBy("user_id").agg(F.count("*").alias("sessions"), F.max("n").alias("longest"))


def asof_events(spark, d):
    e = features.asof(load(spark, d, "events"), "user_id", "ts", "event_type", "purchase", "event_id")
    return e.select("event_id", (F.unix_timestamp(F.col("ts").cast("timestamp")) - F.unix_timestamp(F.col("asof_ts").cast("timestamp"))).alias("since"))


def events_after_purchase(spark, d):
    e = load(spark, d, "events")
    return features.interval_pairs(e.where("event_type = 'purchase'"), e.where("event_type <> 'purchase'"), "user_id", "ts", 60).groupBy(F.col("k").alias("user_id")).agg(F.count("*").alias("pairs"))


def events_trailing(spark, d):
    e = features.trailing(features.props(load(spark, d, "events")), "user_id", "ts", "k", 7)
    return e.select("event_id", F.col("trailing_k").alias("trailing"))


def weekly_lags(spark, d):
    return features.lags(features.weekly(spark, d), "week", ["revenue_cents"]).select("week", F.col("change_revenue_cents").alias("change"))


def docs_toxic_grid(spark, d):
    docs, labels = load(spark, d, "documents"), load(spark, d, "labels")
    rows = features.text(docs.join(labels, "doc_id"))
    cuts = make_cuts(rows, ["n_chars", "n_words"], 6)
    return grid.build(rows, "n_chars", "n_words", {"toxic": F.col("toxic") == 1, "quality": F.col("quality") == 1}, cuts).select(F.split("task", "=>")[1].alias("objective"), "bx", "by", "n", "h")


def _conv(spark, d):
    rows = features.text(load(spark, d, "conversations"))
    return grid.build(rows, "turn", "n_length", {"user": F.col("role") == "user"}, make_cuts(rows, ["turn", "n_length"], 8))


def conv_role_gain(spark, d):
    return mine.regions(_conv(spark, d), "max_gain", theta="1/2").select((2 * F.col("h") - F.col("n")).alias("gain"))


def pages_grid(spark, d):
    rows = features.pages(load(spark, d, "pages"))
    return grid.build(rows, "html_length", "links", {"en": F.col("english")}, make_cuts(rows, ["html_length", "links"], 5)).select("bx", "by", "n", "h")


def _fixed(spark):
    return spark.createDataFrame([("fixed", [(c, a, b) for c, a, b in REGION])], f"task string, intervals {mine.INTERVALS}")


def region_semi_join(spark, d):
    _, cuts, items = _qty_grid(spark, d)
    return region.inside_join(assign(items, cuts), QTY, PRICE, _fixed(spark)).groupBy("l_returnflag").agg(F.count("*").alias("n"))


def region_anti_join(spark, d):
    _, cuts, items = _qty_grid(spark, d)
    return region.inside_join(assign(items, cuts), QTY, PRICE, _fixed(spark), "left_anti").groupBy("l_returnflag").agg(F.count("*").alias("n"))


def set_diff_regions(spark, d):
    g = _qty_grid(spark, d)[0]
    wide, narrow = (baselines.cell_threshold(g, t).select("bx", "by") for t in ("1/2", "3/5"))
    return wide.exceptAll(narrow)


def cube_conf(spark, d):
    return measures.confidence_cube(_items(spark, d), C.in_range(QTY, 10, 30), F.expr(TRIANGLE), ["l_returnflag", "l_linestatus"]).select("l_returnflag", "l_linestatus", "level", "support", "hit")


def rollup_conf(spark, d):
    return measures.confidence_cube(_items(spark, d), C.in_range(QTY, 10, 30), F.expr(TRIANGLE), ["l_returnflag", "l_linestatus"], rollup=True).select("l_returnflag", "l_linestatus", "level", "support", "hit")


def side_stats(spark, d):
    p = load(spark, d, "part")
    return measures.side_stats(p, C.in_range("p_size", 10, 20), "p_retailprice", "p_partkey").select("inside", "n", *[F.round(c, 6).alias(c) for c in ("mean", "variance", "corr")])


def spiral_grid(spark, d):
    """Line items dealt to the 20 x 20 cells of a plane by quantity and price, each cell with its rows, its hits
    and its place along a spiral from the corner to the centre."""
    g = _qty_grid(spark, d, 20)[0]
    return synth.along_spiral(g, 20).select("bx", "by", "step", "n", "h")


def sketch_cuts(spark, d):
    items = _items(spark, d)
    cuts = make_cuts(items, [QTY, PRICE], 20, "sketch")
    return spark.createDataFrame([(a, i, float(v)) for a, c in cuts.items() for i, v in enumerate(c)], "attr string, i int, cut double")


NAMED = {
    "range_gain_linear": _range_kernel("linear"), "range_gain_cubic": _range_kernel("cubic"), "range_gain_divide": _range_kernel("divide"),
    "xmono_gain": _xmono(), "xmono_gain_monotone": _xmono("monotone"), "xmono_gain_dense": _xmono("dense"), "xmono_gain_low": _xmono(side="lower"),
    "split_entropy": _split("entropy"), "split_gini": _split("gini"), "split_gini_bound": _split("gini", "bound"),
    "tree_nodes": _tree(cls="xmono"), "tree_nodes_orthoconvex": _tree(), "range_tree_nodes": _tree(split="range"), "cut_tree_nodes": _tree(split="cut"),
    "tree_root_xmono": _tree(cls="xmono", max_depth=1), "tree_root_orthoconvex": _tree(max_depth=1), "xmono_sweep_qty": _sweep_qty("xmono"), "orthoconvex_sweep_qty": _sweep_qty("orthoconvex"),
}


def queries() -> dict:
    plain = (
        rule_stats_bool, rule_stats_range, rule_stats_rect, rule_stats_region, histogram_qty, grid_qty_price, grid_pairs_gsets, grid_pairs_dense, grid_numeric_part,
        grid_merged, bucket_join, grid_pivot, range_gain, range_gain_quadratic, range_widest, range_purest, rect_gain, rect_gain_kernel, rect_gain_naive, rect_widest, rect_purest, xmono_gain_y, xmono_smoothed, xmono_binarised, xmono_widest_qty, xmono_purest_qty,
        xmono_exact_widest, xmono_exact_purest, hull_vertices, hull_widest, hull_widest_bisect, hull_purest, hull_bracket, hull_sweep, hull_sweep_join, hull_lookup, hull_collected, hull_refined, orthoconvex_gain,
        orthoconvex_gain_qty, orthoconvex_widest, orthoconvex_purest, secondary_top3, secondary_zero, cell_threshold, column_union, positive_bound, split_variance, best_pair,
        measures_columns, cut_tree_root, tree_predict_counts, regtree_nodes, regtree_range_nodes, boolean_rules, raw_rgb, scaled_rgb, weekly_rollup, customer_profile, credit_balanced, events_windows,
        events_sessions, asof_events, events_after_purchase, events_trailing, weekly_lags, docs_toxic_grid, conv_role_gain, pages_grid, region_semi_join, region_anti_join,
        set_diff_regions, cube_conf, rollup_conf, side_stats, spiral_grid, sketch_cuts,
    )
    return {f.__name__: f for f in plain} | NAMED
