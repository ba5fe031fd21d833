"""The engine on Spark: grids, rules, trees, streams and SQL."""

import math
import time

import numpy as np
import pytest
from pyspark.sql import functions as F

from regionmine.functions import conditions as C
from regionmine.functions import measures, sqlapi, viz
from regionmine.operators import baselines, grid, mine, region, tree
from regionmine.operators.bucketing import assign, bucket_of, make_cuts, rank_bucket
from regionmine.plans import oracles, queries, workloads
from regionmine.sources import synth, tables
from regionmine.streaming import grids

CONDITION = "l_extendedprice > 2000 * l_quantity and l_returnflag <> 'N'"


@pytest.fixture(scope="module")
def noise(spark):
    rows = [(None, 1.0, True), (1.0, None, True), (2.0, 3.0, None), (float("nan"), 2.0, False), (0.0, -0.0, True), (-0.0, 0.0, False)] + [(float(i % 7), float(i % 5), i % 3 == 0) for i in range(100)]
    return spark.createDataFrame(rows, "a double, b double, c boolean")


def test_null_and_nan_are_outside(noise):
    cuts = make_cuts(noise, ["a", "b"], 3)
    g = grid.build(noise, "a", "b", {"c": F.col("c")}, cuts).toPandas()
    assert g["n"].sum() == 103 and g["h"].sum() == 35


@pytest.mark.parametrize("method", ["exact", "sketch", "sample", "width"])
def test_cut_methods(noise, method):
    cuts = make_cuts(noise, ["a"], 4, method, fraction=0.9)
    assert cuts["a"] == sorted(cuts["a"]) and len(cuts["a"]) <= 3


def test_exact_cuts_equal_rank_rule(spark, sf):
    items = tables.load(spark, sf, "lineitem")
    cuts = make_cuts(items, ["l_quantity"], 8)
    rows = items.withColumn("x", bucket_of("l_quantity", cuts["l_quantity"])).withColumn("y", rank_bucket("l_quantity", 8))
    assert rows.groupBy("x").agg(F.countDistinct("y").alias("k")).where("k > 1").count() == 0


def test_empty_table(spark):
    empty = spark.createDataFrame([], "a double, b double, c boolean")
    cuts = make_cuts(empty, ["a", "b"], 4)
    assert mine.regions(grid.build(empty, "a", "b", {"c": F.col("c")}, cuts), "max_gain", theta="1/2").count() == 0


def test_grids_are_additive_and_stable(spark, sf):
    items = tables.load(spark, sf, "lineitem")
    cuts = make_cuts(items, ["l_quantity", "l_extendedprice"], 6)
    build = lambda d: grid.build(d, "l_quantity", "l_extendedprice", {"c": F.expr(CONDITION)}, cuts)
    whole = sorted(map(tuple, build(items).collect()))
    merged = sorted(map(tuple, grid.merge(build(items.where("l_tax < 0.03")), build(items.where("l_tax >= 0.03"))).collect()))
    shuffled = sorted(map(tuple, build(items.repartition(7).orderBy(F.rand(3))).collect()))
    dense = sorted(map(tuple, grid.build_dense(items, ["l_quantity", "l_extendedprice"], F.expr(CONDITION), cuts).collect()))
    assert whole == merged == shuffled and [x[1:] for x in whole] == [x[1:] for x in dense]


def test_recount_from_rows_equals_grid(spark, sf):
    items = tables.load(spark, sf, "lineitem")
    cuts = make_cuts(items, ["l_quantity", "l_extendedprice"], 8)
    found = mine.regions(grid.build(items, "l_quantity", "l_extendedprice", {"c": F.expr(CONDITION)}, cuts), "max_gain", theta="1/2")
    r = region.first_region(found)
    again = region.recount(items, r, "l_quantity", "l_extendedprice", F.expr(CONDITION), cuts).first()
    row = found.first()
    assert (again["support"], again["hit"]) == (row["n"], row["h"])
    inside = region.members(items, r, "l_quantity", "l_extendedprice", cuts).count()
    assert inside + region.non_members(items, r, "l_quantity", "l_extendedprice", cuts).count() == items.count()
    assert region.inside_join(assign(items, cuts), "l_quantity", "l_extendedprice", found).count() == inside


def test_plan_reads_only_used_columns(spark, sf):
    g = grid.build(tables.load(spark, sf, "lineitem"), "l_quantity", "l_tax", {"r": F.col("l_returnflag") == "R"}, {"l_quantity": [10.0], "l_tax": [0.04]})
    plan = g._jdf.queryExecution().executedPlan().toString()
    schema = plan[plan.index("ReadSchema") :].split("\n")[0]
    assert "l_returnflag" in schema and "l_shipdate" not in schema and "l_comment" not in schema
    assert "SinglePartition" not in plan


def test_no_single_partition_window_in_exact_cuts(spark, sf):
    from regionmine.operators.bucketing import value_starts

    starts, rows, held = value_starts(tables.load(spark, sf, "lineitem"), ["l_extendedprice", "l_tax"])
    held.unpersist()
    assert rows[0] == rows[1] == tables.load(spark, sf, "lineitem").count()
    plan = starts._jdf.queryExecution().executedPlan().toString()
    assert "SinglePartition" not in plan


def test_secondary_regions_do_not_meet(spark):
    g = grid.from_arrays(spark, *synth.shape("blobs"), task="blobs")
    top = mine.top_k(g, 3, theta="1/2").collect()
    cells = [{(i["bx"], r) for i in x["intervals"] for r in range(i["lo"], i["hi"] + 1)} for x in top]
    assert len(top) >= 1 and all(not (a & b) for i, a in enumerate(cells) for b in cells[i + 1 :])


def test_sweep_is_monotone(spark):
    g = grid.from_arrays(spark, *synth.spiral(12), task="s")
    rows = mine.sweep(g, [f"{k}/20" for k in range(21)]).toPandas()
    assert list(rows["n"]) == sorted(rows["n"], reverse=True)


def test_tree_round_trip_and_cut_baseline(spark, sf, tmp_path):
    part = tables.load(spark, sf, "part")
    attrs = ["p_partkey", "p_size"]
    cuts = make_cuts(part, attrs, 8)
    one = tree.fit(part, attrs, "p_retailprice", cuts=cuts, numeric=True, max_depth=2, min_rows=10)
    one.save(spark, str(tmp_path / "tree"))
    assert tree.load(spark, str(tmp_path / "tree")).nodes == one.nodes
    leaves = {r["leaf"]: r["count"] for r in one.predict(part).groupBy("leaf").count().collect()}
    assert leaves == {n.node: n.n for n in one.nodes if n.leaf}
    cut = tree.fit(part, attrs, "p_retailprice", split="cut", cuts=cuts, numeric=True, max_depth=2, min_rows=10)
    assert one.evaluate(part, "p_retailprice").first()["error"] <= cut.evaluate(part, "p_retailprice").first()["error"] + 1e-9


def test_boolean_rules_agree_with_fp_growth(spark, sf):
    items, part = tables.load(spark, sf, "lineitem"), tables.load(spark, sf, "part")
    baskets = items.join(part, items["l_partkey"] == part["p_partkey"]).select("l_orderkey", "p_type")
    orders = baskets.select("l_orderkey").distinct().count()
    least = math.ceil(0.05 * orders)
    own = {(r["lhs"], r["target"], round(r["confidence"], 9)) for r in baselines.boolean_rules(baskets, "l_orderkey", "p_type", least, 0.3, 2).collect()}
    ml = {(r["antecedent"][0], r["consequent"][0], round(r["confidence"], 9)) for r in baselines.fp_growth_rules(baskets, "l_orderkey", "p_type", 0.05, 0.3).collect() if len(r["antecedent"]) == 1}
    assert own == ml


def test_sql_functions(spark):
    sqlapi.register(spark)
    grid.from_arrays(spark, *synth.spiral(6), task="s").createOrReplaceTempView("g")
    n, h = synth.spiral(6)
    row = spark.sql("select * from max_gain_region(TABLE(g) PARTITION BY (task), 1, 2, 'xmono')").first()
    best, _ = mine.find(n, h, "max_gain", theta="1/2")
    assert row["gain"] == 2 * row["h"] - row["n"] and [tuple(i) for i in row["intervals"]] == best
    assert spark.sql("select count(*) from hull_regions(TABLE(g) PARTITION BY (task), 'xmono')").first()[0] == len(mine.hull.corners(mine.hull.Searcher(n, h)))
    top = spark.sql("select rank, n, h from top_regions(TABLE(g) PARTITION BY (task), 3, 1, 2, 'xmono') order by rank").collect()
    assert [tuple(r) for r in top] == [(r[1], *r[3:]) for r in mine.secondary("s", n, h, 3, "max_gain", "xmono", "1/2", None, "forbid")]
    assert spark.sql("select impurity from best_split(TABLE(g) PARTITION BY (task), 'gini', 'xmono')").count() == 1
    assert spark.sql("select bucket_of(2.5D, array(1D, 2D, 3D))").first()[0] == 2
    assert spark.sql("select in_region(1, 2, array(named_struct('bx', 1, 'lo', 0, 'hi', 3)))").first()[0] is True
    line = spark.sql("select max_gain_range(by, n, h, 1L, 2L) from g where bx = 0").first()[0]
    g = 2 * h[0] - n[0]
    assert line == max(g[a : b + 1].sum() for a in range(6) for b in range(a, 6))


def test_spiral_source(spark):
    synth.register(spark)
    p = spark.read.format("spiral").option("n", 7).load().toPandas()
    n, h = grid.dense(p["bx"], p["by"], p["n"], p["h"])
    assert (n == synth.spiral(7)[0]).all() and (h == synth.spiral_order(7)).all()


CUTS = {"value": [50.0, 100.0], "hour": [8.0, 16.0]}


def with_hour(d):
    return d.withColumn("hour", F.hour("ts").cast("double"))


def stream_of(spark, sf, tmp_path, order=True):
    events = tables.load(spark, sf, "events")
    path = str(tmp_path / "in")
    (events.orderBy("ts").coalesce(1) if order else events.repartition(3)).write.parquet(path)
    return events, grids.read_events(spark, path, events.schema)


def drained(stream, tmp_path, spark):
    q = grids.to_grid_table(stream, str(tmp_path / "out"), str(tmp_path / "ck"))
    q.awaitTermination(120)
    return q, spark.read.parquet(str(tmp_path / "out")).drop("batch").collect()


@pytest.mark.parametrize("kind", ["tumbling", "sliding", "session"])
def test_stream_equals_batch_on_closed_windows(spark, sf, tmp_path, kind):
    events, live = stream_of(spark, sf, tmp_path, order=False)
    options = {"tumbling": {}, "sliding": {"slide": "12 hours"}, "session": {"gap": "2 hours"}}[kind]
    q, rows = drained(grids.grid(with_hour(live), "ts", "hour", "value", F.col("event_type") == "purchase", CUTS, **options), tmp_path, spark)
    t = F.col("ts").cast("timestamp")
    window = {"tumbling": F.window(t, "1 day"), "sliding": F.window(t, "1 day", "12 hours"), "session": F.session_window(t, "2 hours")}[kind]
    batch = with_hour(events).withColumns({"bx": bucket_of("hour", CUTS["hour"]), "by": bucket_of("value", CUTS["value"])})
    batch = batch.groupBy(window.alias("w"), "bx", "by").agg(F.count("*").alias("n"), F.count_if(F.col("event_type") == "purchase").alias("h"))
    ref = {(r["w"]["start"], r["w"]["end"], r["bx"], r["by"]): (r["n"], r["h"]) for r in batch.collect()}
    got = {(r["start"], r["end"], r["bx"], r["by"]): (r["n"], r["h"]) for r in rows}
    last = events.agg(F.max(t)).first()[0]
    from datetime import timedelta

    closed = {k: v for k, v in ref.items() if k[1] <= last - timedelta(hours=1)}
    assert got and got == closed
    assert grids.late_stats(q) == 0


def test_late_rows_are_dropped_and_counted(spark, sf, tmp_path):
    events = tables.load(spark, sf, "events")
    path = str(tmp_path / "in")
    last = events.agg(F.max("ts")).first()[0]
    newest = events.limit(7).withColumn("ts", F.lit(last))
    late = events.limit(5).withColumn("ts", F.lit(last) - F.expr("interval 20 days"))
    for rows in (events, newest, late, newest):  # the watermark for late rows is that of the batch before
        rows.coalesce(1).write.mode("append").parquet(path)
        time.sleep(0.2)
    live = grids.read_events(spark, path, events.schema, 1)
    q, _ = drained(grids.grid(with_hour(live), "ts", "hour", "value", F.col("event_type") == "purchase", CUTS), tmp_path, spark)
    assert grids.late_stats(q) > 0


def test_repeated_ids_are_dropped(spark, sf, tmp_path):
    events = tables.load(spark, sf, "events").limit(50)
    path = str(tmp_path / "in")
    events.unionByName(events).coalesce(1).write.parquet(path)
    live = grids.dedup(grids.read_events(spark, path, events.schema), "event_id", "ts", "400 days")
    _, rows = drained(live.select("event_id"), tmp_path, spark)
    assert len(rows) == len({r["event_id"] for r in rows}) == 50


def test_decayed_state(spark, sf, tmp_path):
    events, live = stream_of(spark, sf, tmp_path)
    state = grids.decayed_counts(with_hour(live), "ts", "hour", "value", F.col("event_type") == "purchase", CUTS)
    q = state.writeStream.outputMode("update").format("memory").queryName("faded").option("checkpointLocation", str(tmp_path / "ck")).trigger(availableNow=True).start()
    q.awaitTermination(120)
    got = {(r["bx"], r["by"]): (r["n"], r["h"]) for r in spark.table("faded").collect()}
    rows = with_hour(events).withColumns({"bx": bucket_of("hour", CUTS["hour"]), "by": bucket_of("value", CUTS["value"]), "at": F.unix_timestamp(F.col("ts").cast("timestamp"))}).toPandas()
    assert set(got) == set(zip(rows["bx"], rows["by"]))
    for key, part in rows.groupby(["bx", "by"]):
        weight = 0.5 ** ((part["at"].max() - part["at"]) / 86400)
        assert np.allclose(got[key], (weight.sum(), weight[part["event_type"] == "purchase"].sum()))


def test_region_change_raises_an_alarm(spark, tmp_path):
    """Five days of one shape, then another: one alarm, on the first day of the other."""
    rows = [(day, bx, by) for day in range(10) for bx in range(4) for by in range(4)]
    cells = spark.createDataFrame(rows, "day int, bx int, by int")
    high = F.when(F.col("day") < 5, F.col("bx") < 2).otherwise(F.col("bx") >= 2)
    cells = cells.select(F.expr("timestamp '2024-01-01' + make_interval(0, 0, 0, day)").alias("start"), "bx", "by", F.lit(100).cast("bigint").alias("n"), F.when(high, 90).otherwise(5).cast("bigint").alias("h"))
    path = str(tmp_path / "cells")
    for first, last in ((1, 3), (4, 7), (8, 10)):
        cells.where(F.dayofmonth("start").between(first, last)).coalesce(1).write.mode("append").parquet(path)
    live = spark.readStream.schema(cells.schema).option("maxFilesPerTrigger", 1).parquet(path)
    grids.watch(live, str(tmp_path / "found"), str(tmp_path / "ck"), "1/2").awaitTermination(120)
    assert spark.read.parquet(str(tmp_path / "found/regions")).count() == 10
    assert [r["task"] for r in spark.read.parquet(str(tmp_path / "found/alarms")).collect()] == ["2024-01-06T00:00:00"]


def test_many_attributes(spark):
    """Grids and trees over 70 attributes, more than a grouping id has bits for."""
    rng = np.random.default_rng(8)
    x = rng.normal(size=(400, 70))
    names = [f"a{i}" for i in range(70)]
    df = spark.createDataFrame([(*map(float, row), bool(row[3] + row[66] > 0)) for row in x], ", ".join(f"{n} double" for n in names) + ", c boolean")
    cuts = make_cuts(df, names, 6)
    pairs = [(a, b) for i, a in enumerate(names[60:]) for b in names[60 + i + 1 :]] + [("a3", "a66")]
    wide = grid.build_all(df, names, {"c": F.col("c"), "d": F.col("a0") > 0}, cuts, pairs)
    one = grid.build(df, "a3", "a66", {"c": F.col("c"), "d": F.col("a0") > 0}, cuts)
    key = lambda d: sorted((r["task"], r["bx"], r["by"], r["n"], r["h"]) for r in d.collect())
    assert key(wide.where("task like 'a3,%'")) == key(one)
    t = tree.fit(df, names, F.col("c"), split="cut", cuts=cuts, max_depth=2, min_rows=10)
    assert t.nodes[0].attr_x in ("a3", "a66")
    leaves = {r["leaf"]: r["count"] for r in t.predict(df).groupBy("leaf").count().collect()}
    assert leaves == {n.node: n.n for n in t.nodes if n.leaf}
    r = tree.fit(df, ["a3", "a66", "a1"], F.col("c"), cls="xmono", cuts=cuts, max_depth=1, min_rows=10)
    assert (r.nodes[0].attr_x, r.nodes[0].attr_y) == ("a3", "a66")


def test_blocks_of_counters_agree(spark, sf, monkeypatch):
    items = tables.load(spark, sf, "lineitem")
    attrs = ["l_quantity", "l_extendedprice", "l_tax"]
    cuts = make_cuts(items, attrs, 5)
    run = lambda: sorted(map(tuple, grid.build_dense(items, attrs, {"r": F.col("l_returnflag") == "R"}, cuts).collect()))
    whole = run()
    monkeypatch.setattr(grid, "CELLS", 60)
    monkeypatch.setattr(grid, "COMPARED", 1)
    assert run() == whole


def test_balanced_sample(spark, monkeypatch):
    from regionmine.functions import features

    monkeypatch.setattr(features, "RANKED", 50)
    df = spark.range(3000).withColumn("big", F.col("id") >= 400)
    got = features.balanced(df, F.col("big"), "id").collect()
    assert sum(r["big"] for r in got) == 400 == sum(not r["big"] for r in got)
    ranked = [r["id"] for r in df.where("big").orderBy(F.xxhash64("id"), "id").limit(400).collect()]
    assert sorted(ranked) == sorted(r["id"] for r in got if r["big"])


def test_pictures():
    r = [(0, 0, 1), (1, 0, 0)]
    assert len(viz.outline(r)) == 8 and measures.roughness(r) == 1.0
    assert viz.caption(141, 1000, 18) == "support 14.1%, confidence 12.8%"


def test_conditions(spark):
    df = spark.createDataFrame([(1, True, "ab"), (None, None, None)], "a int, b boolean, c string")
    row = df.select(*[F.count_if(x).alias(str(i)) for i, x in enumerate((C.is_true("b"), C.negate("b"), C.equals("a", 1), C.in_range("a", 0, 1, "left"), C.like("c", "a%"), C.in_set("a", [1, 2]), C.all_of("b", C.equals("a", 1))))]).first()
    assert list(row) == [1, 1, 1, 0, 1, 1, 1]


def test_queries_against_sql(spark, sf):
    import duckdb

    con = duckdb.connect()
    for t in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations"):
        con.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    sql, q = oracles.oracle_sql(), queries.queries() | workloads.queries()
    assert set(sql) <= set(q)
    for name in ("rule_stats_rect", "grid_qty_price", "range_gain", "rect_gain", "xmono_gain", "orthoconvex_gain_qty", "hull_vertices", "split_gini", "boolean_rules", "rect_gain_naive", "xmono_smoothed", "secondary_top3", "hull_lookup", "cut_tree_nodes", "range_tree_nodes", "tree_root_xmono", "regtree_range_nodes"):
        ref = con.execute(sql[name]).df()
        own = q[name](spark, sf).toPandas()
        key = lambda d: sorted(tuple(round(float(v), 6) if isinstance(v, (int, float, np.number)) else str(v) for v in r) for r in d[sorted(d.columns)].itertuples(index=False))
        assert key(own) == key(ref), name
