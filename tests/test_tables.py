"""Queries that once made their data up read given tables."""

import numpy as np
import pytest
from fractions import Fraction as Fr

from regionmine.kernels import hull, splits
from regionmine.kernels.core import gain, stamp
from regionmine.operators import mine
from regionmine.plans import oracles, queries, workloads


def scanned(df):
    return {f.rsplit("/", 1)[1] for f in df.inputFiles()}


def test_spiral_grid_equals_its_sql_on_line_items(spark, sf):
    import duckdb

    found = queries.spiral_grid(spark, sf)
    assert scanned(found) == {"lineitem.parquet"}
    con = duckdb.connect()
    con.execute(f"create view lineitem as select * from '{sf}/lineitem.parquet'")
    rows = sorted(tuple(r) for r in found.collect())
    assert rows == sorted(con.execute(oracles.oracle_sql()["spiral_grid"]).fetchall()) and len({r[2] for r in rows}) == len(rows) > 300


@pytest.mark.parametrize("name, tables", [("w4", {"lineitem.parquet"}), ("w11", {"lineitem.parquet"}), ("w17", {"customer.parquet", "part.parquet"})])
def test_workloads_read_given_tables(spark, sf, name, tables):
    df = getattr(workloads, name)(spark, sf)
    assert scanned(df) == tables and df.columns == [c.split()[0] for c in workloads.SCHEMA.split(", ")]
    rows = df.collect()
    count = {t: spark.read.parquet(f"{sf}/{t}").count() for t in tables}
    if name == "w4":
        assert [r["n"] for r in rows] == [count["lineitem.parquet"]] * 4 and len({r["h"] for r in rows}) == 1
    if name == "w11":
        assert len(rows) >= 102 and max(r["n"] for r in rows) == count["lineitem.parquet"] and sum(r["objective"] == "secondary" for r in rows) >= 2
    if name == "w17":
        widest = next(r for r in rows if r["objective"] == "widest")
        # no corner that is confident is wider than the exact answer
        assert all(r["n"] <= widest["n"] for r in rows if r["objective"] == "corners" and r["gain"] >= 0)
        assert {r["param"] for r in rows if r["objective"] == "split"} == {"gini", "entropy", "variance"}


def test_worked_examples():
    """What w17 listed as literals: a chord, the bad case for hull search, two splits, a variance."""
    assert [gain(s, Fr(3, 8)) / 8 for s in ((150, 95), (200, 100), (350, 170))] == [38.75, 25, 38.75]
    n, h = np.full((13, 1), 50), np.array([0, 39, 38, 0, 0, 24, 30, 24, 0, 20, 20, 20, 20]).reshape(-1, 1)
    assert stamp(n, h, mine.find(n, h, "widest", "range", theta="1/2")[0])[0] == 150
    assert {(50, 39), (100, 77), (650, 235)} <= {c.stamp for c in hull.corners(hull.Searcher(n, h, "range"))}
    assert [round(splits.split_impurity((2072, 1036), (969, 797), k), 5) for k in ("gini", "entropy")] == [0.31726, 0.71689]
