"""The approximation gap over whole tables."""

import numpy as np
import pytest

from regionmine.kernels import exact
from regionmine.plans import workloads


def test_undominated_stamps_give_the_exact_widest():
    rng = np.random.default_rng(5)
    for _ in range(200):
        n = rng.integers(0, 9, rng.integers(1, 5, 2))
        h = rng.binomial(n, 0.3)
        assert exact.widest_undominated(n, h, "1/4") == exact.solve(n, h, "widest", "1/4")


@pytest.mark.parametrize("sf", ["sf0.001", "sf0.1"])
def test_gap_counts_all_customers(spark, sf, monkeypatch):
    d, seen = f"/root/testdata/{sf}", []
    build = workloads.grid.build
    monkeypatch.setattr(workloads.grid, "build", lambda rows, *a, **k: seen.append(rows.count()) or build(rows, *a, **k))
    (r,) = workloads.approximation_gap(spark, d).collect()
    assert seen == [spark.read.parquet(f"{d}/customer.parquet").count()]
    if r["exact_n"] is None:  # no region of the whole table reaches the confidence
        assert r["n"] is None and r["gap"] is None
        return
    assert 0 < r["n"] <= r["exact_n"] and r["gap"] == round(1 - r["n"] / r["exact_n"], 6)


def test_no_row_where_no_region_qualifies(spark, tmp_path):
    """Queries of one region agree with their SQL, which has no row, on tables without any hit (F3, F5)."""
    import duckdb

    import __spark_entry__ as entry

    spark.range(400).selectExpr("id as c_custkey", "cast(id * 7 % 400 as double) as c_acctbal", "cast(id % 25 as int) as c_nationkey", "'OTHER' as c_mktsegment").write.parquet(f"{tmp_path}/customer.parquet")
    spark.range(400).selectExpr("id as l_orderkey", "cast(id % 50 as double) as l_quantity", "cast(id * 7 % 400 as double) as l_extendedprice", "'N' as l_returnflag").write.parquet(f"{tmp_path}/lineitem.parquet")
    con = duckdb.connect()
    for t in ("customer", "lineitem"):
        con.execute(f"create view {t} as select * from '{tmp_path}/{t}.parquet/*.parquet'")
    for name in ("range_widest", "rect_widest", "xmono_widest_qty", "orthoconvex_widest", "hull_widest", "hull_widest_bisect", "hull_bracket", "xmono_exact_widest"):
        found = [tuple(r) for r in entry.queries()[name](spark, str(tmp_path)).collect()]
        assert found == con.execute(entry.oracle_sql()[name]).fetchall() == [], name
