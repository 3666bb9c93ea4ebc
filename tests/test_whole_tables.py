"""Queries that have to reach every row of their table, however long it is."""

from __future__ import annotations

from synopsis_engine import catalog

from .conftest import SMALL


def test_wavelet_queries_reach_every_row(spark):
    lines = spark.read.parquet(f"{SMALL}/lineitem.parquet")
    n, total = lines.count(), lines.selectExpr("cast(sum(l_quantity) as long)").head()[0]
    assert n > 4096
    q = catalog.queries()
    assert q["haar_coeffs"](spark, SMALL).where("lvl = -1").head()["diff"] == total
    for name in ("haar_point", "haar_reconstruct", "manager_point"):
        got = q[name](spark, SMALL).selectExpr("count(distinct i)", "min(i)", "max(i)", "sum(estimate)").head()
        assert tuple(got) == (n, 0, n - 1, total)
    assert q["manager_range_sum"](spark, SMALL).where("q_id = 0").head()["estimate"] == total


def test_set_operations_take_every_customer(spark):
    union = catalog.queries()["rel_union"](spark, SMALL)
    assert spark.read.parquet(f"{SMALL}/customer.parquet").selectExpr("c_custkey as k").join(union, "k", "left_anti").count() == 0
