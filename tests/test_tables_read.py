"""Queries whose rows come from a given table."""

from __future__ import annotations

from synopsis_engine import catalog
from synopsis_engine.functions import windows as win
from synopsis_engine.plans import planner

from .conftest import SMALL


def _read(spark, name: str, table: str):
    """The query's result, which must come from the table, and the table's length."""
    got = catalog.queries()[name](spark, SMALL)
    assert any(f.endswith(f"/{table}.parquet") for f in got.inputFiles())
    return got, spark.read.parquet(f"{SMALL}/{table}.parquet").count()


def test_generated_addresses_are_those_of_events(spark):
    got, n = _read(spark, "gen_ip_cells", "events")
    assert {r["n"] for r in got.groupBy("r").agg({"v": "sum"}).withColumnRenamed("sum(v)", "n").collect()} == {n}


def test_normal_keys_are_those_of_events(spark):
    got, n = _read(spark, "gen_normal_counts", "events")
    assert got.selectExpr("sum(n)").head()[0] == n


def test_uniform_keys_are_those_of_events(spark):
    got, n = _read(spark, "gen_uniform_counts", "events")
    assert got.selectExpr("sum(n)").head()[0] == n


def test_zipf_keys_are_those_of_events(spark):
    got, n = _read(spark, "gen_zipf_counts", "events")
    assert got.selectExpr("sum(n)").head()[0] == n


def test_local_ranges_are_those_of_every_customer(spark):
    got, _ = _read(spark, "manager_local_ranges", "orders")
    assert got.count() == 4 * spark.read.parquet(f"{SMALL}/orders.parquet").select("o_custkey").distinct().count()


def test_every_event_gets_its_decisions(spark):
    got, n = _read(spark, "planner_decisions", "events")
    rows = [tuple(r)[1:] for r in got.collect()]
    assert len(rows) == n and set(rows) == set(planner.decisions())


def test_updates_are_counted_on_events(spark):
    got, _ = _read(spark, "updates_per_element", "events")
    want = [(h, s, *(planner.updates_per_element(win.Sliding(h * 3600, s * 3600), k) for k in ("bucketing", "slicing"))) for h, s in catalog.CONFIGS]
    assert sorted(map(tuple, got.collect())) == sorted(want)
