"""Managers of wavelets on slices of any size."""

from __future__ import annotations

from collections import defaultdict
from datetime import datetime, timedelta

import duckdb
import pytest
from pyspark.sql import functions as F

from synopsis_engine import catalog
from synopsis_engine.functions import windows as win
from synopsis_engine.operators.wavelet import HaarWavelet, Manager, SliceManager
from synopsis_engine.plans.job import SynopsisJob

from .oracle_check import difference

START = datetime(2024, 1, 1)


@pytest.fixture(scope="module")
def hot_hour(spark, tmp_path_factory):
    """Events of which one hour holds 20,000, and three other hours a few."""
    d = str(tmp_path_factory.mktemp("hot"))
    busy = spark.range(20_000).select("id", F.lit(1).alias("hour"))
    calm = spark.range(20_000, 20_030).select("id", (F.col("id") % 3 * 2).cast("int").alias("hour"))
    ts = F.lit(START).cast("timestamp_ntz") + F.make_dt_interval(hours="hour", secs=F.col("id") % 3600)
    rows = busy.union(calm).select(F.col("id").alias("event_id"), ts.alias("ts"), (F.col("id") % 97 + 1.0).cast("double").alias("value"))
    rows.write.parquet(f"{d}/events.parquet")
    return d


def test_slice_manager_holds_a_hot_hour(spark, hot_hour):
    con = duckdb.connect()
    con.execute(f"create view events as select * from '{hot_hour}/events.parquet/*.parquet'")
    name = "slice_manager_range_sum"
    assert difference(spark, con, hot_hour, catalog.queries()[name], catalog.oracle_sql()[name]) == ""


def test_index_beyond_the_levels_fails(spark):
    rows = spark.range(17).select("id", F.lit(1).alias("v"), F.lit(START).alias("hour"))
    with pytest.raises(Exception, match="index outside"):
        HaarWavelet(None).partial(rows, [], "id", "v", 4).collect()
    with pytest.raises(Exception, match="index outside"):
        Manager(HaarWavelet(None), 2, 3).register(rows, [], "id", "v").collect()
    with pytest.raises(Exception, match="index outside"):
        SliceManager(HaarWavelet(None), 4).register(rows, "hour", ["id"], "v")[0].collect()
    assert HaarWavelet(None).partial(rows, [], "id", "v", 5).where("lvl = -1").head()["diff"] == 17


VALUES = [(i, START + timedelta(minutes=17 * i + 40 * (i // 29)), (i * 37) % 101, "ab"[i * i % 3 == 1]) for i in range(120)]


@pytest.mark.parametrize("window", [win.Sliding(4 * 3600, 3600), win.Sliding(5 * 3600, 2 * 3600), win.tumbling(2 * 3600), win.Session(1500), win.CountWindow(10), win.CountWindow(10, 4), win.Whole()])
@pytest.mark.parametrize("by", [None, "side"])
def test_order_based_job_equals_plain_sums(spark, window, by):
    """Each window (and partition): all, a middle part, one element, and a range beyond the end."""
    rows = spark.createDataFrame(VALUES, "idx long, ts timestamp_ntz, value long, side string")
    scope = [by] if by else []
    held = {}
    for s in ("a", "b") if by else (None,):
        mine = [(ts, v) for _, ts, v, side in VALUES if s in (None, side)]
        for name, values in plain_windows(mine, window).items():
            held[(*([s] if by else []), name)] = values
    asked = [(*k, q, l, r) for k, v in held.items() for q, (l, r) in enumerate([(0, len(v) - 1), (len(v) // 3, len(v) // 2), (len(v) - 1, len(v) - 1), (1, len(v) + 5)])]
    job = SynopsisJob(rows, HaarWavelet(None), "value", "ts", window, "stratified" if by else "global", by)
    kind = "long" if job.window_col == "window_id" else "timestamp_ntz"
    job.queries = spark.createDataFrame(asked, ", ".join([*[f"{c} string" for c in scope], f"{job.window_col} {kind}", "q long, l long, r long"]))
    got = {tuple(r[c] for c in (*scope, job.window_col, "q")): round(r["estimate"], 6) for r in job.answers().collect()}
    assert got == {(*row[:-3], row[-3]): sum(held[tuple(row[:-3])][row[-2] : row[-1] + 1]) for row in asked}
    with pytest.raises(ValueError):
        job.synopses()


def plain_windows(rows: list, w) -> dict:
    """Values of each window, in order."""
    out = defaultdict(list)
    if isinstance(w, win.Whole):
        return {0: [v for _, v in rows]}
    if isinstance(w, win.CountWindow):
        for i, (_, v) in enumerate(rows):
            for k in range(len(rows)):
                if k * (w.slide or w.size) <= i < k * (w.slide or w.size) + w.size:
                    out[k].append(v)
    elif isinstance(w, win.Session):
        start = last = None
        for ts, v in rows:
            start = ts if last is None or (ts - last).total_seconds() > w.gap else start
            last = ts
            out[start].append(v)
    else:
        for ts, v in rows:
            at = int((ts - datetime(1970, 1, 1)).total_seconds())
            for k in range((at - w.length) // w.slide + 1, at // w.slide + 1):
                out[datetime(1970, 1, 1) + timedelta(seconds=k * w.slide)].append(v)
    return out
