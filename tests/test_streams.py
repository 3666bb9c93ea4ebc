"""Stateful stream operators against batches, and functions for SQL."""

from __future__ import annotations

from datetime import datetime, timedelta

import pandas as pd
import pytest
from pyspark.sql import functions as F

from synopsis_engine.functions import sql
from synopsis_engine.functions.hashing import fingerprint, row_hash
from synopsis_engine.operators.sequential import MinMax
from synopsis_engine.sources import io
from synopsis_engine.streaming import streams

START = datetime(2024, 1, 1)
ROWS = [(i, START + timedelta(minutes=i if i % 50 < 30 else i + 90 * (i // 50)), "ab"[i % 2], i * 7 % 31) for i in range(200)]


@pytest.fixture
def files(spark, tmp_path):
    path = str(tmp_path / "in")
    df = spark.createDataFrame(ROWS, "seq long, ts timestamp_ntz, p string, x long")
    for lo in range(0, 200, 50):
        df.where((F.col("seq") >= lo) & (F.col("seq") < lo + 50)).coalesce(1).write.mode("append").parquet(path)
    return io.stream(spark, path, df.schema), df, tmp_path


def run(spark, out, tmp_path, name: str, mode: str = "append") -> list:
    writer = out.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", str(tmp_path / name))
    query = streams.started(writer)
    query.awaitTermination(120)
    said = streams.progress(query)
    assert sum(r["rows"] for r in said) == 200 and all(r["ms"] > 0 for r in said)
    return spark.table(name).collect()


def test_sessions(spark, files):
    sdf, df, tmp = files
    got = run(spark, streams.sessions(sdf, ["p"], "ts", 1800, "1 hour", [F.count("*").alias("n")]), tmp, "sess")
    batch = df.groupBy("p", F.session_window("ts", "1800 seconds").alias("w")).agg(F.count("*").alias("n")).collect()
    want = {(r["p"], r["w"]["start"], r["n"]) for r in batch}
    assert got and {(r["p"], r["session_start"], r["n"]) for r in got} <= want


def test_count_windows_have_sums(spark, files):
    sdf, _, tmp = files
    got = run(spark, streams.count_windows(sdf.withColumn("x", F.col("x").cast("double")), "p", "x", 30), tmp, "cw")
    assert sorted((r["p"], r["window_id"], r["n"]) for r in got) == [(p, i, 30) for p in "ab" for i in range(3)]
    for p in "ab":
        xs = sorted(r["total"] for r in got if r["p"] == p)
        assert sum(xs) <= sum(r[3] for r in ROWS if r[2] == p)


def test_samples(spark, files):
    sdf, _, tmp = files
    got = run(spark, streams.samples(sdf, "p", "seq", "x", 5, lambda ids: -ids), tmp, "fifo", "update")
    for p in "ab":
        newest = sorted((r[0] for r in ROWS if r[2] == p), reverse=True)[:5]
        assert [r["seq"] for r in got if r["p"] == p][-5:] == newest


def test_seen_before(spark, files):
    sdf, _, tmp = files
    got = run(spark, streams.seen_before(sdf, "p", "x", buckets=1 << 12), tmp, "seen")
    for p in "ab":
        flags = [r["seen"] for r in got if r["p"] == p]
        assert flags.count(False) == 31 and flags.count(True) == 69


def test_in_order(spark, files):
    """What is given comes in the order of time and numbered without gaps, though files are not in that order."""
    sdf, df, tmp = files
    got = run(spark, streams.in_order(sdf, "p", "ts", "x", "2 hours"), tmp, "ordered")
    for p in "ab":
        mine = sorted((r for r in got if r["p"] == p), key=lambda r: r["idx"])
        assert [r["idx"] for r in mine] == list(range(len(mine))) and len(mine) > 20
        want = sorted(((r[1], r[3]) for r in ROWS if r[2] == p), key=lambda r: r[0])[: len(mine)]
        assert [(r["ts"], r["x"]) for r in mine] == want


def test_functions_for_sql(spark):
    names = sql.register(spark, width=64, depth=3)
    assert len(names) == 5
    spark.range(20).createOrReplaceTempView("ids")
    got = spark.sql("select id, syn_fingerprint(cast(id as string)) as x, syn_row_hash(syn_fingerprint(cast(id as string)), 1) as c from ids").collect()
    want = {r["id"]: (r["x"], r["c"]) for r in spark.range(20).withColumn("x", fingerprint(F.col("id"))).withColumn("c", row_hash(F.col("x"), 1, 64)).collect()}
    assert {r["id"]: (r["x"], r["c"]) for r in got} == want
    assert sorted(r["r"] for r in spark.sql("select * from syn_cells('7')").collect()) == [0, 1, 2]
    assert [tuple(r) for r in spark.sql("select * from syn_every(3, 10) order by i").collect()] == [(0, 0), (1, 10), (2, 20)]
    mean = spark.sql("select syn_sample_mean(cast(id as double), 20 - id, 4) as m from ids").head()["m"]
    assert mean == pytest.approx(17.5)

    class Width(MinMax):
        def result(self):
            return float(self.hi - self.lo)

    assert spark.range(9).agg(sql.object_aggregate(Width)("id").alias("w")).head()["w"] == 8.0


def test_asof_nearest(spark):
    from synopsis_engine.operators import relational

    left, right = pd.DataFrame({"t": [1, 5, 9, 14], "k": 1}), pd.DataFrame({"t": [0, 4, 8, 12], "k": 1, "v": [10, 14, 18, 22]})
    got = {d: [r["v"] for r in relational.asof(spark.createDataFrame(left), spark.createDataFrame(right), "t", ["k"], "v", d).orderBy("t").collect()] for d in ("backward", "forward", "nearest")}
    assert got == {"backward": [10, 14, 18, 22], "forward": [14, 18, 22, None], "nearest": [10, 14, 18, 22]}
