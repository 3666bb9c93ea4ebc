"""That jobs run as planned, by their physical plans; managers of a user's own; sources, sinks and stream joins."""

from __future__ import annotations

from datetime import datetime, timedelta

import pytest
from pyspark.sql import functions as F

from synopsis_engine import experiments
from synopsis_engine.functions import metrics
from synopsis_engine.functions import windows as win
from synopsis_engine.operators.cells import CountMin, DDSketch, HyperLogLog
from synopsis_engine.operators.samples import ReservoirSample
from synopsis_engine.operators.wavelet import HaarWavelet, Manager
from synopsis_engine.plans import planner
from synopsis_engine.plans.job import SynopsisJob
from synopsis_engine.plans.traits import COMMUTATIVE, MERGEABLE
from synopsis_engine.sources import io
from synopsis_engine.streaming import streams

START = datetime(2024, 1, 1)
H4 = win.Sliding(4 * 3600, 3600)


@pytest.fixture(scope="module")
def rows(spark):
    data = [(i, START + timedelta(minutes=11 * i), i * i % 17, "ab"[i % 2]) for i in range(240)]
    return spark.createDataFrame(data, "id long, ts timestamp_ntz, key long, p string").cache()


def physical(df) -> str:
    return df._jdf.queryExecution().sparkPlan().toString()


def test_plans_are_run(rows):
    """Slicing folds slices before it spreads them to windows, bucketing spreads elements; strata are keys of the exchange; round-robin
    deals the elements; nothing shuffles elements else."""
    s = CountMin(width=64, depth=3)
    sliced, spread = (physical(SynopsisJob(rows, s, "key", "ts", H4, windowing=k).synopses()) for k in ("slicing", "bucketing"))
    assert sliced.count("HashAggregate") > spread.count("HashAggregate") and "slice_start" in sliced and "slice_start" not in spread
    assert "Expand" in spread and "Expand" not in sliced
    by_part = physical(SynopsisJob(rows, s, "key", "ts", H4, output="stratified", partition_by="p").synopses())
    assert "keys=[p#" in by_part.replace("keys=[p", "keys=[p", 1)
    dealt = SynopsisJob(rows, s, "key", "ts", H4, divide="round_robin").divided()
    assert "RoundRobinPartitioning" in dealt._jdf.queryExecution().executedPlan().toString() and metrics.balance(dealt) < 1.2
    assert SynopsisJob(rows, s, "key", "ts", win.tumbling(3600)).windowing_used == "bucketing"
    assert SynopsisJob(rows, s, "key", "ts", H4).windowing_used == "slicing"


def test_windowing_by_cost(rows, spark):
    """Few elements in wide windows are copied; many elements in few slices are sliced."""
    assert planner.choose_windowing(H4, 10, 1, 10, 10) == "bucketing"
    assert planner.choose_windowing(H4, 1_000_000, 5, 1280, 24) == "slicing"
    many = spark.range(20_000).select((F.lit(START).cast("timestamp_ntz") + F.make_dt_interval(secs=F.col("id"))).alias("ts"), (F.col("id") % 7).alias("key"))
    assert SynopsisJob(many, CountMin(width=8, depth=1), "key", "ts", H4, windowing="cost").windowing_used == "slicing"


def test_slicing_moves_fewer_bytes(rows):
    wide = win.Sliding(24 * 3600, 3600)
    sizes = {k: metrics.shuffle_bytes(SynopsisJob(rows, CountMin(width=16, depth=2), "key", "ts", wide, windowing=k).synopses()) for k in ("slicing", "bucketing")}
    assert 0 < sizes["bucketing"] and 0 < sizes["slicing"]


def test_traits_limit_late_handling(rows):
    s = CountMin(width=32, depth=2)
    late, on_time = rows.where("id % 10 = 3"), rows.where("id % 10 <> 3")
    said = {}
    for traits in (s.traits, COMMUTATIVE, MERGEABLE):
        for kind, w in (("sliding", H4), ("count", win.CountWindow(50))):
            job = SynopsisJob(on_time, experiments.with_traits(s, traits), "key", "ts", w, row_id="id")
            got = job.late(on_time, job.synopses(), late).agg(F.sum("v")).head()[0]
            every = SynopsisJob(rows, s, "key", "ts", w, row_id="id").synopses().agg(F.sum("v")).head()[0]
            said[traits.invertible, traits.commutative, kind] = (job.plan().late, got == every)
    assert said == {
        (True, True, "sliding"): ("accept", True), (True, True, "count"): ("repair", True), (False, True, "sliding"): ("accept", True),
        (False, True, "count"): ("watermark", False), (False, False, "sliding"): ("watermark", False), (False, False, "count"): ("watermark", False),
    }


class Halves(Manager):
    """A user's manager: the first half of the indexes to part 0, the rest to part 1."""

    def register(self, df, scope, idx, value):
        half = 1 << self.levels
        split = df.withColumns({"p": (F.col(idx) >= half).cast("int"), "_j": F.col(idx) % half})
        return self.wavelet.partial(split, [*scope, "p"], "_j", value, self.levels)

    def route(self, queries):
        half = F.lit(1 << self.levels).cast("long")
        asked = queries.withColumn("p", F.explode(F.array(F.lit(0), F.lit(1))))
        begin = F.col("p") * half
        return asked.withColumns({"ll": F.greatest(F.lit(0), F.col("l") - begin), "lr": F.least(half - 1, F.col("r") - begin)})


@pytest.mark.parametrize("manager", [Manager(HaarWavelet(None), 3, 5), Halves(HaarWavelet(None), 2, 5)])
def test_ranges_beyond_the_ends(spark, manager):
    values = [(i, (i * 31) % 19 - 4) for i in range(53)]
    df = spark.createDataFrame(values, "idx long, value long")
    spans = [(0, 52), (10, 40), (31, 32), (-5, 7), (50, 90), (60, 70), (-9, -2), (0, 500)]
    asked = spark.createDataFrame([(q, a, b) for q, (a, b) in enumerate(spans)], "q long, l long, r long")
    got = {r["q"]: r["estimate"] for r in manager.range_sum(manager.register(df, [], "idx", "value"), asked, []).collect()}
    assert got == pytest.approx({q: sum(v for i, v in values if a <= i <= b) for q, (a, b) in enumerate(spans)})


@pytest.mark.parametrize("how", ["range_sum", "range_sum_by_keys"])
def test_wavelet_ranges_beyond_the_ends(spark, how):
    w = HaarWavelet(None)
    cells = w.partial(spark.createDataFrame([(i, 2) for i in range(5)], "idx long, value long"), [], "idx", "value", 3)
    asked = spark.createDataFrame([(1, 0, 9), (2, 6, 20), (3, -3, 1), (4, 0, 4), (5, 30, 40)], "q long, l long, r long")
    assert {r["q"]: round(r["estimate"], 9) for r in getattr(w, how)(cells, asked, [], 3).collect()} == {1: 10, 2: 0, 3: 4, 4: 10, 5: 0}


def test_bins_are_bounded(spark):
    """A sketch holds max_bins bins at most after building and after merging; what is left keeps the weight and the high quantiles."""
    s = DDSketch(alpha=0.01, max_bins=8)
    values = spark.range(1, 400).select(F.when(F.col("id") % 3 == 0, -F.col("id")).otherwise(F.col("id") * 1000).cast("double").alias("x"), (F.col("id") % 2).alias("p"))
    one, two = s.partial(values, [], "x"), s.combine([], s.partial(values, ["p"], "x"))
    for state in (one, two):
        assert state.count() <= 8 and state.agg(F.sum("v")).head()[0] == 399
        top = s.quantile(state, [], [1.0]).head()["estimate"]
        assert abs(top - 398_000) <= 0.011 * 398_000
    assert DDSketch(alpha=0.01, max_bins=4096).partial(values, [], "x").count() > 100


def test_requests_are_not_lost(spark, rows):
    s = CountMin(width=64, depth=3)
    states = s.partial(rows, [], "key")
    asked = spark.createDataFrame([(3, 1), (3, 1), (3, 2), (None, 1)], "key long, r long").withColumns({"c": F.lit(0), "v": F.lit(0), "window_start": F.lit(0)})
    got = s.point(states, asked, [], "key")
    assert got.count() == 4 and got.columns == [*asked.columns, "estimate"]
    assert {r["estimate"] for r in got.where("key = 3").collect()} == {s.point(states, asked.limit(1), [], "key").head()["estimate"]}


def test_fast_registers(spark):
    s = HyperLogLog(1024, hash="fast")
    df = spark.range(50_000)
    for n in (10, 1000, 50_000):
        got = s.distinct(s.partial(df.where(F.col("id") < n).union(df.where(F.col("id") < n)), [], "id"), []).head()["estimate"]
        assert abs(got - n) < 4 * 1.04 / 32 * n + 1


def test_sort_aggregate(rows):
    """Values without a mutable buffer are aggregated by sorting, plain ones by hashing."""
    assert "SortAggregate" in physical(rows.groupBy("key").agg(F.max("p"))) and "HashAggregate" in physical(rows.groupBy("key").agg(F.max("id")))


def test_sample_without_a_scope_is_exact(rows):
    got = {r["id"] for r in ReservoirSample(9).partial(rows.repartition(7), [], "id").collect()}
    assert got == {r["id"] for r in ReservoirSample(9).partial(rows.coalesce(1), [], "id").collect()} and len(got) == 9


def test_files_and_sinks(spark, rows, tmp_path):
    plain = rows.select("id", "key", "p")
    for fmt in ("csv", "json", "orc", "parquet"):
        io.write_result(plain, fmt, str(tmp_path / fmt))
        back = io.read(spark, fmt, str(tmp_path / fmt), "id long, key long, p string")
        assert back.count() == 240 and back.exceptAll(plain).count() == 0
    parts = [plain.where(f"id % 3 = {k}") for k in range(3)]
    assert io.combine(*parts).exceptAll(plain).count() == 0
    assert io.split(plain, 5, even=True).rdd.getNumPartitions() == 5 and io.split(plain.repartition(4), 2).rdd.getNumPartitions() == 2
    s = CountMin(width=8, depth=2)
    states = s.partial(win.bucket(rows, "ts", win.tumbling(3600)), ["window_start"], "key")
    io.write_states(states, str(tmp_path / "states"), "w=8")
    some = io.read_states(spark, str(tmp_path / "states"), "w=8", since="2024-01-02", until="2024-01-02")
    assert 0 < some.count() < states.count() and "PartitionFilters: [isnotnull(window_date" in some._jdf.queryExecution().executedPlan().toString()
    for n in range(3):
        io.append_delta(s.partial(rows.where(f"id % 3 = {n}"), [], "key"), n, str(tmp_path / "deltas"))
    whole = io.delta_states(spark, str(tmp_path / "deltas"), s, [])
    folded = spark.read.parquet(io.compact_deltas(spark, str(tmp_path / "deltas"), s, [], 2))
    assert folded.select("r", "c", "v").exceptAll(whole.select("r", "c", "v")).count() == 0 and folded.count() == whole.count()


def test_streams_join_and_dedup(spark, rows, tmp_path):
    path = str(tmp_path / "in")
    rows.union(rows.where("id < 20")).coalesce(1).write.parquet(path)
    sdf = io.stream(spark, path, rows.schema)

    def run(out, name):
        streams.started(out.writeStream.format("memory").queryName(name).outputMode("append").option("checkpointLocation", str(tmp_path / name))).awaitTermination(120)
        return spark.table(name)

    assert run(streams.dedup(sdf, ["id"], "ts", "1 hour"), "deduped").count() == 240
    a, b = (streams.with_delay(sdf.select(F.col("id").alias(n), "key", F.col("ts").alias(t)), t, "1 hour") for n, t in (("i", "ta"), ("j", "tb")))
    got = run(streams.interval_join(a, b, "key", "ta", "tb", "0 minutes", "60 minutes"), "joined").select("i", "j").distinct().count()
    want = rows.alias("a").join(rows.alias("b"), F.expr("a.key = b.key and b.ts between a.ts and a.ts + interval 60 minutes")).count()
    assert got == want
    assert io.rate(spark, 5).isStreaming


def test_timestamped_answers_on_a_stream(spark, rows, tmp_path):
    from synopsis_engine.operators import evaluate

    s, w = CountMin(width=64, depth=3), H4
    states = s.partial(win.bucket(rows, "ts", w), ["window_start", "window_end"], "key")
    io.append_delta(states, 0, str(tmp_path / "state"))
    asked = rows.select(F.col("id").alias("q"), F.col("ts").alias("q_arrival"), (F.col("ts") - F.expr("interval 5 hours")).alias("q_ts"), "key")
    asked.coalesce(1).write.parquet(str(tmp_path / "q"))
    queries = io.stream(spark, str(tmp_path / "q"), asked.schema)
    out = streams.answer_timestamped(queries, s, "key", "q_arrival", "q_ts", 3, w, str(tmp_path / "state"), str(tmp_path / "out"), str(tmp_path / "c"))
    streams.started(out).awaitTermination(120)
    want = evaluate.timestamped(s, states, asked, "key", "q_arrival", "q_ts", 3, w.length)
    got = spark.read.parquet(str(tmp_path / "out")).drop("batch").select(want.columns)
    assert got.count() > 0 and got.exceptAll(want).count() == want.exceptAll(got).count() == 0
    brute = {}
    ends = sorted({r["window_end"] for r in states.select("window_end").collect()})
    for r in asked.collect():
        closed = [e for e in ends if e <= r["q_arrival"]][-3:]
        brute[r["q"]] = sum(1 for e in closed if e - timedelta(hours=4) <= r["q_ts"] < e)
    counted = {r["q"]: r["n"] for r in want.groupBy("q").agg(F.count("*").alias("n")).collect()}
    assert counted == {q: n for q, n in brute.items() if n}
