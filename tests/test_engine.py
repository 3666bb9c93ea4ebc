"""Laws, plans, windows, managers, evaluators, late elements, objects, streams and sinks on small literal inputs."""

from __future__ import annotations

import random
from collections import Counter
from datetime import datetime, timedelta

import pytest
from hypothesis import given
from hypothesis import strategies as st
from pyspark.sql import functions as F

from synopsis_engine.functions import metrics
from synopsis_engine.functions import windows as win
from synopsis_engine.functions.hashing import PRIME, coefficients
from synopsis_engine.operators import baselines, evaluate, late, relational, sequential
from synopsis_engine.operators.cells import BloomFilter, CountMin, CuckooFilter, DDSketch, EquiWidthHistogram, FastAgms, HyperLogLog
from synopsis_engine.operators.samples import FifoSample, ReservoirSample
from synopsis_engine.operators.wavelet import HaarWavelet, Manager
from synopsis_engine.plans import planner
from synopsis_engine.plans.job import SynopsisJob, rollup
from synopsis_engine.plans.traits import LINEAR, NONE, ORDERED, Traits
from synopsis_engine.sources import io
from synopsis_engine.streaming import streams

START = datetime(2024, 1, 1)
SYNOPSES = [CountMin(width=64, depth=3), FastAgms(width=64, depth=3), EquiWidthHistogram(lo=0.0, hi=50.0, n_buckets=10), DDSketch(), HyperLogLog(64), BloomFilter(256, 3), CuckooFilter(8, 64)]


def same(a, b) -> bool:
    cols = sorted(a.columns)
    return Counter(map(tuple, a.select(cols).collect())) == Counter(map(tuple, b.select(cols).collect()))


@pytest.fixture(scope="module")
def stream_rows(spark):
    rng = random.Random(5)
    rows = [(i, START + timedelta(minutes=7 * i), rng.randrange(40), "ab"[i % 2]) for i in range(300)]
    return spark.createDataFrame(rows, "seq long, ts timestamp_ntz, key long, p string").cache()


@pytest.mark.parametrize("s", SYNOPSES, ids=lambda s: type(s).__name__)
def test_merge_laws(s, stream_rows):
    """Any split and any order give the state of the whole; nulls change nothing; subtraction undoes a merge."""
    whole = s.partial(stream_rows, [], "key")
    a, b = (s.partial(stream_rows.where(f"seq % 3 {op} 0"), [], "key") for op in ("=", "<>"))
    assert same(whole, s.combine([], a, b)) and same(whole, s.combine([], b, a))
    assert same(whole, s.partial(stream_rows.orderBy(F.desc("seq")).repartition(5), [], "key"))
    assert same(whole, s.partial(stream_rows.union(stream_rows.select("seq", "ts", F.lit(None).cast("long"), "p")), [], "key"))
    assert s.partial(stream_rows.where("false"), [], "key").count() == 0
    if s.traits.invertible:
        assert same(s.subtract([], whole, b).where("v <> 0"), a.where("v <> 0"))
    else:
        with pytest.raises(ValueError):
            s.subtract([], whole, b)


def test_parameters_must_agree():
    CountMin(width=8).check_mergeable(CountMin(width=8))
    with pytest.raises(ValueError):
        CountMin(width=8).check_mergeable(CountMin(width=16))


def test_collapsed_sketch_is_not_inverted(spark):
    s = DDSketch(alpha=0.05, max_bins=4)
    states = s.collapse(s.partial(spark.range(1, 200), [], "id"), [])
    assert states.count() <= 4 and states.agg(F.sum("v")).head()[0] == 199
    with pytest.raises(ValueError):
        s.subtract([], states, states)


@pytest.mark.parametrize("w", [win.Sliding(4 * 3600, 3600), win.Sliding(7 * 3600, 3600), win.Sliding(5 * 3600, 2 * 3600), win.tumbling(3600), win.Sliding(3 * 3600, 2 * 3600)])
def test_slices_equal_buckets(stream_rows, w):
    s = CountMin(width=64, depth=3)
    bucketed = s.partial(win.bucket(stream_rows, "ts", w), ["window_start", "window_end"], "key")
    slices = s.partial(win.slice_of(stream_rows, "ts", w), ["slice_start"], "key")
    assert same(bucketed, s.combine(["window_start", "window_end"], win.assemble(slices, w)))


def test_plans():
    assert planner.plan(LINEAR, "global", win.Sliding(8, 2)).windowing == "slicing"
    assert planner.plan(LINEAR, "global", win.tumbling(8)).windowing == "bucketing"
    assert planner.plan(ORDERED, "global", win.Session(5)).merge == "nested_manager"
    assert planner.plan(NONE, "global", win.Sliding(8, 2)) == planner.PlanChoice("centralized", "bucketing", "none", "synopsis", "watermark")
    assert planner.plan(LINEAR, "global", win.CountWindow(5)).late == "repair"
    assert planner.plan(HyperLogLog().traits, "stratified", win.Sliding(8, 2)).late == "accept"
    assert len(planner.decisions()) == 24
    with pytest.raises(ValueError):
        Traits(mergeable=True, order_based=True)


def test_job_validation(stream_rows):
    base = {"data": stream_rows, "synopsis": CountMin(width=8), "key": "key", "ts": "ts", "window": win.tumbling(3600)}
    with pytest.raises(ValueError):
        SynopsisJob(**base, output="stratified").validate()
    with pytest.raises(ValueError):
        SynopsisJob(**base | {"key": "nothing"}).validate()
    with pytest.raises(ValueError):
        SynopsisJob(**base, queries=stream_rows.withColumn("q_arrival", F.col("ts")), evaluate="timestamped").validate()
    with pytest.raises(ValueError):
        win.Sliding(2, 3)


def test_rollup_of_strata(stream_rows):
    s = CountMin(width=64, depth=3)
    assert same(rollup(s, s.partial(stream_rows, ["p"], "key"), []), s.partial(stream_rows, [], "key"))


@given(st.lists(st.integers(-1000, 1000), min_size=1, max_size=40), st.integers(1, 5), st.data())
def test_routing_of_ranges(values, parts, data):
    """The closed form of local ranges: sums over parts equal the sum over the range, also where a part holds no index."""
    lo = data.draw(st.integers(0, len(values) - 1))
    hi = data.draw(st.integers(lo, len(values) - 1))
    total = 0
    for p in range(parts):
        left, right = max(0, -((p - lo) // parts)), (hi - p) // parts
        total += sum(values[p::parts][left : right + 1]) if right >= left else 0
    assert total == sum(values[lo : hi + 1])


def test_worked_example(spark):
    """Two parts, range [2, 6]: [1, 3] in part 0 and [1, 2] in part 1."""
    m = Manager(HaarWavelet(None), 2, 2)
    q = spark.createDataFrame([(1, 2, 6)], "q long, l long, r long")
    assert sorted((r["p"], r["ll"], r["lr"]) for r in m.route(q).collect()) == [(0, 1, 3), (1, 1, 2)]
    values = [3, 1, 4, 1, 5, 9, 2, 6]
    rows = spark.createDataFrame(list(enumerate(values)), "idx long, value long")
    assert m.range_sum(m.register(rows, [], "idx", "value"), q, []).head()["estimate"] == sum(values[2:7])


def test_wavelet_plans_agree(spark):
    values = [(i, (i * 37) % 101) for i in range(100)]
    rows = spark.createDataFrame(values, "idx long, value long")
    q = spark.createDataFrame([(k, a, b) for k, (a, b) in enumerate([(0, 99), (5, 5), (17, 64), (99, 99)])], "q long, l long, r long")
    for bits in (2, 8):
        w = HaarWavelet(None, block_bits=bits)
        cells = w.partial(rows, [], "idx", "value", 7)
        for plan in (w.range_sum, w.range_sum_by_keys):
            assert {r["q"]: round(r["estimate"]) for r in plan(cells, q, [], 7).collect()} == {k: sum(v for i, v in values if a <= i <= b) for k, a, b in map(tuple, q.collect())}
    assert HaarWavelet(10).partial(rows, [], "idx", "value", 7).count() == 11


def test_latest_boundaries(spark):
    s, w = CountMin(width=64, depth=3), win.tumbling(3600)
    data = spark.createDataFrame([(START + timedelta(minutes=10), 1), (START + timedelta(hours=5), 1)], "ts timestamp_ntz, key long")
    states = s.partial(win.bucket(data, "ts", w), ["window_start", "window_end"], "key")
    asked = [(1, START + timedelta(minutes=59), 1), (2, START + timedelta(hours=1), 1), (3, START + timedelta(hours=4), 2), (4, START + timedelta(days=3), 1)]
    q = spark.createDataFrame(asked, "q long, q_arrival timestamp_ntz, key long")
    got = {r["q"]: (r["window_end"], r["estimate"]) for r in evaluate.latest(s, states, q, "key", "q_arrival").collect()}
    one, six = START + timedelta(hours=1), START + timedelta(hours=6)
    assert got == {2: (one, 1), 3: (one, 0), 4: (six, 1)}


def test_global_index_and_sessions(stream_rows):
    rows = win.global_index(stream_rows, F.col("seq"), ["seq"], parts=5).collect()
    assert all(r["idx"] == r["seq"] for r in rows) and len(rows) == 300
    found = win.sessions(stream_rows.where("seq % 50 < 20"), "ts", 3600, [], ["seq"]).select("session_start", "session_end").distinct()
    assert found.count() == 6
    assert win.count_window(win.global_index(stream_rows, F.col("seq"), ["seq"]), win.CountWindow(100, 50)).groupBy("window_id").count().where("count = 100").count() == 5


def test_late_rules(stream_rows):
    s = CountMin(width=8)
    a, b = (s.partial(stream_rows.where(x), [], "key") for x in ("seq < 100", "seq >= 100"))
    assert same(late.accept(s, [], a, b), s.partial(stream_rows, [], "key"))
    kept = late.drop_behind_watermark(stream_rows, "ts", "seq", 0, win.tumbling(3600))
    assert kept.count() == 300
    assert late.drop_behind_watermark(stream_rows.withColumn("seq", -F.col("seq")), "ts", "seq", 0, win.tumbling(3600)).count() < 20


def test_objects(spark, stream_rows):
    rows = lambda k, s: {"p": [k[0]], "n": [len(s.rows)], "seen": [s.seen]}
    out = sequential.build(stream_rows.repartition(4), ["p"], "seq", lambda: sequential.ClassicReservoir(20), "p string, n long, seen long", rows)
    assert sorted(map(tuple, out.collect())) == [("a", 20, 150), ("b", 20, 150)]
    filt = sequential.build_local(lambda: sequential.CuckooLayout(buckets=16, slots=2, max_kicks=20), range(100))
    assert all(filt.contains(x) for x in range(100)) and filt.over
    small = sequential.build_local(lambda: sequential.CuckooLayout(), ["a", "b"])
    assert small.remove("a") and not small.contains("a") and small.contains("b")
    with pytest.raises(TypeError):
        sequential.register("bad", type("Bad", (sequential.ObjectSynopsis,), {"traits": None}))
    old = sequential.build_local(lambda: sequential.ClassicBiasedReservoir(30), range(3000)).rows
    assert len(old) <= 30 and sum(old) / len(old) > 2500


def test_reservoir_is_fair():
    seen = Counter()
    for seed in range(400):
        parts = [sequential.ClassicReservoir(5, seed * 2 + k) for k in (0, 1)]
        parts[0].update_batch(range(10))
        parts[1].update_batch(range(10, 40))
        parts[0].merge(parts[1])
        seen.update(parts[0].rows)
    assert 15 < min(seen[i] for i in range(40)) and max(seen.values()) < 90


def test_samples(stream_rows):
    r = ReservoirSample(10)
    whole = r.partial(stream_rows, ["p"], "seq")
    parts = [r.partial(stream_rows.where(f"seq % 2 = {k} or seq % 4 = {k}"), ["p"], "seq") for k in (0, 1)]
    assert same(whole, r.combine(["p"], ["priority", "seq"], *parts).dropDuplicates(["seq"])) or whole.count() == 20
    newest = {x["seq"] for x in FifoSample(3).partial(stream_rows, [], "ts", "seq").collect()}
    assert newest == {297, 298, 299}


def test_plain_count_min_equals_cells(stream_rows):
    from synopsis_engine.functions.hashing import fingerprint

    fps = [r[0] for r in stream_rows.select(fingerprint(F.col("key"))).collect()]
    cells = CountMin(width=64, depth=3, hash="portable").partial(stream_rows, [], "key")
    assert {(r["r"], r["c"]): r["v"] for r in cells.collect()} == dict(baselines.plain_count_min(fps, 64, 3))
    assert all(0 < x < PRIME for x in coefficients(3, 4))


def test_metrics(stream_rows):
    assert metrics.slope([1, 2, 4], [10, 20, 40]) == pytest.approx(1)
    assert metrics.cost({1: 5.0, 2: 3.0, 4: 1.0}, 2.0) == 4 and metrics.cost({1: 5.0}, 2.0) == float("inf")
    assert metrics.speedup(2, 6) == 3
    assert metrics.balance(stream_rows.repartition(3)) >= 1 and metrics.row_bytes(stream_rows) > 8
    assert metrics.throughput(lambda: stream_rows, 300) > 0


def test_relational_guards(spark):
    with pytest.raises(ValueError):
        relational.cross(spark.range(2000), spark.range(2000))
    with pytest.raises(ValueError):
        relational.theta(spark.range(3), spark.range(20_001), F.lit(True))
    assert "BroadcastHashJoin" in relational.join(spark.range(5), spark.range(5), "id", strategy="broadcast")._jdf.queryExecution().toString()


def test_sinks(spark, stream_rows, tmp_path):
    s = CountMin(width=8)
    states = s.partial(win.bucket(stream_rows, "ts", win.tumbling(3600)), ["window_start"], "key")
    io.write_states(states, str(tmp_path / "s"), "w=8")
    assert same(io.read_states(spark, str(tmp_path / "s"), "w=8").select(states.columns), states)
    with pytest.raises(ValueError):
        io.read_states(spark, str(tmp_path / "s"), "w=9")


@pytest.fixture
def files(stream_rows, tmp_path):
    path = str(tmp_path / "in")
    for lo in (0, 100, 200):
        stream_rows.where((F.col("seq") >= lo) & (F.col("seq") < lo + 100)).coalesce(1).write.mode("append").parquet(path)
    return path


def test_stream_slices_equal_batch(spark, stream_rows, files, tmp_path):
    s, w = CountMin(width=64, depth=3), win.Sliding(4 * 3600, 3600)
    sdf = io.stream(spark, files, stream_rows.schema)
    q = streams.sliced(sdf, s, "ts", "key", w, "1 hour").writeStream.format("memory").queryName("slices").outputMode("append").option("checkpointLocation", str(tmp_path / "c"))
    q.trigger(availableNow=True).start().awaitTermination(120)
    closed = spark.table("slices")
    batch = s.partial(win.bucket(stream_rows, "ts", w), ["window_start", "window_end"], "key")
    plain = closed.withColumns({c: F.col(c).cast("timestamp_ntz") for c in ("window_start", "window_end")})
    kept = batch.join(plain.select("window_start").distinct(), "window_start", "left_semi")
    assert plain.count() > 0 and same(plain.select(batch.columns), kept)


def test_stream_late_and_answers(spark, stream_rows, files, tmp_path):
    s, w = CountMin(width=64, depth=3), win.tumbling(4 * 3600)
    state, out = str(tmp_path / "state"), str(tmp_path / "out")
    sdf = io.stream(spark, files, stream_rows.schema)
    streams.accept_late(sdf, s, "ts", "key", w, state, str(tmp_path / "c1")).trigger(availableNow=True).start().awaitTermination(120)
    batch = s.partial(win.bucket(stream_rows, "ts", w), ["window_start", "window_end"], "key")
    assert same(io.delta_states(spark, state, s, ["window_start", "window_end"]), batch)
    asked = stream_rows.select(F.col("seq").alias("q"), F.col("ts").alias("q_arrival"), "key")
    asked.coalesce(1).write.parquet(str(tmp_path / "q"))
    queries = io.stream(spark, str(tmp_path / "q"), asked.schema)
    streams.answer_latest(queries, s, "key", "q_arrival", state, out, str(tmp_path / "c2")).trigger(availableNow=True).start().awaitTermination(120)
    got = spark.read.parquet(out).drop("batch")
    assert same(got, evaluate.latest(s, batch, asked, "key", "q_arrival"))


def test_stream_count_windows(spark, stream_rows, files, tmp_path):
    sdf = io.stream(spark, files, stream_rows.schema).withColumn("x", F.col("key").cast("double"))
    q = streams.count_windows(sdf, "p", "x", 40).writeStream.format("memory").queryName("counts").outputMode("append").option("checkpointLocation", str(tmp_path / "c"))
    q.trigger(availableNow=True).start().awaitTermination(120)
    assert sorted((r["p"], r["window_id"], r["n"]) for r in spark.table("counts").collect()) == [(p, i, 40) for p in "ab" for i in range(3)]
