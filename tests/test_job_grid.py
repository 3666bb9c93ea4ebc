"""Jobs of all synopses, outputs and windows against windows made by hand."""

from __future__ import annotations

from collections import defaultdict
from datetime import datetime, timedelta

import pytest
from pyspark.sql import functions as F

from synopsis_engine.functions import windows as win
from synopsis_engine.operators.cells import BloomFilter, CountMin, CuckooFilter, DDSketch, EquiDepthHistogram, EquiWidthHistogram, FastAgms, HyperLogLog
from synopsis_engine.operators.samples import BiasedReservoir, FifoSample, ReservoirSample
from synopsis_engine.operators.sequential import Factory, MinMax, ObjectSynopsis
from synopsis_engine.operators.wavelet import HaarWavelet
from synopsis_engine.plans.job import SynopsisJob
from synopsis_engine.plans.traits import NONE

START, EPOCH = datetime(2024, 1, 1), datetime(1970, 1, 1)
SCHEMA = "row_id long, ts timestamp_ntz, part string, key long"
DATA = [(i, START + timedelta(seconds=97 * i + (1500 if i % 40 > 30 else 0)), "ab"[i % 3 % 2], 1 + i * i % 23) for i in range(160)]
DATA.sort(key=lambda r: (r[1], r[0]))
WINDOWS = {"tumbling": win.tumbling(3600), "sliding": win.Sliding(3600, 900), "uneven": win.Sliding(2500, 1000), "session": win.Session(600), "count": win.CountWindow(30, 10), "whole": win.Whole()}
SYNOPSES = {
    "count_min": CountMin(width=32, depth=3), "agms": FastAgms(width=32, depth=3), "eqwidth": EquiWidthHistogram(lo=0.0, hi=24.0, n_buckets=8), "eqdepth": EquiDepthHistogram(alpha=0.1, n_buckets=5),
    "ddsketch": DDSketch(alpha=0.05), "hll": HyperLogLog(64), "bloom": BloomFilter(64, 3), "cuckoo": CuckooFilter(8, 64, 4),
    "reservoir": ReservoirSample(7), "fifo": FifoSample(7), "biased": BiasedReservoir(7),
}


class Newest(ObjectSynopsis):
    """Neither mergeable nor order-based: the last value seen, and how many were."""

    traits = NONE

    def __init__(self):
        self.n, self.last = 0, None

    def update(self, x):
        self.n, self.last = self.n + 1, x

    def result(self):
        return float(1000 * self.n + self.last)


class Span(MinMax):
    def ask(self, key):
        return float(1000 * self.hi + self.lo)


def members(kind: str, stratified: bool) -> dict[tuple, list[tuple]]:
    """Rows of each (part, window), in the order of time; a window is named by the job's window columns."""
    w, groups, out = WINDOWS[kind], defaultdict(list), defaultdict(list)
    for r in DATA:
        groups[r[2] if stratified else ""].append(r)
    for part, rows in groups.items():
        if kind == "session":
            runs = []
            for r in rows:
                if runs and r[1] <= runs[-1][-1][1] + timedelta(seconds=w.gap):
                    runs[-1].append(r)
                else:
                    runs.append([r])
            for run in runs:
                out[part, run[0][1], run[-1][1] + timedelta(seconds=w.gap)] = run
        elif kind == "count":
            for n in range(0, len(rows), w.slide):
                out[part, n // w.slide] = rows[n : n + w.size]
        elif kind == "whole":
            out[part, 0] = rows
        else:
            for r in rows:
                begin = EPOCH + (r[1] - EPOCH) // timedelta(seconds=w.slide) * timedelta(seconds=w.slide)
                while begin + timedelta(seconds=w.length) > r[1]:
                    out[part, begin, begin + timedelta(seconds=w.length)].append(r)
                    begin -= timedelta(seconds=w.slide)
    return out


def job(spark, synopsis, kind: str, stratified: bool, **more) -> SynopsisJob:
    more |= {"output": "stratified", "partition_by": "part"} if stratified else {}
    rows = spark.createDataFrame(sorted(DATA, key=lambda r: r[0] * 7 % 160), SCHEMA)
    return SynopsisJob(rows, synopsis, "key", "ts", WINDOWS[kind], row_id="row_id", **more)


def rows_of(df) -> list[tuple]:
    return sorted(map(repr, (tuple(r[c] for c in sorted(df.columns)) for r in df.collect())))


@pytest.mark.parametrize("stratified", [False, True])
@pytest.mark.parametrize("kind", sorted(WINDOWS))
def test_states(spark, kind, stratified):
    """The state of every window is that of its rows, as dealt by hand."""
    held = members(kind, stratified)
    names = job(spark, SYNOPSES["hll"], kind, stratified).window_cols
    types = {"window_id": "long"}
    dealt = [(*key[1:], i, *r) for key, rows in held.items() for i, r in enumerate(rows)]
    number = {r[0]: i for part in ("a", "b") for i, r in enumerate(x for x in DATA if x[2] == part)} if stratified else {r[0]: i for i, r in enumerate(DATA)}
    dealt = [(*r[: len(names)], number[r[len(names) + 1]], *r[len(names) + 1 :]) for r in dealt]
    hand = spark.createDataFrame(dealt, ", ".join(f"{n} {types.get(n, 'timestamp_ntz')}" for n in names) + f", idx long, {SCHEMA}").cache()
    scope = [*(["part"] if stratified else []), *names]
    for name, s in SYNOPSES.items():
        j = job(spark, s, kind, stratified)
        got, want = j.synopses(), j._state(hand, scope)
        columns = [c for c in want.columns if c != "idx" or name == "biased"]
        assert rows_of(got.select(columns)) == rows_of(want.select(columns)), name


@pytest.mark.parametrize("stratified", [False, True])
@pytest.mark.parametrize("kind", sorted(WINDOWS))
def test_order_based(spark, kind, stratified):
    held = members(kind, stratified)
    probe = job(spark, HaarWavelet(None), kind, stratified)
    asked, want = [], {}
    for n, (key, rows) in enumerate(sorted(held.items(), key=repr)):
        for l, r in ((0, len(rows) - 1), (len(rows) // 3, len(rows) // 2), (len(rows) // 2, len(rows) + 50), (-3, 1), (len(rows) + 2, len(rows) + 9)):
            asked.append((len(asked), key[0], key[1], l, r))
            want[len(asked) - 1] = sum(x[3] for x in rows[max(0, l) : max(0, r + 1)])
    kind_of = "long" if probe.window_col == "window_id" else "timestamp_ntz"
    queries = spark.createDataFrame(asked, f"q long, part string, {probe.window_col} {kind_of}, l long, r long")
    number = {r[0]: i for i, r in enumerate(DATA)}
    rows = spark.createDataFrame([(*r, number[r[0]]) for r in DATA], SCHEMA + ", idx long")
    more = {"output": "stratified", "partition_by": "part"} if stratified else {}
    j = SynopsisJob(rows, HaarWavelet(None), "key", "ts", WINDOWS[kind], queries=queries if stratified else queries.drop("part"), **more)
    got = {r["q"]: r["estimate"] for r in j.answers().collect()}
    assert got.keys() == want.keys() and all(abs(got[q] - want[q]) < 1e-6 for q in want)


@pytest.mark.parametrize("stratified", [False, True])
@pytest.mark.parametrize("kind", sorted(WINDOWS))
def test_answers(spark, kind, stratified):
    """A user's synopses, mergeable and not, asked about the newest window; a request that is made twice is answered twice."""
    held = members(kind, stratified)
    end = (lambda k, rows: k[2]) if len(next(iter(held))) == 3 else (lambda k, rows: rows[-1][1])
    asked = [(q, START + timedelta(seconds=1300 * q), "ab"[q % 2], 5) for q in range(0, 16)] * 2
    asked.append((99, START + timedelta(days=9), "b", 5))
    queries = spark.createDataFrame(asked, "q long, q_arrival timestamp_ntz, part string, key long")
    for synopsis, answer in ((Factory(Span), lambda rows: float(1000 * max(r[3] for r in rows) + min(r[3] for r in rows))), (Factory(Newest), lambda rows: float(1000 * len(rows) + rows[-1][3]))):
        want = []
        for q, at, part, _ in asked:
            closed = [(k, r) for k, r in held.items() if k[0] in ("", part) and (kind == "whole" or end(k, r) <= at and (kind != "count" or len(r) == WINDOWS[kind].size))]
            if closed:
                want.append((q, answer(max(closed, key=lambda x: (end(*x), x[0]))[1])))
        got = job(spark, synopsis, kind, stratified, queries=queries).answers()
        assert sorted((r["q"], r["estimate"]) for r in got.collect()) == sorted(want), type(synopsis.make()).__name__


@pytest.mark.parametrize("name", sorted(SYNOPSES))
def test_every_synopsis_answers(spark, name):
    """By its own point query, from a built state asked twice; no request is lost, whatever its other columns are called."""
    asked = [(q, START + timedelta(seconds=4000 + 900 * (q % 7)), 3 + q % 4, "x") for q in range(14)] * 2
    clash = ("r", "c", "v", "bucket", "pos", "fp", "_x")
    queries = spark.createDataFrame(asked, "q long, q_arrival timestamp_ntz, key long, name string").withColumns({c: F.lit(1) for c in clash})
    j = job(spark, SYNOPSES[name], "sliding", False, queries=queries)
    states = j.synopses().cache()
    first, second = j.answers(states), j.answers(states)
    assert first.count() == len(asked) and set(queries.columns) <= set(first.columns)
    assert rows_of(first) == rows_of(second)


@pytest.mark.parametrize("kind", ["sliding", "session", "count"])
@pytest.mark.parametrize("name", ["count_min", "eqwidth", "hll"])
def test_late_rows(spark, kind, name):
    """Accepted or repaired states are those of all rows; what is neither stays as it was."""
    j = job(spark, SYNOPSES[name], kind, False)
    late, on_time = j.data.where("row_id % 10 = 3"), j.data.where("row_id % 10 <> 3")
    before = SynopsisJob(on_time, j.synopsis, "key", "ts", j.window, row_id="row_id")
    states = before.synopses()
    got, how = before.late(on_time, states, late), j.plan().late
    assert how == ("accept" if kind == "sliding" else "repair" if name != "hll" else "watermark")
    assert rows_of(got) == rows_of(states if how == "watermark" else j.synopses())
