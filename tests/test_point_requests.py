"""Point requests on wavelets: a row for each, and exchanges of a few rows an element instead of one a level."""

from __future__ import annotations

from synopsis_engine import catalog
from synopsis_engine.operators.wavelet import HaarWavelet

from .conftest import SMALL


def _exchanged(spark) -> int:
    """Rows that all stages so far have written to exchanges."""
    jvm = spark.sparkContext._jvm
    spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty(30_000)
    none = jvm.java.util.ArrayList()
    stages = spark.sparkContext._jsc.sc().statusStore().stageList(none, False, False, spark.sparkContext._gateway.new_array(jvm.double, 0), none).iterator()
    out = 0
    while stages.hasNext():
        out += stages.next().shuffleWriteRecords()
    return out


def test_points_exchange_no_row_a_level(spark):
    n = spark.read.parquet(f"{SMALL}/lineitem.parquet").count()
    before = _exchanged(spark)
    assert catalog.queries()["manager_point"](spark, SMALL).where("estimate >= 0").count() == n
    assert _exchanged(spark) - before < 7 * n


def test_every_request_is_answered(spark):
    values = [5, 7, -2, 0, 11, 3, 3]
    data = spark.createDataFrame([(g, i, v * g) for g in (1, 2) for i, v in enumerate(values)], "g long, idx long, value long")
    asked = [(1, 2), (1, 2), (2, 2), (2, 6), (1, 0), (1, -1), (2, 7), (2, 900), (3, 0)]
    for bits in (1, 2, 8):
        w = HaarWavelet(None, bits)
        got = w.point(w.partial(data, ["g"], "idx", "value", 3), spark.createDataFrame(asked, "g long, i long"), ["g"], 3)
        assert sorted(map(tuple, got.collect())) == sorted((g, i, float(values[i] * g if 0 <= i < 7 and g < 3 else 0)) for g, i in asked)


def test_points_of_a_trimmed_wavelet(spark):
    """Blocks that lack cells."""
    data = spark.range(300).selectExpr("id as idx", "(id * 7919) % 101 as value")
    w = HaarWavelet(40, 4)
    cells = w.partial(data, [], "idx", "value", 9)
    asked = spark.range(300).withColumnRenamed("id", "i")
    got = {r["i"]: r["estimate"] for r in w.point(cells, asked, [], 9).collect()}
    want = {r["l"]: r["estimate"] for r in w.range_sum(cells, asked.selectExpr("i as l", "i as r"), [], 9).collect()}
    assert len(got) == 300 and all(abs(got[i] - want[i]) < 1e-9 for i in want)
