"""The experiments as tables: python -m synopsis_engine.experiments WHAT [SF_DIR], WHAT one of

cores      building with preset parameters, over cores          windows    building by bucketing and by slicing, over cores
overlap    concurrent windows, against the distributed one-off  sources    number of sources, against the centralized one-off
library    own distinct counts against the library's sketch, plain and wrapped, global and stratified, over cores
late       late elements accepted, repaired or dropped, by traits, over cores
evaluate   requests from the newest and from the N newest windows, global and stratified, over cores
skew       distributions, a real table, and wide tuples         cost       least cores that beat one plain thread
bytes      bytes through exchanges, and packed states against a broadcast limit

Core counts need sessions of their own, so each runs in a process of its own.
"""

from __future__ import annotations

import json
import subprocess
import sys
import time
from dataclasses import replace

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from .functions import metrics
from .functions import windows as win
from .functions.hashing import fingerprint
from .operators import baselines, evaluate
from .operators.cells import PRESETS, BloomFilter, CountMin, CuckooFilter, DDSketch, EquiDepthHistogram, EquiWidthHistogram, FastAgms, HyperLogLog
from .operators.samples import BiasedReservoir, FifoSample, ReservoirSample
from .operators.wavelet import HaarWavelet
from .plans.job import SynopsisJob
from .plans.traits import COMMUTATIVE, LINEAR, MERGEABLE
from .sources.io import generate, table

CORES = (1, 2, 4, 8)


def session(cores: int) -> SparkSession:
    spark = SparkSession.builder.master(f"local[{cores}]").config("spark.ui.enabled", "false").config("spark.sql.shuffle.partitions", cores).config("spark.driver.memory", "8g").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def builders(spark: SparkSession, d: str, scope: list[str]) -> dict:
    """One build of each synopsis with its preset parameters, globally or by `scope`."""
    li = table(spark, d, "lineitem").withColumn("p", F.col("l_partkey") % 256)
    cells = {
        "equi_width": (EquiWidthHistogram(lo=0.0, hi=110000.0, **PRESETS["equi_width"]), "l_extendedprice"),
        "equi_depth": (EquiDepthHistogram(**PRESETS["equi_depth"]), "l_extendedprice"),
        "count_min": (CountMin(**PRESETS["count_min"]), "l_partkey"),
        "fast_agms": (FastAgms(**PRESETS["fast_agms"]), "l_partkey"),
        "bloom": (BloomFilter(**PRESETS["bloom"]), "l_partkey"),
        "cuckoo": (CuckooFilter(**PRESETS["cuckoo"]), "l_partkey"),
        "hyperloglog": (HyperLogLog(**PRESETS["hyperloglog"]), "l_partkey"),
        "ddsketch": (DDSketch(**PRESETS["ddsketch"]), "l_extendedprice"),
    }
    out = {n: (lambda s=s, k=k: s.partial(li, scope, k)) for n, (s, k) in cells.items()}
    rid = li.withColumns({"rid": F.xxhash64(*li.columns), "g": F.lit(0)})
    out["reservoir"] = lambda: ReservoirSample(10000).keep_salted(rid.withColumn("priority", F.xxhash64("rid")), scope or ["g"], ["priority"], 16, F.col("rid"))
    out["fifo"] = lambda: FifoSample(10000).partial(rid, scope or ["g"], "l_shipdate", "rid")
    out["biased"] = lambda: BiasedReservoir(10000).partial(rid, scope or ["g"], "l_orderkey", "rid")
    seq = win.global_index(table(spark, d, "events"), F.col("event_id"), ["event_id"])
    out["haar"] = lambda: HaarWavelet(10000).partial(seq.withColumn("p", F.col("user_id") % 256), scope, "idx", "event_id", 17)
    return out


def one_thread(spark: SparkSession, d: str) -> dict[str, float]:
    """Seconds of plain loops over the same values, without Spark's time to hand them over."""
    rows = table(spark, d, "lineitem").select(fingerprint(F.col("l_partkey"), "fast").alias("k"), "l_extendedprice").collect()
    out = {}
    for name, run in baselines.plain_builders([r[0] for r in rows], [r[1] for r in rows]).items():
        began = time.perf_counter()
        run()
        out[name] = time.perf_counter() - began
    return out


SLIDING = win.Sliding(4 * 3600, 3600)


def overlap(spark: SparkSession, d: str) -> dict[str, float]:
    ev, s, out = table(spark, d, "events"), CountMin(width=256, depth=5), {}
    for c in (1, 2, 4, 8, 16, 32):
        w = win.Sliding(c * 3600, 3600)
        out[f"bucketing x{c}"] = metrics.seconds(lambda w=w: baselines.distributed_bucketing(ev, s, "ts", w, "user_id"))
        out[f"slicing x{c}"] = metrics.seconds(lambda w=w: SynopsisJob(ev, s, "user_id", "ts", w, windowing="slicing").synopses())
    return out


def sources(spark: SparkSession, d: str) -> dict[str, float]:
    """k partitions of input; the centralized one-off takes them all in one task."""
    li, s = table(spark, d, "lineitem"), CountMin(**PRESETS["count_min"])
    out = {f"{k} sources": metrics.seconds(lambda k=k: s.partial(li.coalesce(k) if k < 2 else li.repartition(k), [], "l_partkey")) for k in (1, 2, 4, 8)}
    out["centralized"] = metrics.seconds(lambda: s.partial(li.coalesce(1), [], "l_partkey"))
    return out | {f"speed-up of {k} sources": metrics.speedup(out[f"{k} sources"], out["centralized"]) for k in (1, 2, 4, 8)}


def windows(spark: SparkSession, d: str) -> dict[str, float]:
    """Four synopses over sliding windows: a copy for each window, or slices; wavelets by their nested manager."""
    ev, out = table(spark, d, "events"), {}
    for name, s, key in (("count_min", CountMin(width=256), "user_id"), ("equi_width", EquiWidthHistogram(lo=0.0, hi=1000.0), "value"), ("reservoir", ReservoirSample(1000), "value")):
        for how in ("bucketing", "slicing"):
            out[f"{name} {how}"] = metrics.seconds(lambda s=s, key=key, how=how: SynopsisJob(ev, s, key, "ts", SLIDING, row_id="event_id", windowing=how).synopses())
    seq = win.global_index(ev, F.col("event_id"), ["event_id"])
    out["haar nested manager"] = metrics.seconds(lambda: SynopsisJob(seq, HaarWavelet(None), "event_id", "ts", SLIDING).managed()[1])
    return out


def library(spark: SparkSession, d: str) -> dict[str, float]:
    li = table(spark, d, "lineitem").withColumn("p", F.col("l_partkey") % 256)
    own, wrapped, out = HyperLogLog(4096), baselines.BuiltinHll(12), {}
    for kind, scope in (("global", []), ("stratified", ["p"])):
        out[f"own {kind}"] = metrics.seconds(lambda scope=scope: own.distinct(own.partial(li, scope, "l_orderkey"), scope))
        out[f"library {kind}"] = metrics.seconds(lambda scope=scope: baselines.library_distinct(li, "l_orderkey", scope))
        out[f"library, one task {kind}"] = metrics.seconds(lambda scope=scope: baselines.library_distinct(li, "l_orderkey", scope, one_task=True))
        split = li.withColumn("s", F.spark_partition_id())
        out[f"library wrapped {kind}"] = metrics.seconds(lambda scope=scope, split=split: wrapped.distinct(wrapped.combine(scope, wrapped.partial(split, [*scope, "s"], "l_orderkey")), scope))
    return out


def late_elements(spark: SparkSession, d: str) -> dict[str, float]:
    """A tenth of the elements late: variants of count-min with fewer traits. Only the invertible one repairs count windows."""
    ev = table(spark, d, "events")
    late, on_time, out = ev.where("event_id % 10 = 3"), ev.where("event_id % 10 <> 3"), {}
    for traits in (LINEAR, COMMUTATIVE, MERGEABLE):
        s = with_traits(CountMin(width=256), traits)
        for kind, w in (("sliding", SLIDING), ("count", win.CountWindow(1000))):
            job = SynopsisJob(on_time, s, "user_id", "ts", w, row_id="event_id")
            name = "invertible" if traits.invertible else "commutative" if traits.commutative else "mergeable"
            out[f"{name} {kind}: {job.plan().late}"] = metrics.seconds(lambda job=job: job.late(on_time, job.synopses(), late))
    return out


def with_traits(synopsis, traits):
    """The same synopsis, said to have other traits: what a plan may do with it changes, not what it computes."""
    kind = type(synopsis)
    return type(kind.__name__, (kind,), {"traits": traits})(**synopsis.__dict__)


def evaluators(spark: SparkSession, d: str) -> dict[str, float]:
    ev, out = table(spark, d, "events"), {}
    asked = ev.where("event_type = 'view'").select(F.col("event_id").alias("q"), F.col("ts").alias("q_arrival"), (F.col("ts") - F.expr("interval 2 hours")).alias("q_ts"), "user_id", "event_type")
    for kind, more in (("global", {}), ("stratified", {"output": "stratified", "partition_by": "event_type"})):
        base = SynopsisJob(ev, CountMin(width=256), "user_id", "ts", SLIDING, queries=asked, **more)
        states = base.synopses().cache()
        states.count()
        for how in ("latest", "timestamped"):
            out[f"{how} {kind}"] = metrics.seconds(lambda base=base, how=how, states=states: replace(base, evaluate=how).answers(states))
        states.unpersist()
    return out


def skew(spark: SparkSession, d: str) -> dict[str, float]:
    s, li = CountMin(width=65536), table(spark, d, "lineitem")
    inputs = {kind: generate(spark, kind, 500_000) for kind in ("uniform", "normal", "zipf")}
    inputs["lineitem"] = li.select(F.col("l_suppkey").alias("key"))
    inputs["lineitem, wide"] = li.withColumn("key", F.col("l_suppkey"))
    out = {}
    for name, rows in inputs.items():
        if name.endswith("wide"):  # whole rows go through an exchange first
            rows = rows.repartition(8)
        out[f"{name} global"] = metrics.seconds(lambda rows=rows: s.partial(rows, [], "key"))
        out[f"{name} stratified"] = metrics.seconds(lambda rows=rows: s.partial(rows.withColumn("p", F.pmod("key", F.lit(256))), ["p"], "key"))
        out[f"{name} bytes a row"] = metrics.row_bytes(rows)
    return out


def moved(spark: SparkSession, d: str) -> dict[str, float]:
    """Megabytes through exchanges by windowing, and of packed states."""
    ev, s, out = table(spark, d, "events"), CountMin(width=256), {}
    for how in ("bucketing", "slicing"):
        out[f"MB by {how}"] = metrics.shuffle_bytes(SynopsisJob(ev, s, "user_id", "ts", SLIDING, windowing=how).synopses()) / 1e6
    n = SynopsisJob(ev, s, "user_id", "ts", SLIDING).windows().count()
    out["MB of packed states"] = evaluate.packed_bytes(s.width, s.depth, n) / 1e6
    out["fits a broadcast of 10 MB"] = float(evaluate.fits_broadcast(s, n, 1, 10 << 20))
    return out


def building(spark: SparkSession, d: str, scopes: dict[str, list[str]]) -> dict[str, float]:
    return {f"{n} {kind}": metrics.seconds(b) for kind, scope in scopes.items() for n, b in builders(spark, d, scope).items()}


WHAT = {
    "overlap": overlap, "sources": sources, "windows": windows, "library": library, "late": late_elements, "evaluate": evaluators, "skew": skew, "bytes": moved,
    "cores": lambda spark, d: building(spark, d, {"global": []}),
    "cost": lambda spark, d: building(spark, d, {"global": [], "stratified": ["p"]}),
}
OVER_CORES = ("cores", "cost", "windows", "library", "late", "evaluate")


def run(what: str, d: str, cores: int) -> dict[str, float]:
    spark = session(cores)
    table(spark, d, "events").agg(F.max(F.xxhash64("user_id"))).collect()  # loads classes
    out = WHAT[what](spark, d)
    return out | {f"one thread {n}": s for n, s in one_thread(spark, d).items()} if what == "cost" and cores == CORES[0] else out


def main(what: str, d: str = "/root/testdata/sf0.1", cores: str = "") -> None:
    if cores:
        print(json.dumps(run(what, d, int(cores))))
        return
    by_cores = {}
    for k in CORES if what in OVER_CORES else CORES[-1:]:
        said = subprocess.run([sys.executable, "-m", "synopsis_engine.experiments", what, d, str(k)], capture_output=True, text=True, check=True)
        by_cores[k] = json.loads(said.stdout.splitlines()[-1])
    plain = {n.removeprefix("one thread "): s for n, s in by_cores[min(by_cores)].items() if n.startswith("one thread ")}
    for name in by_cores[max(by_cores)]:
        row = {k: t[name] for k, t in by_cores.items()}
        more = f"  slope {metrics.slope(list(row), [1 / max(s, 1e-3) for s in row.values()]):.2f}" if len(row) > 1 else ""
        if what == "cost":
            one = plain[name.split()[0]]
            more += f"  plain thread {one:.2f} s  cost {metrics.cost(row, one)}"
        print(f"{name:32s} " + "  ".join(f"{k}: {s:.2f}" for k, s in row.items()) + more)


if __name__ == "__main__":
    main(*sys.argv[1:])
