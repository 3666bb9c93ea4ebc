"""What the planned jobs are compared with: one thread, bucketing without slices, the library's own sketches."""

from __future__ import annotations

import math
from collections import Counter, deque
from collections.abc import Callable, Iterable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import PRIME, coefficients
from ..functions.windows import Sliding, bucket
from . import sequential
from .cells import PRESETS

RAW_ROW_GUARD = 50_000_000


def centralized(df: DataFrame, synopsis, ts: str, w: Sliding, key: str) -> DataFrame:
    """All elements in one task, a copy for each window, no partial state; refuses more rows than one task should see."""
    if df.count() > RAW_ROW_GUARD:
        raise ValueError("too many rows for one task")
    return synopsis.partial(bucket(df.coalesce(1), ts, w), ["window_start"], key)


def distributed_bucketing(df: DataFrame, synopsis, ts: str, w: Sliding, key: str, salts: int = 8) -> DataFrame:
    """Salted partial states of bucketed windows, merged afterwards."""
    salted = bucket(df, ts, w).withColumn("salt", F.pmod(F.xxhash64(key), F.lit(salts)))
    return synopsis.combine(["window_start"], synopsis.partial(salted, ["window_start", "salt"], key))


def library_distinct(df: DataFrame, key: str, by: list[str], lg_k: int = 12, one_task: bool = False) -> DataFrame:
    """Distinct counts by the built-in sketch."""
    rows = df.coalesce(1) if one_task else df
    return rows.groupBy(*by).agg(F.hll_sketch_estimate(F.hll_sketch_agg(key, F.lit(lg_k))).alias("estimate"))


class BuiltinHll:
    """The built-in sketch as a synopsis of the engine: partial states of slices or parts, merged by union."""

    def __init__(self, lg_k: int = 12):
        self.lg_k = lg_k

    def partial(self, df: DataFrame, scope: list[str], key: str) -> DataFrame:
        return df.groupBy(*scope).agg(F.hll_sketch_agg(key, F.lit(self.lg_k)).alias("state"))

    def combine(self, scope: list[str], states: DataFrame) -> DataFrame:
        return states.groupBy(*scope).agg(F.hll_union_agg("state").alias("state"))

    def distinct(self, states: DataFrame, scope: list[str]) -> DataFrame:
        return states.select(*scope, F.hll_sketch_estimate("state").alias("estimate"))


def _rank(x: int) -> int:
    return 33 - x.bit_length()


def plain_haar(values: list[int]) -> list[tuple[int, int, int]]:
    """Differences of halves, level by level."""
    out, sums, level = [], values, 0
    while len(sums) > 1:
        sums = sums + [0] * (len(sums) % 2)
        out += [(level, i // 2, sums[i] - sums[i + 1]) for i in range(0, len(sums), 2)]
        sums, level = [sums[i] + sums[i + 1] for i in range(0, len(sums), 2)], level + 1
    return out


def plain_histogram(values: Iterable[float], lo: float, hi: float, n: int) -> Counter:
    step = (hi - lo) / n
    return Counter(-1 if x < lo else min(n, int((x - lo) / step)) for x in values)


def plain_log_bins(values: Iterable[float], alpha: float) -> Counter:
    scale = 1 / math.log((1 + alpha) / (1 - alpha))
    return Counter((x > 0) - (x < 0) and ((x > 0) - (x < 0), math.ceil(math.log(abs(x)) * scale)) for x in values)


def plain_registers(fingerprints: Iterable[int], registers: int) -> list[int]:
    out, shift = [0] * registers, 32 - registers.bit_length() + 1
    for x in fingerprints:
        y = x * 0x9E3779B1 & 0xFFFFFFFF
        out[x >> shift] = max(out[x >> shift], _rank(y))
    return out


def plain_bloom(fingerprints: Iterable[int], bits: int, hashes: int, seed: int = 42) -> set[int]:
    ab = [coefficients(100 + r, 2, seed) for r in range(hashes)]
    return {(a * (x % PRIME) + b) % PRIME % bits for x in fingerprints for a, b in ab}


def plain_agms(fingerprints: Iterable[int], width: int, depth: int, seed: int = 42) -> Counter:
    cells: Counter = Counter()
    rows = [(coefficients(r, 2, seed), coefficients(r + 1000, 4, seed)) for r in range(depth)]
    for x in fingerprints:
        y = x % PRIME
        for r, ((a, b), (c, d, e, f)) in enumerate(rows):
            h = (((c * y + d) % PRIME * y + e) % PRIME * y + f) % PRIME
            cells[r, (a * y + b) % PRIME % width] += 1 - 2 * (h % 2)
    return cells


def plain_builders(keys: list[int], values: list[float]) -> dict[str, Callable[[], object]]:
    """Every synopsis with its preset parameters as one plain thread builds it, from fingerprints and values."""
    local, p = sequential.build_local, PRESETS
    return {
        "reservoir": lambda: local(lambda: sequential.ClassicReservoir(10_000), keys),
        "fifo": lambda: deque(keys, maxlen=10_000),
        "biased": lambda: local(lambda: sequential.ClassicBiasedReservoir(10_000), keys),
        "equi_width": lambda: plain_histogram(values, 0.0, 110_000.0, p["equi_width"]["n_buckets"]),
        "equi_depth": lambda: plain_log_bins(values, p["equi_depth"]["alpha"]),
        "count_min": lambda: plain_count_min(keys, **p["count_min"]),
        "fast_agms": lambda: plain_agms(keys, **p["fast_agms"]),
        "bloom": lambda: plain_bloom(keys, **p["bloom"]),
        "cuckoo": lambda: local(lambda: sequential.CuckooLayout(**p["cuckoo"]), keys),
        "hyperloglog": lambda: plain_registers(keys, **p["hyperloglog"]),
        "ddsketch": lambda: plain_log_bins(values, p["ddsketch"]["alpha"]),
        "haar": lambda: plain_haar([int(v) for v in values]),
    }


def plain_count_min(fingerprints: Iterable[int], width: int, depth: int, seed: int = 42) -> Counter:
    """Count-min in plain Python, one thread."""
    cells: Counter = Counter()
    ab = [coefficients(r, 2, seed) for r in range(depth)]
    for x in fingerprints:
        for r, (a, b) in enumerate(ab):
            cells[r, (a * (x % PRIME) + b) % PRIME % width] += 1
    return cells
