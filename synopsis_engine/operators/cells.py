"""Synopses whose state is a table of cells: one partial-and-final aggregate builds, merges and repairs them.

A cell synopsis expands an element to cells (`expand`), and combines equal cells by sum, max or or. `partial` groups
by scope and cell, so each task aggregates before the exchange and the merge runs in parallel over cells.
Null keys and values are ignored. States of different parameters refuse to merge. hash="fast" is for jobs; "portable" gives the cells
that SQL elsewhere gives, at a multiple of the cost.
"""

from __future__ import annotations

import math
from dataclasses import dataclass
from functools import reduce
from operator import and_
from typing import ClassVar

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from ..functions import hashing
from ..functions.hashing import fingerprint
from ..plans.traits import COMMUTATIVE, LINEAR


@dataclass(frozen=True)
class CellSynopsis:
    traits = LINEAR
    cell: ClassVar[tuple] = ()
    how: ClassVar[str] = "sum"

    def expand(self, df: DataFrame, key: Column, weight: Column) -> DataFrame:
        raise NotImplementedError

    def _fold(self, rows: DataFrame, scope: list[str]) -> DataFrame:
        fold = {"sum": F.sum, "max": F.max}[self.how]
        return rows.groupBy(*scope, *self.cell).agg(fold("v").alias("v"))

    def partial(self, df: DataFrame, scope: list[str], key: Column | str, weight: Column | int = 1) -> DataFrame:
        """State of df: scope columns, cell columns, v."""
        key = F.col(key) if isinstance(key, str) else key
        weight = F.lit(weight) if isinstance(weight, int) else weight
        return self._fold(self.expand(df.where(key.isNotNull()), key, weight.cast("long")).select(*scope, *self.cell, "v"), scope)

    def combine(self, scope: list[str], *states: DataFrame) -> DataFrame:
        """Merge of states with these parameters; also rolls a state up to fewer scope columns."""
        return self._fold(reduce(DataFrame.unionByName, [s.select(*scope, *self.cell, "v") for s in states]), scope)

    def subtract(self, scope: list[str], a: DataFrame, b: DataFrame) -> DataFrame:
        """Inverse of merge: cells that reach zero go."""
        if not self.traits.invertible:
            raise ValueError(f"{type(self).__name__} has no inverse")
        negative = b.withColumn("v", -F.col("v"))
        return self.combine(scope, a, negative).where(F.col("v") != 0)

    def check_mergeable(self, other: CellSynopsis) -> None:
        if self != other:
            raise ValueError("only states of one type and equal parameters merge")


#: What a request is known by while it is looked up: the request itself, and how often it was made.
REQUEST = ["_q", "_n"]


def distinct_requests(queries: DataFrame, on: list[str], key: str) -> DataFrame:
    """Requests once each: _q, _n, on, _key. The other columns of a request stay inside _q, so their names cannot clash."""
    once = queries.select(F.struct("*").alias("_q")).groupBy("_q").agg(F.count("*").alias("_n"))
    return once.select(*REQUEST, *[F.col("_q")[c].alias(c) for c in on], F.col("_q")[key].alias("_key"))


def given_back(found: DataFrame, name: str, absent: Column) -> DataFrame:
    """The requests of found(_q, _n, name), each as often as it was made, with their answer."""
    often = found.select("_q", F.explode(F.sequence(F.lit(1), F.col("_n").cast("int"))), F.coalesce(name, absent).alias("_answer"))
    return often.select("_q.*", F.col("_answer").alias(name))


def meet(asked: DataFrame, cells: DataFrame, on: list[str]) -> DataFrame:
    """Requests with all cells of their scope: states of some hundred cells, so the join is on the scope alone. Without a scope
    the single state is sent to every request, its size being that of one synopsis."""
    return asked.join(cells, on, "left") if on else asked.join(F.broadcast(cells), how="left")


def per_scope(queries: DataFrame, values: DataFrame, on: list[str], absent: Column) -> DataFrame:
    """queries with the estimate of their scope."""
    if not on:
        return queries.join(F.broadcast(values.select("estimate")), how="left").withColumn("estimate", F.coalesce("estimate", absent))
    found = values.select(*[F.col(c).alias(f"_on{i}") for i, c in enumerate(on)], F.col("estimate").alias("_answer"))
    met = queries.join(found, reduce(and_, [queries[c].eqNullSafe(found[f"_on{i}"]) for i, c in enumerate(on)]), "left")
    return met.select(*[queries[c] for c in queries.columns], F.coalesce("_answer", absent).alias("estimate"))


@dataclass(frozen=True)
class _Matrix(CellSynopsis):
    width: int = 65536
    depth: int = 5
    seed: int = 42
    hash: str = "fast"
    cell = ("r", "c")

    def _cells(self, x: Column, value) -> Column:
        rows = range(self.depth)
        return F.array(*[F.struct(F.lit(r).alias("r"), hashing.row_hash(x, r, self.width, self.seed).alias("c"), value(x, r).alias("v")) for r in rows])

    def _exploded(self, df: DataFrame, key: Column, value) -> DataFrame:
        hashed = df.withColumn("_x", fingerprint(key, self.hash))
        return hashed.withColumn("_cell", F.explode(self._cells(F.col("_x"), value))).select("*", "_cell.*")

    def _lookup(self, states: DataFrame, queries: DataFrame, on: list[str], key: str) -> DataFrame:
        """Distinct requests with _x, r, and the cell's v (0 where the state has none)."""
        asked = self._exploded(distinct_requests(queries, on, key), F.col("_key"), lambda x, r: F.lit(0)).drop("_cell", "v")
        held = states.select(*on, "r", "c", "v")
        return asked.join(held, [*on, "r", "c"], "left").withColumn("v", F.coalesce("v", F.lit(0).cast("long")))


@dataclass(frozen=True)
class CountMin(_Matrix):
    """Point frequencies: never too small, too large by at most e / width of all weight with probability 1 - e**-depth."""

    @classmethod
    def from_error(cls, eps: float, delta: float, **more) -> CountMin:
        return cls(width=math.ceil(math.e / eps), depth=math.ceil(math.log(1 / delta)), **more)

    def expand(self, df: DataFrame, key: Column, weight: Column) -> DataFrame:
        return self._exploded(df.withColumn("_weight", weight), key, lambda x, r: F.col("_weight"))

    def point(self, states: DataFrame, queries: DataFrame, on: list[str], key: str) -> DataFrame:
        """queries with estimate; `on` are scope columns that states and queries share."""
        found = self._lookup(states, queries, on, key).groupBy(*REQUEST).agg(F.min("v").alias("estimate"))
        return given_back(found, "estimate", F.lit(0).cast("long"))

    def top_k(self, states: DataFrame, candidates: DataFrame, on: list[str], key: str, k: int) -> DataFrame:
        points = self.point(states, candidates, on, key)
        rank = F.row_number().over(W.partitionBy(*on).orderBy(F.desc("estimate"), key))
        return points.withColumn("rk", rank).where(F.col("rk") <= k)

    def inner_product(self, a: DataFrame, b: DataFrame) -> DataFrame:
        """Estimate of the size of the equi-join of two streams: the least row-wise product."""
        both = a.join(b.withColumnRenamed("v", "v2"), ["r", "c"])
        rows = both.groupBy("r").agg(F.sum(F.col("v") * F.col("v2")).alias("e"))
        return rows.agg(F.min("e").alias("estimate"))


@dataclass(frozen=True)
class FastAgms(_Matrix):
    """Signed counters: second moments and join sizes as medians over rows."""

    def expand(self, df: DataFrame, key: Column, weight: Column) -> DataFrame:
        return self._exploded(df.withColumn("_weight", weight), key, lambda x, r: F.col("_weight") * hashing.sign_hash(x, r, self.seed))

    def _median(self, rows: DataFrame, by: list[str], value: str) -> DataFrame:
        ordered = F.array_sort(F.collect_list(value))  # depth values: bounded
        return rows.groupBy(*by).agg(F.element_at(ordered, self.depth // 2 + 1).alias("estimate"))

    def second_moment(self, states: DataFrame) -> DataFrame:
        rows = states.groupBy("r").agg(F.sum(F.col("v") * F.col("v")).alias("e"))
        return self._median(rows, [], "e")

    def join_size(self, a: DataFrame, b: DataFrame) -> DataFrame:
        both = a.join(b.withColumnRenamed("v", "v2"), ["r", "c"])
        return self._median(both.groupBy("r").agg(F.sum(F.col("v") * F.col("v2")).alias("e")), [], "e")

    def point(self, states: DataFrame, queries: DataFrame, on: list[str], key: str) -> DataFrame:
        found = self._lookup(states, queries, on, key)
        sign = F.when(F.lit(False), 0)
        for r in range(self.depth):
            sign = sign.when(F.col("r") == r, hashing.sign_hash(F.col("_x"), r, self.seed))
        found = self._median(found.withColumn("e", F.col("v") * sign), REQUEST, "e")
        return given_back(found, "estimate", F.lit(0).cast("long"))


@dataclass(frozen=True)
class EquiWidthHistogram(CellSynopsis):
    lo: float = 0.0
    hi: float = 1.0
    n_buckets: int = 1000
    cell = ("bucket",)

    def expand(self, df: DataFrame, key: Column, weight: Column) -> DataFrame:
        """Bucket -1 is below lo, n_buckets is hi and above."""
        at = F.floor((key - self.lo) / (self.hi - self.lo) * self.n_buckets)
        bucket = F.when(key < self.lo, -1).when(key >= self.hi, self.n_buckets).otherwise(at)
        return df.withColumns({"bucket": bucket.cast("int"), "v": weight})

    def range_count(self, states: DataFrame, scope: list[str], lo: float, hi: float) -> DataFrame:
        """Estimated rows in [lo, hi]: whole buckets, and linear shares of the ones at the ends."""
        step = (self.hi - self.lo) / self.n_buckets
        left = F.lit(self.lo) + F.col("bucket") * step
        share = F.greatest(F.lit(0.0), F.least(left + step, F.lit(hi)) - F.greatest(left, F.lit(lo))) / step
        inside = states.where((F.col("bucket") >= 0) & (F.col("bucket") < self.n_buckets))
        return inside.groupBy(*scope).agg(F.sum(F.col("v") * share).alias("estimate"))

    def point(self, states: DataFrame, queries: DataFrame, on: list[str], key: str) -> DataFrame:
        """queries with the estimated rows below their key: whole buckets, and a linear share of the key's own."""
        asked = distinct_requests(queries, on, key)
        step = (self.hi - self.lo) / self.n_buckets
        left = F.lit(self.lo) + F.col("bucket") * step
        share = F.when(F.col("bucket") < 0, F.when(F.col("_key") >= self.lo, 1.0).otherwise(0.0)).when(F.col("bucket") >= self.n_buckets, 0.0)
        share = share.otherwise(F.greatest(F.lit(0.0), F.least(F.lit(1.0), (F.col("_key") - left) / step)))
        met = meet(asked, states.select(*on, "bucket", "v"), on)
        return given_back(met.groupBy(*REQUEST).agg(F.sum(F.col("v") * share).alias("estimate")), "estimate", F.lit(0.0))

    def density(self, states: DataFrame, x: float) -> DataFrame:
        at = math.floor((x - self.lo) / (self.hi - self.lo) * self.n_buckets)
        return states.where(F.col("bucket") == at).withColumn("density", F.col("v") / ((self.hi - self.lo) / self.n_buckets))


@dataclass(frozen=True)
class DDSketch(CellSynopsis):
    """Quantiles within relative error alpha. Above max_bins the lowest bins collapse, and subtraction is refused."""

    alpha: float = 0.05
    max_bins: int = 256
    cell = ("sign", "bin")

    @property
    def gamma(self) -> float:
        return (1 + self.alpha) / (1 - self.alpha)

    def expand(self, df: DataFrame, key: Column, weight: Column) -> DataFrame:
        size = F.ceil(F.log(F.abs(key)) / math.log(self.gamma))
        return df.withColumns({"sign": F.signum(key).cast("int"), "bin": F.when(key == 0, 0).otherwise(size).cast("int"), "v": weight})

    def _fold(self, rows: DataFrame, scope: list[str]) -> DataFrame:
        """Cells of at most max_bins bins: what partial and combine return never holds more."""
        return self.collapse(super()._fold(rows, scope), scope).drop("collapsed")

    def collapse(self, states: DataFrame, scope: list[str]) -> DataFrame:
        """At most max_bins bins a scope: those of lower values are added to the lowest kept; `collapsed` says whether that was so."""
        rank = F.row_number().over(W.partitionBy(*scope).orderBy(F.desc("sign"), F.desc(F.col("sign") * F.col("bin"))))
        kept = states.withColumn("_rank", rank)
        lowest = F.max(F.when(F.col("_rank") == self.max_bins, F.struct("sign", "bin"))).over(W.partitionBy(*scope))
        over = F.col("_rank") > self.max_bins
        moved = kept.withColumn("_low", lowest).withColumns(
            {"sign": F.when(over, F.col("_low.sign")).otherwise(F.col("sign")), "bin": F.when(over, F.col("_low.bin")).otherwise(F.col("bin")), "_over": over}
        )
        return moved.groupBy(*scope, "sign", "bin").agg(F.sum("v").alias("v"), F.max("_over").alias("collapsed"))

    def subtract(self, scope: list[str], a: DataFrame, b: DataFrame) -> DataFrame:
        for s in (a, b):  # a state with all of its bins in use may have lost lower ones
            if s.groupBy(*scope).agg(F.count("*").alias("n")).where(F.col("n") >= self.max_bins).limit(1).count():
                raise ValueError("a collapsed sketch has no inverse")
        return super().subtract(scope, a, b)

    def value(self) -> Column:
        """The value that a bin stands for."""
        return F.col("sign") * F.pow(F.lit(self.gamma), F.col("bin")) * 2 / (self.gamma + 1)

    def cumulated(self, states: DataFrame, scope: list[str]) -> DataFrame:
        """Bins with cum (weight up to and with the bin, in the order of values) and n."""
        order = W.partitionBy(*scope).orderBy("sign", F.col("sign") * F.col("bin"))
        return states.withColumns({"cum": F.sum("v").over(order), "n": F.sum("v").over(W.partitionBy(*scope))})

    def quantile(self, states: DataFrame, scope: list[str], qs: list[float]) -> DataFrame:
        """scope, q, estimate: the bin of the element of rank floor(q (n - 1))."""
        cum = self.cumulated(states, scope).withColumn("q", F.explode(F.array(*[F.lit(float(q)) for q in qs])))
        want = F.floor(F.col("q") * (F.col("n") - 1))
        hit = cum.where((F.col("cum") > want) & (F.col("cum") - F.col("v") <= want))
        return hit.select(*scope, "q", self.value().alias("estimate"))

    def point(self, states: DataFrame, queries: DataFrame, on: list[str], key: str) -> DataFrame:
        """queries with the elements in bins up to their key."""
        met = meet(distinct_requests(queries, on, key), states.withColumn("_value", self.value()).select(*on, "_value", "v"), on)
        found = met.groupBy(*REQUEST).agg(F.sum(F.when(F.col("_value") <= F.col("_key"), F.col("v")).otherwise(0)).alias("estimate"))
        return given_back(found, "estimate", F.lit(0).cast("long"))

    def rank(self, states: DataFrame, scope: list[str], x: float) -> DataFrame:
        """Elements in bins up to x."""
        return states.groupBy(*scope).agg(F.sum(F.when(self.value() <= x, F.col("v")).otherwise(0)).alias("rank"), F.sum("v").alias("n"))

    def cdf(self, states: DataFrame, scope: list[str], x: float) -> DataFrame:
        return self.rank(states, scope, x).withColumn("cdf", F.col("rank") / F.col("n"))


@dataclass(frozen=True)
class EquiDepthHistogram(DDSketch):
    n_buckets: int = 1000

    def bounds(self, states: DataFrame, scope: list[str]) -> DataFrame:
        """scope, i, bound: the value at share i / n_buckets, for i from 1 to n_buckets - 1."""
        cum = self.cumulated(states, scope).withColumn("i", F.explode(F.sequence(F.lit(1), F.lit(self.n_buckets - 1))))
        want = F.ceil(F.col("i") * F.col("n") / self.n_buckets)
        hit = cum.where((F.col("cum") >= want) & (F.col("cum") - F.col("v") < want))
        return hit.select(*scope, "i", self.value().alias("bound"))

    def range_count(self, states: DataFrame, scope: list[str], lo: float, hi: float) -> DataFrame:
        inside = (self.value() >= lo) & (self.value() <= hi)
        return states.groupBy(*scope).agg(F.sum(F.when(inside, F.col("v")).otherwise(0)).alias("estimate"))


@dataclass(frozen=True)
class HyperLogLog(CellSynopsis):
    """Distinct counts with standard error 1.04 / sqrt(registers); a power of two of registers."""

    registers: int = 4096
    hash: str = "fast"
    traits = COMMUTATIVE
    cell = ("reg",)
    how = "max"

    @classmethod
    def from_error(cls, error: float) -> HyperLogLog:
        return cls(1 << math.ceil(math.log2((1.04 / error) ** 2)))

    def expand(self, df: DataFrame, key: Column, weight: Column) -> DataFrame:
        bits = int(math.log2(self.registers))
        if self.hash == "fast":  # one hash: the register from its high bits, the rank from trailing zeros of its low half
            hashed = df.withColumn("_h", F.xxhash64(key))
            low = F.col("_h").bitwiseAND(F.lit(0xFFFFFFFF).cast("long"))
            rank = F.when(low == 0, 33).otherwise(F.bit_count(low.bitwiseAND(-low) - 1) + 1)
            return hashed.withColumns({"reg": F.shiftrightunsigned("_h", 64 - bits).cast("int"), "v": rank.cast("int")})
        shift = 32 - bits
        first, second = fingerprint(key, self.hash, 0), fingerprint(key, self.hash, 1)
        rank = F.when(second == 0, 33).otherwise(33 - F.length(F.bin(second)))
        return df.withColumns({"reg": F.shiftright(first, shift).cast("int"), "v": rank.cast("int")})

    def point(self, states: DataFrame, queries: DataFrame, on: list[str], key: str) -> DataFrame:
        """queries with the distinct count of their window; the key of a request plays no part."""
        return per_scope(queries, self.distinct(states, on), on, F.lit(0.0))

    def distinct(self, states: DataFrame, scope: list[str]) -> DataFrame:
        m = self.registers
        alpha = 0.7213 / (1 + 1.079 / m)
        sums = states.groupBy(*scope).agg(F.sum(F.pow(F.lit(2.0), -F.col("v"))).alias("_z"), F.count("*").alias("_n"))
        raw = F.lit(alpha * m * m) / (F.col("_z") + (m - F.col("_n")))
        empty = m - F.col("_n")
        small = (raw <= 2.5 * m) & (empty > 0)
        return sums.withColumn("estimate", F.when(small, m * F.log(m / empty)).otherwise(raw)).drop("_z", "_n")


@dataclass(frozen=True)
class BloomFilter(CellSynopsis):
    """Membership without false negatives; state: the set bits."""

    bits: int = 128
    hashes: int = 4
    seed: int = 42
    hash: str = "fast"
    traits = COMMUTATIVE
    cell = ("pos",)
    how = "max"

    @classmethod
    def from_fpr(cls, n: int, p: float) -> BloomFilter:
        bits = math.ceil(-n * math.log(p) / math.log(2) ** 2)
        return cls(bits, max(1, round(bits / n * math.log(2))))

    def positions(self, x: Column) -> Column:
        return F.array(*[hashing.row_hash(x, 100 + i, self.bits, self.seed) for i in range(self.hashes)])

    def expand(self, df: DataFrame, key: Column, weight: Column) -> DataFrame:
        return df.withColumn("pos", F.explode(self.positions(fingerprint(key, self.hash)))).withColumn("v", F.lit(1))

    def point(self, states: DataFrame, queries: DataFrame, on: list[str], key: str) -> DataFrame:
        return self.contains(states, queries, on, key)

    def contains(self, states: DataFrame, queries: DataFrame, on: list[str], key: str) -> DataFrame:
        """queries with member."""
        asked = distinct_requests(queries, on, key).withColumn("pos", F.explode(F.array_distinct(self.positions(fingerprint(F.col("_key"), self.hash)))))
        found = asked.join(states.select(*on, "pos", "v"), [*on, "pos"], "left")
        found = found.groupBy(*REQUEST).agg((F.count("v") == F.count("pos")).alias("member"))
        return given_back(found, "member", F.lit(False))

    def fill(self, states: DataFrame, scope: list[str]) -> DataFrame:
        """Share of set bits, and the cardinality it speaks for."""
        n = states.groupBy(*scope).agg(F.count("*").alias("set_bits"))
        share = F.col("set_bits") / self.bits
        return n.withColumns({"fill": share, "cardinality": -F.lit(self.bits / self.hashes) * F.log(1 - share)})


@dataclass(frozen=True)
class CuckooFilter(CellSynopsis):
    """Membership with deletion. State: how often a fingerprint lies in an unordered pair of buckets; equal answers to the
    layout with kicks, and no order dependence. `cuckoo_layout` has the sequential form."""

    fp_bits: int = 8
    buckets: int = 1 << 15
    slots: int = 8
    hash: str = "fast"
    cell = ("b1", "b2", "fp")

    def _place(self, key: Column) -> tuple[Column, Column, Column]:
        fp = (fingerprint(key, self.hash, 1) % ((1 << self.fp_bits) - 1) + 1).cast("long")
        i = (fingerprint(key, self.hash) % self.buckets).cast("long")
        j = i.bitwiseXOR((fp * 0x5BD1E995) % self.buckets)
        return F.least(i, j), F.greatest(i, j), fp

    def expand(self, df: DataFrame, key: Column, weight: Column) -> DataFrame:
        b1, b2, fp = self._place(key)
        return df.withColumns({"b1": b1, "b2": b2, "fp": fp, "v": weight})

    def remove(self, scope: list[str], states: DataFrame, df: DataFrame, key: str) -> DataFrame:
        return self.subtract(scope, states, self.partial(df, scope, key))

    def point(self, states: DataFrame, queries: DataFrame, on: list[str], key: str) -> DataFrame:
        return self.contains(states, queries, on, key)

    def contains(self, states: DataFrame, queries: DataFrame, on: list[str], key: str) -> DataFrame:
        """queries with member."""
        b1, b2, fp = self._place(F.col("_key"))
        asked = distinct_requests(queries, on, key).withColumns({"b1": b1, "b2": b2, "fp": fp})
        held = states.where(F.col("v") > 0).select(*on, "b1", "b2", "fp", F.lit(True).alias("member"))
        return given_back(asked.join(held, [*on, "b1", "b2", "fp"], "left"), "member", F.lit(False))

    def load(self, states: DataFrame, scope: list[str]) -> DataFrame:
        return states.groupBy(*scope).agg((F.sum("v") / (self.buckets * self.slots)).alias("load"))


#: Parameters of the published comparison of cores.
PRESETS = {
    "equi_width": {"n_buckets": 1000},
    "equi_depth": {"n_buckets": 1000, "alpha": 0.1},
    "count_min": {"width": 65536, "depth": 5},
    "fast_agms": {"width": 65536, "depth": 5},
    "bloom": {"bits": 128, "hashes": 4},
    "cuckoo": {"fp_bits": 8, "slots": 8, "buckets": 32768},
    "hyperloglog": {"registers": 4096},
    "ddsketch": {"alpha": 0.05, "max_bins": 256},
}
