"""Haar wavelets of sequences, and managers that answer for several of them.

A cell (lvl, pos) holds the sum of the left half minus the sum of the right half of the block of 2**(lvl + 1) values
that starts at pos * 2**(lvl + 1). With the total and the padded length these are all coefficients, in whole numbers. A
range sum is the mean times the length of the range plus, for every cell, its difference per value times how much more of the
range lies in the left half.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from ..plans.traits import ORDERED


#: shares of the cells that are trimmed first; levels of a wavelet that may be broadcast
TRIM_SHARES, MOST_LEVELS = 64, 17


def _shr(x: Column, bits: Column) -> Column:
    return F.call_function("shiftright", x, bits)


@dataclass(frozen=True)
class HaarWavelet:
    """max_coeffs: coefficients kept of each wavelet; None for all. block_bits: levels that are computed on the elements
    themselves; higher levels work on block sums."""

    max_coeffs: int | None = 10000
    block_bits: int = 8
    traits = ORDERED

    def _levels(self, df: DataFrame, scope: list[str], base: int, levels: int, dealt: Column | None = None) -> DataFrame:
        """Cells of the levels base .. base + levels - 1 from rows (scope, at, s), at in units of 2**base values. dealt: by what,
        besides scope, the rows were dealt out, if no cell's rows differ in it."""
        own = [] if dealt is None else ["_blk"]
        rows = (df if dealt is None else df.withColumn("_blk", dealt)).withColumn("l", F.explode(F.sequence(F.lit(0), F.lit(levels - 1))))
        left = _shr(F.col("at"), F.col("l")).bitwiseAND(F.lit(1).cast("long")) == 0
        signed = F.when(left, F.col("s")).otherwise(-F.col("s"))
        cells = rows.groupBy(*scope, *own, (F.col("l") + base).alias("lvl"), _shr(F.col("at"), F.col("l") + 1).alias("pos"))
        return cells.agg(F.sum(signed).alias("diff")).drop(*own)

    def partial(self, df: DataFrame, scope: list[str], idx: str, value: str, levels: int) -> DataFrame:
        """scope, lvl, pos, diff; the total stands as the cell (-1, 0). 2**levels is the padded length: an index outside
        of it fails, as its block would have no parent."""
        at = F.col(idx).cast("long")
        outside = F.raise_error(F.concat(F.lit(f"index outside of 2**{levels}: "), at.cast("string"))).cast("long")
        rows = df.select(*scope, F.when((at < 0) | (at >= 1 << levels), outside).otherwise(at).alias("at"), F.col(value).alias("s"))
        low = min(levels, self.block_bits)
        # one exchange, of elements by block, serves all of the aggregates below
        rows = rows.repartition(*scope, F.shiftright("at", low))
        parts = [self._levels(rows, scope, 0, low, F.shiftright("at", low))] if low else []
        if levels > low:
            blocks = rows.groupBy(*scope, F.shiftright("at", low).alias("at")).agg(F.sum("s").alias("s"))
            parts.append(self._levels(blocks, scope, low, levels - low))
        total = rows.groupBy(*scope).agg(F.sum("s").alias("diff")).withColumns({"lvl": F.lit(-1), "pos": F.lit(0).cast("long")})
        parts.append(total.select(*scope, "lvl", "pos", "diff"))
        out = parts[0]
        for p in parts[1:]:
            out = out.unionByName(p)
        return self.trim(out, scope) if self.max_coeffs else out

    def trim(self, cells: DataFrame, scope: list[str]) -> DataFrame:
        """The max_coeffs cells of greatest normalised size, and the total. The first of each of some shares of the cells come
        first, so that one task ends with a bounded number of cells whatever their count."""
        size = F.col("diff") * F.col("diff") / F.pow(F.lit(2.0), F.col("lvl") + 1)
        share = F.pmod(F.xxhash64("lvl", "pos"), F.lit(TRIM_SHARES))
        out = cells
        for by in ([share], []):
            order = W.partitionBy(*scope, F.col("lvl") == -1, *by).orderBy(size.desc(), "lvl", "pos")
            out = out.withColumn("_rank", F.row_number().over(order)).where(F.col("_rank") <= self.max_coeffs).drop("_rank")
        return out

    @staticmethod
    def overlap(left: Column, right: Column, start: Column, end: Column) -> Column:
        """How many indexes of [left, right] lie in [start, end)."""
        return F.greatest(F.lit(0), F.least(right + 1, end) - F.greatest(left, start))

    def contribution(self, levels: int, left: Column, right: Column) -> Column:
        """What a cell adds to the sum over [left, right]."""
        half = F.call_function("shiftleft", F.lit(1).cast("long"), F.col("lvl"))
        start = F.col("pos") * half * 2
        more = self.overlap(left, right, start, start + half) - self.overlap(left, right, start + half, start + half * 2)
        whole = F.col("diff") * self.overlap(left, right, F.lit(0), F.lit(1 << levels)) / (1 << levels)
        return F.when(F.col("lvl") == -1, whole).otherwise(F.col("diff") * more / (half * 2))

    def range_sum(self, cells: DataFrame, queries: DataFrame, on: list[str], levels: int) -> DataFrame:
        """queries(…, l, r) with estimate: every cell of the scope meets the query. Without a scope the cells of one wavelet are
        broadcast, 2**levels at most; a longer one is asked by keys."""
        if not on and levels > MOST_LEVELS:
            return self.range_sum_by_keys(cells, queries, on, levels)
        joined = queries.join(cells, on) if on else queries.crossJoin(F.broadcast(cells))
        return joined.groupBy(*queries.columns).agg(F.sum(self.contribution(levels, F.col("l"), F.col("r"))).alias("estimate"))

    def range_sum_by_keys(self, cells: DataFrame, queries: DataFrame, on: list[str], levels: int) -> DataFrame:
        """The same by equi-join: only blocks that an end of the range cuts contribute, at most two a level."""
        level = F.sequence(F.lit(0), F.lit(levels - 1))
        ends = F.transform(level, lambda v: F.array(F.struct(v.alias("lvl"), _shr(F.col("l"), v + 1).alias("pos")), F.struct(v.alias("lvl"), _shr(F.col("r"), v + 1).alias("pos"))))
        total = F.array(F.struct(F.lit(-1).alias("lvl"), F.lit(0).cast("long").alias("pos")))
        asked = queries.withColumn("_key", F.explode(F.array_distinct(F.concat(F.flatten(ends), total)))).select("*", "_key.*").drop("_key")
        found = asked.join(cells, [*on, "lvl", "pos"], "left")
        part = F.coalesce(self.contribution(levels, F.col("l"), F.col("r")), F.lit(0))
        return found.groupBy(*queries.columns).agg(F.sum(part).alias("estimate"))

    def _block_arrays(self, cells: DataFrame, on: list[str], low: int) -> DataFrame:
        """on, _blk, _diffs: the cells of the levels under `low` of each block of 2**low values, top level first, in one array."""
        width = F.call_function("shiftleft", F.lit(1), low - 1 - F.col("lvl"))
        slot = (width + F.col("pos").bitwiseAND((width - 1).cast("long"))).cast("int")
        own = cells.where((F.col("lvl") >= 0) & (F.col("lvl") < low))
        held = own.select(*on, _shr(F.col("pos"), low - 1 - F.col("lvl")).alias("_blk"), F.struct(slot.alias("slot"), "diff").alias("_cell"))
        held = held.groupBy(*on, "_blk").agg(F.sort_array(F.collect_list("_cell")).alias("_cells"))
        slots, none = F.sequence(F.lit(1), F.lit((1 << low) - 1)), F.lit(0).cast(cells.schema["diff"].dataType)
        at = lambda k: F.aggregate(F.filter("_cells", lambda c: c["slot"] == k), none, lambda total, c: total + c["diff"])
        # most blocks lack no cell; gaps are looked for in the others only
        return held.select(*on, "_blk", F.when(F.col("_cells.slot") == slots, F.col("_cells.diff")).otherwise(F.transform(slots, at)).alias("_diffs"))

    def point(self, cells: DataFrame, queries: DataFrame, on: list[str], levels: int) -> DataFrame:
        """queries(…, i) with estimate, a row for each request.

        A request is exchanged once and meets the cells of its block as one array, not a cell at each level. What the higher
        levels add is the same for a whole block, so that is asked once for each block; `queries` is evaluated twice for it.
        """
        low, i = min(levels, max(1, self.block_bits)), F.col("i").cast("long")
        placed = queries.withColumn("_blk", F.shiftright(i, low))
        first = F.shiftleft("_blk", low)
        asked = placed.select(*on, "_blk").distinct().withColumns({"l": first, "r": first})
        above = self.range_sum_by_keys(cells.where((F.col("lvl") >= low) | (F.col("lvl") == -1)), asked, on, levels)
        blocks = above.select(*on, "_blk", F.col("estimate").alias("_above")).join(self._block_arrays(cells, on, low), [*on, "_blk"], "left")
        estimate = F.coalesce("_above", F.lit(0))
        for v in range(low):
            width = 1 << (low - 1 - v)
            diff = F.get("_diffs", (F.shiftright(i, v + 1).bitwiseAND(F.lit(width - 1).cast("long")) + (width - 1)).cast("int"))
            left = F.shiftright(i, v).bitwiseAND(F.lit(1).cast("long")) == 0
            estimate = estimate + F.coalesce(F.when(left, diff).otherwise(-diff) / (2 << v), F.lit(0))
        return placed.join(blocks, [*on, "_blk"], "left").select(*queries.columns, estimate.alias("estimate"))


def local_left(left: Column, p: Column, parts: int) -> Column:
    """First local index of the part p of a round-robin split that is at least `left`."""
    return F.greatest(F.lit(0), F.ceil((left - p) / parts))


def local_right(right: Column, p: Column, parts: int) -> Column:
    return F.floor((right - p) / parts)


@dataclass(frozen=True)
class Manager:
    """Answers for a window whose elements went round-robin to `parts` wavelets; subclass `route` for other splits.

    A part without an index of the range adds nothing.
    """

    wavelet: HaarWavelet
    parts: int
    levels: int

    def register(self, df: DataFrame, scope: list[str], idx: str, value: str) -> DataFrame:
        """Partial wavelets of all parts: scope, p, lvl, pos, diff. No merge takes place."""
        split = df.withColumns({"p": (F.col(idx) % self.parts).cast("int"), "_j": F.floor(F.col(idx) / self.parts).cast("long")})
        return self.wavelet.partial(split, [*scope, "p"], "_j", value, self.levels)

    def route(self, queries: DataFrame) -> DataFrame:
        """queries(…, l, r) for every part, with the local l and r."""
        asked = queries.withColumn("p", F.explode(F.sequence(F.lit(0), F.lit(self.parts - 1))))
        local = {"ll": local_left(F.col("l"), F.col("p"), self.parts), "lr": local_right(F.col("r"), F.col("p"), self.parts)}
        return asked.withColumns(local)

    def range_sum(self, cells: DataFrame, queries: DataFrame, on: list[str]) -> DataFrame:
        routed = self.route(queries).where(F.col("ll") <= F.col("lr"))
        asked = routed.withColumnsRenamed({"l": "gl", "r": "gr", "ll": "l", "lr": "r"})
        parts = self.wavelet.range_sum_by_keys(cells, asked, [*on, "p"], self.levels)
        sums = parts.withColumnsRenamed({"l": "ll", "r": "lr", "gl": "l", "gr": "r"}).groupBy(*queries.columns).agg(F.sum("estimate").alias("estimate"))
        return queries.join(sums, queries.columns, "left").withColumn("estimate", F.coalesce("estimate", F.lit(0.0)))

    def point(self, cells: DataFrame, queries: DataFrame, on: list[str]) -> DataFrame:
        """queries(…, i): only the part that holds i is asked."""
        asked = queries.withColumns({"p": (F.col("i") % self.parts).cast("int"), "g": F.col("i"), "i": F.floor(F.col("i") / self.parts).cast("long")})
        got = self.wavelet.point(cells, asked, [*on, "p"], self.levels)
        return got.select(*[F.col("g").alias("i") if c == "i" else c for c in queries.columns], "estimate")


@dataclass(frozen=True)
class SliceManager:
    """Wavelets of slices in order, for windows made of slices: a request on a window goes to the slices it overlaps.

    Slice wavelets are built once and shared by the windows that hold the slice.
    """

    wavelet: HaarWavelet
    levels: int

    @classmethod
    def sized(cls, wavelet: HaarWavelet, df: DataFrame, slice_col: str) -> SliceManager:
        """A manager whose wavelets hold the largest slice of df."""
        most = df.groupBy(slice_col).agg(F.count("*").alias("n")).agg(F.max("n")).head()[0] or 1
        return cls(wavelet, max(1, (most - 1).bit_length()))

    def register(self, df: DataFrame, slice_col: str, order: list[str], value: str) -> tuple[DataFrame, DataFrame]:
        """Cells of each slice, and the slices with n, the number of their elements."""
        local = df.withColumn("_j", (F.row_number().over(W.partitionBy(slice_col).orderBy(*order)) - 1).cast("long"))
        return self.wavelet.partial(local, [slice_col], "_j", value, self.levels), df.groupBy(slice_col).agg(F.count("*").alias("n"))

    def range_sum(self, cells: DataFrame, placed: DataFrame, queries: DataFrame, slice_col: str, window_col: str) -> DataFrame:
        """placed: (window, slice, n); queries: (…, window, l, r), window-local indexes."""
        before = W.partitionBy(window_col).orderBy(slice_col).rowsBetween(W.unboundedPreceding, -1)
        offsets = placed.withColumn("first_idx", F.coalesce(F.sum("n").over(before), F.lit(0)))
        met = queries.join(offsets, window_col).where((F.col("r") >= F.col("first_idx")) & (F.col("l") < F.col("first_idx") + F.col("n")))
        local = met.withColumnsRenamed({"l": "gl", "r": "gr"}).withColumns(
            {"l": F.greatest(F.lit(0), F.col("gl") - F.col("first_idx")), "r": F.least(F.col("n") - 1, F.col("gr") - F.col("first_idx"))}
        )
        parts = self.wavelet.range_sum_by_keys(cells, local.drop("n", "first_idx"), [slice_col], self.levels)
        sums = parts.drop("l", "r").withColumnsRenamed({"gl": "l", "gr": "r"}).groupBy(*queries.columns).agg(F.sum("estimate").alias("estimate"))
        return queries.join(sums, queries.columns, "left").withColumn("estimate", F.coalesce("estimate", F.lit(0.0)))


@dataclass(frozen=True)
class NestedManager:
    """Slice managers of round-robin parts under one manager: wavelets by (slice, part), never merged.

    A window need not begin with part 0. Its requests are moved by its first index, dealt to the parts, and in each part to the
    slices that they overlap. With one slice a window this is the general manager; with one part, the slice manager.
    """

    wavelet: HaarWavelet
    parts: int
    levels: int

    @staticmethod
    def _dealt(df: DataFrame, idx: str, parts: int) -> DataFrame:
        return df.withColumns({"p": (F.col(idx) % parts).cast("int"), "_g": F.floor(F.col(idx) / parts).cast("long")})

    @classmethod
    def sized(cls, wavelet: HaarWavelet, parts: int, df: DataFrame, scope: list[str], slice_col: str, idx: str) -> NestedManager:
        """A manager whose wavelets hold the largest slice of a part."""
        spans = cls._dealt(df, idx, parts).groupBy(*scope, slice_col, "p").agg((F.max("_g") - F.min("_g")).alias("n"))
        return cls(wavelet, parts, max(1, int(spans.agg(F.max("n")).head()[0] or 0).bit_length()))

    def register(self, df: DataFrame, scope: list[str], slice_col: str, idx: str, value: str) -> tuple[DataFrame, DataFrame]:
        """Cells by scope, slice and part; and scope, slice, p, begin (global index), first and last (in the part)."""
        dealt = self._dealt(df, idx, self.parts)
        by = [*scope, slice_col, "p"]
        local = dealt.withColumn("_j", F.col("_g") - F.min("_g").over(W.partitionBy(*by)))
        slices = dealt.groupBy(*by).agg(F.min(idx).alias("begin"), F.min("_g").alias("first"), F.max("_g").alias("last"))
        return self.wavelet.partial(local, by, "_j", value, self.levels), slices

    def range_sum(self, cells: DataFrame, placed: DataFrame, queries: DataFrame, scope: list[str], slice_col: str, window_col: str) -> DataFrame:
        """placed: slices with their window; queries: (scope, window, l, r, …), window-local indexes."""
        window = [*scope, window_col]
        begins = placed.groupBy(*window).agg(F.min("begin").alias("_b"))
        asked = queries.join(begins, window).withColumn("p", F.explode(F.sequence(F.lit(0), F.lit(self.parts - 1))))
        ends = {"_l": local_left(F.greatest(F.lit(0), F.col("l")) + F.col("_b"), F.col("p"), self.parts), "_r": local_right(F.col("r") + F.col("_b"), F.col("p"), self.parts)}
        met = asked.withColumns(ends).join(placed.drop("begin"), [*window, "p"])
        met = met.where((F.col("_l") <= F.col("_r")) & (F.col("_r") >= F.col("first")) & (F.col("_l") <= F.col("last")))
        local = met.withColumnsRenamed({"l": "gl", "r": "gr"}).withColumns(
            {"l": F.greatest(F.lit(0), F.col("_l") - F.col("first")), "r": F.least("last", "_r") - F.col("first")}
        )
        parts = self.wavelet.range_sum_by_keys(cells, local.drop("_b", "_l", "_r", "first", "last"), [*scope, slice_col, "p"], self.levels)
        sums = parts.drop("l", "r").withColumnsRenamed({"gl": "l", "gr": "r"}).groupBy(*queries.columns).agg(F.sum("estimate").alias("estimate"))
        return queries.join(sums, queries.columns, "left").withColumn("estimate", F.coalesce("estimate", F.lit(0.0)))
