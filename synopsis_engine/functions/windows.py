"""Windows: tumbling, sliding, session and count windows; bucketing (a row to each of its windows) and slicing.

A slice lies between neighbouring edges of windows, so a window is a union of slices and a row belongs to one slice: each
row updates one state however many windows overlap, and slices are assembled into windows after aggregation.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce
from operator import and_

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W


def _sec(seconds: int) -> Column:
    return F.make_dt_interval(secs=F.lit(seconds))


@dataclass(frozen=True)
class Sliding:
    length: int  # seconds
    slide: int

    def __post_init__(self):
        if self.length <= 0 or self.slide <= 0 or self.slide > self.length:
            raise ValueError("a window needs 0 < slide <= length")

    @property
    def overlap(self) -> int:
        """Windows that hold one instant, at most."""
        return -(-self.length // self.slide)

    @property
    def tumbling(self) -> bool:
        return self.length == self.slide


def tumbling(length: int) -> Sliding:
    return Sliding(length, length)


@dataclass(frozen=True)
class Session:
    gap: int  # seconds


@dataclass(frozen=True)
class CountWindow:
    size: int
    slide: int | None = None


@dataclass(frozen=True)
class Whole:
    """One window over all of the data."""


def floor_time(ts: Column, step: int) -> Column:
    return F.window(ts, f"{step} seconds").getField("start")


def bucket(df: DataFrame, ts: str, w: Sliding) -> DataFrame:
    """df with window_start and window_end, a row for each window that holds it."""
    spec = F.window(F.col(ts), f"{w.length} seconds", f"{w.slide} seconds")
    return df.withColumn("_w", spec).withColumns({"window_start": F.col("_w.start"), "window_end": F.col("_w.end")}).drop("_w")


def slice_of(df: DataFrame, ts: str, w: Sliding) -> DataFrame:
    """df with slice_start; one row each."""
    rest = w.length % w.slide
    base = df.withColumn("_w", F.window(F.col(ts), f"{w.slide} seconds")).withColumn("slice_start", F.col("_w.start")).drop("_w")
    if rest:
        edge = F.col("slice_start") + _sec(rest)
        base = base.withColumn("slice_start", F.when(F.col(ts) < edge, F.col("slice_start")).otherwise(edge))
    return base


def assemble(states: DataFrame, w: Sliding) -> DataFrame:
    """Slice states to window rows: slice_start becomes window_start and window_end, a row for each window."""
    rest = w.length % w.slide
    base = F.col("slice_start")
    if rest:
        base = F.col("_w.start")
        states = states.withColumn("_w", F.window(F.col("slice_start"), f"{w.slide} seconds"))
    rows = states.withColumn("_k", F.explode(F.sequence(F.lit(0), F.lit(w.overlap - 1))))
    rows = rows.withColumn("window_start", base - F.make_dt_interval(secs=F.col("_k") * w.slide))
    rows = rows.withColumn("window_end", F.col("window_start") + _sec(w.length))
    return rows.where(F.col("window_end") > F.col("slice_start")).drop("_k", "_w", "slice_start")


#: rows of a block that one task sorts; blocks of one order at most
ROWS_A_BLOCK, MOST_BLOCKS = 1 << 20, 1 << 12


def _micros(ts: str) -> Column:
    return F.unix_micros(F.col(ts).cast("timestamp"))


def _splitters(df: DataFrame, key: Column, parts: int) -> list[int]:
    cuts = [i / parts for i in range(1, parts)]
    row = df.agg(F.percentile_approx(key, cuts, max(1000, 4 * parts))).head() if cuts else [None]
    return sorted(set(row[0] or []))


def _block(key: Column, cuts: list[int]) -> Column:
    """How many cuts are at most key: a look over every k-th, then over the k after it."""
    if not cuts:
        return F.lit(0)
    k = max(1, int(len(cuts) ** 0.5))
    runs = [cuts[i : i + k] for i in range(0, len(cuts), k)]
    listed = lambda values: F.array(*[F.lit(c).cast("long") for c in values])
    upto = lambda values: F.size(F.filter(values, lambda c: c <= key))
    run = upto(listed([r[0] for r in runs]))
    return F.when(run == 0, 0).otherwise((run - 1) * k + upto(F.element_at(F.array(*[listed(r) for r in runs]), F.greatest(run, F.lit(1)))))


def order_blocks(df: DataFrame, key: Column, parts: int | None = None) -> DataFrame:
    """df with _block, a number that rises with key: ranges of about equal counts, as many as the rows ask for.

    A key should tell rows apart well: rows of one key are never in two blocks.
    """
    if parts is None:
        parts = min(MOST_BLOCKS, max(8, -(-df.count() // ROWS_A_BLOCK)))
    cuts = _splitters(df, key, parts)
    # a column of its own: the search would work the key out anew at each cut
    return df.withColumn("_at", key).withColumn("_block", _block(F.col("_at"), cuts)).drop("_at")


def _before(heads: DataFrame, by: list[str], total: Column, name: str) -> DataFrame:
    """Block totals with what the earlier blocks of the same key add up to."""
    return heads.withColumn(name, total.over(W.partitionBy(*by).orderBy("_block").rowsBetween(W.unboundedPreceding, -1)))


def sessions(df: DataFrame, ts: str, gap: int, by: list[str], order: list[str], parts: int | None = None) -> DataFrame:
    """df with session_start and session_end (last element plus gap), by key; the boundaries are those of the whole stream.

    Block-wise: no task sorts more than a block of a key, so a hot key, or none at all, is as good as many. `order` only breaks ties
    within one instant and does not move a boundary.
    """
    blocked = order_blocks(df, _micros(ts), parts)
    own = [*by, "_block"]
    lasts = _before(blocked.groupBy(*own).agg(F.max(ts).alias("_m")), by, F.max("_m"), "_prior").drop("_m")
    local = W.partitionBy(*own).orderBy(ts, *order)
    placed = _met(blocked, lasts, own)
    apart = F.col(ts) > F.coalesce(F.lag(ts).over(local), "_prior") + _sec(gap)
    marked = placed.withColumn("_new", F.when(apart, 1).otherwise(0)).withColumn("_n", F.sum("_new").over(local.rowsBetween(W.unboundedPreceding, 0)))
    counts = _before(marked.groupBy(*own).agg(F.sum("_new").alias("_m")), by, F.sum("_m"), "_more").drop("_m")
    numbered = _met(marked, counts, own).withColumn("_session", F.col("_n") + F.coalesce("_more", F.lit(0)))
    spans = numbered.groupBy(*by, "_session").agg(F.min(ts).alias("session_start"), (F.max(ts) + _sec(gap)).alias("session_end"))
    return _met(numbered, spans, [*by, "_session"]).drop("_block", "_prior", "_new", "_n", "_more", "_session")


def _met(rows: DataFrame, few: DataFrame, on: list[str]) -> DataFrame:
    """rows with the columns of `few`, one row for each value of `on`; null keys meet null keys. A block is never null: it is
    compared as it is, so that rows dealt by block are not dealt again."""
    few = few.select(*[F.col(c).alias(f"_on{i}") for i, c in enumerate(on)], *[c for c in few.columns if c not in on])
    same = reduce(and_, [rows[c] == few[f"_on{i}"] if c == "_block" else rows[c].eqNullSafe(few[f"_on{i}"]) for i, c in enumerate(on)])
    return rows.join(few, same, "left").drop(*[f"_on{i}" for i in range(len(on))])


def global_index(df: DataFrame, key: Column, order: list[str], parts: int | None = None, by: list[str] | None = None) -> DataFrame:
    """df with idx from 0 in the order of key, then `order` (within each value of `by`); no task sorts more than a block."""
    by = by or []
    own = [*by, "_block"]
    blocked = order_blocks(df, key, parts)
    offsets = _before(blocked.groupBy(*own).agg(F.count("*").alias("_m")), by, F.sum("_m"), "_before").drop("_m")
    local = blocked.withColumn("_n", F.row_number().over(W.partitionBy(*own).orderBy(*order)))
    return _met(local, offsets, own).withColumn("idx", F.coalesce("_before", F.lit(0)) + F.col("_n") - 1).drop("_n", "_before", "_block")


def running_max(df: DataFrame, value: str, seq: str, parts: int | None = None) -> DataFrame:
    """df with _seen: the greatest value among rows of smaller seq (null for the first); block-wise, not one sort."""
    blocked = order_blocks(df, F.col(seq), parts)
    before = _before(blocked.groupBy("_block").agg(F.max(value).alias("_m")), [], F.max("_m"), "_prior").drop("_m")
    local = F.max(value).over(W.partitionBy("_block").orderBy(seq).rowsBetween(W.unboundedPreceding, -1))
    return _met(blocked.withColumn("_local", local), before, ["_block"]).withColumn("_seen", F.greatest("_local", "_prior")).drop("_local", "_prior", "_block")


def count_window(df: DataFrame, w: CountWindow) -> DataFrame:
    """df (with idx) with window_id."""
    slide = w.slide or w.size
    if slide == w.size:
        return df.withColumn("window_id", F.floor(F.col("idx") / w.size).cast("long"))
    last = F.floor(F.col("idx") / slide)
    first = F.greatest(F.lit(0), F.floor((F.col("idx") - w.size) / slide) + 1)
    return df.withColumn("window_id", F.explode(F.sequence(first, last)))
