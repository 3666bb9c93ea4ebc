"""Relational operators around the synopses, each with the guard or strategy that its size asks for."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

#: Most bytes by estimate that an explicit broadcast may have.
BROADCAST_BYTES = 64 << 20


def estimated_bytes(df: DataFrame) -> int:
    """The optimizer's estimate of a plan's size."""
    return int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))


def join(a: DataFrame, b: DataFrame, on, how: str = "inner", strategy: str = "auto") -> DataFrame:
    """strategy: auto, broadcast (if b's estimated size permits, else as auto), merge or shuffle_hash."""
    if strategy == "broadcast":
        b = F.broadcast(b) if estimated_bytes(b) <= BROADCAST_BYTES else b
    elif strategy != "auto":
        b = b.hint(strategy)
    return a.join(b, on, how)


def theta(a: DataFrame, small: DataFrame, condition: Column, most_rows: int = 10_000) -> DataFrame:
    """Nested-loop join with a side of few rows, counted first."""
    if small.limit(most_rows + 1).count() > most_rows:
        raise ValueError("the small side of a nested-loop join is too large")
    return a.join(F.broadcast(small), condition)


def range_join(points: DataFrame, ranges: DataFrame, at: str, lo: str, hi: str, width: int) -> DataFrame:
    """Points with lo <= at < hi by equi-join on bins of `width`, then the exact test; whole-number columns."""
    bins = F.explode(F.sequence(F.floor(F.col(lo) / width), F.floor((F.col(hi) - 1) / width)))
    met = points.withColumn("_bin", F.floor(F.col(at) / width)).join(ranges.where(F.col(hi) > F.col(lo)).withColumn("_bin", bins), "_bin")
    return met.where((F.col(at) >= F.col(lo)) & (F.col(at) < F.col(hi))).drop("_bin")


def asof(left: DataFrame, right: DataFrame, on: str, by: list[str], value: str, direction: str = "backward") -> DataFrame:
    """left with `value` of the right row at or before (backward), at or after (forward) or nearest to `on`, by key; of two
    equally near rows the earlier one. A number or a time."""
    asked = left.withColumn("_side", F.lit(1))
    given = right.select(*by, on, F.struct(F.col(on).alias("at"), F.col(value).alias("x")).alias("_given")).where(F.col(value).isNotNull()).withColumn("_side", F.lit(0))
    both = given.unionByName(asked, allowMissingColumns=True)
    ahead = W.partitionBy(*by).orderBy(on, "_side")
    behind = W.partitionBy(*by).orderBy(F.col(on).desc(), "_side")
    found = both.withColumns({"_b": F.last("_given", ignorenulls=True).over(ahead), "_f": F.last("_given", ignorenulls=True).over(behind)})
    apart = lambda a, b: F.abs(a.cast("timestamp").cast("double") - b.cast("timestamp").cast("double")) if "time" in left.schema[on].dataType.simpleString() else F.abs(a - b)
    nearer = F.when(F.col("_f").isNull() | (apart(F.col("_b.at"), F.col(on)) <= apart(F.col("_f.at"), F.col(on))), F.col("_b")).otherwise(F.col("_f"))
    chosen = {"backward": F.col("_b"), "forward": F.col("_f"), "nearest": F.coalesce(nearer, "_b", "_f")}[direction]
    return found.withColumn(value, chosen["x"]).where("_side = 1").drop("_side", "_given", "_b", "_f")


def interval_join(a: DataFrame, b: DataFrame, on: str, ts_a: str, ts_b: str, lo: str, hi: str) -> DataFrame:
    near = F.expr(f"{ts_b} between {ts_a} + interval {lo} and {ts_a} + interval {hi}")
    return a.join(b, on).where(near)


def cross(a: DataFrame, b: DataFrame, most_rows: int = 1_000_000) -> DataFrame:
    """Every pair, of sides whose product is counted and bounded first."""
    if a.count() * b.count() > most_rows:
        raise ValueError("too many pairs")
    return a.crossJoin(F.broadcast(b))


def set_op(a: DataFrame, b: DataFrame, kind: str) -> DataFrame:
    return {"union_all": a.unionAll, "union": lambda x: a.union(x).distinct(), "intersect": a.intersect, "intersect_all": a.intersectAll, "except": a.subtract, "except_all": a.exceptAll}[kind](b)


def dedup(df: DataFrame, keys: list[str]) -> DataFrame:
    return df.dropDuplicates(keys)


def order(df: DataFrame, keys: list, n: int | None = None, skip: int = 0) -> DataFrame:
    out = df.orderBy(*keys)
    out = out.offset(skip) if skip else out
    return out.limit(n) if n is not None else out


def top_k(df: DataFrame, by: list[str], keys: list, k: int) -> DataFrame:
    return df.withColumn("rk", F.row_number().over(W.partitionBy(*by).orderBy(*keys))).where(F.col("rk") <= k)


def sample_by(df: DataFrame, column: str, fractions: dict, seed: int = 42) -> DataFrame:
    return df.sampleBy(column, fractions, seed)


def agg_sets(df: DataFrame, sets: list[list[str]], columns: list[str], **fns: Column) -> DataFrame:
    return df.groupingSets([[F.col(c) for c in s] for s in sets], *columns).agg(*[c.alias(n) for n, c in fns.items()])


def pivot(df: DataFrame, by: list[str], column: str, values: list, fn: Column) -> DataFrame:
    return df.groupBy(*by).pivot(column, values).agg(fn)
