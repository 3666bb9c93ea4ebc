"""Late elements: dropped behind a watermark, accepted by commutative states, or repaired by signed deltas."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.windows import CountWindow, Sliding, bucket, count_window, global_index, running_max


def drop_behind_watermark(df: DataFrame, ts: str, seq: str, delay: int, w: Sliding) -> DataFrame:
    """df by window, without rows whose window closed before the greatest time seen earlier minus the delay."""
    seen = running_max(df, ts, seq)
    rows = bucket(seen, ts, w)
    limit = F.col("_seen") - F.make_dt_interval(secs=F.lit(delay))
    return rows.where(F.col("_seen").isNull() | (F.col("window_end") > limit)).drop("_seen")


def accept(synopsis, scope: list[str], state: DataFrame, late_state: DataFrame) -> DataFrame:
    if not synopsis.traits.commutative:
        raise ValueError("late elements need a commutative synopsis")
    return synopsis.combine(scope, state, late_state)


def repair_count_windows(df: DataFrame, late, key, order: list[str], w: CountWindow, synopsis_key: str, row_id: str) -> tuple[DataFrame, DataFrame]:
    """Base counts without late rows, and signed deltas: -1 where a row leaves a window, +1 where it enters one."""
    old = count_window(global_index(df.where(~late), key, order), w).select(row_id, synopsis_key, F.col("window_id").alias("old_w"))
    new = count_window(global_index(df, key, order), w).select(row_id, F.col(synopsis_key).alias("_k"), F.col("window_id").alias("new_w"))
    base = old.groupBy(F.col("old_w").alias("window_id"), synopsis_key).agg(F.count("*").alias("v"))
    moved = new.join(old, row_id, "full_outer").where(~F.col("old_w").eqNullSafe(F.col("new_w")))
    moved = moved.withColumn(synopsis_key, F.coalesce("_k", synopsis_key))
    minus = moved.where("old_w is not null").select(F.col("old_w").alias("window_id"), synopsis_key, F.lit(-1).cast("long").alias("v"))
    plus = moved.where("new_w is not null").select(F.col("new_w").alias("window_id"), synopsis_key, F.lit(1).cast("long").alias("v"))
    return base, minus.unionByName(plus)


def apply_deltas(base: DataFrame, deltas: DataFrame, by: list[str]) -> DataFrame:
    return base.unionByName(deltas).groupBy(*by).agg(F.sum("v").alias("v")).where("v <> 0")


def moves(before: DataFrame, after: DataFrame, row_id: str, window: list[str]) -> tuple[DataFrame, DataFrame]:
    """Rows of `before` and of `after` whose windows differ: what leaves a window, and what enters one."""
    named = [row_id, *window]
    same = lambda a, b: a.join(b.select(*named), named, "left_anti")
    return same(before, after), same(after, before)


def apply_moves(synopsis, scope: list[str], states: DataFrame, gone: DataFrame, come: DataFrame, key: str) -> DataFrame:
    """States after rows left and entered windows, by states of those rows alone; cells that reach zero go."""
    if not synopsis.traits.invertible:
        raise ValueError("a repair needs an inverse of merge")
    return synopsis.combine(scope, states, synopsis.partial(gone, scope, key, -1), synopsis.partial(come, scope, key)).where("v <> 0")
