"""A synopsis job: data, synopsis, output, partitioning, window, requests and evaluator; planned, then built lazily."""

from __future__ import annotations

import math
from dataclasses import dataclass, replace
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import windows as win
from ..operators import evaluate, sequential
from ..operators.cells import CellSynopsis
from ..operators.late import apply_moves, moves
from ..operators.samples import _TopK
from ..operators.wavelet import NestedManager
from . import planner


@dataclass
class SynopsisJob:
    """queries: DataFrame of requests with the key column (and the partition column if stratified).

    For an order-based synopsis, key names the values, data carries idx (from 0, in the order of ts), and requests name a
    window and l and r, indexes in that window.
    """

    data: DataFrame
    synopsis: object
    key: str
    ts: str
    window: object
    output: str = "global"
    partition_by: str | None = None
    queries: DataFrame | None = None
    evaluate: str = "latest"
    arrival: str = "q_arrival"
    q_ts: str = "q_ts"
    newest: int = 120
    windowing: str = "planned"  # or bucketing or slicing, whatever the plan says, or cost
    divide: str = "splits"
    parts: int = 4  # of an order-based synopsis with a global output
    row_id: str | None = None  # tells rows apart; samples, count windows and repairs need it

    def validate(self) -> None:
        if self.output not in ("global", "stratified"):
            raise ValueError("output is global or stratified")
        if (self.output == "stratified") != (self.partition_by is not None):
            raise ValueError("a stratified output needs a partitioning function, a global one has none")
        ordered = self.synopsis.traits.order_based
        asked = [self.window_col, "l", "r"] if ordered else [self.key, self.arrival]
        for df, cols in ((self.data, [self.key, self.ts, self.partition_by, "idx" if ordered else None]), (self.queries, [*asked, self.partition_by])):
            missing = [c for c in cols if c and df is not None and c not in df.columns]
            if missing:
                raise ValueError(f"missing columns {missing}")
        if self.row_id is None and not ordered and ("row_id" in getattr(self.synopsis, "needs", ()) or isinstance(self.window, win.CountWindow) and "idx" not in self.data.columns):
            raise ValueError("samples and count windows need row_id, a column that tells rows apart")
        if self.queries is not None and not ordered and self.evaluate == "timestamped" and self.q_ts not in self.queries.columns:
            raise ValueError("a timestamped request needs its time")

    def plan(self) -> planner.PlanChoice:
        return planner.plan(self.synopsis.traits, self.output, self.window)

    @property
    def scope(self) -> list[str]:
        return [self.partition_by] if self.partition_by else []

    @property
    def window_col(self) -> str:
        return {win.Session: "session_start", win.CountWindow: "window_id", win.Whole: "window_id"}.get(type(self.window), "window_start")

    def managed(self) -> tuple[NestedManager, DataFrame, DataFrame]:
        """The manager of an order-based synopsis, its cells, and its slices by window.

        Global: a running round-robin over parts; stratified: one part, the order within the partition.
        """
        self.validate()
        data, w, scope, parts = self.data, self.window, self.scope, self.parts
        if scope:
            own = data.withColumnRenamed("idx", "_all")
            data, parts = win.global_index(own, F.col("_all"), ["_all"], by=scope).drop("_all"), 1
        if isinstance(w, win.Session):
            rows = win.sessions(data, self.ts, w.gap, scope, ["idx"]).withColumn("_slice", F.col("session_start"))
        elif isinstance(w, win.CountWindow):
            step = math.gcd(w.size, w.slide or w.size)
            rows = data.withColumn("_slice", F.floor(F.col("idx") / step).cast("long"))
        elif isinstance(w, win.Whole):
            rows = data.withColumn("_slice", F.lit(0))
        else:
            rows = win.slice_of(data, self.ts, w).withColumn("_slice", F.col("slice_start"))
        manager = NestedManager.sized(self.synopsis, parts, rows, scope, "_slice", "idx")
        cells, slices = manager.register(rows, scope, "_slice", "idx", self.key)
        if isinstance(w, win.CountWindow):
            placed = win.count_window(slices.withColumn("idx", F.col("_slice") * step), w).drop("idx")
        elif isinstance(w, (win.Session, win.Whole)):
            placed = slices.withColumn(self.window_col, F.col("_slice"))
        else:
            placed = win.assemble(slices.withColumn("slice_start", F.col("_slice")), w).drop("window_end")
        return manager, cells, placed

    def range_sums(self, built: tuple[NestedManager, DataFrame, DataFrame] | None = None) -> DataFrame:
        """Requests on windows of an order-based synopsis with their estimates; pass what `managed` gave to ask it again."""
        manager, cells, placed = self.managed() if built is None else built
        return manager.range_sum(cells, placed, self.queries, self.scope, "_slice", self.window_col)

    # --- divide and window -------------------------------------------------------------------------------------------

    @property
    def window_cols(self) -> list[str]:
        """What names a window in the states."""
        return {win.Session: ["session_start", "session_end"], win.CountWindow: ["window_id"], win.Whole: ["window_id"]}.get(type(self.window), ["window_start", "window_end"])

    @property
    def windowing_used(self) -> str:
        """As planned, as told, or (cost) the cheaper of the two for the elements and slices at hand."""
        if self.windowing != "cost":
            return self.plan().windowing if self.windowing == "planned" else self.windowing
        w, s = self.window, self.synopsis
        n = self.data.count()
        slices = max(1, win.slice_of(self.data, self.ts, w).select(*self.scope, "slice_start").distinct().count())
        depth = getattr(s, "depth", 1)
        return planner.choose_windowing(w, n, depth, min(getattr(s, "width", n) * depth, -(-n // slices) * depth), slices)

    def _names(self) -> dict[str, str]:
        return {"ts": self.ts, "row_id": self.row_id, "idx": "idx"}

    def divided(self) -> DataFrame:
        """The data as the plan divides it: by an index where order or count decides, dealt round-robin where that was asked for, one task
        for what cannot be divided; else by the splits of the scan, which partial states need no better."""
        data, needs = self.data, getattr(self.synopsis, "needs", ())
        if (isinstance(self.window, win.CountWindow) or "idx" in needs) and "idx" not in data.columns:
            order = [self.ts, *([self.row_id] if self.row_id else [])]
            data = win.global_index(data, F.unix_micros(F.col(self.ts).cast("timestamp")), order, by=self.scope)
        if self.divide == "round_robin":
            return data.repartition(data.sparkSession.sparkContext.defaultParallelism)
        return data

    def windowed(self, data: DataFrame) -> DataFrame:
        """A row for each element and window that holds it (bucketing)."""
        w = self.window
        if isinstance(w, win.Session):
            return win.sessions(data, self.ts, w.gap, self.scope, [])
        if isinstance(w, win.CountWindow):
            return win.count_window(data, w)
        if isinstance(w, win.Whole):
            return data.withColumn("window_id", F.lit(0).cast("long"))
        return win.bucket(data, self.ts, w)

    # --- build and merge ---------------------------------------------------------------------------------------------

    def _state(self, rows: DataFrame, scope: list[str]) -> DataFrame:
        s = self.synopsis
        if isinstance(s, CellSynopsis):
            return s.partial(rows, scope, self.key)
        if isinstance(s, _TopK):
            return s.sample(rows, scope, self._names())
        return sequential.states(rows, scope, self.key, s, self._names())

    def _merged(self, scope: list[str], *states: DataFrame) -> DataFrame:
        s = self.synopsis
        if isinstance(s, CellSynopsis):
            return s.combine(scope, *states)
        if isinstance(s, _TopK):
            return s.sample(reduce(DataFrame.unionByName, states), scope, self._names())
        return sequential.merged_states(reduce(DataFrame.unionByName, states), scope)

    def synopses(self) -> DataFrame:
        """States by window (and partition)."""
        if self.synopsis.traits.order_based:
            raise ValueError("an order-based synopsis is not merged: managed() gives its managers, answers() the range sums")
        self.validate()
        data, scope, w = self.divided(), self.scope, self.window
        if isinstance(w, win.Sliding) and self.windowing_used == "slicing" and self.synopsis.traits.mergeable:
            slices = self._state(win.slice_of(data, self.ts, w), [*scope, "slice_start"])
            return self._merged([*scope, *self.window_cols], win.assemble(slices, w))
        return self._state(self.windowed(data), [*scope, *self.window_cols])

    def late(self, on_time: DataFrame, states: DataFrame, late_rows: DataFrame) -> DataFrame:
        """States after late rows, handled as the plan says: accepted, repaired by signed deltas, or (watermark) left out."""
        how = self.plan().late
        if how == "watermark":
            return states
        scope = [*self.scope, *self.window_cols]
        if how == "accept":
            return self._merged(scope, states, replace(self, data=late_rows).synopses())
        both = on_time.unionByName(late_rows)
        before, after = (self.windowed(replace(self, data=rows).divided()) for rows in (on_time, both))
        return apply_moves(self.synopsis, scope, states, *moves(before, after, self.row_id, self.window_cols), self.key)

    # --- requests ----------------------------------------------------------------------------------------------------

    def windows(self) -> DataFrame:
        """scope, window columns, window_start and window_end of the emitted windows: from the elements' times alone, without states."""
        w, scope = self.window, self.scope
        if isinstance(w, win.Sliding):
            held = win.slice_of(self.data.select(*scope, self.ts), self.ts, w).select(*scope, "slice_start").distinct()
            return win.assemble(held, w).select(*scope, "window_start", "window_end").distinct()
        rows = self.windowed(self.divided()).groupBy(*scope, *self.window_cols).agg(F.min(self.ts).alias("window_start"), F.max(self.ts).alias("window_end"), F.count("*").alias("_n"))
        if isinstance(w, win.Session):
            return rows.select(*scope, *self.window_cols, F.col("session_start").alias("window_start"), F.col("session_end").alias("window_end"))
        if isinstance(w, win.CountWindow):  # closed once it is full
            rows = rows.where(F.col("_n") == w.size)
        return rows.drop("_n")

    def located(self) -> DataFrame:
        """Requests with the windows that answer them."""
        w, scope = self.window, self.scope
        if isinstance(w, win.Whole):
            return self.queries.withColumn("window_id", F.lit(0).cast("long"))
        sliding = isinstance(w, win.Sliding)
        length = w.length if sliding else w.gap if isinstance(w, win.Session) else 3600
        step = w.slide if sliding else length
        if self.evaluate == "latest":
            return evaluate.latest_window(self.windows(), self.queries, scope, self.arrival, step)
        return evaluate.windows_at(self.windows(), self.queries, scope, self.arrival, self.q_ts, self.newest, length, step)

    def answers(self, states: DataFrame | None = None) -> DataFrame:
        """Answers to the requests; pass states to ask one built synopsis many times."""
        if self.synopsis.traits.order_based:
            return self.range_sums(states)
        states = self.synopses() if states is None else states
        on = [*self.scope, *self.window_cols]
        if isinstance(self.synopsis, (CellSynopsis, _TopK)):
            return self.synopsis.point(states, self.located(), on, self.key)
        return sequential.asked(states, self.located(), on, self.key, self.synopsis.answer)

    def explain(self) -> str:
        built = self.managed()[1] if self.synopsis.traits.order_based else self.synopses()
        return f"{self.plan()}\n{built._jdf.queryExecution().toString()}"


def rollup(synopsis, states: DataFrame, keep: list[str]) -> DataFrame:
    """States of fewer scope columns from states of more, without the elements."""
    return synopsis.combine(keep, states)
