"""Structured Streaming forms: chained slices, sessions, late acceptance, keyed count windows, samples and filters as state, order
correction, answers from state tables, progress.

Event times are cast to TIMESTAMP (sessions in UTC), as watermarks take no other type.
"""

from __future__ import annotations

import json
import pickle
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..functions.windows import Sliding, bucket
from ..operators import evaluate
from ..operators.sequential import CuckooLayout
from ..sources.io import append_delta, delta_states


def with_delay(sdf: DataFrame, ts: str, delay: str) -> DataFrame:
    return sdf.withColumn(ts, F.col(ts).cast("timestamp")).withWatermark(ts, delay)


def sliced(sdf: DataFrame, synopsis, ts: str, key: str, w: Sliding, delay: str) -> DataFrame:
    """Window states of a stream: an aggregate by slice, chained with one by window, in append mode.

    The slide must divide the length, so that slices are whole windows of the slide.
    """
    if w.length % w.slide:
        raise ValueError("in a stream the slide must divide the length")
    rows = synopsis.expand(with_delay(sdf, ts, delay).where(F.col(key).isNotNull()), F.col(key), F.lit(1).cast("long"))
    fold = F.max if synopsis.how == "max" else F.sum
    slices = rows.groupBy(F.window(ts, f"{w.slide} seconds").alias("slice"), *synopsis.cell).agg(fold("v").alias("v"))
    at = F.window(F.window_time("slice"), f"{w.length} seconds", f"{w.slide} seconds").alias("w")
    out = slices.groupBy(at, *synopsis.cell).agg(fold("v").alias("v"))
    return out.select(F.col("w.start").alias("window_start"), F.col("w.end").alias("window_end"), *synopsis.cell, "v")


def accept_late(sdf: DataFrame, synopsis, ts: str, key: str, w: Sliding, path: str, checkpoint: str):
    """Writer of per-batch deltas for a commutative synopsis: no element is ever too late. Read with `delta_states`."""
    if not synopsis.traits.commutative:
        raise ValueError("late elements need a commutative synopsis")

    def step(batch: DataFrame, batch_id: int) -> None:
        append_delta(synopsis.partial(bucket(batch, ts, w), ["window_start", "window_end"], key), batch_id, path)

    return sdf.writeStream.foreachBatch(step).option("checkpointLocation", checkpoint)


def answer_latest(queries: DataFrame, synopsis, key: str, arrival: str, state_path: str, out_path: str, checkpoint: str):
    """Writer that answers each micro-batch of requests from the newest states at state_path."""

    def step(batch: DataFrame, batch_id: int) -> None:
        states = delta_states(batch.sparkSession, state_path, synopsis, ["window_start", "window_end"])
        append_delta(evaluate.latest(synopsis, states, batch, key, arrival), batch_id, out_path)

    return queries.writeStream.foreachBatch(step).option("checkpointLocation", checkpoint)


def answer_timestamped(queries: DataFrame, synopsis, key: str, arrival: str, ts: str, newest: int, w: Sliding, state_path: str, out_path: str, checkpoint: str):
    def step(batch: DataFrame, batch_id: int) -> None:
        states = delta_states(batch.sparkSession, state_path, synopsis, ["window_start", "window_end"])
        append_delta(evaluate.timestamped(synopsis, states, batch, key, arrival, ts, newest, w.length), batch_id, out_path)

    return queries.writeStream.foreachBatch(step).option("checkpointLocation", checkpoint)


def sessions(sdf: DataFrame, by: list[str], ts: str, gap: int, delay: str, aggregates: list) -> DataFrame:
    """Aggregates of the sessions of a key, emitted once the watermark has passed a session's end. aggregates: Columns with
    names, such as built-in sketches or counts; their partial states merge as sessions do."""
    at = F.session_window(ts, f"{gap} seconds").alias("w")
    out = with_delay(sdf, ts, delay).groupBy(*by, at).agg(*aggregates)
    return out.select(*by, F.col("w.start").alias("session_start"), F.col("w.end").alias("session_end"), *[c for c in out.columns if c not in (*by, "w")])


def _stateful(sdf: DataFrame, by: str, step, columns: str, state: str, mode: str = "append", timeout=GroupStateTimeout.NoTimeout) -> DataFrame:
    kind = sdf.schema[by].dataType.simpleString()
    return sdf.groupBy(by).applyInPandasWithState(step, f"{by} {kind}, {columns}", state, mode, timeout)


def count_windows(sdf: DataFrame, by: str, value: str, size: int) -> DataFrame:
    """by, window_id, n, total of every full count window of a key, in order of arrival."""

    def step(key: tuple, pdfs: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        window, n, total = state.get if state.exists else (0, 0, 0.0)
        for pdf in pdfs:
            at = (n + np.arange(len(pdf))) // size
            sums = np.bincount(at, pdf[value], minlength=(n + len(pdf)) // size + 1)
            sums[0] += total
            full = (n + len(pdf)) // size
            yield pd.DataFrame({by: key[0], "window_id": window + np.arange(full), "n": size, "total": sums[:full]})
            window, n, total = window + full, (n + len(pdf)) % size, float(sums[full])
        state.update((window, n, total))

    return _stateful(sdf, by, step, "window_id long, n long, total double", "window_id long, n long, total double")


def samples(sdf: DataFrame, by: str, row_id: str, value: str, size: int, rank) -> DataFrame:
    """by, row_id, value: the sample of each key that a batch touched, in update mode. rank: from row ids (a Series) to priorities,
    the least of which stay; a hash gives a reservoir, negative arrival numbers a FIFO sample. The state holds `size` rows a key."""
    kinds = {c: sdf.schema[c].dataType.simpleString() for c in (row_id, value)}

    def step(key: tuple, pdfs: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        ids, values = (list(x) for x in state.get) if state.exists else ([], [])
        held = pd.DataFrame({row_id: ids, value: values})
        for pdf in pdfs:
            held = pd.concat([held, pdf[[row_id, value]]]) if len(held) else pdf[[row_id, value]]
            held = held.assign(_rank=rank(held[row_id])).nsmallest(size, "_rank").drop(columns="_rank")
        state.update((held[row_id].tolist(), held[value].tolist()))
        yield held.assign(**{by: key[0]})[[by, row_id, value]]

    columns = f"{row_id} {kinds[row_id]}, {value} {kinds[value]}"
    return _stateful(sdf, by, step, columns, f"ids array<{kinds[row_id]}>, held array<{kinds[value]}>", "update")


def seen_before(sdf: DataFrame, by: str, key: str, **layout) -> DataFrame:
    """by, key, seen: whether a cuckoo filter of the key's earlier elements holds it; each group has a filter of fixed size."""
    kind = sdf.schema[key].dataType.simpleString()

    def step(group: tuple, pdfs: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        held = pickle.loads(state.get[0]) if state.exists else CuckooLayout(**layout)
        for pdf in pdfs:
            seen = []
            for x in pdf[key].tolist():  # each answer depends on the insertions before it
                seen.append(held.contains(x))
                if not seen[-1]:
                    held.update(x)
            yield pd.DataFrame({by: group[0], key: pdf[key], "seen": seen})
        state.update((pickle.dumps(held),))

    return _stateful(sdf, by, step, f"{key} {kind}, seen boolean", "filter binary")


def in_order(sdf: DataFrame, by: str, ts: str, value: str, delay: str) -> DataFrame:
    """by, ts, value, idx: elements held back until the watermark has passed them, then given in the order of ts, numbered
    from 0 in each key; what comes behind the watermark is dropped."""
    kind = sdf.schema[value].dataType.simpleString()

    def step(key: tuple, pdfs: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        times, values, n = (list(state.get[0]), list(state.get[1]), state.get[2]) if state.exists else ([], [], 0)
        frames = [p[[ts, value]] for p in pdfs]
        if times:
            frames.insert(0, pd.DataFrame({ts: pd.to_datetime(pd.Series(times, dtype="int64"), unit="us"), value: values}))
        if not frames:
            return
        held = pd.concat(frames, ignore_index=True).sort_values(ts, kind="stable")
        late = held[ts] > pd.Timestamp(state.getCurrentWatermarkMs(), unit="ms")
        ready, rest = held[~late], held[late]
        state.update((rest[ts].astype("datetime64[us]").astype("int64").tolist(), rest[value].tolist(), n + len(ready)))
        if len(rest):
            state.setTimeoutTimestamp(int(rest[ts].min().value // 1_000_000) + 1)
        if len(ready):
            yield ready.assign(**{by: key[0], "idx": n + np.arange(len(ready))})[[by, ts, value, "idx"]]

    rows = with_delay(sdf, ts, delay)
    return _stateful(rows, by, step, f"{ts} timestamp, {value} {kind}, idx long", f"times array<long>, held array<{kind}>, n long", "append", GroupStateTimeout.EventTimeTimeout)


def started(writer, every: str | None = None):
    """The started query: every interval, or (None) over what is there, in as many batches as the source gives, then ended."""
    return (writer.trigger(processingTime=every) if every else writer.trigger(availableNow=True)).start()


def progress(query) -> list[dict]:
    """A row for each batch so far: rows, rows a second, milliseconds, rows and bytes of state, watermark."""
    out = []
    for p in query.recentProgress:
        p = json.loads(p.json) if hasattr(p, "json") else dict(p)
        state = p.get("stateOperators", [])
        out.append({
            "batch": p["batchId"], "rows": p["numInputRows"], "rows_a_second": p.get("processedRowsPerSecond", 0.0), "ms": p["durationMs"].get("triggerExecution", 0),
            "state_rows": sum(s["numRowsTotal"] for s in state), "state_bytes": sum(s["memoryUsedBytes"] for s in state), "watermark": p.get("eventTime", {}).get("watermark"),
        })
    return out


def interval_join(a: DataFrame, b: DataFrame, on: str, ts_a: str, ts_b: str, lo: str, hi: str) -> DataFrame:
    """Rows of equal key with ts_b in [ts_a + lo, ts_a + hi]; both sides carry watermarks."""
    near = F.expr(f"{ts_b} between {ts_a} + interval {lo} and {ts_a} + interval {hi}")
    return a.join(b.withColumnRenamed(on, "_on"), (F.col(on) == F.col("_on")) & near).drop("_on")


def dedup(sdf: DataFrame, keys: list[str], ts: str, delay: str) -> DataFrame:
    return with_delay(sdf, ts, delay).dropDuplicatesWithinWatermark(keys)
