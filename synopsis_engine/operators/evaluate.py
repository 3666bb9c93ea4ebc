"""Evaluators: requests answered from the newest window, or from those of the N newest that hold the request's time.

A window is closed for a request if it ends at or before the request's arrival; only windows that were emitted
count. A request without a closed window gets no row; a request that is made twice is answered twice.

A window is the newest one from its end until the next window's end, so requests find theirs by an equi-join on bins of
time that such a span covers: nothing is sorted but the list of windows, which is a row for each window, not for each element. Requests at
a time find the windows that hold it by bins of the window length. Cells are then joined by window, partition and cell.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

WINDOW = ["window_start", "window_end"]


def emitted(states: DataFrame, by: list[str], window: list[str] | None = None) -> DataFrame:
    """by, window_start, window_end of emitted windows, once each."""
    return states.select(*by, *(window or WINDOW)).distinct()


def _bin(ts: Column, seconds: int) -> Column:
    return F.floor(F.unix_micros(ts.cast("timestamp")) / (seconds * 1_000_000))


def latest_window(windows: DataFrame, queries: DataFrame, by: list[str], arrival: str, seconds: int = 3600) -> DataFrame:
    """queries with the newest window closed at arrival. seconds: width of a bin, about the time between two windows' ends."""
    order = W.partitionBy(*by).orderBy("window_end")
    others = [c for c in windows.columns if c not in by]
    until = windows.withColumn("_until", F.lead("window_end").over(order))
    spans = until.select(*[F.col(c).alias(f"_by{i}") for i, c in enumerate(by)], *[F.col(c).alias(f"_w_{c}") for c in others], "_until")
    ends = F.coalesce("_until", "_w_window_end")
    spread = spans.withColumn("_wbin", F.explode(F.sequence(_bin(F.col("_w_window_end"), seconds), _bin(ends, seconds))))
    asked = queries.withColumn("_bin", _bin(F.col(arrival), seconds))
    same = [asked[c].eqNullSafe(F.col(f"_by{i}")) for i, c in enumerate(by)]
    inside = (F.col("_w_window_end") <= asked[arrival]) & (F.col("_until").isNull() | (asked[arrival] < F.col("_until")))
    met = asked.join(spread, (F.col("_bin") == F.col("_wbin")) & inside & _all(same), "left")
    met = met.select(*[asked[c] for c in queries.columns], *[F.col(f"_w_{c}").alias(f"_found_{c}") for c in others])
    # beyond the last bin of the last window there is nothing to meet: such requests take the last window of their key
    tops = spans.where(F.col("_until").isNull()).drop("_until")
    last = [met[c].eqNullSafe(F.col(f"_by{i}")) for i, c in enumerate(by)]
    closed = F.col("_found_window_end").isNull() & (F.col("_w_window_end") <= met[arrival])
    out = met.join(tops if by else F.broadcast(tops), closed & _all(last), "left")
    found = out.select(*[met[c] for c in queries.columns], *[F.coalesce(f"_found_{c}", f"_w_{c}").alias(c) for c in others])
    return found.where(F.col("window_end").isNotNull())


def _all(conditions: list[Column]) -> Column:
    out = F.lit(True)
    for c in conditions:
        out = out & c
    return out


def windows_at(windows: DataFrame, queries: DataFrame, by: list[str], arrival: str, ts: str, newest: int, seconds: int, step: int | None = None) -> DataFrame:
    """queries with each window that holds ts and is among the `newest` windows closed at arrival; 0 to many rows.
    seconds: the length of a window, step: the time between two windows' ends."""
    order = W.partitionBy(*by).orderBy("window_end")
    numbered = windows.withColumn("_no", F.row_number().over(order))
    head = latest_window(numbered, queries, by, arrival, step or seconds).select(*queries.columns, F.col("_no").alias("_last_no"))
    others = [c for c in numbered.columns if c not in by]
    last_instant = F.col("window_end") - F.expr("interval 1 microsecond")
    spread = F.sequence(_bin(F.col("window_start"), seconds), _bin(last_instant, seconds))
    binned = numbered.select(*[F.col(c).alias(f"_by{i}") for i, c in enumerate(by)], *[F.col(c).alias(f"_w_{c}") for c in others], F.explode(spread).alias("_wbin"))
    asked = head.withColumn("_bin", _bin(F.col(ts), seconds))
    same = [asked[c].eqNullSafe(binned[f"_by{i}"]) for i, c in enumerate(by)]
    holds = (F.col("_w_window_start") <= asked[ts]) & (asked[ts] < F.col("_w_window_end"))
    recent = (F.col("_w__no") <= F.col("_last_no")) & (F.col("_w__no") > F.col("_last_no") - newest)
    met = asked.join(binned, (asked["_bin"] == binned["_wbin"]) & holds & recent & _all(same))
    return met.select(*[asked[c] for c in queries.columns], *[F.col(f"_w_{c}").alias(c) for c in others if c != "_no"])


def answer(synopsis, states: DataFrame, located: DataFrame, by: list[str], key: str) -> DataFrame:
    """located requests with estimate, by the synopsis' point query on (window, by)."""
    return synopsis.point(states, located, [*by, *WINDOW], key)


def latest(synopsis, states: DataFrame, queries: DataFrame, key: str, arrival: str, by: list[str] | None = None, seconds: int = 3600, windows: DataFrame | None = None) -> DataFrame:
    """windows: the emitted windows where they are known without the states, which are then read once."""
    by = by or []
    located = latest_window(emitted(states, by) if windows is None else windows, queries, by, arrival, seconds)
    return answer(synopsis, states, located, by, key)


def timestamped(
    synopsis, states: DataFrame, queries: DataFrame, key: str, arrival: str, ts: str, newest: int, seconds: int, by: list[str] | None = None, step: int | None = None, windows: DataFrame | None = None,
) -> DataFrame:
    by = by or []
    located = windows_at(emitted(states, by) if windows is None else windows, queries, by, arrival, ts, newest, seconds, step)
    return answer(synopsis, states, located, by, key)


def packed_bytes(width: int, depth: int, windows: int, strata: int = 1) -> int:
    """Bytes that broadcasting packed matrices would take."""
    return 8 * width * depth * windows * strata


def fits_broadcast(synopsis, windows: int, strata: int, limit: int) -> bool:
    """Whether the states of all windows, packed, stay under a broadcast limit; beyond it cells are joined by key."""
    return packed_bytes(getattr(synopsis, "width", 1), getattr(synopsis, "depth", 1), windows, strata) <= limit


def windows_in(first: float, last: float, slide: int) -> int:
    """How many windows begin between two instants (seconds)."""
    return max(0, math.floor((last - first) / slide) + 1)
