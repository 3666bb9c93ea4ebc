"""Measures of cost and accuracy."""

from __future__ import annotations

import math
import time
from collections.abc import Callable, Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def seconds(run: Callable[[], DataFrame], repeats: int = 1) -> float:
    """Mean seconds of running to a sink that keeps nothing."""
    took = 0.0
    for _ in range(repeats):
        began = time.perf_counter()
        run().write.format("noop").mode("overwrite").save()
        took += time.perf_counter() - began
    return took / repeats


def throughput(run: Callable[[], DataFrame], n_rows: int, repeats: int = 1) -> float:
    return n_rows / seconds(run, repeats)


def speedup(ours: float, theirs: float) -> float:
    """How many times as fast, from seconds."""
    return theirs / ours


def slope(cores: Sequence[int], rates: Sequence[float]) -> float:
    """Least-squares slope of log rate over log cores: 1 is linear scaling."""
    xs, ys = [math.log(c) for c in cores], [math.log(r) for r in rates]
    mx, my = sum(xs) / len(xs), sum(ys) / len(ys)
    return sum((x - mx) * (y - my) for x, y in zip(xs, ys, strict=True)) / sum((x - mx) ** 2 for x in xs)


def cost(by_cores: dict[int, float], one_thread: float) -> float:
    """Least number of cores that beats a plain thread, in seconds; infinity if none does."""
    return min((c for c, s in by_cores.items() if s < one_thread), default=math.inf)


def relative_error(estimate: Column, exact: Column) -> Column:
    return F.abs(estimate - exact) / F.greatest(F.abs(exact), F.lit(1))


def size_ratio(a: DataFrame, b: DataFrame) -> float:
    """Cells of one state over those of another."""
    return a.count() / max(1, b.count())


def late_loss(exact: DataFrame, got: DataFrame, by: list[str]) -> DataFrame:
    both = exact.join(got.withColumnRenamed("v", "got"), by, "left")
    return both.withColumn("lost", F.col("v") - F.coalesce("got", F.lit(0)))


def row_bytes(df: DataFrame) -> float:
    """Mean bytes of a row as text, a measure of tuple width."""
    parts = [F.coalesce(F.octet_length(F.col(c).cast("string")), F.lit(0)) for c in df.columns]
    return df.select(sum(parts).alias("n")).agg(F.avg("n")).head()[0]


def balance(df: DataFrame) -> float:
    """Rows of the fullest partition over the mean."""
    counts = df.groupBy(F.spark_partition_id().alias("p")).count()
    return counts.agg(F.max("count") / F.avg("count")).head()[0]


def shuffle_bytes(df: DataFrame) -> int:
    """Bytes that running df puts through exchanges, by the counters of its physical plan; a reused exchange counts once."""
    qe = df._jdf.queryExecution()
    qe.toRdd().count()
    total, seen, queue = 0, set(), [qe.executedPlan()]
    while queue:
        node = queue.pop()
        kind = node.getClass().getSimpleName()
        if kind == "AdaptiveSparkPlanExec":
            queue.append(node.executedPlan())
            continue
        if kind.endswith("QueryStageExec"):
            queue.append(node.plan())
            continue
        if kind == "ReusedExchangeExec":
            continue
        if kind == "ShuffleExchangeExec" and node.id() not in seen:
            seen.add(node.id())
            size = node.metrics().get("dataSize")
            total += size.get().value() if size.isDefined() else 0
        children = node.children()
        queue += [children.apply(i) for i in range(children.size())]
    return total
