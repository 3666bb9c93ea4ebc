"""The engine's functions for SQL: hashes and cells as SQL functions, a table function, and aggregates in Python."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql.functions import pandas_udf, udtf

from .hashing import PRIME, coefficients


def register(spark: SparkSession, width: int = 65536, depth: int = 5, seed: int = 42) -> list[str]:
    """Registers for this session, and names: syn_fingerprint(x), syn_row_hash(x, row), syn_cells(x) as a table of (r, c), the
    Python table function syn_every(n, step), and the aggregate syn_sample_mean(value, priority, size)."""
    rows = [coefficients(r, 2, seed) for r in range(depth)]
    case = " ".join(f"when {r} then ({a}L * (x % {PRIME}) + {b}L) % {PRIME} % {width}" for r, (a, b) in enumerate(rows))
    make = "create or replace temporary function"
    spark.sql(f"{make} syn_fingerprint(x string) returns bigint return cast(conv(substring(md5(x), 1, 8), 16, 10) as bigint)")
    spark.sql(f"{make} syn_row_hash(x bigint, r int) returns int return cast(case r {case} end as int)")
    spark.sql(f"{make} syn_cells(x string) returns table(r int, c int) return select r, syn_row_hash(syn_fingerprint(x), r) as c from range(0, {depth}) as t(n) lateral view explode(array(cast(n as int))) as r")
    spark.udtf.register("syn_every", Every)
    spark.udf.register("syn_sample_mean", pandas_udf(sample_mean, "double"))
    return ["syn_fingerprint", "syn_row_hash", "syn_cells", "syn_every", "syn_sample_mean"]


@udtf(returnType="i: bigint, start: bigint")
class Every:
    """Starts of windows: (i, i * step) for i below n."""

    def eval(self, n: int, step: int) -> Iterator[tuple[int, int]]:
        for i in range(n):
            yield i, i * step


def sample_mean(value: pd.Series, priority: pd.Series, size: pd.Series) -> float:
    """Mean of the values of least priority; for groups that fit in a task."""
    k = int(size.iloc[0])
    return float(value.iloc[priority.argsort(kind="stable")[:k]].mean())


def object_aggregate(make, kind: str = "double"):
    """A user's synopsis object as an aggregate function over a column: its result for each group that fits in a task."""

    @pandas_udf(kind)
    def result(values: pd.Series) -> float:
        state = make()
        state.update_batch(values.tolist())
        return state.result()

    return result
