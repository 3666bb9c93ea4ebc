"""Samples. The priority forms keep the k rows of smallest priority, a hash of the row's identity, so a sample does not
depend on partitions or retries and its merge is again "k smallest". The classic sequential forms are in `sequential`.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce
from typing import ClassVar

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from ..functions.hashing import hex_part
from ..plans.traits import COMMUTATIVE, MERGEABLE
from .cells import per_scope


#: shares of a sample without a scope
SHARES = 64


def hash_priority(row_id: Column, seed: int) -> Column:
    return hex_part(F.concat_ws("-", row_id.cast("string"), F.lit(str(seed))), 0)


@dataclass(frozen=True)
class _TopK:
    size: int = 10000

    def _keep(self, df: DataFrame, scope: list[str], order: list) -> DataFrame:
        """The first `size` rows of each scope; without a scope, of shares of the input partitions first, so that the last
        task ends with a bounded number of rows."""
        levels = [scope] if scope else [["_share"], []]
        df = df if scope else df.withColumn("_share", F.spark_partition_id() % SHARES)
        for by in levels:
            rank = F.row_number().over(W.partitionBy(*by).orderBy(*order))
            df = df.withColumn("_rank", rank).where(F.col("_rank") <= self.size).drop("_rank")
        return df.drop("_share")

    def keep_salted(self, df: DataFrame, scope: list[str], order: list, salts: int, salt: Column) -> DataFrame:
        """Two levels, for hot scopes: the k first of each salt, then of the scope."""
        first = df.withColumn("_salt", F.pmod(F.xxhash64(salt), F.lit(salts)))
        return self._keep(self._keep(first, [*scope, "_salt"], order).drop("_salt"), scope, order)

    def combine(self, scope: list[str], order: list, *states: DataFrame) -> DataFrame:
        return self._keep(reduce(DataFrame.unionByName, states), scope, order)

    #: columns that the order of a sample's rows needs, besides the key
    needs: ClassVar[tuple] = ("row_id",)

    def ranked(self, df: DataFrame, names: dict[str, str]) -> tuple[DataFrame, list]:
        """df with what ranks its rows, and the order; names: the columns that play the parts ts, row_id and idx."""
        raise NotImplementedError

    def sample(self, df: DataFrame, scope: list[str], names: dict[str, str]) -> DataFrame:
        """State of df: the kept rows. A state of states, with the columns that rank them, is their merge."""
        rows, order = self.ranked(df, names)
        return self._keep(rows, scope, order)

    def point(self, states: DataFrame, queries: DataFrame, on: list[str], key: str) -> DataFrame:
        """queries with the mean of the key over the sample of their window."""
        return per_scope(queries, self.mean(states, on, key), on, F.lit(None).cast("double"))

    def mean(self, states: DataFrame, scope: list[str], value: str) -> DataFrame:
        """scope, estimate, stderr."""
        return states.groupBy(*scope).agg(F.avg(value).alias("estimate"), (F.stddev(value) / F.sqrt(F.count(value))).alias("stderr"))

    def ratio(self, states: DataFrame, scope: list[str], condition: Column) -> DataFrame:
        return states.groupBy(*scope).agg(F.avg(condition.cast("double")).alias("estimate"))


@dataclass(frozen=True)
class ReservoirSample(_TopK):
    seed: int = 42
    traits = COMMUTATIVE

    def ranked(self, df: DataFrame, names: dict[str, str]) -> tuple[DataFrame, list]:
        return df.withColumn("priority", hash_priority(F.col(names["row_id"]), self.seed)), ["priority", names["row_id"]]

    def partial(self, df: DataFrame, scope: list[str], row_id: str) -> DataFrame:
        """The k rows of smallest priority of each scope."""
        return self._keep(df.withColumn("priority", hash_priority(F.col(row_id), self.seed)), scope, ["priority", row_id])


@dataclass(frozen=True)
class FifoSample(_TopK):
    traits = COMMUTATIVE
    needs = ("ts", "row_id")

    def ranked(self, df: DataFrame, names: dict[str, str]) -> tuple[DataFrame, list]:
        return df, [F.desc(names["ts"]), F.desc(names["row_id"])]

    def partial(self, df: DataFrame, scope: list[str], ts: str, tie: str) -> DataFrame:
        """The k newest rows of each scope."""
        return self._keep(df, scope, [F.desc(ts), F.desc(tie)])


@dataclass(frozen=True)
class BiasedReservoir(_TopK):
    seed: int = 42
    rate: float = 0.0001
    traits = MERGEABLE

    needs = ("idx", "row_id")

    def ranked(self, df: DataFrame, names: dict[str, str]) -> tuple[DataFrame, list]:
        return df.withColumn("priority", self.priority(F.col(names["idx"]), F.col(names["row_id"]))), ["priority", names["row_id"]]

    def priority(self, position: Column, row_id: Column) -> Column:
        """Small for young rows: exponential weights exp(rate * position) by the rule of least ln(-ln u) - rate * t."""
        u = (hash_priority(row_id, self.seed) + 0.5) / float(1 << 32)
        return F.round(F.log(-F.log(u)) - position * self.rate, 6)

    def partial(self, df: DataFrame, scope: list[str], position: str, row_id: str) -> DataFrame:
        return self._keep(df.withColumn("priority", self.priority(F.col(position), F.col(row_id))), scope, ["priority", row_id])
