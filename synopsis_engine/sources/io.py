"""Tables, files, streams, generated data, and sinks for states."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read(spark: SparkSession, fmt: str, path: str, schema: str | None = None, **options) -> DataFrame:
    """csv, json, orc, text or parquet, without an inference pass where a schema is given."""
    reader = spark.read.format(fmt).options(**options)
    return (reader.schema(schema) if schema else reader).load(path)


def split(df: DataFrame, k: int, even: bool = False) -> DataFrame:
    """k sources: by merging partitions, or evenly by a round-robin exchange."""
    return df.repartition(k) if even else df.coalesce(k)


def combine(first: DataFrame, *more: DataFrame) -> DataFrame:
    for df in more:
        first = first.unionByName(df)
    return first


def stream(spark: SparkSession, path: str, schema, max_files: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", max_files).parquet(path)


def rate(spark: SparkSession, rows_per_second: int) -> DataFrame:
    return spark.readStream.format("rate").option("rowsPerSecond", rows_per_second).load()


def broker(spark: SparkSession, servers: str, topic: str) -> DataFrame:
    """A message broker's topic; needs the connector on the class path."""
    return spark.readStream.format("kafka").option("kafka.bootstrap.servers", servers).option("subscribe", topic).load()


def _unit(i, salt: int):
    """A number in (0, 1) from the hash of the row number, equal in every run; null for null."""
    return (F.conv(F.substring(F.md5(F.concat(i.cast("string"), F.lit(f"-{salt}"))), 1, 8), 16, 10).cast("double") + 0.5) / float(1 << 32)


def generate(spark: SparkSession, kind: str, n: int, seed: int = 42) -> DataFrame:
    """seq, key: n rows of `keyed`."""
    return keyed(spark.range(n), "id", kind, seed)


def keyed(df: DataFrame, seq: str, kind: str, seed: int = 42) -> DataFrame:
    """seq, key for each row of df, by its number seq: uniform in [0, 1000), normal (1000, 300), zipf (exponent 1.1, keys from 1 to
    2**32), or ip (32 bits)."""
    i = F.col(seq)
    if kind == "uniform":
        key = F.floor(_unit(i, seed) * 1000)
    elif kind == "normal":
        key = F.round(1000 + 300 * F.sqrt(-2 * F.log(_unit(i, seed))) * F.cos(2 * math.pi * _unit(i, seed + 1)))
    elif kind == "zipf":
        # inverse of the distribution function of a power law of exponent 1.1 over 32-bit keys
        key = F.floor(F.pow(1 - _unit(i, seed) * (1 - float(1 << 32) ** -0.1), F.lit(-10.0)))
    elif kind == "ip":
        key = F.floor(_unit(i, seed) * float(1 << 32))
    else:
        raise ValueError(kind)
    return df.select(i.alias("seq"), key.cast("long").alias("key"))


def write_states(states: DataFrame, path: str, parameters: str, window: str = "window_start") -> None:
    """States by date of window, with the parameters in a column, so that unlike states are not merged by mistake."""
    dated = states.withColumns({"window_date": F.to_date(window), "parameters": F.lit(parameters)})
    dated.write.mode("overwrite").partitionBy("window_date").parquet(path)


def read_states(spark: SparkSession, path: str, parameters: str, since=None, until=None) -> DataFrame:
    """States of these parameters; dates prune partitions."""
    df = spark.read.parquet(path)
    if df.where(F.col("parameters") != parameters).limit(1).count():
        raise ValueError("states of other parameters lie at this path")
    for at, test in ((since, F.col("window_date") >= F.lit(since)), (until, F.col("window_date") <= F.lit(until))):
        df = df.where(test) if at is not None else df
    return df.drop("window_date", "parameters")


def append_delta(batch: DataFrame, batch_id: int, path: str) -> None:
    """Writes a micro-batch's states under its number; a repeated batch overwrites itself."""
    batch.write.mode("overwrite").parquet(f"{path}/batch={batch_id}")


def compact_deltas(spark: SparkSession, path: str, synopsis, scope: list[str], upto: int) -> str:
    """The deltas of batches up to a number as one, in a new folder whose name is returned; read it with the later batches."""
    known = spark.read.parquet(path).where(F.col("batch") <= upto)
    out = f"{path.rstrip('/')}-compacted/batch={upto}"
    synopsis.combine(scope, known.drop("batch")).write.mode("overwrite").parquet(out)
    return out


def write_result(df: DataFrame, fmt: str, path: str, **options) -> None:
    """Answers to parquet, orc, json or csv."""
    df.write.format(fmt).options(**options).mode("overwrite").save(path)


def delta_states(spark: SparkSession, path: str, synopsis, scope: list[str]) -> DataFrame:
    """The sum of all deltas."""
    return synopsis.combine(scope, spark.read.parquet(path))
