"""What the corpus operators share: table access, the shared work folder, Arrow chunking."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Code points that separate words in the contracts: space and U+0009 to U+000D.
SPACE_CLASS = r"[\x20\x09-\x0D]"
WORD_CLASS = r"[^\x20\x09-\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def work_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share, from spark.checkpoint.dir.

    Where the session names none, a local session gets a temporary folder; on a cluster that is an error, as
    executors could not read a folder of the driver's machine. What is put there goes when the session's JVM ends.
    """
    sc = spark.sparkContext
    shared = spark.conf.get("spark.checkpoint.dir", None) or sc.getConf().get("spark.checkpoint.dir", None) or sc.getCheckpointDir()
    if shared is None:
        if not (sc.master == "local" or sc.master.startswith("local[")):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        shared = tempfile.mkdtemp(prefix="synopsis-work-")
    if sc.getCheckpointDir() is None:
        sc.setCheckpointDir(shared)
        _gone_at_exit(spark, sc.getCheckpointDir())
    return shared


def _gone_at_exit(spark: SparkSession, path: str) -> None:
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark._jsc.hadoopConfiguration()).deleteOnExit(at)


def cut(df: DataFrame) -> DataFrame:
    """Materialise df in the shared folder and cut its lineage there (survives lost executors)."""
    work_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def scratch(spark: SparkSession, what: str) -> str:
    """A new path in the shared folder; what is written there is deleted when the session's JVM ends."""
    path = f"{work_dir(spark).rstrip('/')}/{what}-{uuid.uuid4().hex}"
    _gone_at_exit(spark, path)
    return path


def shuffle_width(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions", "200"))


def text_bytes(docs: DataFrame, column: str = "text") -> int:
    """Bytes of all texts, as one aggregate row."""
    return int(docs.agg(F.coalesce(F.sum(F.octet_length(column).cast("long")), F.lit(0))).head()[0])


def chunks(
    batches: Iterator[pa.RecordBatch], text: str = "text", limit: int = 2 << 20
) -> Iterator[tuple[pa.RecordBatch, list[bytes]]]:
    """Cut Arrow batches into slices of about `limit` text bytes; a longer text is a slice of its own.

    Null texts become empty byte strings.
    """
    for batch in batches:
        col = batch.column(batch.schema.get_field_index(text)).cast(pa.large_binary())
        start, size, texts = 0, 0, []
        for i in range(batch.num_rows):
            raw = col[i].as_py() or b""
            if texts and size + len(raw) > limit:
                yield batch.slice(start, i - start), texts
                start, size, texts = i, 0, []
            texts.append(raw)
            size += len(raw)
        if texts:
            yield batch.slice(start, batch.num_rows - start), texts


def pinned(expression: Column) -> Column:
    """The expression, evaluated once where it stands: the condition is always true but not deterministic, so the
    optimizer neither moves a later filter below it nor copies it into the lambdas that use it."""
    return F.when(F.monotonically_increasing_id() >= 0, expression)


def plain_docs(docs: DataFrame, *columns: str) -> DataFrame:
    """Only the named columns, so that extra columns of any name cannot clash with the operator's own."""
    return docs.select(*[docs[c] for c in columns])
