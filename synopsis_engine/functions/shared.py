"""The folder that driver and executors share, and tables that are materialised in it."""

from __future__ import annotations

import tempfile

from pyspark.sql import DataFrame, SparkSession


def work_dir(spark: SparkSession) -> str:
    """The shared folder, from spark.checkpoint.dir.

    Where the session names none, a local session gets a temporary folder; on a cluster that is an error, as
    executors could not read a folder of the driver's machine.
    """
    sc = spark.sparkContext
    shared = spark.conf.get("spark.checkpoint.dir", None) or sc.getConf().get("spark.checkpoint.dir", None) or sc.getCheckpointDir()
    if shared is None:
        if not (sc.master == "local" or sc.master.startswith("local[")):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        shared = tempfile.mkdtemp(prefix="synopsis-work-")
    if sc.getCheckpointDir() is None:
        sc.setCheckpointDir(shared)
    return shared


def cut(df: DataFrame) -> DataFrame:
    """df, materialised in the shared folder, without its lineage (survives lost executors)."""
    work_dir(df.sparkSession)
    return df.checkpoint(eager=True)
