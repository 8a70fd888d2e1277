"""What may reach the driver: small sets with a checked bound. Lineage cut in the shared folder, and tables that a
scan leaves in too few tasks."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

import pandas as pd
from pyspark.sql import DataFrame, Row, SparkSession


def gathered(df: DataFrame, bound: int, what: str) -> list[Row]:
    """Rows of a set that is small by its nature; refuses to gather more than the bound."""
    rows = df.limit(bound + 1).collect()
    if len(rows) > bound:
        raise ValueError(f"more than {bound} {what}: use the join form")
    return rows


def gathered_frame(df: DataFrame, bound: int, what: str) -> pd.DataFrame:
    out = df.limit(bound + 1).toPandas()
    if len(out) > bound:
        raise ValueError(f"more than {bound} {what}: use the join form")
    return out


def shared_folder(spark: SparkSession) -> str:
    """spark.checkpoint.dir or the folder set on the context. Without either a temporary folder serves where all tasks run
    on this machine; a cluster's executors could not see it."""
    context = spark.sparkContext
    if context._jsc.sc().getCheckpointDir().isEmpty():
        folder = spark.conf.get("spark.checkpoint.dir", None)
        if not folder:
            if not context.master.startswith("local"):
                raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
            folder = tempfile.mkdtemp(prefix="roamzone-")
            atexit.register(shutil.rmtree, folder, ignore_errors=True)
        context.setCheckpointDir(folder)
    return context._jsc.sc().getCheckpointDir().get()


def work_folder(spark: SparkSession, kind: str) -> str:
    """A new folder's name in the shared one."""
    return f"{shared_folder(spark)}/{kind}-{uuid.uuid4().hex}"


def checkpointed(df: DataFrame) -> DataFrame:
    """The rows written to the shared folder and read from there, without their lineage."""
    shared_folder(df.sparkSession)
    return df.checkpoint()


def spread(df: DataFrame) -> DataFrame:
    """A scan that fills less than half of the cores is dealt out to all of them; a larger one stays as it is."""
    cores = df.sparkSession.sparkContext.defaultParallelism
    return df.repartition(cores) if df.rdd.getNumPartitions() * 2 < cores else df


def dealt_out(df: DataFrame, key: str) -> DataFrame:
    """Few rows with much work for each key: keys go to more tasks than there are cores, which aren't merged again."""
    return df.repartition(4 * df.sparkSession.sparkContext.defaultParallelism, key)
