"""Shared helpers: table access, the shared working folder, Arrow batch plumbing."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
import pyarrow.compute
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "documents")


def shared_folder(spark: SparkSession) -> str:
    """The folder of spark.checkpoint.dir or the one set on the context. A session that has neither gets a
    temporary one if all its tasks run on this machine, and an error on a cluster, whose executors could not see it."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    context = spark.sparkContext
    if not base:
        if context._jsc.sc().getCheckpointDir().isEmpty():
            if not context.master.startswith("local"):
                raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
            base = tempfile.mkdtemp(prefix="roamzone-")
            atexit.register(shutil.rmtree, base, ignore_errors=True)
            context.setCheckpointDir(base)
        base = context._jsc.sc().getCheckpointDir().get()
    elif context._jsc.sc().getCheckpointDir().isEmpty():
        context.setCheckpointDir(base)
    return base.rstrip("/")


def new_folder(spark: SparkSession, kind: str) -> str:
    """A folder in the shared one, deleted with what it holds when the driver's process ends."""
    folder = f"{shared_folder(spark)}/{kind}-{uuid.uuid4().hex}"
    jvm, configuration = spark._jvm, spark._jsc.hadoopConfiguration()

    def remove() -> None:
        try:
            path = jvm.org.apache.hadoop.fs.Path(folder)
            path.getFileSystem(configuration).delete(path, True)
        except Exception:  # the session is gone; the folder's owner clears it
            return

    atexit.register(remove)
    return folder


def checkpoint(df: DataFrame) -> DataFrame:
    """Cut the lineage in the shared folder, never in an executor's own storage."""
    shared_folder(df.sparkSession)
    return df.checkpoint(eager=True)


def shuffle_partitions(spark: SparkSession) -> int:
    return max(1, int(spark.conf.get("spark.sql.shuffle.partitions", "200")))


def slices(batches: Iterator[pa.RecordBatch], text: str, most_bytes: int = 4 << 20) -> Iterator[pa.RecordBatch]:
    """Cut Arrow batches into pieces of at most so many bytes of text (or one row)."""
    for batch in batches:
        column = batch.column(batch.schema.get_field_index(text))
        begin, held = 0, 0
        sizes = pa.compute.binary_length(column).to_pylist()
        for row, size in enumerate(sizes):
            held += size or 0
            if held > most_bytes and row > begin:
                yield batch.slice(begin, row - begin)
                begin, held = row, size or 0
        if batch.num_rows > begin:
            yield batch.slice(begin)


def id_text(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """Just the two columns an operator needs, under fixed names that clash with nothing."""
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))


def arrow_map(df: DataFrame, make: Callable[[], Callable[[pa.RecordBatch], pa.RecordBatch]], schema: str, text: str = "text") -> DataFrame:
    """mapInArrow over byte-bounded slices; ``make`` runs once a task and returns the batch function."""

    def run(batches):
        step = make()
        for piece in slices(batches, text):
            yield step(piece)

    return df.mapInArrow(run, schema)
