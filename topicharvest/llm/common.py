"""Helpers that the operators share: shared folders, Arrow batch sizes, worker imports."""

from __future__ import annotations

import ctypes
import os
import tempfile
import uuid
from collections.abc import Callable, Iterator
from pathlib import Path

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Rows and bytes of one Arrow batch: a Python worker holds one at a time, so these bound its memory.
BATCH_ROWS, BATCH_BYTES = 1_000, 8 << 20
#: Code points that a vectorised step works on at once.
CHUNK_CHARS = 1 << 20
#: Spark drops a query's shuffle files when it ends, where this is set.
SHUFFLE_CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
WORD = r"[^\x20\x09-\x0D]+"
WHITE = " \t\n\x0b\x0c\r"


def ready(spark: SparkSession) -> SparkSession:
    """Let Python workers import this package, bound their batches, and name a checkpoint folder."""
    root = str(Path(__file__).resolve().parents[2])
    env = spark.sparkContext.environment
    if root not in env.get("PYTHONPATH", "").split(os.pathsep):
        env["PYTHONPATH"] = os.pathsep.join(x for x in (root, env.get("PYTHONPATH", "")) if x)
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(BATCH_ROWS))
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(BATCH_BYTES))
    shared_dir(spark)
    return spark


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share, as the cluster names it; a temporary one only in local tests."""
    sc = spark.sparkContext
    named = sc.getConf().get("spark.checkpoint.dir", None)
    if named is None:
        if sc._jsc.sc().getCheckpointDir().isEmpty():
            if not sc.master.startswith("local["):
                raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
            sc.setCheckpointDir(tempfile.mkdtemp(prefix="topicharvest-"))
        named = sc._jsc.sc().getCheckpointDir().get()
    elif sc._jsc.sc().getCheckpointDir().isEmpty():
        sc.setCheckpointDir(named)
    return named


def kept(df: DataFrame) -> DataFrame:
    """`df` written once to the shared folder and read again: lineage ends there, lost executors lose nothing.

    Unlike checkpoint(), the files are compressed Parquet. The write's shuffle files go when it ends.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/kept-{uuid.uuid4().hex}"
    before = spark.conf.get(SHUFFLE_CLEANUP, "false")
    spark.conf.set(SHUFFLE_CLEANUP, "true")
    try:
        df.write.parquet(path)
    finally:
        spark.conf.set(SHUFFLE_CLEANUP, before)
    out = spark.read.schema(df.schema).parquet(path)
    out._kept_at = path
    return out


def forget(*frames: DataFrame) -> None:
    """Delete the files of `kept` frames that nothing reads any more."""
    for df in frames:
        sc = df.sparkSession.sparkContext
        path = sc._jvm.org.apache.hadoop.fs.Path(df._kept_at)
        path.getFileSystem(sc._jsc.hadoopConfiguration()).delete(path, True)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def pseudonym_key(spark: SparkSession) -> str:
    """The secret key of pseudonyms, from the session; the registered queries' own where none is set, which hides nothing."""
    return spark.conf.get("spark.topicharvest.pseudonyms.key", "key of the registered queries")


def texts(docs: DataFrame, *more: str) -> DataFrame:
    """doc_id (long), text (null: empty) and named columns, nothing else."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text"), F.lit("")).alias("text"), *more)


def crc_mod(n: int) -> "F.Column":
    """crc32 of doc_id as text, modulo n; a null id counts as the empty text."""
    return F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary")) % n


def give_back() -> None:
    """Return what this process has freed to the system; an idle Python worker keeps it beside its executor's heap otherwise."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # not every C library has it
    if trim:
        trim(0)


def tidy(run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """`run`, which leaves no freed memory with the worker when a task ends."""

    def tidied(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from run(batches)
        give_back()

    return tidied


def chunks(values: list[str], most: int = CHUNK_CHARS):
    """(first, last) index ranges of about `most` code points each; a longer text stands alone."""
    first, size = 0, 0
    for i, x in enumerate(values):
        if size and size + len(x) > most:
            yield first, i
            first, size = i, 0
        size += len(x)
    if first < len(values):
        yield first, len(values)
