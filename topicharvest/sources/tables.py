"""Tables: schemas of the engine's state, readers, snapshots."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import BooleanType, DateType, NumericType, TimestampNTZType, TimestampType

SCHEMAS = {
    "topic_tree": "pcid int, kcid int, name string, mark string",
    "doc_terms": "did long, tid long, freq long",
    "topic_term_stats": "pcid int, kcid int, tid long, logtheta double",
    "packed_term_stats": "pcid int, tid long, recs array<struct<kcid:int,logtheta:double>>",
    "page_state": "oid long, url string, sid long, kcid int, log_relevance double, numtries int, serverload long, lastvisited timestamp_ntz",
    "links": "oid_src long, sid_src long, oid_dst long, sid_dst long, wgt_fwd double, wgt_rev double",
    "scores": "oid long, score double",
}

#: Bytes, by the width of the columns, up to which a side known to be small is broadcast. The driver builds the hash
#: table: about twice as much, and the rows collected for it.
BROADCAST_BYTES = 24_000_000


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that all executors share, named by the cluster; a temporary one only in local mode."""
    sc = spark.sparkContext
    named = sc.getConf().get("spark.checkpoint.dir", None)
    current = sc._jsc.sc().getCheckpointDir()
    if named is None and current.isEmpty():
        if not sc.master.startswith("local["):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        sc.setCheckpointDir(tempfile.mkdtemp(prefix="topicharvest-"))
    elif current.isEmpty():
        sc.setCheckpointDir(named)
    return named or sc._jsc.sc().getCheckpointDir().get()


def snapshot(df: DataFrame) -> DataFrame:
    """`df` as files in the shared folder: cuts the lineage and survives lost executors. Its shuffle files go when it is written."""
    spark, key = df.sparkSession, "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    path, before = f"{shared_dir(spark)}/snapshot-{uuid.uuid4().hex}", spark.conf.get(key, "false")
    spark.conf.set(key, "true")
    try:
        df.write.parquet(path)
    finally:
        spark.conf.set(key, before)
    return spark.read.schema(df.schema).parquet(path)


_STORED: dict[tuple, DataFrame] = {}


def stored(spark: SparkSession, sf_dir: str, name: str, build: Callable[[], DataFrame]) -> DataFrame:
    """A derived table of an input folder, worked out once in an application and kept as a snapshot."""
    key = (spark.sparkContext.applicationId, sf_dir, name)
    if key not in _STORED:
        _STORED[key] = snapshot(build())
    return _STORED[key]


def row_bytes(df: DataFrame) -> int:
    """Bytes of a row in a hash table: eight a column and 40 beside them; strings, arrays and maps count as 64 more."""
    return 40 + sum(8 if isinstance(f.dataType, (NumericType, BooleanType, DateType, TimestampType, TimestampNTZType)) else 72 for f in df.schema)


def small(df: DataFrame, size: int = BROADCAST_BYTES, known: int | None = None) -> DataFrame:
    """A broadcast hint where a count of its rows, times their width, shows that `df` is small enough; else `df` as it is, for a shuffled join.

    `known`: a count of its rows, or a bound of it, where the caller has one.
    """
    rows = size // row_bytes(df)
    return F.broadcast(df) if (df.limit(rows + 1).count() if known is None else known) <= rows else df


class SnapshotStore:
    """Versions of state tables as folders; a version counts once its marker is written."""

    def __init__(self, spark: SparkSession, root: str) -> None:
        self.spark, self.root = spark, root

    def write(self, name: str, version: int, df: DataFrame) -> None:
        df.write.mode("overwrite").parquet(f"{self.root}/{name}/version={version}")
        self.spark.createDataFrame([(version,)], "version int").coalesce(1).write.mode("append").json(f"{self.root}/_{name}_done")

    def last(self, name: str) -> int | None:
        try:
            return self.spark.read.schema("version int").json(f"{self.root}/_{name}_done").agg(F.max("version")).first()[0]
        except Exception as e:  # noqa: BLE001  nothing written yet
            if "PATH_NOT_FOUND" in str(e):
                return None
            raise

    def read(self, name: str, version: int | None = None) -> DataFrame:
        return self.spark.read.parquet(f"{self.root}/{name}/version={self.last(name) if version is None else version}")


def write_bucketed(df: DataFrame, table: str, key: str, buckets: int = 16, partition: str | None = None) -> DataFrame:
    """A table bucketed and sorted by `key`, so that joins on it need no shuffle."""
    writer = df.write.mode("overwrite").format("parquet").bucketBy(buckets, key).sortBy(key)
    if partition:
        writer = writer.partitionBy(partition)
    writer.saveAsTable(table)
    return df.sparkSession.table(table)
