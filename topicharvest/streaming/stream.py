"""Structured Streaming: harvest windows, sessions, per-server state, the micro-batch miner."""

from __future__ import annotations

import time
import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..functions.text import doc_terms
from ..operators import classify
from ..operators.train import Model
from ..sources.tables import read, shared_dir


def log(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The fetch log as a file stream; times become timestamps for watermarks."""
    schema = read(spark, sf_dir, "events").schema
    raw = spark.readStream.schema(schema).option("pathGlobFilter", "*.parquet").parquet(f"{sf_dir}/events.parquet*")
    return raw.select(F.col("event_id").alias("seq"), F.col("ts").cast("timestamp").alias("ts"), F.get_json_object("props", "$.k").cast("long").alias("oid"), F.col("user_id").alias("sid"), (F.col("event_type") != "error").alias("ok"), (F.least(F.col("value"), F.lit(100.0)) / 100).alias("relevance"))


def harvest(rows: DataFrame, size: str, slide: str | None = None, late: str = "1 day") -> DataFrame:
    """w_start, n, harvest over tumbling or sliding windows; reports later than the watermark are dropped."""
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    out = rows.withWatermark("ts", late).groupBy(w.alias("w")).agg(F.count("*").alias("n"), F.sum(F.round(F.col("relevance") * 10_000).cast("long")).alias("total"))
    # whole ten-thousandths add up alike in any order; the mean is cut to millionths
    return out.select(F.col("w.start").cast("timestamp_ntz").alias("w_start"), "n", (F.expr("(total * 100) div n") / 1_000_000).alias("harvest"))


def sessions(rows: DataFrame, gap: str = "30 minutes") -> DataFrame:
    """sid, w_start, n: bursts of fetches of a server."""
    out = rows.withWatermark("ts", "1 day") if rows.isStreaming else rows
    agg = out.groupBy("sid", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("n"))
    return agg.select("sid", F.col("w.start").cast("timestamp_ntz").alias("w_start"), "n")


def with_static(rows: DataFrame, static: DataFrame, key: str) -> DataFrame:
    """A stream joined with a stored table, which is read anew by each micro-batch."""
    return rows.join(static, key)


def retries(rows: DataFrame, within: str = "10 minutes") -> DataFrame:
    """failed, again: each failed fetch and the good fetches of its server in the time after it; state goes with the watermarks."""
    bad = rows.filter("not ok").withWatermark("ts", "1 hour").select(F.col("seq").alias("failed"), F.col("sid").alias("f_sid"), F.col("ts").alias("f_ts"))
    good = rows.filter("ok").withWatermark("ts", "1 hour").select(F.col("seq").alias("again"), "sid", "ts")
    return bad.join(good, F.expr(f"f_sid = sid AND ts > f_ts AND ts <= f_ts + INTERVAL {within}")).select("failed", "again")


def distinct(rows: DataFrame, key: str, late: str) -> DataFrame:
    """Keys seen for the first time; what was seen before the watermark is let go."""
    return rows.withWatermark("ts", late).dropDuplicatesWithinWatermark([key]).select(key)


def in_two_parts(spark: SparkSession, sf_dir: str, cut: str) -> DataFrame:
    """The fetch log as three micro-batches, what happened from `cut` on in the first two: the rest comes late.

    Late rows are told by the watermark of the batch before, so they are two batches behind.
    """
    at = f"{shared_dir(spark)}/late-{uuid.uuid4().hex}"
    rows = read(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    late = F.col("ts") < F.lit(cut).cast("timestamp")
    # files come in the order of their times: one append after the other, one file each
    for part in (rows.filter(~late & (F.col("event_id") % 2 == 0)), rows.filter(~late & (F.col("event_id") % 2 == 1)), rows.filter(late)):
        part.repartition(1).write.mode("append").parquet(at)
        time.sleep(1.1)
    return spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", "1").parquet(at)


def server_state(rows: DataFrame) -> DataFrame:
    """sid, tries, failed kept as arbitrary state per server."""

    def step(key: tuple, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        tries, failed = state.get if state.exists else (0, 0)
        for p in parts:
            tries, failed = tries + len(p), failed + int((~p["ok"]).sum())
        state.update((tries, failed))
        yield pd.DataFrame({"sid": [key[0]], "tries": [tries], "failed": [failed]})

    return rows.groupBy("sid").applyInPandasWithState(step, "sid long, tries long, failed long", "tries long, failed long", "update", GroupStateTimeout.NoTimeout)


def bounded(rows: DataFrame, mode: str) -> DataFrame:
    """Run a stream over what is there now, in the shared folder, and return the result table."""
    spark = rows.sparkSession
    at = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"

    def put(batch: DataFrame, i: int) -> None:
        batch.write.mode("overwrite").parquet(f"{at}/out/batch={i}")

    rows.writeStream.outputMode(mode).option("checkpointLocation", f"{at}/checkpoint").trigger(availableNow=True).foreachBatch(put).start().awaitTermination()
    out = spark.read.schema(rows.schema).option("basePath", f"{at}/out").parquet(f"{at}/out")
    if mode == "complete":  # the last batch holds the whole table
        with_batch = spark.read.parquet(f"{at}/out")
        last = with_batch.agg(F.max("batch")).first()[0]
        return with_batch.filter(F.col("batch") == last).select(rows.columns)
    return out.select(rows.columns)


def miner(spark: SparkSession, path: str, model: Model) -> DataFrame:
    """did, relevance: each micro-batch of documents is classified and merged into the state of earlier ones."""
    at = f"{shared_dir(spark)}/miner-{uuid.uuid4().hex}"

    def put(batch: DataFrame, i: int) -> None:
        probs = classify.bulk_tree(doc_terms(batch), model, scope="path")
        classify.relevance(probs, model.tree).write.mode("overwrite").parquet(f"{at}/out/batch={i}")

    docs = spark.readStream.schema(spark.read.parquet(path).schema).option("maxFilesPerTrigger", "4").parquet(f"{path}*")
    docs.writeStream.option("checkpointLocation", f"{at}/checkpoint").trigger(availableNow=True).foreachBatch(put).start().awaitTermination()
    return spark.read.parquet(f"{at}/out").groupBy("did").agg(F.max_by("relevance", "batch").alias("relevance"))
