"""Streaming forms: fetch rates, admission of addresses, politeness as state, and an incremental index of paragraph lists."""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout


def file_stream(spark: SparkSession, path: str, schema, files_per_trigger: int | None = None) -> DataFrame:
    """A folder of parquet files as a stream, a few files at a time if asked for."""
    reader = spark.readStream.schema(schema)
    return (reader.option("maxFilesPerTrigger", files_per_trigger) if files_per_trigger else reader).parquet(path)


def drain(stream: DataFrame, write: Callable[[DataFrame, int], None], checkpoint: str, mode: str) -> None:
    """Run a stream over all that has arrived; a later call with the same checkpoint goes on from there."""
    stream.writeStream.foreachBatch(write).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()


def into(path: str) -> Callable[[DataFrame, int], None]:
    """A sink whose batches are folders; a batch that is run again overwrites its own."""

    def write(batch: DataFrame, batch_id: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={batch_id}")

    return write


def fetch_rate(events: DataFrame, lateness: str = "1 hour", width: str = "1 hour") -> DataFrame:
    """Rows (start, event_type, n) per window; in append mode only closed ones, without the rows later than the watermark."""
    windows = events.withWatermark("ts", lateness).groupBy(F.window("ts", width).alias("w"), "event_type").agg(F.count("*").alias("n"))
    return windows.select(F.col("w.start").alias("start"), "event_type", "n")


def admit_urls(urls: DataFrame, lateness: str = "1 day") -> DataFrame:
    """Each address once within the watermark; the state holds only addresses that are not yet older than it."""
    return urls.withWatermark("ts", lateness).dropDuplicatesWithinWatermark(["url"])


def politeness_state(log: DataFrame) -> DataFrame:
    """Rows (host, last_ts, failures) of every host that a batch of the log (host, ts, failed) touches; two numbers of state per host."""

    def update(key, parts, state: GroupState):
        last, failures = state.get if state.exists else (None, 0)
        for part in parts:
            top = part["ts"].max()
            last = top if last is None or top > last else last
            failures += int(part["failed"].sum())
        state.update((last, failures))
        yield pd.DataFrame({"host": [key[0]], "last_ts": [last], "failures": [failures]})

    kind = log.schema["host"].dataType.simpleString()
    return log.groupBy("host").applyInPandasWithState(update, f"host {kind}, last_ts timestamp, failures bigint", "last_ts timestamp, failures bigint", "update", GroupStateTimeout.NoTimeout)


def rate_with_hosts(events: DataFrame, fetched: DataFrame, lateness: str = "1 hour") -> DataFrame:
    """A join of two streams: errors with the same host's fetches in the hour before, state bounded by both watermarks."""
    x = events.withWatermark("ts", lateness).alias("x")
    y = fetched.withWatermark("fetched_at", lateness).alias("y")
    near = (F.col("x.host") == F.col("y.host")) & (F.col("fetched_at") <= F.col("ts")) & (F.col("fetched_at") > F.col("ts") - F.expr("INTERVAL 1 HOUR"))
    return x.join(y, near).select("x.host", "ts", "fetched_at")


def admit_documents(index_path: str) -> Callable[[DataFrame, int], None]:
    """A sink for ``foreachBatch``: of new documents, those whose paragraph list no earlier batch holds, the smallest id of each list.

    A batch that is run again overwrites its own folder and looks at the folders of earlier batches only.
    """

    def write(batch: DataFrame, batch_id: int) -> None:
        lines = batch.select("doc_id", F.explode(F.split("text", "\n")).alias("t")).where(F.trim("t") != "")
        lists = lines.select("doc_id", F.md5(F.trim(F.regexp_replace("t", r"\s+", " "))).alias("h")).distinct()
        digests = lists.groupBy("doc_id").agg(F.md5(F.array_join(F.array_sort(F.collect_list("h")), ",")).alias("digest"))
        new = digests.groupBy("digest").agg(F.min("doc_id").alias("doc_id"))
        if batch_id:
            old = batch.sparkSession.read.schema("digest string, doc_id long, batch int").option("basePath", index_path).parquet(index_path).where(F.col("batch") < batch_id)
            new = new.join(old.select("digest"), "digest", "left_anti")
        new.write.mode("overwrite").parquet(f"{index_path}/batch={batch_id}")

    return write
