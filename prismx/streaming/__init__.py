"""Streams: matrices that grow while rows arrive, windowed counts, joins, dedup and state per key.

A cut of the inner dimension is a sum over disjoint parts, so a Gram matrix of arriving rows is a
running sum of small state. Every run here takes what is available and ends.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.stateful_processor import StatefulProcessor, StatefulProcessorHandle

from ..operators.staging import shared_dir


def replay(spark: SparkSession, rows: DataFrame, files: int = 4, order: str | None = None, descending: bool = False) -> DataFrame:
    """A stream over copies of ``rows`` in several files, one a trigger; ``order`` says which come first.

    A stream reads files by the time they were written. Ordered parts are therefore written one
    after the other, between quantiles of the order, of which the driver gets one per file.
    """
    path = f"{shared_dir(spark)}/prismx/{uuid.uuid4().hex}-replay"
    if order:
        cuts = rows.agg(F.percentile_approx(order, [x / files for x in range(1, files)], 10_000).alias("cuts")).first()["cuts"] or []
        part = sum((F.coalesce((F.col(order) > F.lit(cut)).cast("int"), F.lit(0)) for cut in cuts), F.lit(0))
        for number in sorted(range(len(cuts) + 1), reverse=descending):
            rows.where(part == number).coalesce(1).write.mode("append").parquet(path)
    else:
        rows.repartition(files).write.parquet(path)
    return spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).parquet(path)


def _ended(stream: DataFrame, mode: str, write, checkpoint: str, seconds: int | None) -> None:
    """Runs a stream over what is available; its state lies on the executors' disks, not in their heaps."""
    spark, key = stream.sparkSession, "spark.sql.streaming.stateStore.providerClass"
    before = spark.conf.get(key, None)
    spark.conf.set(key, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        query = stream.writeStream.outputMode(mode).foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    finally:
        spark.conf.set(key, before) if before else spark.conf.unset(key)
    try:
        if query.awaitTermination(seconds) is False:
            raise TimeoutError("the stream didn't end in time")
    finally:
        query.stop()


def finish(stream: DataFrame, mode: str, seconds: int | None = None) -> DataFrame:
    """Runs a stream over what is available and reads what it told, from files in the shared folder.

    Each batch is written under its number, so one that runs again replaces itself. In complete mode
    the last batch is the result, and each one takes the place of the one before.
    """
    spark = stream.sparkSession
    path, last = f"{shared_dir(spark)}/prismx/{uuid.uuid4().hex}-told", []

    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={number % 2 if mode == 'complete' else number}")
        last.append(number)

    _ended(stream, mode, write, f"{path}-state", seconds)
    if not last:
        return spark.createDataFrame([], stream.schema)
    at = last[-1] % 2 if mode == "complete" else "*"
    return spark.read.schema(stream.schema).option("basePath", path).parquet(f"{path}/batch={at}").select(*stream.columns)


def finish_to_files(stream: DataFrame, keys: list[str], seconds: int | None = None) -> DataFrame:
    """The named columns of what a stream of new rows told."""
    return finish(stream, "append", seconds).select(*keys)


def streaming_gram(rows: DataFrame, array: str) -> DataFrame:
    """Running cells of XᵀX while rows arrive; the state is as large as the result."""
    left = rows.select(array, F.posexplode(array).alias("i", "a"))
    both = left.select("i", "a", F.posexplode(array).alias("j", "b"))
    return both.groupBy(F.col("i").cast("long").alias("i"), F.col("j").cast("long").alias("j")).agg(F.sum(F.col("a") * F.col("b")).alias("v"))


def windowed_counts(events: DataFrame, length: str, slide: str | None = None, lateness: str = "1 hour") -> DataFrame:
    """Counts of user and type by tumbling or sliding window."""
    timed = events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", lateness)
    return timed.groupBy(F.window("ts", length, slide).alias("w") if slide else F.window("ts", length).alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").cast("timestamp_ntz").alias("start"), "event_type", "n")


def sessions(events: DataFrame, gap: str, lateness: str = "1 hour") -> DataFrame:
    timed = events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", lateness)
    return timed.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("w.start").cast("timestamp_ntz").alias("start"), "n")


def rows_times(stream: DataFrame, b: DataFrame) -> DataFrame:
    """Streamed cells ``(i, t, v)`` joined with a static matrix ``(t, j, w)``: partial products as they come."""
    return stream.join(b, "t").select("i", "j", (F.col("v") * F.col("w")).alias("v"))


def deduplicated(stream: DataFrame, key: str, lateness: str = "1 day") -> DataFrame:
    return stream.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", lateness).dropDuplicatesWithinWatermark([key])


def pair_within(a: DataFrame, b: DataFrame, by: str, seconds: int, lateness: str = "1 hour") -> DataFrame:
    """Events of two streams with equal keys whose times are within ``seconds``; both have watermarks."""
    x = a.select(F.col(by).alias("xk"), F.col("event_id").alias("a"), F.col("ts").cast("timestamp").alias("xt")).withWatermark("xt", lateness)
    y = b.select(F.col(by).alias("yk"), F.col("event_id").alias("b"), F.col("ts").cast("timestamp").alias("yt")).withWatermark("yt", lateness)
    near = F.expr(f"xk = yk AND yt >= xt AND yt <= xt + INTERVAL {int(seconds)} SECONDS")
    return x.join(y, near).select("a", "b")


class UserTotals(StatefulProcessor):
    """Counts and sums per user, told after each batch."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.state = handle.getValueState("totals", "n long, total double")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        n, total = self.state.get() if self.state.exists() else (0, 0.0)
        for part in rows:
            n, total = n + len(part), total + float(part["value"].sum())
        self.state.update((n, total))
        yield pd.DataFrame({"user_id": [key[0]], "n": [n], "total": [total]})

    def close(self) -> None:
        pass


def track_users(stream: DataFrame) -> DataFrame:
    """``(user_id, n, total)`` so far, for users with new events (needs the RocksDB state store)."""
    return stream.groupBy("user_id").transformWithStateInPandas(UserTotals(), "user_id long, n long, total double", "Update", "None")
