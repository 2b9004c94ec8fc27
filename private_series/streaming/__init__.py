"""Streams of readings: windowed totals, online assignment, one private release a batch, departures."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from private_series.core.assign import assign
from private_series.core.budget import OverBudget, PrivacyLedger, budget
from private_series.core.noise import perturb_totals, scales
from private_series.params import PrivacyParams
from private_series.prng import secure_rng

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def arriving(spark: SparkSession, schema: str, folder: str, table: str) -> DataFrame:
    """A given table as a stream, whether it is one file or a folder of parts."""
    path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(f"{folder}/{table}")
    parts = path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getFileStatus(path).isDirectory()
    stream = spark.readStream.schema(schema)
    return stream.parquet(f"{folder}/{table}") if parts else stream.option("pathGlobFilter", table).parquet(folder)


def event_stream(spark: SparkSession, folder: str, pattern: str = "events.parquet") -> DataFrame:
    """Events as a stream; watermarks want a timestamp with a zone."""
    s = arriving(spark, EVENTS, folder, pattern)
    return s.withColumn("ts", F.col("ts").cast("timestamp"))


def tumbling(events: DataFrame, width: str = "1 hour", late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.window("ts", width), "user_id").agg(F.sum("value").alias("total"), F.count(F.lit(1)).alias("n"))


def sliding(events: DataFrame, width: str = "2 hours", step: str = "1 hour", late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.window("ts", width, step), "user_id").agg(F.sum("value").alias("total"))


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.session_window("ts", gap), "user_id").agg(F.count(F.lit(1)).alias("n"))


def without_resends(events: DataFrame, late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def assign_stream(series: DataFrame, ids: list[int], centroids: np.ndarray) -> DataFrame:
    """Finished series against the last published centroids."""
    return assign(series, ids, centroids, "kernel")


def releases(spark: SparkSession, path: str) -> DataFrame:
    """(epoch, eps, value) of what was published under path: the ledger of a stream."""
    schema = "epoch long, eps double, value array<double>"
    jvm = spark.sparkContext._jvm
    root = jvm.org.apache.hadoop.fs.Path(path)
    fs = root.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    done = [s.getPath().getParent().toString() for s in fs.globStatus(jvm.org.apache.hadoop.fs.Path(f"{path}/epoch-*/_SUCCESS")) or []]
    return spark.read.schema(schema).json(done) if done else spark.createDataFrame([], schema)


def release_batches(stream: DataFrame, dims: int, privacy: PrivacyParams, path: str, checkpoint: str):
    """foreachBatch query: each batch of ``values`` publishes one noisy mean under path; it stops when the budget is spent.

    What is published is the ledger.  A batch that comes again after a restart finds its folder there and publishes nothing; one
    that broke off before its folder was complete has published nothing, and draws anew.
    """
    rng = secure_rng()

    def release(batch: DataFrame, epoch: int) -> None:
        spark, i = batch.sparkSession, epoch + 1
        known = releases(spark, path).orderBy("epoch").collect()  # as many rows as the budget allows releases
        if any(r["epoch"] == epoch for r in known):
            return
        ledger = PrivacyLedger(privacy.epsilon)
        for r in known:
            ledger.charge(r["epoch"] + 1, r["eps"], privacy.strategy)
        eps = budget(privacy.strategy, i, privacy.epsilon, privacy.cap, privacy.floor, privacy.cap)
        try:
            if eps <= 0:
                raise OverBudget("spent")
            ledger.charge(i, eps, privacy.strategy)
        except OverBudget:
            return
        r = batch.agg(F.count(F.lit(1)), *[F.sum(F.col("values")[j]) for j in range(dims)]).first()
        sums, count = perturb_totals(np.array([[x or 0.0 for x in r[1:]]]), np.array([float(r[0])]), scales(dims, privacy, eps), rng)
        value = (sums[0] / max(1.0, count[0])).tolist()
        spark.createDataFrame([(epoch, eps, value)], "epoch long, eps double, value array<double>").coalesce(1).write.mode("overwrite").json(f"{path}/epoch-{epoch}")

    return stream.writeStream.foreachBatch(release).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def late_count(query) -> int:
    """Rows that a finished streaming query dropped because they came after the watermark."""
    return sum(op["numRowsDroppedByWatermark"] for p in query.recentProgress for op in p["stateOperators"])


def departures(events: DataFrame, timeout_ms: int = 3_600_000) -> DataFrame:
    """(user_id, seen, gone): a device that sends nothing for the timeout has left."""

    def track(key, parts: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            seen = state.get[0]
            state.remove()
            yield pd.DataFrame({"user_id": [key[0]], "seen": [seen], "gone": [True]})
            return
        seen = (state.get[0] if state.exists else 0) + sum(len(p) for p in parts)
        state.update((seen,))
        state.setTimeoutTimestamp(max(state.getCurrentWatermarkMs(), 0) + timeout_ms)
        yield pd.DataFrame({"user_id": [key[0]], "seen": [seen], "gone": [False]})

    return events.withWatermark("ts", "1 hour").groupBy("user_id").applyInPandasWithState(track, "user_id long, seen long, gone boolean", "seen long", "update", "EventTimeTimeout")
