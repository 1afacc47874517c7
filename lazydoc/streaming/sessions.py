"""Streams of events as documents: a session of a user is one document, its events are elements, and details are calls.

All functions take a streaming or a batch DataFrame ``events(event_id, ts, user_id, event_type, value, props)``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

LATE = "10 minutes"


def arriving(spark: SparkSession, folder: str, schema, files: int = 1) -> DataFrame:
    """A stream over the Parquet files of a folder, ``files`` a batch."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files).parquet(folder)


def _marked(events: DataFrame, late: str) -> DataFrame:
    return events.withWatermark("ts", late) if events.isStreaming else events


def tumbling(events: DataFrame, width: str = "1 hour", late: str = LATE) -> DataFrame:
    """Calls (one for the details of each event) by window and type: ``start, event_type, calls``."""
    return _marked(events, late).groupBy(F.window("ts", width), "event_type").agg(F.count("*").alias("calls")).select(F.col("window.start").alias("start"), "event_type", "calls")


def sliding(events: DataFrame, width: str = "1 hour", step: str = "30 minutes", late: str = LATE) -> DataFrame:
    return _marked(events, late).groupBy(F.window("ts", width, step)).agg(F.count("*").alias("calls")).select(F.col("window.start").alias("start"), "calls")


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = LATE) -> DataFrame:
    """A row a session, which is a document: ``user_id, start, finish, events``."""
    by = _marked(events, late).groupBy("user_id", F.session_window("ts", gap).alias("s")).agg(F.count("*").alias("events"))
    return by.select("user_id", F.col("s.start").alias("start"), F.col("s.end").alias("finish"), "events")


def without_repeats(results: DataFrame, late: str = LATE) -> DataFrame:
    """Results of calls (call, ts, ...), each call's first only, as services may answer twice."""
    if not results.isStreaming:
        return results.dropDuplicates(["call"])
    return results.withWatermark("ts", late).dropDuplicatesWithinWatermark(["call"])


def answered(calls: DataFrame, results: DataFrame, within: str = "1 hour", late: str = LATE) -> DataFrame:
    """Pending calls (call, asked) with their results (call, ts, value), if they come in time. A call whose time is over without a result
    comes out with a null value: it has expired. Later results find it gone."""
    left, right = calls.withColumnRenamed("call", "c"), results
    if calls.isStreaming:
        left, right = left.withWatermark("asked", late), right.withWatermark("ts", late)
    test = F.expr(f"c = call AND ts >= asked AND ts <= asked + INTERVAL {within}")
    return left.join(right, test, "left_outer").select(F.col("c").alias("call"), "asked", "ts", "value")


def due(calls: DataFrame, now, period: str) -> DataFrame:
    """Periodic calls (call, fired) that are older than their period at ``now`` (or were never fired): to be fired again."""
    return calls.filter(F.col("fired").isNull() | (F.col("fired") <= F.lit(now).cast("timestamp") - F.expr(f"INTERVAL {period}")))


class StreamingGuide:
    """The guide's summary kept by micro-batches of call changes ``(path, fn, change)``, as a table in the shared folder; a batch that is
    run again after a failure writes the same version again."""

    def __init__(self, spark: SparkSession, folder: str):
        self.spark, self.folder = spark, folder

    def batch(self, changes: DataFrame, number: int) -> None:
        new = changes.groupBy("path", "fn").agg(F.sum("change").alias("n"))
        if number:
            before = self.at(number - 1)
            new = before.unionByName(new).groupBy("path", "fn").agg(F.sum("n").alias("n"))
        new.filter("n <> 0").write.mode("overwrite").parquet(f"{self.folder}/version={number}")

    def at(self, number: int) -> DataFrame:
        return self.spark.read.schema("path string, fn string, n long").parquet(f"{self.folder}/version={number}")

    def follow(self, changes: DataFrame, checkpoint: str):
        return changes.writeStream.foreachBatch(self.batch).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
