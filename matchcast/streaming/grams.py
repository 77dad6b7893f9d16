"""Gram counts and extractor matches over streams.

Bit planes cannot be updated in place, as a count that grows clears digits; what is
kept current is the gram table, and synopses are rebuilt from its histogram.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.grams import gram_counts
from ..sources.store import shared_folder
from ..sources.tables import SCHEMAS


def read_documents(spark: SparkSession, folder: str, files_per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(SCHEMAS["documents"]).option("maxFilesPerTrigger", files_per_trigger).parquet(folder)


class GramTable:
    """A gram table in parts: each batch leaves its own counts, which are added up when the table is read.

    No batch reads or writes again what others have counted. A batch that runs twice, as after a failure, finds its own part and replaces it.
    """

    def __init__(self, spark: SparkSession, folder: str, n_max: int = 3):
        self.spark, self.folder, self.n_max = spark, folder, n_max

    def path(self, batch: int) -> str:
        return f"{self.folder}/part={batch:09d}"

    def merge(self, batch: DataFrame, batch_id: int) -> None:
        # a batch is often one file, which few tasks would read
        dealt = batch.repartition(self.spark.sparkContext.defaultParallelism)
        gram_counts(dealt, self.n_max).write.mode("overwrite").parquet(self.path(batch_id))

    def current(self, batch_id: int) -> DataFrame | None:
        """The counts of all batches up to this one."""
        if batch_id < 0:
            return None
        parts = self.spark.read.parquet(*[self.path(b) for b in range(batch_id + 1)])
        return parts.groupBy("n", "gram").agg(F.sum("cnt").alias("cnt"))

    def run(self, documents: DataFrame) -> DataFrame:
        """Everything that is there now; the final gram table."""
        query = documents.writeStream.foreachBatch(self.merge).option("checkpointLocation", f"{self.folder}/state").trigger(availableNow=True).start()
        query.awaitTermination()
        last = max((p["batchId"] for p in query.recentProgress if p["numInputRows"] > 0), default=-1)
        table = self.current(last)
        return table if table is not None else self.spark.createDataFrame([], "n int, gram string, cnt long")


def stream_grams(spark: SparkSession, folder: str, n_max: int = 3) -> DataFrame:
    """The gram table of all document files in a folder, by way of a stream."""
    return GramTable(spark, f"{shared_folder(spark)}/grams-{uuid.uuid4().hex}", n_max).run(read_documents(spark, folder))


def _finish(windowed: DataFrame, spark: SparkSession, mode: str) -> DataFrame:
    """Run a streaming aggregate over what is there into files, and read them."""
    folder = f"{shared_folder(spark)}/stream-{uuid.uuid4().hex}"
    if mode == "append":
        query = windowed.writeStream.format("parquet").option("path", f"{folder}/rows").option("checkpointLocation", f"{folder}/state").outputMode("append").trigger(availableNow=True).start()
        query.awaitTermination()
    else:
        # the last complete result replaces those before
        write = lambda df, _: df.write.mode("overwrite").parquet(f"{folder}/rows")
        query = windowed.writeStream.foreachBatch(write).option("checkpointLocation", f"{folder}/state").outputMode("complete").trigger(availableNow=True).start()
        query.awaitTermination()
    return spark.read.schema(windowed.schema).parquet(f"{folder}/rows")


def read_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.readStream.schema(SCHEMAS["events"]).option("pathGlobFilter", "events.parquet").parquet(sf_dir)


def windowed_matches(spark: SparkSession, sf_dir: str, pattern: str, minutes: int = 60) -> DataFrame:
    """``start, event_type, n_events, n_matches``: regex matches in the payload by tumbling window."""
    events = read_events(spark, sf_dir).withWatermark("ts", "10 minutes")
    out = events.groupBy(F.window("ts", f"{minutes} minutes"), "event_type").agg(F.count("*").alias("n_events"), F.sum(F.regexp_count("props", F.lit(pattern))).cast("long").alias("n_matches"))
    flat = out.select(F.col("window.start").alias("start"), "event_type", "n_events", "n_matches")
    return _finish(flat, spark, "complete")


def session_counts(spark: SparkSession, sf_dir: str, gap_minutes: int = 30) -> DataFrame:
    """``user_id, start, n_events`` of sessions that end after a gap."""
    events = read_events(spark, sf_dir).withWatermark("ts", "10 minutes")
    out = events.groupBy(F.session_window("ts", f"{gap_minutes} minutes"), "user_id").agg(F.count("*").alias("n_events"))
    return _finish(out.select("user_id", F.col("session_window.start").alias("start"), "n_events"), spark, "complete")


def first_sight(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``event_id, user_id`` without re-sent events: duplicates inside the watermark drop out."""
    events = read_events(spark, sf_dir).withWatermark("ts", "10 minutes")
    return _finish(events.dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "user_id"), spark, "append")
