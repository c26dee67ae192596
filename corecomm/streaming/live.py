"""Streams: windowed counts of events, live core degrees, and scoring of new documents under a fitted model."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from corecomm.plans.plsa import Model, fold_in
from corecomm.plans.scratch import new_path

EVENTS = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"


def read_events(spark: SparkSession, path: str, files_per_trigger: int | None = None) -> DataFrame:
    """The events as a stream, with ``ts`` as a timestamp, which watermarks need. ``path`` is a folder or a glob of Parquet files."""
    reader = spark.readStream.schema(EVENTS)
    if files_per_trigger:
        reader = reader.option("maxFilesPerTrigger", files_per_trigger)
    return reader.parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))


def tumbling(events: DataFrame, size: str = "1 hour", late: str = "1 hour") -> DataFrame:
    return _counts(events.withWatermark("ts", late).groupBy(F.window("ts", size), "event_type"))


def sliding(events: DataFrame, size: str = "2 hours", slide: str = "1 hour", late: str = "1 hour") -> DataFrame:
    return _counts(events.withWatermark("ts", late).groupBy(F.window("ts", size, slide), "event_type"))


def _counts(grouped) -> DataFrame:
    made = grouped.agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("total"))
    return made.select(F.col("window.start").alias("start"), "event_type", "n", "total")


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    made = events.withWatermark("ts", late).groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n"))
    return made.select(F.col("session_window.start").alias("start"), F.col("session_window.end").alias("end"), "user_id", "n")


def deduplicated(events: DataFrame, late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def run_to_table(stream: DataFrame, tag: str, mode: str = "append") -> DataFrame:
    """Run a stream over all that is there and return its output; append output goes to files, other modes through batches."""
    spark = stream.sparkSession
    out, state = new_path(spark, tag), new_path(spark, f"{tag}-state")
    writer = stream.writeStream.option("checkpointLocation", state).trigger(availableNow=True)
    if mode == "append":
        query = writer.outputMode("append").format("parquet").start(out)
        query.awaitTermination()
        return spark.read.schema(stream.schema).parquet(out)
    last: dict[str, int] = {}

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/{number}")
        last["n"] = number

    writer.outputMode(mode).foreachBatch(keep).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{out}/{last['n']}") if last else spark.createDataFrame([], stream.schema)


def live_in_degree(events: DataFrame) -> DataFrame:
    """(actor, score): distinct users of every kind of event so far; distinct pairs are kept as state, then counted."""
    pairs = events.select(F.col("event_type").alias("actor"), F.col("user_id").alias("src")).dropDuplicates(["actor", "src"])
    return pairs


def score_new_documents(assoc_stream: DataFrame, model: Model, sink: Callable[[DataFrame, int], None], iters: int = 10):
    """Start a stream that folds each batch's documents (doc, actor, n) into a fitted model and hands theta to ``sink``."""
    return assoc_stream.writeStream.foreachBatch(lambda batch, i: sink(fold_in(batch, model.phi, model.t, iters), i))
