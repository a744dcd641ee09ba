"""Streaming forms: windowed targets, running support from histogram state, late data, replays.

Event times without zone are cast to TIMESTAMP, as watermarks need.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import Statement
from ..operators.exact import support_cumulative
from ..sources.storage import upsert, work_folder


def event_stream(spark: SparkSession, path: str, per_trigger: int | None = None) -> DataFrame:
    """events as a file stream with the static table's schema; a glob, as a stream takes no single file."""
    reader = spark.readStream.schema(spark.read.parquet(path).schema)
    if per_trigger:
        reader = reader.option("maxFilesPerTrigger", per_trigger)
    return reader.parquet(path[:-1] + "[" + path[-1] + "]").withColumn("ts", F.col("ts").cast("timestamp"))


def run_to_end(stream: DataFrame, each: Callable[[DataFrame, int], None], mode: str = "complete"):
    """Process all that is there, batch by batch, and return the finished query."""
    spark = stream.sparkSession
    q = stream.writeStream.outputMode(mode).foreachBatch(each).option("checkpointLocation", work_folder(spark, "stream-state")).trigger(availableNow=True).start()
    q.awaitTermination()
    return q


def latest(stream: DataFrame) -> DataFrame:
    """The complete result after the last batch."""
    spark, path = stream.sparkSession, work_folder(stream.sparkSession, "stream-result")
    run_to_end(stream, lambda df, _: df.write.mode("overwrite").parquet(path))
    return spark.read.parquet(path)


def appended(stream: DataFrame) -> DataFrame:
    """All appended rows; each batch replaces its own files only."""
    spark, path = stream.sparkSession, work_folder(stream.sparkSession, "stream-rows")
    run_to_end(stream, lambda df, n: upsert(df, path, n), "append")
    return spark.read.parquet(path).drop("batch")


def window_totals(events: DataFrame, length: str, slide: str | None = None) -> DataFrame:
    w = F.window("ts", length, slide) if slide else F.window("ts", length)
    return events.withWatermark("ts", "1 hour").groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n"), F.sum(F.round(F.col("value") * 100).cast("long")).alias("total"))


def sessions(events: DataFrame, gap: str) -> DataFrame:
    return events.withWatermark("ts", "1 hour").groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n"))


def running_support(events: DataFrame, cut: str, stmt: Statement) -> DataFrame:
    """Support by event type, begins before the cut and ends from it on.

    The state is the histogram (type, side, y) -> count; every batch computes the support anew from it.
    """
    spark = events.sparkSession
    path = work_folder(spark, "running-support")
    side = F.when(F.col("ts") < F.lit(cut).cast("timestamp"), "b").otherwise("e")
    state = events.groupBy("event_type", side.alias("side"), F.round(F.col("value") * 100).cast("long").alias("y")).agg(F.count("*").alias("w"))

    def each(df: DataFrame, _: int) -> None:
        support_cumulative(df, stmt, ["event_type"], "sweep").write.mode("overwrite").parquet(path)

    run_to_end(state, each)
    return spark.read.parquet(path)


def late_rows(spark: SparkSession, events: DataFrame, delay_days: int = 2) -> DataFrame:
    """One row: windows emitted and rows dropped when one event in a hundred comes after the rest."""
    path = work_folder(spark, "replay")
    late = F.col("event_id") % 100 == 7
    for i, part in enumerate((events.where(~late), events.where(late & (F.col("event_id") % 2 == 1)), events.where(late & (F.col("event_id") % 2 == 0)))):
        part.coalesce(1).write.parquet(f"{path}/part={i}")
    stream = spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(f"{path}/part=*").withColumn("ts", F.col("ts").cast("timestamp"))
    counted = stream.withWatermark("ts", f"{delay_days} days").groupBy(F.window("ts", "1 day").alias("w")).agg(F.count("*").alias("n"))
    out = work_folder(spark, "late")
    q = run_to_end(counted, lambda df, n: upsert(df, out, n), "append")
    dropped = sum(o.get("numRowsDroppedByWatermark", 0) if isinstance(o, dict) else o.numRowsDroppedByWatermark for p in q.recentProgress for o in p["stateOperators"])
    return spark.read.parquet(out).agg(F.count("*").alias("windows"), F.sum("n").alias("kept")).withColumn("dropped", F.lit(dropped))


def without_replays(events: DataFrame) -> DataFrame:
    """Rows of a stream delivered twice, each event once."""
    twice = events.unionAll(events)
    return appended(twice.withWatermark("ts", "40 days").dropDuplicatesWithinWatermark(["event_id"]))
