"""Periods over streams of events: hopping windows with late data, sessions, and closing a period as a new stage of the graph."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from evograph.operators import closure
from evograph.operators.topics import period_of
from evograph.sources.shared import shared_folder

LENGTH, STEP, OFFSET = "3 days", "2 days", "1 day"


def hopping_periods(events: DataFrame) -> DataFrame:
    """Events once for each three-day window, every second day, that holds them. For streams and tables."""
    return events.withColumn("window", F.window("ts", LENGTH, STEP, OFFSET)).select("window", *events.columns) if events.isStreaming else events.select(F.window("ts", LENGTH, STEP, OFFSET).alias("window"), *events.columns)


def period_counts(events: DataFrame, lateness: str = "1 day") -> DataFrame:
    """Events by window of a stream; a window closes when the watermark passes its end, and later events for it are dropped."""
    return events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", lateness).groupBy(F.window("ts", LENGTH, STEP, OFFSET)).agg(F.count("*").alias("n"))


def term_counts(events: DataFrame, lateness: str = "1 day") -> DataFrame:
    """Counts by window, topic seed and term: what closes as a period's seeded topics."""
    term = F.concat_ws("_", "event_type", F.get_json_object("props", "$.k"))
    marked = events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", lateness).withColumn("seed", F.col("user_id") % 10).withColumn("term", term)
    return marked.groupBy(F.window("ts", LENGTH, STEP, OFFSET), "seed", "term").agg(F.count("*").alias("tf"))


def sessions(events: DataFrame, gap: str = "6 hours") -> DataFrame:
    """user_id, session, n: bursts of a user's events."""
    return events.groupBy("user_id", F.session_window("ts", gap).alias("session")).agg(F.count("*").alias("n"))


def distinct_events(events: DataFrame, lateness: str = "1 day") -> DataFrame:
    """Events of a stream once each, where a source repeats some of them within the watermark; ids older than that are forgotten."""
    return events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", lateness).dropDuplicatesWithinWatermark(["event_id"])


def _read_once(spark: SparkSession, path: str) -> tuple[DataFrame, str]:
    """A directory or file of Parquet as a stream, and a folder of its own."""
    folder, name = path.rsplit("/", 1)
    source = spark.readStream.schema(spark.read.parquet(path).schema).option("pathGlobFilter", name).parquet(folder)
    return source, f"{shared_folder(spark)}/stream-{uuid.uuid4().hex}"


def closed_once(spark: SparkSession, path: str, lateness: str = "1 day") -> DataFrame:
    """The windows that the watermark closes when a stream of events is read until its end, in append mode: starts, n. Windows still open have no row."""
    source, base = _read_once(spark, path)
    counts = period_counts(source, lateness).select(F.date_format("window.start", "yyyy-MM-dd").alias("starts"), "n")
    counts.writeStream.format("parquet").option("path", f"{base}/out").option("checkpointLocation", f"{base}/state").outputMode("append").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema("starts string, n long").parquet(f"{base}/out")


def growing_closure(edges: DataFrame, base: str):
    """Starts a query that appends the edges of each batch, which lead to one new period, to the closure; a version of it for each batch.

    edges: a stream of t1, t2, sim. A batch that runs again after a failure reads the version before it and writes its own anew.
    """

    def append(batch: DataFrame, batch_id: int) -> None:
        spark = batch.sparkSession
        if batch.isEmpty():
            return
        before = spark.read.parquet(f"{base}/closed-{batch_id - 1}") if batch_id else spark.createDataFrame([], "t1 long, t2 long, d int, w double")
        closure.append_stage(before, batch).write.mode("overwrite").parquet(f"{base}/closed-{batch_id}")

    return edges.writeStream.foreachBatch(append).option("checkpointLocation", f"{base}/state").trigger(availableNow=True).start()


def closed_by_periods(spark: SparkSession, graph: DataFrame) -> DataFrame:
    """The closure of a graph whose edges arrive as a stream, period by period: t1, t2, d, w."""
    base = f"{shared_folder(spark)}/stream-{uuid.uuid4().hex}"
    ends = sorted(r["p"] for r in graph.select(period_of(F.col("t2")).alias("p")).distinct().collect())
    for n, end in enumerate(ends):
        # Names and times of files keep the order of periods; one file arrives at a time.
        graph.where(period_of(F.col("t2")) == end).coalesce(1).write.parquet(f"{base}/in/{n:05d}")
    source = spark.readStream.schema(graph.schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(f"{base}/in")
    growing_closure(source, base).awaitTermination()
    return spark.read.parquet(f"{base}/closed-{len(ends) - 1}")


def counted_once(spark: SparkSession, path: str) -> DataFrame:
    """The windows of a directory or file of events read as a stream until its end: starts, n. The twin of the batch query."""
    source, base = _read_once(spark, path)
    counts = source.groupBy(F.window("ts", LENGTH, STEP, OFFSET)).agg(F.count("*").alias("n"))

    def save(batch: DataFrame, batch_id: int) -> None:
        batch.select(F.date_format("window.start", "yyyy-MM-dd").alias("starts"), "n").write.mode("overwrite").parquet(f"{base}/out")

    counts.writeStream.outputMode("complete").option("checkpointLocation", f"{base}/state").trigger(availableNow=True).foreachBatch(save).start().awaitTermination()
    return spark.read.schema("starts string, n long").parquet(f"{base}/out")
