"""Monitoring readings as a stream: objects per window, alarms, de-duplication and last states."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def event_rows(events: DataFrame) -> DataFrame:
    """Event time as a zoned timestamp, as watermarks ask for."""
    return events.withColumn("ts", F.col("ts").cast("timestamp"))


def window_objects(rows: DataFrame, length: str, slide: str | None = None, watermark: str | None = None) -> DataFrame:
    """An uncertain object per user and window: the box of its readings."""
    if watermark:
        rows = rows.withWatermark("ts", watermark)
    hour = F.hour("ts") + F.minute("ts") / 60.0
    win = F.window("ts", length, slide) if slide else F.window("ts", length)
    out = rows.withColumn("hour", hour).groupBy("user_id", win.alias("win")).agg(
        F.min("value").alias("lo_0"), F.max("value").alias("hi_0"), F.min("hour").alias("lo_1"), F.max("hour").alias("hi_1"), F.count("*").alias("n_samples")
    )
    return out.select("user_id", F.col("win.start").alias("start"), F.col("win.end").alias("end"), "lo_0", "hi_0", "lo_1", "hi_1", "n_samples")


def session_objects(rows: DataFrame, gap: str, watermark: str | None = None) -> DataFrame:
    if watermark:
        rows = rows.withWatermark("ts", watermark)
    out = rows.groupBy("user_id", F.session_window("ts", gap).alias("win")).agg(F.min("value").alias("lo_0"), F.max("value").alias("hi_0"), F.count("*").alias("n_samples"))
    return out.select("user_id", F.col("win.start").alias("start"), "lo_0", "hi_0", "n_samples")


def distinct_events(rows: DataFrame, watermark: str = "2 hours") -> DataFrame:
    return rows.withWatermark("ts", watermark).dropDuplicatesWithinWatermark(["event_id"])


def last_state(events: DataFrame, state: str, at: str) -> DataFrame:
    """As-of join: for each event of type ``at``, the user's value at the last earlier event of type ``state``."""
    order = W.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(W.unboundedPreceding, -1)
    value = F.last(F.when(F.col("event_type") == state, F.col("value")), ignorenulls=True).over(order)
    return events.select("event_id", "event_type", value.alias("last_value")).filter(F.col("event_type") == at).select("event_id", "last_value")


def window_alarm(stream: DataFrame, q, alpha: float, limit: int, sink, length: str = "1 day", watermark: str = "2 hours"):
    """A streaming query that, for each batch of closed windows, answers the one-dataset query on the
    window's boxes and hands ``(start, answers, alarm)`` to ``sink(df, batch_id)``."""
    from relsky.plans.queries import mono
    from relsky.sources.io import from_boxes

    def each(batch: DataFrame, batch_id: int) -> None:
        for r in batch.select("start").distinct().collect():  # the few windows that closed
            objects = batch.filter(F.col("start") == r["start"]).withColumnRenamed("user_id", "object_id")
            found = mono(from_boxes(objects, 2), q, alpha, prune="spatial", kernel="quadrature", grid=2)
            out = found.agg(F.count("*").alias("answers")).select(F.lit(r["start"]).alias("start"), "answers", (F.col("answers") > limit).alias("alarm"))
            sink(out, batch_id)

    return window_objects(stream, length, watermark=watermark).writeStream.outputMode("append").foreachBatch(each)


def replay_counts(spark: SparkSession, sf_dir: str, condition) -> DataFrame:
    """The events replayed as a stream until all are read: readings that meet the condition, per day."""
    path = f"{sf_dir}/events.parquet"
    schema = spark.read.parquet(path).schema
    stream = event_rows(spark.readStream.schema(schema).option("pathGlobFilter", "*.parquet").parquet(path if _is_folder(spark, path) else sf_dir + "/events*.parquet"))
    counts = stream.withWatermark("ts", "2 hours").groupBy(F.window("ts", "1 day").alias("win")).agg(F.count_if(condition).alias("answers"))
    from relsky.streaming.pipes import scratch

    where = scratch(spark, "replay")
    name = "replay_" + where.rsplit("-", 1)[1]
    running = counts.writeStream.outputMode("complete").format("memory").queryName(name).option("checkpointLocation", where).trigger(availableNow=True).start()
    running.awaitTermination()
    return spark.table(name).select(F.col("win.start").alias("day"), "answers")


def _is_folder(spark: SparkSession, path: str) -> bool:
    hadoop = spark._jvm.org.apache.hadoop.fs.Path(path)
    return hadoop.getFileSystem(spark._jsc.hadoopConfiguration()).getFileStatus(hadoop).isDirectory()


def interval_pairs(events: DataFrame, first: str, second: str, seconds: int) -> DataFrame:
    """Pairs of events of two types of one user at most ``seconds`` apart: an equi-join on user and
    time slot, each event of the second type in the slots next to its own as well."""
    rows = events.select("event_id", "event_type", "user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("at"))
    slot = F.floor(F.col("at") / (seconds * 1_000_000))
    a = rows.filter(F.col("event_type") == first).select(F.col("event_id").alias("a_id"), "user_id", F.col("at").alias("a_at"), slot.alias("slot"))
    b = rows.filter(F.col("event_type") == second).select(F.col("event_id").alias("b_id"), "user_id", F.col("at").alias("b_at"), F.explode(F.array(slot - 1, slot, slot + 1)).alias("slot"))
    near = F.abs(F.col("a_at") - F.col("b_at")) <= seconds * 1_000_000
    return a.join(b, ["user_id", "slot"]).filter(near).select("a_id", "b_id")


def moving_count(events: DataFrame, condition, seconds: int) -> DataFrame:
    """For each event, the user's readings that meet the condition in the ``seconds`` up to it (peers included)."""
    at = F.unix_micros(F.col("ts").cast("timestamp"))
    frame = W.partitionBy("user_id").orderBy(at).rangeBetween(-seconds * 1_000_000, 0)
    return events.select("event_id", F.count_if(condition).over(frame).alias("low_day"))
