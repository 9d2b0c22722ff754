"""Streams over stored readings: de-duplication, joins with tables and with streams, last readings as state."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from relsky.streaming.monitor import _is_folder, event_rows


def readings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events as a stream of files."""
    path = f"{sf_dir}/events.parquet"
    schema = spark.read.parquet(path).schema
    return event_rows(spark.readStream.schema(schema).option("pathGlobFilter", "*.parquet").parquet(path if _is_folder(spark, path) else f"{sf_dir}/events*.parquet"))


def scratch(spark: SparkSession, name: str) -> str:
    """A new folder below the session's checkpoint folder; a local one only where the session names none."""
    import tempfile

    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        root = tempfile.mkdtemp(prefix="relsky-stream-")
    return f"{root}/{name}-{uuid.uuid4().hex}"


def drain(stream: DataFrame, at: str, mode: str = "append") -> DataFrame:
    """Runs the stream over all there is, appending Parquet files below ``at``; a run with the same folder goes
    on where the last one ended. -> everything written so far."""
    running = stream.writeStream.format("parquet").outputMode(mode).option("path", f"{at}/rows").option("checkpointLocation", f"{at}/state").trigger(availableNow=True).start()
    running.awaitTermination()
    return stream.sparkSession.read.schema(stream.schema).parquet(f"{at}/rows")


def interval_join(a: DataFrame, b: DataFrame, seconds: int, watermark: str = "2 hours") -> DataFrame:
    """Pairs of readings of two streams, of one user, at most ``seconds`` apart; the watermarks bound the state."""
    a = a.select(F.col("event_id").alias("a_id"), F.col("user_id").alias("a_user"), F.col("ts").alias("a_ts")).withWatermark("a_ts", watermark)
    b = b.select(F.col("event_id").alias("b_id"), F.col("user_id").alias("b_user"), F.col("ts").alias("b_ts")).withWatermark("b_ts", watermark)
    span = F.expr(f"INTERVAL {int(seconds)} SECONDS")
    near = (F.col("b_ts") >= F.col("a_ts") - span) & (F.col("b_ts") <= F.col("a_ts") + span)
    return a.join(b, (F.col("a_user") == F.col("b_user")) & near).select("a_id", "b_id")


def with_cells(stream: DataFrame, cells: DataFrame, keys: list[str]) -> DataFrame:
    """A stream of query points, each with the stored row of its cell."""
    return stream.join(cells, keys)


def last_readings(stream: DataFrame, k: int, idle_ms: int = 30 * 86_400_000, watermark: str = "2 hours") -> DataFrame:
    """After every batch, the last ``k`` values of the users in it by event time (late rows take their place):
    ``(user_id, seen, last_values)``. State is k readings a user and is dropped when event
    time has passed its last one by ``idle_ms`` (event time, so that a run over what there is comes to an end)."""

    def keep(key: tuple, chunks: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        seen, at, ids, values = state.get if state.exists else (0, [], [], [])
        held = list(zip(at, ids, values, strict=True))
        for chunk in chunks:
            seen += len(chunk)
            held += zip(chunk["at"].tolist(), chunk["event_id"].tolist(), chunk["value"].tolist(), strict=True)
            held = sorted(held)[-k:]
        state.update((seen, *([h[i] for h in held] for i in range(3))))
        state.setTimeoutTimestamp(max(held[-1][0] // 1000, state.getCurrentWatermarkMs()) + idle_ms)
        yield pd.DataFrame({"user_id": [key[0]], "seen": [seen], "last_values": [[h[2] for h in held]]})

    rows = stream.withWatermark("ts", watermark).select("user_id", "event_id", "ts", F.unix_micros("ts").alias("at"), "value")
    return rows.groupBy("user_id").applyInPandasWithState(
        keep, "user_id long, seen long, last_values array<double>", "seen long, at array<long>, ids array<long>, vals array<double>", "append", GroupStateTimeout.EventTimeTimeout
    )


def drain_counted(stream: DataFrame, at: str) -> tuple[DataFrame, int]:
    """``drain``, and the number of rows that came too late for the watermark and were dropped."""
    running = stream.writeStream.format("parquet").outputMode("append").option("path", f"{at}/rows").option("checkpointLocation", f"{at}/state").trigger(availableNow=True).start()
    running.awaitTermination()
    late = sum(op.numRowsDroppedByWatermark for p in running.recentProgress for op in p.stateOperators)
    return stream.sparkSession.read.schema(stream.schema).parquet(f"{at}/rows"), late


def latest(stream: DataFrame, keys: list[str], at: str) -> DataFrame:
    """A stream in update mode, batch by batch into Parquet, and of each key the row written last."""

    def each(batch: DataFrame, batch_id: int) -> None:
        batch.withColumn("batch_id", F.lit(batch_id)).write.mode("overwrite").parquet(f"{at}/rows/batch={batch_id}")

    running = stream.writeStream.outputMode("update").foreachBatch(each).option("checkpointLocation", f"{at}/state").trigger(availableNow=True).start()
    running.awaitTermination()
    rows = stream.sparkSession.read.parquet(f"{at}/rows").drop("batch")
    others = [c for c in rows.columns if c not in keys]
    return rows.groupBy(*keys).agg(F.max_by(F.struct(*others), "batch_id").alias("row")).select(*keys, *(F.col("row")[c].alias(c) for c in others if c != "batch_id"))


def to_console(stream: DataFrame, at: str, rows: int = 20) -> None:
    """Everything there is, printed batch by batch."""
    stream.writeStream.format("console").option("numRows", rows).option("checkpointLocation", f"{at}/state").trigger(availableNow=True).start().awaitTermination()
