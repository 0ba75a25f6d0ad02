"""Series that keep arriving: windows, sessions, late rows, running state, duplicates and joins of streams."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..sources.tables import SCHEMAS, shared_folder


def event_stream(spark: SparkSession, folder: str, per_trigger: int = 1, glob: bool = True) -> DataFrame:
    """The events table as a stream, oldest files first (with `glob`, of a folder of many tables). Its times have no zone, which
    watermarks refuse, so they are read as the session's."""
    reader = spark.readStream.schema(SCHEMAS["events"]).option("maxFilesPerTrigger", per_trigger)
    raw = (reader.option("pathGlobFilter", "events*") if glob else reader).parquet(folder)
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def run(stream: DataFrame, mode: str = "complete") -> DataFrame:
    """All there is so far as a table of files in the shared folder, a folder a batch, so no row passes through the driver and a batch
    that is run again replaces itself. Complete batches hold the whole result, and the last one counts; others add up. The state stays
    in the shared folder as well."""
    spark, folder = stream.sparkSession, f"{shared_folder(stream.sparkSession)}/stream-{uuid.uuid4().hex}"
    last: list[int] = []

    def keep(rows: DataFrame, batch: int) -> None:
        rows.write.mode("overwrite").parquet(f"{folder}/rows/batch-{batch}")
        last[:] = [batch]

    query = stream.writeStream.foreachBatch(keep).outputMode(mode).option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    if not last:
        return spark.createDataFrame([], stream.schema)
    return spark.read.schema(stream.schema).parquet(f"{folder}/rows/batch-{last[0] if mode == 'complete' else '*'}")


def to_files(stream: DataFrame, path: str, checkpoint: str):
    """Append to Parquet with a checkpoint: each row once, whatever fails."""
    return stream.writeStream.format("parquet").option("path", path).option("checkpointLocation", checkpoint).outputMode("append").start()


def tumbling(events: DataFrame, size: str = "1 day", late: str = "1 hour") -> DataFrame:
    w = events.withWatermark("ts", late).groupBy(F.window("ts", size), "event_type").agg(F.count(F.lit(1)).alias("n"), F.sum("value").alias("total"))
    return w.select(F.col("window.start").alias("start"), "event_type", "n", "total")


def sliding(events: DataFrame, size: str = "7 days", every: str = "1 day", late: str = "1 hour") -> DataFrame:
    """A moving average on arrival."""
    w = events.withWatermark("ts", late).groupBy(F.window("ts", size, every)).agg(F.avg("value").alias("mean"), F.count(F.lit(1)).alias("n"))
    return w.select(F.col("window.start").alias("start"), "mean", "n")


def sessions(events: DataFrame, gap: str = "12 hours", late: str = "1 hour") -> DataFrame:
    """Anomalous points close in time as one event, the streaming form of merging them."""
    w = events.withWatermark("ts", late).groupBy(F.session_window("ts", gap), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return w.select("user_id", F.col("session_window.start").alias("start"), F.col("session_window.end").alias("end"), "n")


def deduplicated(events: DataFrame, late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def _track(key: tuple, pdfs: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
    n, total, run_length, longest = state.get if state.exists else (0, 0.0, 0, 0)
    for v in pd.concat(list(pdfs)).sort_values(["ts", "event_id"])["value"]:
        mean = total / n if n else 0.0
        n, total = n + 1, total + float(v)
        run_length = run_length + 1 if n > 1 and v < mean else 0
        longest = max(longest, run_length)
    state.update((n, total, run_length, longest))
    yield pd.DataFrame({"user_id": [key[0]], "n": [n], "total": [total], "longest_run": [longest]})


def running_state(events: DataFrame) -> DataFrame:
    """For each user the count, the sum and the longest run of values below the running mean, kept between batches."""
    return events.groupBy("user_id").applyInPandasWithState(_track, "user_id long, n long, total double, longest_run long", "n long, total double, run long, longest long", "update", GroupStateTimeout.NoTimeout)


def with_static(events: DataFrame, samples: DataFrame, key: str = "user_id") -> DataFrame:
    """Stream joined with a table, such as an index's samples (the table is broadcast if it is small)."""
    return events.join(samples, key)


def pairs_within(left: DataFrame, right: DataFrame, key: str = "user_id", minutes: int = 60, late: str = "1 hour") -> DataFrame:
    """Two streams' rows of one key within some minutes of each other; watermarks bound what is kept."""
    a = left.withWatermark("ts", late).select(F.col(key).alias("k"), F.col("ts").alias("t_left"), F.col("event_id").alias("left_id"))
    b = right.withWatermark("ts", late).select(F.col(key).alias("k2"), F.col("ts").alias("t_right"), F.col("event_id").alias("right_id"))
    on = (F.col("k") == F.col("k2")) & (F.col("t_right") > F.col("t_left")) & (F.col("t_right") <= F.col("t_left") + F.expr(f"interval {minutes} minutes"))
    return a.join(b, on).select("k", "left_id", "right_id")
