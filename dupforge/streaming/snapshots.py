"""Snapshots as a stream: windows, sessions, duplicate removal with state, late data, and versions by micro-batch.

Every function takes a streaming DataFrame and returns one; ``run_available`` runs a query over what is there and stops.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupStateTimeout

from dupforge.scratch import scratch_path


def day_files(spark: SparkSession, events: DataFrame, late_day: str | None = None) -> str:
    """Writes events as one folder of files per day, so that a file stream meets the days one after the other.

    late_day: this day is written last, as a snapshot that is published late.
    """
    path = scratch_path(spark, "days")
    rows = events.withColumn("ts", F.col("ts").cast("timestamp")).withColumn("day", F.to_date("ts"))
    first = rows.where(F.col("day") != late_day) if late_day else rows
    first.repartition("day").sortWithinPartitions("ts").drop("day").write.mode("append").parquet(path)
    if late_day:
        rows.where(F.col("day") == late_day).drop("day").coalesce(1).write.mode("append").parquet(path)
    return path


def event_stream(spark: SparkSession, path: str, schema, files_per_trigger: int = 8) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def run_available(stream: DataFrame, mode: str = "append", each: Callable[[DataFrame, int], None] | None = None) -> DataFrame | None:
    """Runs a streaming query until its source is exhausted; the rows it put out, or nothing when ``each`` takes them."""
    spark = stream.sparkSession
    base = scratch_path(spark, "stream")
    writer = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{base}/state").trigger(availableNow=True)
    out = f"{base}/rows"

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/batch={number}")

    query = writer.foreachBatch(each or keep).start()
    query.awaitTermination()
    if each:
        return None
    return spark.read.schema(stream.schema).option("basePath", out).option("recursiveFileLookup", "true").parquet(out)


def tumbling(events: DataFrame, size: str = "1 day", delay: str = "3 days") -> DataFrame:
    """A window is a snapshot: rows and users-and-types in it."""
    return events.withWatermark("ts", delay).groupBy(F.window("ts", size)).agg(F.count("*").alias("n_rows"), F.approx_count_distinct("user_id", 0.01).alias("n_users")).select(F.col("window.start").cast("date").alias("day"), "n_rows", "n_users")


def sliding(events: DataFrame, size: str = "7 days", step: str = "1 day", delay: str = "3 days") -> DataFrame:
    return events.withWatermark("ts", delay).groupBy(F.window("ts", size, step)).agg(F.count("*").alias("n_rows")).select(F.col("window.start").cast("date").alias("start"), "n_rows")


def sessions(events: DataFrame, gap: str = "30 minutes", delay: str = "3 days") -> DataFrame:
    """Editing visits of a user."""
    s = events.withWatermark("ts", delay).groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n_events"))
    return s.select("user_id", F.col("session_window.start").alias("start"), F.col("session_window.end").alias("end"), "n_events")


def first_within(events: DataFrame, keys: list[str], delay: str = "60 days") -> DataFrame:
    """Rows whose keys weren't seen within the watermark; state is bounded by the delay."""
    return events.withWatermark("ts", delay).dropDuplicatesWithinWatermark(keys)


def novelty(events: DataFrame, value: str = "event_type") -> DataFrame:
    """(user_id, value, new_object, new_record): what a stream adds, with the set of seen values of each user as state.

    State grows with the number of distinct values; for registers without bound use versions by micro-batch.
    """

    def step(key: tuple, parts: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        seen = set(state.get[0]) if state.exists else set()
        fresh_object, rows = not state.exists, []
        for part in parts:
            for v in part[value]:
                if v not in seen:
                    rows.append((key[0], v, fresh_object and not rows, True))
                    seen.add(v)
        state.update((sorted(seen),))
        yield pd.DataFrame(rows, columns=["user_id", value, "new_object", "new_record"])

    return events.groupBy("user_id").applyInPandasWithState(step, f"user_id bigint, {value} string, new_object boolean, new_record boolean", "seen array<string>", "append", GroupStateTimeout.NoTimeout)


def enrich(events: DataFrame, users: DataFrame) -> DataFrame:
    """Stream-static join."""
    return events.join(users, "user_id")
