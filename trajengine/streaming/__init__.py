"""Ingestion of position reports as streams. Batch and stream give the same rows."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def event_stream(spark: SparkSession, path: str, files: int = 1, lateness: str = "1 day") -> DataFrame:
    """A stream of the events table's files, with a watermark."""
    raw = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files).option("pathGlobFilter", "*.parquet").parquet(path)
    return raw.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", lateness)


def presence(events: DataFrame, size: str = "1 day", slide: str | None = None) -> DataFrame:
    """(window_start, n_reports, n_users): tumbling, or sliding with slide. Works on streams and on tables."""
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    return events.groupBy(w.alias("w")).agg(F.count(F.lit(1)).alias("n_reports"), F.approx_count_distinct("user_id").alias("n_users")).select(F.unix_micros("w.start").alias("window_start"), "n_reports", "n_users")


def sessions(events: DataFrame, pause: str = "12 hours") -> DataFrame:
    """(user_id, start_t, end_t, n_reports): a trip ends where reports pause."""
    return events.groupBy(F.session_window("ts", pause).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n_reports")).select("user_id", F.unix_micros("w.start").alias("start_t"), F.unix_micros("w.end").alias("end_t"), "n_reports")


def deduplicated(events: DataFrame) -> DataFrame:
    """A report that arrives again within the watermark counts once."""
    return events.dropDuplicatesWithinWatermark(["event_id"])


UNIT_OUT = "user_id long, t0 long, v0 double, t1 long, v1 double, total double"


def running_units(events: DataFrame) -> DataFrame:
    """Units from consecutive reports of a user, with the running sum of |v1 - v0|; the state is the last report."""
    import pandas as pd

    def step(key, frames, state):
        last_t, last_v, total = state.get if state.exists else (None, None, 0.0)
        rows = []
        for pdf in frames:
            for t, v in sorted(zip(pdf["t"], pdf["value"], strict=True)):
                if last_t is not None and t > last_t:
                    total += abs(v - last_v)
                    rows.append((key[0], last_t, last_v, t, v, total))
                if last_t is None or t > last_t:
                    last_t, last_v = int(t), float(v)
        state.update((last_t, last_v, total))
        yield pd.DataFrame(rows, columns=["user_id", "t0", "v0", "t1", "v1", "total"])

    keyed = events.select("user_id", F.unix_micros("ts").alias("t"), "value")
    return keyed.groupBy("user_id").applyInPandasWithState(step, UNIT_OUT, "last_t long, last_v double, total double", "append", "NoTimeout")


def to_layout(points: DataFrame, path: str, catalog, checkpoint: str):
    """Appends arriving units to the partitions of a frozen catalogue of tiles; each batch is a plain job."""
    from trajengine.partition.cutter import cut_units

    def write(batch: DataFrame, number: int) -> None:
        cut_units(batch, catalog).repartition("part_id").write.mode("append").partitionBy("part_id").parquet(path)

    return points.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
