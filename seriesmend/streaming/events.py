"""Streams over the events table, and recovery that goes on as rows arrive."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window, functions as F, types as T
from pyspark.sql.streaming.state import GroupStateTimeout

from seriesmend.config import RecoverConfig, StreamConfig
from seriesmend.kernels.recovery import recover
from seriesmend.session import shared_folder

SCHEMA = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def events_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events as a file stream; ts as an instant, since watermarks want one."""
    return spark.readStream.schema(SCHEMA).parquet(f"{sf_dir}/events.parquet*").withColumn("ts", F.col("ts").cast("timestamp"))


def run_to_table(sdf: DataFrame, mode: str = "append") -> DataFrame:
    """Runs a stream over all that is there now into a Parquet table, once for each batch id."""
    return sdf.sparkSession.read.schema(sdf.schema).parquet(f"{run_to_folder(sdf, mode)}/batch=*")


def run_to_folder(sdf: DataFrame, mode: str = "append") -> str:
    spark = sdf.sparkSession
    out, marks = shared_folder(spark), shared_folder(spark)
    empty = spark.createDataFrame([], sdf.schema)

    def write(batch: DataFrame, batch_id: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/batch={batch_id}")

    query = sdf.writeStream.outputMode(mode).option("checkpointLocation", marks).trigger(availableNow=True).foreachBatch(write).start()
    query.awaitTermination()
    empty.write.parquet(f"{out}/batch=-1")
    return out


def throughput(sdf: DataFrame, mode: str = "append") -> DataFrame:
    """batch_id, input_rows, rows_per_second, late_rows of each micro-batch, as the stream's own progress tells it;
    late rows are those that came behind the watermark and were dropped."""
    spark = sdf.sparkSession
    query = sdf.writeStream.outputMode(mode).format("noop").option("checkpointLocation", shared_folder(spark)).trigger(availableNow=True).start()
    query.awaitTermination()
    rows = [(int(p["batchId"]), int(p["numInputRows"]), float(p["processedRowsPerSecond"]), sum(int(o["numRowsDroppedByWatermark"]) for o in p["stateOperators"])) for p in query.recentProgress]
    return spark.createDataFrame(rows, "batch_id long, input_rows long, rows_per_second double, late_rows long")


def split_late(sdf: DataFrame, delay: str) -> tuple[DataFrame, DataFrame]:
    """The rows of a stream in time, and those more than `delay` behind the latest of all earlier micro-batches, which a
    watermark would drop. Columns of sdf, with ts, and batch. Rows without ts are in time."""
    spark = sdf.sparkSession
    rows = spark.read.schema(T.StructType([*sdf.schema.fields, T.StructField("batch", T.IntegerType())])).parquet(run_to_folder(sdf)).where("batch >= 0")
    earlier = Window.orderBy("batch").rowsBetween(Window.unboundedPreceding, -1)  # over one row for each micro-batch
    limits = rows.groupBy("batch").agg(F.max("ts").alias("top")).select("batch", (F.max("top").over(earlier) - F.expr(f"INTERVAL {delay}")).alias("limit"))
    met = rows.join(limits, "batch", "left").withColumn("late", F.coalesce(F.col("ts") < F.col("limit"), F.lit(False)))
    return met.where("not late").drop("limit", "late"), met.where("late").drop("limit", "late")


def by_segment(sdf: DataFrame, customers: DataFrame) -> DataFrame:
    """Hourly counts by market segment: the stream joined to a table that stays as it is."""
    known = sdf.withWatermark("ts", "1 hour").join(customers.select(F.col("c_custkey").alias("user_id"), "c_mktsegment"), "user_id")
    return known.groupBy(F.window("ts", "1 hour").alias("w"), "c_mktsegment").agg(F.count("*").alias("n")).select(F.col("w.start").alias("t"), "c_mktsegment", "n")


def hourly(sdf: DataFrame, cfg: StreamConfig | None = None) -> DataFrame:
    cfg = cfg or StreamConfig(watermark="1 hour")
    return sdf.withWatermark("ts", cfg.watermark).groupBy(F.window("ts", cfg.bucket).alias("w"), "event_type").agg(F.count("*").alias("n"), F.avg("value").alias("value")).select(F.col("w.start").alias("t"), "event_type", "n", "value")


def sliding(sdf: DataFrame) -> DataFrame:
    return sdf.withWatermark("ts", "1 hour").groupBy(F.window("ts", "6 hours", "3 hours").alias("w"), "event_type").agg(F.count("*").alias("n"), F.avg("value").alias("value")).select(F.col("w.start").alias("t"), "event_type", "n", "value")


def sessions(sdf: DataFrame) -> DataFrame:
    return sdf.withWatermark("ts", "1 hour").groupBy(F.session_window("ts", "2 hours").alias("w"), "user_id").agg(F.count("*").alias("n"), F.sum("value").alias("value")).select(F.col("w.start").alias("t"), "user_id", "n", "value")


def deduplicated(sdf: DataFrame) -> DataFrame:
    return sdf.withWatermark("ts", "1 hour").dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "event_type", "value")


#: Buckets that a step appends and recovers at once, so that a long pause needs no more memory than that.
SLAB = 4096


def seconds_of(bucket: str) -> int:
    """Seconds of a fixed interval, such as '15 minutes'."""
    return int(pd.Timedelta(bucket).total_seconds())


def recovering(cfg: RecoverConfig, stream: StreamConfig, types: tuple[str, ...]) -> Callable:
    """A stateful step for one group: keeps the last rows with their recovered values and packed signs, fills the
    new rows' missing cells from signs that start at the cached ones, and emits what it filled. A bucket without any
    row is missing in all series; with timers, so is each bucket that the watermark passes while nothing comes."""
    width, window_rows = seconds_of(stream.bucket), stream.window_rows

    def step(key, batches, state):
        rows, bits, last = (np.frombuffer(state.get[0]).reshape(-1, len(types)), np.frombuffer(state.get[1], np.int8).reshape(-1, len(types)), state.get[2]) if state.exists else (np.zeros((0, len(types))), np.zeros((0, len(types)), np.int8), None)
        parts = [] if state.hasTimedOut else [b for b in batches if len(b)]
        passed = state.getCurrentWatermarkMs() // (1000 * width) - 1 if stream.timers else -1  # the last closed bucket
        new = pd.concat(parts) if parts else None
        if new is None and last is None:
            return
        at = np.zeros(0, np.int64) if new is None else new["bucket"].to_numpy()
        first = int(at.min()) if last is None else last + 1
        upto = max(int(at.max(initial=first - 1)), passed if last is not None and state.hasTimedOut else first - 1)
        for low in range(first, upto + 1, SLAB):
            grid = np.full((min(SLAB, upto + 1 - low), len(types)), np.nan)
            fits = (at >= low) & (at < low + len(grid))
            if fits.any():
                chosen = new[fits]
                grid[at[fits] - low, chosen["event_type"].map(types.index).to_numpy()] = chosen["value"].to_numpy()
            x = np.vstack([rows, np.nan_to_num(grid)])
            miss = np.vstack([np.zeros(rows.shape, bool), np.isnan(grid)])
            found = recover(x, miss, cfg, cache=bits if len(bits) else None)
            r, c = np.nonzero(np.isnan(grid))
            yield pd.DataFrame({"group_id": [key[0]] * len(r), "bucket": (low + r).astype("int64"), "event_type": [types[i] for i in c], "value": found.values[len(rows) + r, c]})
            keep = slice(-window_rows if window_rows else 0, None)
            signs = found.signs if found.signs is not None and found.signs.shape == x.shape else np.ones(x.shape)
            rows, bits = found.values[keep].astype(float), signs[keep].astype(np.int8)
        state.update((rows.tobytes(), bits.tobytes(), max(upto, first - 1)))
        if stream.timers:
            state.setTimeoutTimestamp(max((max(upto, first - 1) + 2) * width * 1000, state.getCurrentWatermarkMs() + 1))

    return step


def recover_stream(buckets: DataFrame, types: tuple[str, ...], cfg: RecoverConfig | None = None, stream: StreamConfig | None = None) -> DataFrame:
    """buckets: group_id, t, event_type, value. Rows: group_id, bucket (t in whole buckets since 1970), event_type, value
    of the cells that were missing. With stream.timers the watermark of t moves the timers, and rows behind it are
    dropped; a bucket that a timer has filled stays filled. Rows of other types are passed over."""
    cfg, stream = cfg or RecoverConfig(max_iter=50), stream or StreamConfig()
    timed = buckets.withWatermark("t", stream.watermark) if stream.timers else buckets
    numbered = timed.where(F.col("event_type").isin(*types)).withColumn("bucket", F.floor(F.unix_seconds("t") / seconds_of(stream.bucket)))
    timeout = GroupStateTimeout.EventTimeTimeout if stream.timers else GroupStateTimeout.NoTimeout
    return numbered.groupBy("group_id").applyInPandasWithState(recovering(cfg, stream, types), "group_id string, bucket long, event_type string, value double", "rows binary, bits binary, last long", "append", timeout)


def recover_events(spark: SparkSession, sf_dir: str, types: tuple[str, ...], cfg: RecoverConfig | None = None, stream: StreamConfig | None = None) -> DataFrame:
    """Closed buckets go to a table as they close; a second stream over that table recovers silent types."""
    closed = hourly(events_stream(spark, sf_dir), stream).select(F.lit("all").alias("group_id"), "t", "event_type", "value")
    folder = run_to_folder(closed)
    return run_to_table(recover_stream(spark.readStream.schema(closed.schema).parquet(f"{folder}/batch=*"), types, cfg, stream))
