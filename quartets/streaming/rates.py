"""The event trace as a stream: load per time window, replays, late rows, state by worker, joins.

The trace is written to the shared folder in files by day, and a last file holds one row far in the future: it
moves the watermark past all windows, so that append mode closes them and state stays bounded by the watermark.
That row is taken out of results, not of streams: a filter on them would be moved below the watermark.
"""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from quartets.sources.tables import scratch_path

LAST = "last"  # event_type of the row that ends a trace


def drain(result: DataFrame, mode: str = "append") -> DataFrame:
    """Runs a streaming result over all input there is and returns its rows; a batch that is run again replaces its own rows."""
    spark, path = result.sparkSession, scratch_path(result.sparkSession)

    def put(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/rows" if mode == "complete" else f"{path}/rows/batch={number}")

    result.writeStream.outputMode(mode).foreachBatch(put).option("checkpointLocation", f"{path}/state").trigger(availableNow=True).start().awaitTermination()
    return spark.read.parquet(f"{path}/rows").select(*result.columns)


def events(spark: SparkSession, sf_dir: str, *, times: int = 1, per_trigger: int | None = None) -> DataFrame:
    """The event table as a stream of files by day, each written ``times`` times, and the row that ends it."""
    rows = spark.read.parquet(f"{sf_dir}/events.parquet")
    path = scratch_path(spark)
    for _ in range(times):
        rows.withColumn("_day", F.to_date("ts")).repartition("_day").drop("_day").write.mode("append").parquet(path)
    end = rows.agg((F.max("ts") + F.expr("INTERVAL 30 DAYS")).alias("ts"))
    end = end.select(*[F.col("ts") if c == "ts" else F.lit(LAST).alias(c) if c == "event_type" else F.lit(None).cast(t).alias(c) for c, t in rows.dtypes])
    end.write.mode("append").parquet(path)
    stream = spark.readStream.schema(rows.schema)
    if per_trigger:
        stream = stream.option("maxFilesPerTrigger", per_trigger)
    return stream.parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))  # a watermark needs an instant


def windowed(stream: DataFrame, size: str, slide: str | None = None) -> DataFrame:
    """Events per window and type, each window once, when the watermark has passed it."""
    at = F.window("ts", size, slide) if slide else F.window("ts", size)
    return stream.withWatermark("ts", "1 day").groupBy(at.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").cast("timestamp_ntz").alias("start"), "event_type", "n")


def sessions(stream: DataFrame, gap: str) -> DataFrame:
    """Sessions of a user: user_id, start, n."""
    at = F.session_window("ts", gap)
    return stream.withWatermark("ts", "1 day").groupBy(at.alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("w.start").cast("timestamp_ntz").alias("start"), "n")


def once(stream: DataFrame) -> DataFrame:
    """Replayed rows counted once; ids are forgotten when the watermark has passed them."""
    return stream.withWatermark("ts", "1 day").dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "event_type")


def followed(stream: DataFrame, other: DataFrame, minutes: int) -> DataFrame:
    """Rows of two streams of one user, the second at most some minutes after the first."""
    a = stream.withWatermark("ts", "1 hour").where("event_type = 'error'").select(F.col("event_id").alias("first"), F.col("user_id").alias("u"), F.col("ts").alias("t"))
    b = other.withWatermark("ts", "1 hour").where("event_id is not null").select(F.col("event_id").alias("second"), "user_id", "ts")
    return a.join(b, F.expr(f"u = user_id AND ts > t AND ts <= t + INTERVAL {minutes} MINUTES")).select("first", "second")


def running_cost(stream: DataFrame, workers: int = 12) -> DataFrame:
    """Tasks and cost of each worker so far, by state of one row a worker."""

    def step(key, frames, state):
        n, cost = state.get if state.exists else (0, 0.0)
        for f in frames:
            n, cost = n + len(f), cost + float(f["value"].sum())
        state.update((n, cost))
        yield pd.DataFrame({"worker": [key[0]], "tasks": [n], "cost": [cost]})

    by = stream.where("user_id is not null").select(F.pmod("user_id", F.lit(workers)).alias("worker"), "value")
    return by.groupBy("worker").applyInPandasWithState(step, "worker long, tasks long, cost double", "tasks long, cost double", "update", "NoTimeout")
