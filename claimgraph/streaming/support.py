"""Support counts of claims that arrive as a stream; a replay of ``events`` gives what the batch query would."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from claimgraph.plans.scratch import new_path


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``<ts TIMESTAMP, user_id, event_type, ...>``; event time must be a timestamp with zone for a watermark."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    stream = spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").option("maxFilesPerTrigger", 1).parquet(sf_dir)
    return stream.withColumn("ts", F.col("ts").cast("timestamp"))


def edge_support(stream: DataFrame, window: str = "1 day", slide: str | None = None, watermark: str = "1 day", keys: tuple[str, ...] = ("event_type",)) -> DataFrame:
    """``<window, keys.., n>``; state is one row a window and key, dropped once the watermark has passed."""
    return stream.withWatermark("ts", watermark).groupBy(F.window("ts", window, slide).alias("w"), *keys).agg(F.count(F.lit(1)).alias("n"))


def session_support(stream: DataFrame, gap: str = "1 hour", watermark: str = "1 day", key: str = "user_id") -> DataFrame:
    return stream.withWatermark("ts", watermark).groupBy(F.session_window("ts", gap).alias("w"), key).agg(F.count(F.lit(1)).alias("n"))


def distinct_sources(stream: DataFrame, keep: str = "31 days") -> DataFrame:
    """``<user_id, n_src>``: the sources (event types) of each value so far, with the set of them as state.

    A value without a claim for ``keep`` of event time is forgotten."""
    patience = int(pd.Timedelta(keep).total_seconds() * 1000)

    def update(key: tuple, parts: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        seen, last = set(state.get[0].split("\u0001")) if state.exists else set(), 0
        for part in parts:
            seen |= set(part["event_type"])
            last = max(last, int(part["ts"].max().timestamp() * 1000))
        state.update(("\u0001".join(sorted(seen)),))
        state.setTimeoutTimestamp(max(last, state.getCurrentWatermarkMs()) + patience)
        yield pd.DataFrame({"user_id": [key[0]], "n_src": [len(seen)]})

    marked = stream.withWatermark("ts", "1 day")
    return marked.groupBy("user_id").applyInPandasWithState(update, "user_id long, n_src long", "seen string", "update", "EventTimeTimeout")


def first_claims(stream: DataFrame, keys: tuple[str, ...] = ("user_id", "event_type"), within: str = "31 days") -> DataFrame:
    """Each key once; a key is forgotten once the watermark is ``within`` past its first claim."""
    return stream.withWatermark("ts", within).dropDuplicatesWithinWatermark(list(keys)).select(*keys)


def run_available(result: DataFrame, mode: str) -> DataFrame:
    """Run a streaming result over what there is, into a table of the shared folder: its rows with their batch."""
    out = new_path(result.sparkSession, "stream")
    schema = result.schema.add("batch", "long")

    def put(batch: DataFrame, number: int) -> None:
        # a batch that is run again replaces what it wrote
        batch.withColumn("batch", F.lit(number).cast("long")).write.mode("overwrite").parquet(f"{out}/batch={number}/")

    result.writeStream.outputMode(mode).trigger(availableNow=True).option("checkpointLocation", f"{out}-state").foreachBatch(put).start().awaitTermination()
    spark = result.sparkSession
    jvm = spark.sparkContext._jvm
    target = jvm.org.apache.hadoop.fs.Path(out)
    if not target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).exists(target):
        return spark.createDataFrame([], schema)
    return spark.read.schema(schema).parquet(out)


def latest(rows: DataFrame, *keys: str) -> DataFrame:
    """Of an update stream's rows the last of each key."""
    w = Window.partitionBy(*keys).orderBy(F.col("batch").desc())
    return rows.withColumn("_r", F.row_number().over(w)).where("_r = 1").drop("_r", "batch")


def replay(spark: SparkSession, sf_dir: str, kind: str) -> DataFrame:
    stream = event_stream(spark, sf_dir)
    start = F.col("w.start").cast("timestamp_ntz").alias("start")
    if kind in ("tumbling", "sliding"):
        window, slide = ("1 day", None) if kind == "tumbling" else ("2 days", "1 day")
        return latest(run_available(edge_support(stream, window, slide).select(start, "event_type", "n"), "update"), "start", "event_type")
    if kind == "session":
        rows = run_available(session_support(stream).select("user_id", start, "n"), "complete")
        last = rows.agg(F.max("batch").alias("batch"))
        return rows.join(F.broadcast(last), "batch").drop("batch")  # one row
    if kind == "dedup":
        return run_available(first_claims(stream), "append").drop("batch")
    return latest(run_available(distinct_sources(stream), "update"), "user_id")
