"""Bigram counts of symbols by window, on streams and on tables alike."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def event_stream(spark: SparkSession, path: str, files: int = 4) -> DataFrame:
    """Events as a stream of Parquet files, a few files a trigger; ``path`` is a folder of them, or one file."""
    schema = spark.read.parquet(path).schema
    place = spark._jvm.org.apache.hadoop.fs.Path(path)
    reader = spark.readStream.schema(schema).option("maxFilesPerTrigger", files)
    if place.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf()).getFileStatus(place).isFile():
        return reader.option("pathGlobFilter", place.getName()).parquet(place.getParent().toString())
    return reader.parquet(path)


def symbol_counts(events: DataFrame, window: str = "1 hour", slide: str | None = None, late: str = "2 hours") -> DataFrame:
    """Counts by tumbling or sliding window; rows later than the watermark are dropped on a stream."""
    rows = events.select(F.col("ts").cast("timestamp").alias("ts"), F.col("event_type").alias("symbol")).withWatermark("ts", late)
    when = F.window("ts", window, slide) if slide else F.window("ts", window)
    return rows.groupBy(when.alias("w"), "symbol").count().select(F.col("w.start").alias("start"), "symbol", F.col("count").alias("cnt"))


def session_counts(events: DataFrame, gap: str = "30 minutes", late: str = "2 hours") -> DataFrame:
    """Events by user and session: activity until a gap."""
    rows = events.select(F.col("ts").cast("timestamp").alias("ts"), "user_id").withWatermark("ts", late)
    return rows.groupBy("user_id", F.session_window("ts", gap).alias("w")).count().select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), F.col("count").alias("cnt"))


def bigrams_batch(events: DataFrame, window: str = "1 day") -> DataFrame:
    """Bigrams of a user's consecutive symbols by the window of the second: the table twin of ``bigrams_stream``."""
    order = Window.partitionBy("user_id").orderBy("ts", "event_id")
    rows = events.select("user_id", "event_id", F.col("ts").cast("timestamp").alias("ts"), F.col("event_type").alias("next")).where("next is not null").withColumn("prev", F.lag("next").over(order))
    return rows.where("prev is not null").groupBy(F.window("ts", window).alias("w"), "prev", "next").agg(F.count("*").alias("cnt")).select(F.date_format("w.start", "yyyy-MM-dd HH:mm").alias("start"), "prev", "next", "cnt")


def bigrams_stream(events: DataFrame, late: str = "2 hours") -> DataFrame:
    """``user_id, ts, prev, next`` on a stream: events wait as state until the watermark has passed them, and are then paired in order.

    An event that comes late by less than the watermark's delay finds its place, in whatever batch it comes; what
    is later still is dropped, and what no watermark has passed yet goes on waiting.
    """
    import pandas as pd
    from pyspark.sql.streaming.state import GroupStateTimeout

    columns = ["us", "event_id", "next"]

    def follow(key, frames, state):
        last, *held = state.get if state.exists else (None, [], [], [])
        waiting = pd.DataFrame(dict(zip(columns, map(list, held), strict=True)))
        if not state.hasTimedOut:
            waiting = pd.concat([waiting, *(f[columns] for f in frames)])
        mark = state.getCurrentWatermarkMs() * 1000
        waiting = waiting.sort_values(columns[:2])
        ready, rest = waiting[waiting["us"] <= mark], waiting[waiting["us"] > mark]
        prev = [last, *ready["next"][:-1]] if len(ready) else []
        state.update((ready["next"].iloc[-1] if len(ready) else last, *([int(x) for x in rest[c]] if c != "next" else list(rest[c]) for c in columns)))
        if len(rest):
            state.setTimeoutTimestamp(int(rest["us"].iloc[0]) // 1000 + 1)
        out = pd.DataFrame({"user_id": key[0], "us": ready["us"].to_numpy(), "prev": prev, "next": ready["next"].to_numpy()})
        yield out[out["prev"].notna()]

    rows = events.select("user_id", "event_id", F.col("ts").cast("timestamp").alias("ts"), F.col("event_type").alias("next")).where("next is not null").withWatermark("ts", late).withColumn("us", F.unix_micros("ts"))
    state = "last string, us array<long>, ids array<long>, names array<string>"
    pairs = rows.groupBy("user_id").applyInPandasWithState(follow, "user_id long, us long, prev string, next string", state, "append", GroupStateTimeout.EventTimeTimeout)
    return pairs.select("user_id", F.timestamp_micros("us").alias("ts"), "prev", "next")


def run_to_files(stream: DataFrame, folder: str, mode: str = "complete") -> DataFrame:
    """Runs a stream over what is there and returns its result, written by the executors; in complete mode the last batch's table."""
    spark, written = stream.sparkSession, []

    def keep(batch: DataFrame, i: int) -> None:
        path = f"{folder}/batch-{i}"
        batch.write.mode("overwrite").parquet(path)
        written.append(path)

    query = stream.writeStream.outputMode(mode).foreachBatch(keep).option("checkpointLocation", f"{folder}/checkpoint").trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.schema(stream.schema).parquet(*(written[-1:] if mode == "complete" else written))


def run_to_table(stream: DataFrame, name: str, checkpoint: str, mode: str = "append") -> DataFrame:
    """Runs a stream over what is there into an in-memory table; for tests and small folders."""
    query = stream.writeStream.outputMode(mode).format("memory").queryName(name).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination(300)
    return stream.sparkSession.table(name)
