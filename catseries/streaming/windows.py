"""Window counts, sessions, joins and sinks of live frames and events, by Spark's own operators."""

from __future__ import annotations

import hashlib

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from catseries.functions.codec import FeatureCodec
from catseries.functions.predicates import Sketch, sketch_match
from catseries.session import shared_folder


def source(spark: SparkSession, path: str, schema: str, files_per_batch: int | None = None) -> DataFrame:
    """Parquet files of a folder as they arrive."""
    reader = spark.readStream.schema(schema)
    return (reader.option("maxFilesPerTrigger", files_per_batch) if files_per_batch else reader).parquet(path)


def counts(stream: DataFrame, codec: FeatureCodec, sketch: Sketch, size: str = "1 hour", slide: str | None = None, delay: str = "1 hour") -> DataFrame:
    """Matches of a sketch in tumbling or (with ``slide``) sliding windows of event time."""
    window = F.window("ts", size, slide) if slide else F.window("ts", size)
    # other frames are counted as none, not filtered, since they too move the watermark on
    matches = F.count(F.when(sketch_match(codec, codec.columns(), sketch), 1)).alias("matches")
    return stream.withWatermark("ts", delay).groupBy(window.alias("w")).agg(matches).where("matches > 0").select("w.start", "w.end", "matches")


def sessions(stream: DataFrame, key: str, gap: str = "6 hours", delay: str = "1 hour") -> DataFrame:
    """Sessions of each key: first and last time, events."""
    grouped = stream.withWatermark("ts", delay).groupBy(key, F.session_window("ts", gap).alias("s"))
    return grouped.agg(F.count("*").alias("events")).select(key, "s.start", "s.end", "events")


def dedup(stream: DataFrame, keys: list[str], delay: str = "1 hour") -> DataFrame:
    """The first row of each key within the watermark."""
    return stream.withWatermark("ts", delay).dropDuplicatesWithinWatermark(keys)


def enrich(stream: DataFrame, dimension: DataFrame, on: str) -> DataFrame:
    """Stream rows with the columns of a static table."""
    return stream.join(dimension, on, "left")


def follow(first: DataFrame, second: DataFrame, key: str, max_gap: str, delay: str = "1 hour") -> DataFrame:
    """Pairs of rows of two streams, the second within ``max_gap`` after the first; either side forgets what can no longer pair."""
    a = first.select(F.col(key).alias("key"), F.col("ts").alias("first_ts")).withWatermark("first_ts", delay)
    b = second.select(F.col(key).alias("b_key"), F.col("ts").alias("second_ts")).withWatermark("second_ts", delay)
    near = F.expr(f"key = b_key AND second_ts > first_ts AND second_ts <= first_ts + INTERVAL {max_gap}")
    return a.join(b, near).select(F.col("key").alias(key), "first_ts", "second_ts")


def leaderboard(distances: DataFrame, path: str, k: int = 10, checkpoint: str | None = None) -> StreamingQuery:
    """Keeps the ``k`` series of least distance in a Parquet folder, renewed with every batch; the batch number names the version."""
    spark = distances.sparkSession
    name = hashlib.sha256(path.encode()).hexdigest()[:16]  # the same after a restart, so the stream goes on where it was

    def merge(batch: DataFrame, number: int) -> None:
        best = batch.groupBy("series_id").agg(F.min("distance").alias("distance"))
        if number:
            best = best.unionByName(spark.read.parquet(f"{path}/v{number - 1}")).groupBy("series_id").agg(F.min("distance").alias("distance"))
        best.orderBy("distance", "series_id").limit(k).coalesce(1).write.mode("overwrite").parquet(f"{path}/v{number}")

    started = distances.writeStream.foreachBatch(merge).option("checkpointLocation", checkpoint or f"{shared_folder(spark)}/leaderboard-{name}")
    return started.trigger(availableNow=True).start()


def into_memory(stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Runs over all that is there into a table in memory, for tests and small looks."""
    query = stream.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    query.awaitTermination()
    return stream.sparkSession.table(name)
