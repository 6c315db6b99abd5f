"""Stores of frames and runs: sorted Parquet by series bucket, or bucketed tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

BUCKETS = 64


def bucket(buckets: int = BUCKETS):
    return F.pmod(F.xxhash64("series_id"), F.lit(buckets)).cast("int")


def write(df: DataFrame, path: str, order: str = "t", buckets: int = BUCKETS) -> None:
    """Parquet partitioned by series_bucket, each sorted by (series_id, order): a series lies in one place, and equal words run together."""
    keyed = df.withColumn("series_bucket", bucket(buckets))
    keyed.repartition("series_bucket").sortWithinPartitions("series_bucket", "series_id", order).write.partitionBy("series_bucket").mode("overwrite").parquet(path)


def read(spark: SparkSession, path: str, series_ids: list[int] | None = None, buckets: int = BUCKETS) -> DataFrame:
    """The store, or some of its series: their buckets alone are listed and read."""
    df = spark.read.parquet(path)
    if series_ids is not None:
        ids = spark.createDataFrame([(i,) for i in series_ids], "series_id long")
        wanted = [r[0] for r in ids.select(bucket(buckets)).distinct().collect()]
        df = df.where(F.col("series_bucket").isin(*wanted)).where(F.col("series_id").isin(*series_ids))
    return df.drop("series_bucket")


def save_table(df: DataFrame, name: str, order: str = "t", buckets: int = BUCKETS) -> None:
    """A table bucketed and sorted by series: windows and joins by series then need no exchange."""
    df.write.bucketBy(buckets, "series_id").sortBy("series_id", order).mode("overwrite").format("parquet").saveAsTable(name)


def write_segments(segments: DataFrame, frames: DataFrame, path: str, buckets: int = BUCKETS) -> None:
    """Two tables: ``segments`` (narrow) and ``frames`` with the seg_id of their run."""
    from catseries.operators.envelope import with_segments

    write(segments, f"{path}/segments", "seg_id", buckets)
    write(with_segments(frames, segments), f"{path}/frames", "t", buckets)


def read_segments(spark: SparkSession, path: str) -> tuple[DataFrame, DataFrame]:
    return read(spark, f"{path}/segments"), read(spark, f"{path}/frames")
