"""Numeric baselines: the same searches on the original vectors."""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from catseries.operators import knn, warp
from catseries.session import small_batches

BATCH_ROWS, BATCH_BYTES = "spark.sql.inMemoryColumnarStorage.batchSize", 1 << 17


def l2(v: Column, point: Sequence[float]) -> Column:
    """Euclidean distance in double precision."""
    given = F.array(*(F.lit(float(x)) for x in point))
    squares = F.zip_with(v, given, lambda a, b: (a.cast("double") - b) * (a.cast("double") - b))
    return F.sqrt(F.aggregate(squares, F.lit(0.0), lambda s, x: s + x))


def range_query(raw: DataFrame, point: Sequence[float], radius: float) -> DataFrame:
    """series_id, t, distance of vectors within ``radius``. From disk as it is; in memory if ``raw`` is ``in_memory``."""
    return raw.select("series_id", "t", l2(F.col("v"), point).alias("distance")).where(F.col("distance") <= radius)


def in_memory(raw: DataFrame, numbers: int) -> DataFrame:
    """``raw``, vectors of so many numbers, kept by the executors as far as their memory holds it; the rest is read again by each query.

    Nothing is copied to disk. The batches kept are small: of thousands of long rows each would be an array of several
    MB, which a collector of small regions finds no room for long before its heap is full.
    """
    conf = raw.sparkSession.conf
    before = conf.get(BATCH_ROWS)
    conf.set(BATCH_ROWS, str(max(1, min(int(before), BATCH_BYTES // (8 * numbers)))))
    try:
        raw.persist(StorageLevel(False, True, False, True)).count()
    finally:
        conf.set(BATCH_ROWS, before)
    return raw


def calibrate_radius(raw: DataFrame, point: Sequence[float], r: int) -> float:
    """The radius that holds ``r`` vectors: the rth smallest distance. One row comes to the driver."""
    near = raw.select(l2(F.col("v"), point).alias("d")).orderBy("d").limit(r)
    return near.agg(F.max("d")).first()[0]


def pack_raw(raw: DataFrame) -> DataFrame:
    """One row a series: series_id, n vectors, vs (vectors in order). Stored, it is read within ``session.wide_rows``."""
    return raw.groupBy("series_id").agg(F.array_sort(F.collect_list(F.struct("t", "v"))).alias("b")).select("series_id", F.size("b").cast("long").alias("n"), F.transform("b", lambda b: b["v"]).alias("vs"))


def clip_distances(packed: DataFrame, clip: np.ndarray) -> DataFrame:
    """series_id, distance: warped alignment with Euclidean costs, frame by frame."""
    query = np.asarray(clip, float)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            series, vectors = batch.column("vs"), batch.column("vs").flatten()
            numbers = vectors.flatten().to_numpy(zero_copy_only=False).astype(float).reshape(len(vectors), query.shape[1])
            ends = np.concatenate([[0], np.cumsum(series.value_lengths())])
            ds = warp.sub_numbers([numbers[a:b] for a, b in zip(ends[:-1], ends[1:], strict=True)], query)
            yield pa.RecordBatch.from_arrays([batch.column("series_id"), pa.array(ds, pa.float64())], names=["series_id", "distance"])

    return small_batches(packed).select(F.col("series_id").cast("long").alias("series_id"), "vs").mapInArrow(run, "series_id long, distance double")


def clip_nearest(packed: DataFrame, clip: np.ndarray, k: int = 4) -> DataFrame:
    return knn.top(clip_distances(packed, clip), k)
