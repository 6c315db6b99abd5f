"""Joins and tables around the methods, where series give them a meaning of their own."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from catseries.functions.codec import FeatureCodec
from catseries.functions.predicates import Sketch
from catseries.operators.sketch import gap_join
from catseries.session import table as load

__all__ = ["asof", "both_sides", "combined", "from_rows", "gap_join", "in_context", "in_run", "load", "profile", "ranks", "read_clip", "read_sketches", "restrict", "sample_series", "trailing"]


def from_rows(spark: SparkSession, codec: FeatureCodec, series: dict[int, Sequence[Sequence[int]]]) -> DataFrame:
    """Frames from words in memory: series_id -> list of frames."""
    rows = [(s, t, *map(int, words)) for s, frames in series.items() for t, words in enumerate(frames, 1)]
    return spark.createDataFrame(rows, "series_id long, t long, " + ", ".join(f"{w} long" for w in codec.words))


def restrict(frames: DataFrame, dimension: DataFrame, on: str, condition: Column | str) -> DataFrame:
    """Frames of the series whose row in ``dimension`` (keyed ``on``) fulfils a condition."""
    chosen = dimension.where(condition).select(F.col(on).alias("series_id")).distinct()
    return frames.join(chosen, "series_id", "left_semi")


def in_run(frames: DataFrame, segments: DataFrame) -> DataFrame:
    """Pairs of a frame and the run that holds it, by series and position."""
    from catseries.operators.envelope import with_segments

    return with_segments(frames, segments).join(segments, ["series_id", "seg_id"])


def asof(left: DataFrame, right: DataFrame, keys: Sequence[str], time: str, values: Sequence[str]) -> DataFrame:
    """``left`` with the ``values`` of the latest row of ``right`` at or before its time, null if none. One union, one sort."""
    carried = F.struct(*(F.col(v) for v in values))
    a = left.select(*keys, time, F.struct(*left.columns).alias("own"), F.lit(None).cast(right.select(carried).schema[0].dataType).alias("seen"))
    b = right.select(*keys, time, F.lit(None).cast(a.schema["own"].dataType).alias("own"), carried.alias("seen"))
    order = Window.partitionBy(*keys).orderBy(F.col(time), F.col("own").isNotNull()).rowsBetween(Window.unboundedPreceding, 0)
    seen = F.last("seen", ignorenulls=True).over(order)
    return a.unionByName(b).withColumn("seen", seen).where("own IS NOT NULL").select("own.*", *(F.col(f"seen.{v}").alias(v) for v in values))


def trailing(events: DataFrame, keys: Sequence[str], seconds_column: str, seconds: int, **aggregates: Column) -> DataFrame:
    """``events`` with aggregates over the ``seconds`` up to and with each row."""
    window = Window.partitionBy(*keys).orderBy(seconds_column).rangeBetween(-seconds, 0)
    return events.withColumns({name: a.over(window) for name, a in aggregates.items()})


def read_clip(spark: SparkSession, codec: FeatureCodec, path: str, kind: str = "json") -> DataFrame:
    """Frames of clips from JSON or CSV with columns series_id, t and a state for each feature."""
    schema = StructType.fromDDL("series_id long, t long, " + ", ".join(f"f_{n} int" for n in codec.names))
    reader = spark.read.schema(schema)
    return codec.pack(reader.csv(path, header=True) if kind == "csv" else reader.json(path))


SKETCH_SCHEMA = "query_id int, seq int, example array<long>, subspace array<string>, tol int, clause map<string,array<int>>"


def read_sketches(spark: SparkSession, path: str) -> dict[int, list[Sketch]]:
    """Sketches by query from JSON lines of SKETCH_SCHEMA; queries are small and live on the driver."""
    out: dict[int, list[Sketch]] = {}
    for r in spark.read.schema(SKETCH_SCHEMA).json(path).orderBy("query_id", "seq").collect():
        out.setdefault(r["query_id"], []).append(
            Sketch(tuple(r["example"]) if r["example"] else None, frozenset(r["subspace"]) if r["subspace"] is not None else None, r["tol"], dict(r["clause"]) if r["clause"] else None)
        )
    return out


def combined(a: DataFrame, b: DataFrame, how: str) -> DataFrame:
    """Places (series_id, t) found by either of two searches, by both, or by the first alone: 'or', 'and', 'minus'."""
    a, b = (x.select("series_id", "t").distinct() for x in (a, b))
    if how == "or":
        return a.unionByName(b).distinct()
    if how == "and":
        return a.intersect(b)
    if how == "minus":
        return a.exceptAll(b)
    raise ValueError(how)


def both_sides(a: DataFrame, b: DataFrame) -> DataFrame:
    """series_id with the distances of two rankings, null where a ranking lacks it."""
    left, right = a.select("series_id", F.col("distance").alias("a_distance")), b.select("series_id", F.col("distance").alias("b_distance"))
    return left.join(right, "series_id", "full")


def ranks(distances: DataFrame, tiles: int = 4) -> DataFrame:
    """series_id, distance with its ranks among all series: place, rank with gaps, dense rank, share of series before, tile.

    For results of k nearest series or a radius: all ranks are over one order.
    """
    order, ties = Window.orderBy("distance", "series_id"), Window.orderBy("distance")
    return distances.select(
        "series_id", "distance", F.row_number().over(order).cast("long").alias("place"), F.rank().over(ties).cast("long").alias("rank"), F.dense_rank().over(ties).cast("long").alias("dense"),
        F.round(F.percent_rank().over(ties), 6).alias("before"), F.ntile(tiles).over(order).cast("long").alias("tile"),
    )


def profile(frames: DataFrame, codec: FeatureCodec) -> DataFrame:
    """What a set of series looks like: series, frames, distinct frames (exact and sketched), quartiles of series length."""
    lengths = frames.groupBy("series_id").agg(F.count("*").alias("n"))
    quartiles = F.percentile("n", F.array(*(F.lit(q) for q in (0.25, 0.5, 0.75))))
    about = lengths.agg(F.count("*").alias("series"), quartiles.alias("q"))
    words = frames.agg(F.count("*").alias("frames"), F.count_distinct(*codec.words).alias("distinct"), F.approx_count_distinct(F.struct(*codec.words), 0.02).alias("sketched"))
    return about.crossJoin(words).select("series", "frames", "distinct", "sketched", *(F.col("q")[i].alias(f"length_{n}") for i, n in enumerate(("low", "middle", "high"))))


def in_context(found: DataFrame, dimension: DataFrame, on: str, columns: Sequence[str], strategy: str | None = None) -> DataFrame:
    """Found places with columns of a dimension (keyed ``on``); ``strategy`` is a join hint: 'broadcast', 'merge', 'shuffle_hash' or none."""
    side = dimension.select(F.col(on).alias("series_id"), *columns)
    return found.join(side.hint(strategy) if strategy else side, "series_id")


def sample_series(frames: DataFrame, parts: int, salt: str = "sample") -> DataFrame:
    """Whole series of one hash part in ``parts``: the same ones in every run."""
    return frames.where(F.pmod(F.xxhash64("series_id", F.lit(salt)), F.lit(parts)) == 0)
