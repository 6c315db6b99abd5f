"""Measures of cost and accuracy."""

from __future__ import annotations

import time
from collections.abc import Callable, Mapping, Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from catseries.functions.codec import FeatureCodec
from catseries.functions.predicates import Sketch, sketch_distance
from catseries.operators import envelope
from catseries.session import stage, unstage


def run_noop(df: DataFrame) -> None:
    """Execute all of ``df`` and keep nothing."""
    df.write.format("noop").mode("overwrite").save()


def timed(make: Callable[[], DataFrame], repeat: int = 3, warm: bool = False) -> float:
    """Mean seconds of a run into the noop sink, after one that does not count, unless one was made before (``warm``)."""
    if not warm:
        run_noop(make())
    start = time.perf_counter()
    for _ in range(repeat):
        run_noop(make())
    return (time.perf_counter() - start) / repeat


def speedup(slow, fast):
    """How many times less ``fast`` is: of numbers, or as a column of columns."""
    if isinstance(fast, Column):
        return slow / fast
    return slow / fast if fast else float("inf")


def pivoted(sweep: DataFrame, rows: str, columns: str, value: str, wanted: Sequence, prefix: str = "") -> DataFrame:
    """A sweep as a table: a row for each value of ``rows``, a column for each of ``wanted``."""
    wide = sweep.groupBy(rows).pivot(columns, list(wanted)).agg(F.sum(value))
    return wide.withColumnsRenamed({str(c): f"{prefix}{c}" for c in wanted})


def storage_bytes(sets: Mapping[str, tuple[DataFrame, DataFrame]]) -> DataFrame:
    """set, packed_bytes, original_bytes and ratio: what Parquet takes for frames and for the numbers behind them."""
    spark = next(iter(sets.values()))[0].sparkSession
    rows = []
    for name, pair in sets.items():
        sizes = []
        for df in pair:
            held = stage(df, "storage")
            folder = spark._jvm.org.apache.hadoop.fs.Path(held.inputFiles()[0].rsplit("/", 1)[0])
            sizes.append(int(folder.getFileSystem(spark._jsc.hadoopConfiguration()).getContentSummary(folder).getLength()))
            unstage(held)
        rows.append((name, *sizes, sizes[1] / sizes[0]))
    return spark.createDataFrame(rows, "set string, packed_bytes long, original_bytes long, ratio double")


def error_rate(predicted: DataFrame, truth: DataFrame) -> DataFrame:
    """queries, wrong, error_rate from predicted (query_id, label) and truth (query_id, label); a query without prediction is wrong."""
    joined = truth.withColumnRenamed("label", "wanted").join(predicted.withColumnRenamed("label", "got"), "query_id", "left")
    wrong = F.sum((~F.col("wanted").eqNullSafe(F.col("got"))).cast("long"))
    return joined.agg(F.count("*").alias("queries"), wrong.alias("wrong")).withColumn("error_rate", F.col("wrong") / F.col("queries"))


def storage_bits(codec: FeatureCodec, frames: DataFrame, numbers_per_frame: int) -> DataFrame:
    """frames, packed_bits, original_bits (double precision), ratio."""
    bits = sum(u.bit_count() for u in codec.used)
    counted = frames.agg(F.count("*").alias("frames"))
    return counted.select("frames", (F.col("frames") * bits).alias("packed_bits"), (F.col("frames") * 64 * numbers_per_frame).alias("original_bits"), F.lit(64.0 * numbers_per_frame / bits).alias("ratio"))


def separation(ranked: DataFrame, relevant: DataFrame) -> DataFrame:
    """farthest relevant and nearest other distance, and their gap, of ranked (series_id, distance)."""
    marked = ranked.join(relevant.select("series_id", F.lit(True).alias("relevant")), "series_id", "left")
    inside = F.max(F.when(F.col("relevant"), F.col("distance")))
    outside = F.min(F.when(F.col("relevant").isNull(), F.col("distance")))
    return marked.agg(inside.alias("farthest_relevant"), outside.alias("nearest_other"), (outside - inside).alias("gap"))


def precision_at(ranked: DataFrame, relevant: DataFrame, r: int) -> DataFrame:
    """hits and precision among the first ``r`` ranks."""
    hits = ranked.where(F.col("rank") <= r).join(relevant.select("series_id").distinct(), "series_id", "left_semi")
    return hits.agg(F.count("*").alias("hits")).withColumn("precision", F.col("hits") / r)


def selectivity(frames: DataFrame, codec: FeatureCodec, sketch: Sketch, tolerances: Sequence[int]) -> DataFrame:
    """tolerance, matches, frames, selectivity: all tolerances in one scan."""
    d = sketch_distance(codec, codec.columns(), Sketch(sketch.example, sketch.subspace, None, sketch.clause))
    counted = frames.select(d.alias("d")).agg(F.count("*").alias("frames"), *(F.count(F.when(F.col("d") <= a, 1)).alias(f"n{a}") for a in tolerances))
    rows = F.explode(F.array(*(F.struct(F.lit(a).cast("long").alias("tolerance"), F.col(f"n{a}").alias("matches")) for a in tolerances)))
    return counted.select("frames", rows.alias("r")).select("r.tolerance", "r.matches", "frames", (F.col("r.matches") / F.col("frames")).alias("selectivity"))


def pruning(segments: DataFrame, codec: FeatureCodec, sketch: Sketch, tolerances: Sequence[int]) -> DataFrame:
    """tolerance, runs tested, runs kept, members tested: the work of an envelope-pruned search, in one scan."""
    bound = envelope.bound(codec, sketch.example, sketch.subspace)
    base = segments.where(envelope.may_match(codec, sketch.clause)).select(bound.alias("b"), "n", "flex")
    kept = [F.count(F.when(F.col("b") <= a, 1)).alias(f"k{a}") for a in tolerances]
    tested = [F.coalesce(F.sum(F.when((F.col("b") <= a) & (F.col("flex") > 0), F.col("n"))), F.lit(0)).alias(f"m{a}") for a in tolerances]
    counted = base.agg(F.count("*").alias("runs"), *kept, *tested)
    rows = F.explode(F.array(*(F.struct(F.lit(a).cast("long").alias("tolerance"), F.col(f"k{a}").alias("runs_kept"), F.col(f"m{a}").alias("members_tested")) for a in tolerances)))
    return counted.select("runs", rows.alias("r")).select("r.tolerance", "runs", "r.runs_kept", "r.members_tested")


def tightness(segments: DataFrame, frames: DataFrame, codec: FeatureCodec, sketch: Sketch) -> DataFrame:
    """Mean bound of a frame's run over mean distance of the frame; frames carry seg_id."""
    bounds = segments.select("series_id", "seg_id", envelope.bound(codec, sketch.example, sketch.subspace).alias("bound"))
    d = sketch_distance(codec, codec.columns(), Sketch(sketch.example, sketch.subspace))
    joined = frames.select("series_id", "seg_id", d.alias("d")).join(bounds, ["series_id", "seg_id"])
    return joined.agg(F.avg("bound").alias("mean_bound"), F.avg("d").alias("mean_distance"), (F.sum("bound") / F.sum("d")).alias("tightness"))


def match_rollup(matches: DataFrame, dimension: DataFrame, on: str, levels: Sequence[str], how: str = "rollup") -> DataFrame:
    """Matches and least distance by the levels of a dimension (keyed ``on``, joined to series_id), with subtotals."""
    joined = matches.join(dimension, matches["series_id"] == dimension[on])
    grouped = joined.rollup(*levels) if how == "rollup" else joined.cube(*levels)
    return grouped.agg(F.count("*").alias("matches"), F.min("distance").alias("least"), F.grouping_id().alias("level"))
