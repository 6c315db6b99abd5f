"""Choices made from statistics: frame search plan, max_flex, and chunks of long series."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from catseries.functions.codec import FeatureCodec
from catseries.functions.predicates import Sketch, SketchQuery
from catseries.operators import envelope
from catseries.operators import sketch as sketches

SAMPLE_SERIES = 64  # of so many hash parts one is looked at by the planner
JOIN_WEIGHT = 2.0  # what testing a frame after a join costs against testing it in a scan


@dataclass(frozen=True)
class FramePlan:
    name: str
    kept_share: float
    scan_cost: float
    pruned_cost: float


def _sample(df: DataFrame, parts: int) -> DataFrame:
    some = df.where(F.pmod(F.xxhash64("series_id"), F.lit(parts)) == 0)
    return some if parts > 1 else df


def choose_frame_plan(segments: DataFrame, codec: FeatureCodec, sketch: Sketch, parts: int = SAMPLE_SERIES) -> FramePlan:
    """'pruned' if testing all runs and the members of those that survive is cheaper than testing all frames.

    Looks at the runs of one series in ``parts``; results never depend on the choice.
    """
    row = None
    while row is None:
        kept = F.sum(F.when(envelope.survives(codec, sketch) & (F.col("flex") > 0), F.col("n")).otherwise(0))
        row = _sample(segments, parts).agg(F.count("*").alias("runs"), F.sum("n").alias("frames"), kept.alias("kept")).first()
        if not row["runs"] and parts > 1:
            row, parts = None, 1
    frames = row["frames"] or 0
    scan_cost, pruned_cost = float(frames), row["runs"] + JOIN_WEIGHT * (row["kept"] or 0)
    return FramePlan("pruned" if pruned_cost < scan_cost else "scan", (row["kept"] or 0) / frames if frames else 0.0, scan_cost, float(pruned_cost))


def tune_max_flex(frames: DataFrame, codec: FeatureCodec, sketch_list: Sequence[Sketch], candidates: Sequence[int] = range(1, 17), parts: int = SAMPLE_SERIES) -> tuple[int, dict[int, float]]:
    """(the max_flex of least mean cost for the given sketches on a sample, cost by candidate)."""
    sample = _sample(frames, parts)
    if not sample.limit(1).count():
        sample = frames
    sample = sample.persist()
    try:
        costs = {}
        for flex in candidates:
            runs = envelope.segment(sample, codec, flex)
            kept = [F.sum(F.when(envelope.survives(codec, s) & (F.col("flex") > 0), F.col("n")).otherwise(0)) for s in sketch_list]
            row = runs.agg(F.count("*"), *kept).first()
            costs[flex] = row[0] + JOIN_WEIGHT * sum(x or 0 for x in row[1:]) / len(sketch_list)
    finally:
        sample.unpersist()
    return min(costs, key=lambda f: (costs[f], f)), costs


def chunked_chains(frames: DataFrame, codec: FeatureCodec, query: SketchQuery, chunk_len: int, **options) -> DataFrame:
    """``sketch.chains`` by window, with long series cut into chunks, so that one series is shared by many tasks.

    Every chunk also gets the (m - 1) * max_gap rows before it; only chains that end in its body count.
    """
    if query.max_gap is None:
        raise ValueError("chunks need a max_gap")
    halo = (len(query.sketches) - 1) * query.max_gap
    own = F.floor((F.col("t") - 1) / chunk_len)
    last = F.floor((F.col("t") - 1 + halo) / chunk_len)
    spread = frames.select("*", own.alias("body"), F.explode(F.sequence(own, last)).alias("chunk"))
    longest = spread.select(F.col("series_id").alias("whole"), "chunk", "t", *codec.words)
    # a chunk is a series of its own; ids are made of both and taken apart again
    keyed = longest.withColumn("series_id", F.struct("whole", "chunk"))
    ends = sketches.chains(keyed, codec, query, "window", **options)
    inside = F.floor((F.col("t") - 1) / chunk_len) == F.col("series_id.chunk")
    return ends.where(inside).withColumn("series_id", F.col("series_id.whole"))
