"""Sketch queries: the cheapest chain of frames, one for each sketch, in time order and with bounded gaps.

Three plans give the same result. ``window`` computes all sketch distances in one pass and
runs m window minima over one sort. ``join`` finds the matches of every sketch by a scan
and joins them step by step. ``incremental`` scans for the first sketch and looks for all
others only in the windows that its matches reach.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from catseries.functions.codec import FeatureCodec
from catseries.functions.predicates import Sketch, SketchQuery, sketch_distance
from catseries.operators import frame_match, knn
from catseries.session import stage

FAR = 1 << 40


def _without(frames: DataFrame, exclude: Sequence[int]) -> DataFrame:
    return frames.where(~F.col("series_id").isin(*exclude)) if exclude else frames


def chains(frames: DataFrame, codec: FeatureCodec, query: SketchQuery, plan: str = "window", with_picks: bool = False, segments: DataFrame | None = None, time: str = "t", cutoff: int | None = None) -> DataFrame:
    """series_id, t and cum of every frame that ends a chain over all sketches; with ``picks`` the frames chosen.

    ``time`` is the column gaps are measured in: 't' (rows) or one of seconds. ``segments``
    (frames then carry seg_id) prune the scans of 'join' and the first of 'incremental'.
    ``cutoff`` drops chains that cost more, as soon as they do.
    """
    query.checked(codec)
    if plan == "window":
        return _window(frames, codec, query, with_picks, time, cutoff)
    if plan == "join":
        return _steps(frames, codec, query, with_picks, segments, time, cutoff)
    if plan == "incremental":
        starts = stage(_starts(frames, codec, query, segments, time, cutoff), "starts")
        near = reachable(frames, starts, _reach(query), time)
        return _window(near, codec, query, with_picks, time, cutoff)
    raise ValueError(plan)


def _value(cum: Column, picks: Column | None, t: str = "t") -> Column:
    return F.struct(cum.alias("cum"), picks.alias("picks")) if picks is not None else cum


def _window(frames: DataFrame, codec: FeatureCodec, query: SketchQuery, with_picks: bool, time: str, cutoff: int | None) -> DataFrame:
    words, m = codec.columns(), len(query.sketches)
    rows = frames.select("series_id", "t", *([time] if time != "t" else []), *(sketch_distance(codec, words, s).alias(f"d{j}") for j, s in enumerate(query.sketches)))
    reach = Window.partitionBy("series_id").orderBy(time).rangeBetween(Window.unboundedPreceding if query.max_gap is None else -query.max_gap, -1)
    for j in range(m):
        d = F.col(f"d{j}")
        if not j:
            now = F.when(d.isNotNull(), F.struct(d.alias("cum"), F.array("t").alias("picks"))) if with_picks else d
        else:
            best = F.min(f"c{j - 1}").over(reach)
            if with_picks:
                grown = F.struct((best["cum"] + d).alias("cum"), F.concat(best["picks"], F.array("t")).alias("picks"))
                now = F.when(d.isNotNull() & best.isNotNull(), grown)
            else:
                now = best + d
        if cutoff is not None:
            now = F.when((now["cum"] if with_picks else now) <= cutoff, now)
        rows = rows.withColumn(f"c{j}", now)
    last = F.col(f"c{m - 1}")
    out = rows.where(last.isNotNull())
    return out.select("series_id", "t", last["cum"].alias("cum"), last["picks"].alias("picks")) if with_picks else out.select("series_id", "t", last.alias("cum"))


def gap_join(left: DataFrame, right: DataFrame, max_gap: int | None, time: str = "t", key: str = "series_id") -> DataFrame:
    """Pairs of rows with 0 < right.time - left.time <= max_gap, as struct columns l and r.

    Time is cut into buckets of ``max_gap``; a left row reaches its own bucket and the next,
    so that the join is by equality and every pair meets once. Without a limit the key alone joins.
    """
    a = left.select(F.col(key).alias("g_key"), F.struct(*left.columns).alias("l"))
    b = right.select(F.col(key).alias("g_key"), F.struct(*right.columns).alias("r"))
    keys = ["g_key"]
    if max_gap is not None:
        bucket = lambda side: F.floor(F.col(f"{side}.{time}") / max_gap)
        a = a.withColumn("g_bucket", F.explode(F.array(bucket("l"), bucket("l") + 1)))
        b = b.withColumn("g_bucket", bucket("r"))
        keys.append("g_bucket")
    gap = F.col(f"r.{time}") - F.col(f"l.{time}")
    near = (gap > 0) & (gap <= max_gap) if max_gap is not None else gap > 0
    return a.join(b, keys).where(near).select("l", "r")


def _matches(frames: DataFrame, codec: FeatureCodec, sketch: Sketch, segments: DataFrame | None, time: str) -> DataFrame:
    if segments is not None and time == "t":
        return frame_match.pruned(segments, frames, codec, sketch)
    words = codec.columns()
    d = sketch_distance(codec, words, sketch)
    return frames.select("series_id", "t", *([time] if time != "t" else []), d.alias("distance")).where("distance IS NOT NULL")


def _reach(query: SketchQuery) -> int | None:
    """How far after its first frame a chain can end."""
    return None if query.max_gap is None else query.max_gap * (len(query.sketches) - 1)


def _starts(frames: DataFrame, codec: FeatureCodec, query: SketchQuery, segments: DataFrame | None, time: str, cutoff: int | None) -> DataFrame:
    """Frames at which a chain can begin."""
    found = _matches(frames, codec, query.sketches[0], segments, time)
    return found if cutoff is None else found.where(F.col("distance") <= cutoff)


def reachable(frames: DataFrame, starts: DataFrame, reach: int | None, time: str = "t") -> DataFrame:
    """Frames in the windows of length ``reach`` that begin at ``starts``, whole time buckets of them, each once.

    The buckets of the starts are few where the first sketch is selective; a store that is
    partitioned or sorted by series then skips what holds none of them.
    """
    if reach is None:
        return frames.join(starts.select("series_id").distinct(), "series_id", "left_semi")
    width = max(reach, 1)
    bucket = F.floor(F.col(time) / width)
    near = starts.select("series_id", F.explode(F.array(bucket, bucket + 1)).alias("g_bucket")).distinct()
    return frames.withColumn("g_bucket", bucket).join(near, ["series_id", "g_bucket"], "left_semi").drop("g_bucket")


def _steps(frames, codec, query, with_picks, segments, time, cutoff) -> DataFrame:
    keep = ["series_id", "t", *([time] if time != "t" else [])]
    now = None
    for sketch in query.sketches:
        found = _matches(frames, codec, sketch, segments, time)
        if now is None:
            picks = F.array("t").alias("picks")
            now = found.select(*keep, F.col("distance").alias("cum"), *([picks] if with_picks else []))
        else:
            pairs = gap_join(now, found, query.max_gap, time)
            cum = F.col("l.cum") + F.col("r.distance")
            value = F.struct(cum.alias("cum"), F.concat("l.picks", F.array("r.t")).alias("picks")) if with_picks else F.struct(cum.alias("cum"))
            best = pairs.groupBy(*(F.col(f"r.{c}").alias(c) for c in keep)).agg(F.min(value).alias("best"))
            now = best.select(*keep, "best.*")
        if cutoff is not None:
            now = now.where(F.col("cum") <= cutoff)
    return now.drop(time) if time != "t" else now


def distances(frames: DataFrame, codec: FeatureCodec, query: SketchQuery, plan: str = "window", with_picks: bool = False, exclude: Sequence[int] = (), keep_unmatched: bool = False, **options) -> DataFrame:
    """series_id and distance of every series that has a chain; with ``picks`` the frames of its best, earliest first.

    ``keep_unmatched`` adds the other series with a null distance.
    """
    rows = _without(frames, exclude)
    ends = chains(rows, codec, query, plan, with_picks, **options)
    if with_picks:
        best = ends.groupBy("series_id").agg(F.min(F.struct("cum", "picks")).alias("best")).select("series_id", F.col("best.cum").alias("distance"), "best.picks")
    else:
        best = ends.groupBy("series_id").agg(F.min("cum").alias("distance"))
    return rows.select("series_id").distinct().join(best, "series_id", "left") if keep_unmatched else best


def seed_cutoff(frames: DataFrame, codec: FeatureCodec, query: SketchQuery, k: int, parts: int = 16, **options) -> int | None:
    """The kth distance among the series of one hash part in ``parts``: never below the kth of all. None if the part has fewer.

    One row comes to the driver.
    """
    some = frames.where(F.pmod(F.xxhash64("series_id", F.lit("seed")), F.lit(parts)) == 0)
    row = distances(some, codec, query, **options).orderBy("distance").limit(k).agg(F.count("*").alias("n"), F.max("distance").alias("kth")).first()
    return row["kth"] if row["n"] == k else None


def nearest(frames: DataFrame, codec: FeatureCodec, query: SketchQuery, k: int = 10, seed_parts: int | None = None, **options) -> DataFrame:
    """The ``k`` series of least distance, ties by series_id, with rank.

    With ``seed_parts`` a cutoff comes from one such part of the series first, and every
    chain dearer than it is dropped at the step that makes it so.
    """
    if seed_parts:
        options = options | {"cutoff": seed_cutoff(frames, codec, query, k, seed_parts, **options)}
    return knn.top(distances(frames, codec, query, **options), k)


def within(frames: DataFrame, codec: FeatureCodec, query: SketchQuery, radius: int, **options) -> DataFrame:
    """All series with a distance of at most ``radius``; dearer chains are dropped at every step."""
    return distances(frames, codec, query, cutoff=radius, **options)


def work(frames: DataFrame, codec: FeatureCodec, query: SketchQuery) -> DataFrame:
    """Per step, what the plans do: matches of an independent scan, frames that 'incremental' looks at, ends of chains so far."""
    spark, out, now = frames.sparkSession, [], None
    everything = frames.count()
    near = stage(reachable(frames, _starts(frames, codec, query, None, "t", None), _reach(query)), "near")
    tested = near.count()
    for j, sketch in enumerate(query.sketches):
        matches = _matches(frames, codec, sketch, None, "t")
        if now is None:
            now = matches.select("series_id", "t", F.col("distance").alias("cum"))
        else:
            pairs = gap_join(now, _matches(near, codec, sketch, None, "t"), query.max_gap)
            now = pairs.groupBy(F.col("r.series_id").alias("series_id"), F.col("r.t").alias("t")).agg(F.min(F.col("l.cum") + F.col("r.distance")).alias("cum"))
        now = stage(now, "work")
        out.append((j + 1, everything, matches.count(), tested if j else everything, now.count()))
    return spark.createDataFrame(out, "step int, frames long, scan_matches long, frames_tested long, survivors long")
