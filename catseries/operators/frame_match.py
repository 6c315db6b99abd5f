"""Search for single frames that match a sketch: scans, envelope pruning, and other layouts."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from catseries.functions import distance
from catseries.functions.codec import FeatureCodec
from catseries.functions.predicates import Sketch, sketch_distance, sketch_match
from catseries.operators import envelope

FOUND = "series_id", "t", "distance"


def scan(frames: DataFrame, codec: FeatureCodec, sketch: Sketch) -> DataFrame:
    """series_id, t, distance of every matching frame: one pass, no exchange."""
    sketch.checked(codec)
    words = codec.columns()
    return frames.where(sketch_match(codec, words, sketch)).select("series_id", "t", sketch_distance(codec, words, sketch).alias("distance"))


def pruned(segments: DataFrame, frames: DataFrame, codec: FeatureCodec, sketch: Sketch, mode: str = "tight", dense: bool = True) -> DataFrame:
    """The same rows as ``scan``, by way of the runs that can hold them.

    ``frames`` carry seg_id. A run of equal frames (flex 0) is exact: its positions come
    from the run itself if t has no gaps (``dense``). Frames of other surviving runs are
    tested one by one; the join is left to Spark, which broadcasts survivors if they are few.
    """
    sketch.checked(codec)
    alive = segments.where(envelope.survives(codec, sketch, mode))
    value = F.lit(0).cast("long") if sketch.example is None else envelope.bound(codec, sketch.example, sketch.subspace)
    open_runs = alive.where("flex > 0") if dense else alive
    tested = frames.join(open_runs.select("series_id", "seg_id"), ["series_id", "seg_id"], "left_semi")
    found = scan(tested, codec, sketch)
    if not dense:
        return found
    whole = alive.where("flex = 0").select("series_id", F.explode(F.sequence("t_from", "t_to")).alias("t"), value.alias("distance"))
    return found.unionByName(whole)


def in_nested(segments: DataFrame, codec: FeatureCodec, sketch: Sketch, mode: str = "tight") -> DataFrame:
    """``scan`` over segments that hold their frames as ``members``: no join."""
    alive = segments.where(envelope.survives(codec, sketch, mode))
    return scan(alive.select("series_id", F.inline("members")), codec, sketch)


#: Most sketches that are held against every frame in one scan.
MANY = 1000


def scan_many(frames: DataFrame, codec: FeatureCodec, sketches: DataFrame) -> DataFrame:
    """query_id, series_id, t, distance of every match of a table of sketches (query_id, x0.., tol): one scan, the sketches broadcast.

    A table of more than MANY rows is refused: it is to be sent in parts.
    """
    if sketches.limit(MANY + 1).count() > MANY:
        raise ValueError(f"more than {MANY} sketches at once")
    asked = sketches.select("query_id", *(f"x{i}" for i in range(codec.n_words)), "tol")
    d = distance.hamming(codec, codec.columns(), [F.col(f"x{i}") for i in range(codec.n_words)])
    met = frames.crossJoin(F.broadcast(asked)).select("query_id", "series_id", "t", d.alias("distance"), "tol")
    return met.where("distance <= tol").drop("tol")


def dictionary(frames: DataFrame, codec: FeatureCodec) -> DataFrame:
    """Distinct words with ``postings``, the places of each. A word with very many places gets several rows by ``part``."""
    part = F.pmod(F.xxhash64("series_id"), F.lit(64))
    places = frames.groupBy(*codec.words, part.alias("part")).agg(F.collect_list(F.struct("series_id", "t")).alias("postings"))
    return places


def by_dictionary(words: DataFrame, codec: FeatureCodec, sketch: Sketch) -> DataFrame:
    """``scan`` over a dictionary: distinct words are tested, hits are unfolded."""
    sketch.checked(codec)
    columns = codec.columns()
    hits = words.where(sketch_match(codec, columns, sketch)).select(sketch_distance(codec, columns, sketch).alias("distance"), F.explode("postings").alias("place"))
    return hits.select("place.series_id", "place.t", "distance")


def identical_groups(frames: DataFrame, codec: FeatureCodec, subspace=None) -> DataFrame:
    """Frames at distance 0 of each other in the subspace, as groups: masked words k0.., frames, pairs. No pair is formed."""
    keys = [k.alias(f"k{i}") for i, k in enumerate(distance.masked(codec, codec.columns(), subspace))]
    out = frames.groupBy(*keys).agg(F.count("*").alias("frames"))
    return out.withColumn("pairs", (F.col("frames") * (F.col("frames") - 1) / 2).cast("long"))


def identical_pairs(frames: DataFrame, codec: FeatureCodec, subspace=None) -> DataFrame:
    """Words that agree in the subspace, as links: every word with the least word of its group, and the frames of each.

    Equal frames are grouped first, then words by their masked bits, so a group of n words gives n - 1 links
    and no pair is formed; two words agree if they are linked with the same one.
    """
    own = F.struct(*codec.words)
    distinct = frames.groupBy(*codec.words).agg(F.count("*").alias("frames"))
    keyed = distinct.select(*(k.alias(f"k{i}") for i, k in enumerate(distance.masked(codec, codec.columns(), subspace))), own.alias("word"), "frames")
    keys = [c for c in keyed.columns if c.startswith("k")]
    # the least word of each group is found by a partial aggregate, so a large group does not meet in one task before the join
    least = keyed.groupBy(*keys).agg(F.min(F.struct("word", "frames")).alias("least"))
    linked = keyed.join(least, keys).where(F.col("word") != F.col("least.word"))
    return linked.select(*(F.col(f"least.word.{w}").alias(f"a_{w}") for w in codec.words), F.col("least.frames").alias("a_frames"), *(F.col(f"word.{w}").alias(f"b_{w}") for w in codec.words), F.col("frames").alias("b_frames"))


def nearest(frames: DataFrame, codec: FeatureCodec, sketch: Sketch, k: int) -> DataFrame:
    """The ``k`` matching frames of least distance, ties by (series_id, t)."""
    if k < 1:
        raise ValueError("k below 1")
    return scan(frames, codec, sketch).orderBy("distance", "series_id", "t").limit(k)


#: Successive words by which places of a sequence are looked up.
ANCHOR = 4


def _collapsed(frames: DataFrame, codec: FeatureCodec) -> DataFrame:
    """series_id, n, words of every series, where equal frames in a row are one; word i as a struct of the frame's words."""
    order = Window.partitionBy("series_id").orderBy("t")
    new = reduce(lambda a, b: a | b, [~F.lag(w).over(order).eqNullSafe(F.col(w)) for w in codec.words])
    kept = frames.withColumn("new", new).where("new")
    listed = kept.groupBy("series_id").agg(F.array_sort(F.collect_list(F.struct("t", *codec.words))).alias("b"))
    words = F.transform("b", lambda b: F.struct(*(b[w].alias(w) for w in codec.words)))
    return listed.select("series_id", F.size("b").alias("n"), words.alias("words"))


def sequences(frames: DataFrame, queries: DataFrame, codec: FeatureCodec) -> DataFrame:
    """query_id, series_id, at: where a series of ``queries`` stands in one of ``frames`` at warped distance 0.

    Warping at no cost only repeats equal frames, so both sides are collapsed and compared
    as lists. Places come from an equality join on the hash of ANCHOR words (of all, in a
    shorter query); the whole query is then held against the series there.
    """
    series, asked = _collapsed(frames, codec), _collapsed(queries, codec)
    lengths = F.least(F.lit(ANCHOR), F.col("n"))
    asked = asked.select(F.col("series_id").alias("query_id"), F.col("n").alias("q_n"), F.col("words").alias("q_words"), lengths.alias("width"), F.xxhash64(F.slice("words", F.lit(1), lengths)).alias("anchor"))
    widths = [r["width"] for r in asked.select("width").distinct().collect()]  # at most ANCHOR numbers
    found = []
    for width in widths:
        # hashes are joined first; the list of a series goes along with hits only
        places = F.when(F.col("n") >= width, F.transform(F.sequence(F.lit(1), F.col("n") - width + 1), lambda at: F.struct(at.alias("at"), F.xxhash64(F.slice(F.col("words"), at, F.lit(width))).alias("anchor"))))
        hashed = series.select("series_id", F.inline(places))
        hits = hashed.join(asked.where(F.col("width") == width), "anchor").select("series_id", "at", "query_id", "q_n", "q_words")
        found.append(hits.join(series.select("series_id", "words"), "series_id").where(F.slice("words", F.col("at"), F.col("q_n")) == F.col("q_words")))
    if not found:
        return frames.sparkSession.createDataFrame([], "query_id long, series_id long, at long")
    return reduce(DataFrame.unionByName, found).select("query_id", "series_id", F.col("at").cast("long").alias("at"))
