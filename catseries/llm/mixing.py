"""Mixing sources to target weights by Efraimidis-Spirakis keys, in DataFrame functions only."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from catseries.llm.rows import numbered, sized
from catseries.session import stage

MOST_EPOCHS = 3  # a source gives at most so many times its own size
BIN_ROWS = 200  # documents of one bin, about, if all were of one source
SUPER_BINS = 1000  # bins of one super bin


def words(text: Column) -> Column:
    return F.regexp_count(F.coalesce(text, F.lit("")), F.lit("[^\\x20\\x09-\\x0D]+")).cast("long")


def quality(text: Column, size: Column) -> Column:
    """Weight of a document in (0, 1]: the share of its characters that are letters, times 1 if its words are of common
    length (3 to 12 characters each with their space), else times 0.5; at least 0.05, and that for an empty text."""
    chars = F.length(F.coalesce(text, F.lit("")))
    letters = F.length(F.regexp_replace(F.coalesce(text, F.lit("")), "[\\x00-\\x40\\x5B-\\x60\\x7B-\\x7F]+", ""))
    common = F.when(chars.between(3 * size, 12 * size), 1.0).otherwise(0.5)
    return F.greatest(F.lit(0.05), common * letters / F.greatest(chars, F.lit(1)))


def sampling_key(doc_id: Column, text: Column, weight: Column, seed: int) -> Column:
    """-ln(u) / weight, with u in (0, 1) from a hash of the id, or of the text where that is null: the smallest keys are a weighted sample without replacement."""
    digest = F.md5(F.concat_ws(":", F.coalesce(doc_id.cast("string"), F.md5(F.coalesce(text, F.lit("")))), F.lit(str(seed))))
    u = (F.conv(F.substring(digest, 1, 12), 16, 10).cast("double") + 0.5) / float(1 << 48)
    return -F.log(u) / weight


def targets(sources: DataFrame) -> DataFrame:
    """source, source_size -> also target: the shares 1, 2, 3, 1, ... of the whole size, at most MOST_EPOCHS sizes each.

    What a full source cannot take is shared again among the others by weight until
    nothing is above its limit. That fixed point is min(weight * level, limit) for one
    level, found by a running sum over sources in the order in which they fill up.
    """
    by_name = Window.orderBy(F.col("source").asc_nulls_last())
    weighed = sources.withColumn("w", (F.row_number().over(by_name) - 1) % 3 + 1).withColumn("limit", MOST_EPOCHS * F.col("source_size"))
    fill = Window.orderBy(F.col("limit") / F.col("w"), F.col("source").asc_nulls_last())
    full_before = F.coalesce(F.sum("limit").over(fill.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    weight_left = F.sum("w").over(fill.rowsBetween(0, Window.unboundedFollowing))
    whole = F.sum("source_size").over(fill.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing))
    levels = weighed.withColumn("level", (whole - full_before) / weight_left).withColumn("at", F.row_number().over(fill))
    holds = F.when(F.col("level") * F.col("w") <= F.col("limit"), F.struct("at", "level"))
    level = F.min(holds).over(Window.orderBy("at").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing))["level"]
    return levels.select("source", "source_size", F.least(F.coalesce(level, F.lit(0.0)) * F.col("w"), F.col("limit").cast("double")).alias("target"))


def _bin(key: Column, bins: int) -> Column:
    return F.least(F.floor((1 - F.exp(-key)) * bins), F.lit(bins - 1)).cast("long")


def plan(measured: DataFrame) -> tuple[DataFrame, int]:
    """(one row per source: source_size, target, epochs and where its fractional selection ends; number of bins).

    ``measured`` has source, place, size, key. Sizes are summed by bins of the key,
    so that a source of any size is summed by many tasks: a running sum over super
    bins, then over the bins of one, and only the one bin in which a source's budget
    ends is put in order document by document.
    """
    bins = max(1, math.ceil(measured.count() / BIN_ROWS))
    binned = measured.withColumn("bin", _bin(F.col("key"), bins))
    sums = stage(binned.groupBy("source", "bin").agg(F.sum("size").alias("size")), "mix-bins")
    super_bin = F.floor(F.col("bin") / SUPER_BINS)
    supers = sums.groupBy("source", super_bin.alias("super")).agg(F.sum("size").alias("super_size"))
    before = Window.partitionBy("source").orderBy("super").rowsBetween(Window.unboundedPreceding, -1)
    supers = supers.withColumn("super_before", F.coalesce(F.sum("super_size").over(before), F.lit(0)))
    sources = sums.groupBy("source").agg(F.sum("size").alias("source_size"))
    goals = targets(sources)
    goals = goals.withColumn("epochs", F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(0).cast("long"))
    goals = stage(goals.withColumn("rest", F.col("target") - F.col("epochs") * F.col("source_size")), "mix-goals")
    # the super bin, then the bin, in which the rest of the budget ends
    same = lambda a, b: a["source"].eqNullSafe(b["source"])
    ends = supers.join(sized(goals), same(supers, goals)).where("super_before <= rest AND rest < super_before + super_size")
    ends = stage(ends.select(goals["source"], "super", "super_before", "rest"), "mix-supers")
    inner = sums.withColumn("super", super_bin).alias("b").join(sized(ends.alias("e")), F.expr("b.source <=> e.source AND b.super = e.super"))
    before = Window.partitionBy("source").orderBy("bin").rowsBetween(Window.unboundedPreceding, -1)
    inner = inner.select("e.source", "bin", "size", "super_before", "rest").withColumn("bin_before", F.col("super_before") + F.coalesce(F.sum("size").over(before), F.lit(0)))
    last = stage(inner.where("bin_before <= rest AND rest < bin_before + size").select("source", "bin", "bin_before", "rest"), "mix-last")
    edge = binned.alias("d").join(sized(last.alias("l")), F.expr("d.source <=> l.source AND d.bin = l.bin"))
    edge = edge.select("l.source", "l.bin", "bin_before", "rest", "d.place", F.col("d.size").alias("size"))
    edge = edge.groupBy("source", "bin", "bin_before", "rest", "place", "size").agg(F.count("*").alias("n"))
    before = Window.partitionBy("source").orderBy("place").rowsBetween(Window.unboundedPreceding, -1)
    edge = edge.withColumn("before", F.col("bin_before") + F.coalesce(F.sum(F.col("size") * F.col("n")).over(before), F.lit(0)))
    # of rows that tie on their place, as many as fit: each of them is taken to the nearest document too
    fits = F.when(F.col("size") == 0, F.col("n")).otherwise(F.least(F.col("n"), F.floor((F.col("rest") - F.col("before")) / F.col("size") + F.lit(0.5)).cast("long")))
    last_fit = F.when(fits > 0, F.struct("place", fits.alias("fits"), F.col("n").alias("tied")))
    cut = edge.groupBy("source").agg(F.max(last_fit).alias("cut"))
    out = goals.join(last.withColumnsRenamed({"source": "last_source", "bin": "last_bin"}), F.col("source").eqNullSafe(F.col("last_source")), "left")
    out = out.join(cut.withColumnRenamed("source", "cut_source"), F.col("source").eqNullSafe(F.col("cut_source")), "left")
    return stage(out.select("source", "source_size", "target", "epochs", goals["rest"], "last_bin", "cut"), "mix-plan"), bins


def _copies(bins: int) -> Column:
    """How often the mix takes a document: whole epochs, and once more if its place lies before the cut of its source, or at it."""
    at = _bin(F.col("key"), bins)
    inside = F.when(F.col("last_bin").isNull(), F.col("rest") > 0).otherwise((at < F.col("last_bin")) | ((at == F.col("last_bin")) & F.coalesce(F.col("place") <= F.col("cut.place"), F.lit(False))))
    return (F.col("epochs") + inside.cast("long")).alias("copies")


def _torn() -> Column:
    """Whether a row ties with others at the cut of its source, of which only some fit."""
    return F.coalesce((F.col("place") == F.col("cut.place")) & (F.col("cut.fits") < F.col("cut.tied")), F.lit(False))


def _some_torn(plans: DataFrame) -> bool:
    return plans.where("cut.fits < cut.tied").limit(1).count() > 0


def _measured(docs: DataFrame, seed: int) -> DataFrame:
    """``docs`` with size, key and place (what rows are put in order by). The generator keeps Spark from computing them anew wherever they are used."""
    text, size = F.col("text"), F.col("size")
    sized_docs = docs.select("*", F.explode(F.array(words(text))).alias("size"))
    keyed = sized_docs.select("*", F.explode(F.array(sampling_key(F.col("doc_id"), text, quality(text, size), seed))).alias("key"))
    place = F.struct("key", F.coalesce("doc_id", F.lit(-(1 << 63))).alias("id"), "size", F.xxhash64("text").alias("print"))
    return keyed.withColumn("place", place)


def mix(docs: DataFrame, seed: int = 1) -> DataFrame:
    """Per row of ``docs`` (doc_id, text, source): doc_id, source, size, source_size, target, copies, taken.

    A source's documents are taken whole ``epochs`` times, then in the order of their
    keys until the rest of its target is reached, to the nearest document.

    Null text has size 0; null source is a source of its own, last in order; a null
    doc_id is drawn by its text and counts as the smallest. Of rows equal in id, text and
    key as many are taken as fit; which of them does not matter, they are the same. No
    rows give no rows. Other columns are not read. Reruns agree.
    """
    measured = _measured(docs.select("doc_id", "text", "source"), seed).select("doc_id", "source", "size", "key", "place")
    measured = stage(measured.withColumn("row_id", F.monotonically_increasing_id()), "mix-sizes")
    plans, bins = plan(measured)
    planned = sized(plans.withColumnRenamed("source", "plan_source"))
    joined = measured.join(planned, F.col("source").eqNullSafe(F.col("plan_source")))
    out = joined.select("doc_id", "source", "size", "source_size", "target", _copies(bins), _torn().alias("torn"), F.col("cut.fits").alias("fits"), "row_id")
    if _some_torn(plans):
        torn = numbered(stage(out.where("torn"), "mix-torn"), ["source"])
        torn = torn.withColumn("copies", F.col("copies") - (F.col("nth") > F.col("fits")).cast("long"))
        out = out.where("NOT torn").unionByName(torn.select(out.columns))
    return out.select("doc_id", "source", "size", "source_size", "target", "copies", (F.col("copies") * F.col("size")).alias("taken"))


def take(docs: DataFrame, seed: int = 1) -> DataFrame:
    """The rows of ``docs``, all columns, each as often as the mix takes it. Texts are not shuffled: only the plan is joined.

    Null texts and sources, null and repeated ids and ties are as in ``mix``; of tied rows
    that differ in other columns any may be the one taken. No rows give no rows.
    """
    slim = docs.select("doc_id", "text", "source")
    plans, bins = plan(stage(_measured(slim, seed).select("source", "size", "key", "place"), "mix-sizes"))
    planned = sized(plans.select(F.struct(*plans.columns).alias("m_plan")))
    held = docs.select(F.struct(*docs.columns).alias("m_doc"))
    joined = held.join(planned, F.col("m_doc.source").eqNullSafe(F.col("m_plan.source")))
    measured = _measured(joined.select("m_doc", "m_doc.doc_id", "m_doc.text", "m_plan.epochs", "m_plan.rest", "m_plan.last_bin", "m_plan.cut"), seed)
    times = measured.select("m_doc", _copies(bins), _torn().alias("torn"), F.col("cut.fits").alias("fits"))
    if _some_torn(plans):
        torn = stage(times.where("torn").withColumn("row_id", F.monotonically_increasing_id()), "mix-torn")
        torn = numbered(torn.withColumn("source", F.col("m_doc.source")), ["source"])
        torn = torn.withColumn("copies", F.col("copies") - (F.col("nth") > F.col("fits")).cast("long"))
        times = times.where("NOT torn").unionByName(torn.select(times.columns))
    return times.where("copies > 0").select("m_doc", F.explode(F.sequence(F.lit(1), F.col("copies").cast("int")))).select("m_doc.*")
