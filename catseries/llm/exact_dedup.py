"""Exact duplicates by progressive refinement: length, then prefix hash, then full hash."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from catseries.session import stage

#: Bits of the filter of surviving (length, prefix) groups: eight for each of them between these bounds, 4 MB at most,
#: so it may sit on the driver. Beyond half a million groups more and more rows pass it for nothing but a full hash.
LEAST_FILTER, MOST_FILTER = 1 << 16, 1 << 25
PREFIX_CHARS = 64


def normalised(text: Column) -> Column:
    """Runs of ASCII white space as one space; null as empty."""
    return F.regexp_replace(F.coalesce(text, F.lit("")), "[\\x20\\x09-\\x0D]+", " ")


def _survivor_filter(groups: DataFrame) -> bytes:
    """A bit for every surviving group, at pmod(key, number of bits). A false hit only costs one more full hash."""
    groups = stage(groups, "exact-survivors")
    bits = min(MOST_FILTER, max(LEAST_FILTER, 1 << (8 * groups.count()).bit_length()))
    bit = F.pmod(F.col("g_key"), F.lit(bits))
    words = groups.select(F.floor(bit / 8).alias("at"), F.call_function("shiftleft", F.lit(1), (bit % 8).cast("int")).alias("mask"))
    out = bytearray(bits // 8)
    # at most MOST_FILTER / 8 rows come back, a bound that does not depend on the corpus
    for row in words.groupBy("at").agg(F.bit_or("mask").alias("mask")).toLocalIterator():
        out[row["at"]] = row["mask"]
    return bytes(out)


def _may_survive(key: Column, bits: bytes) -> Column:
    bit = F.pmod(key, F.lit(8 * len(bits)))
    byte = F.substring(F.lit(bits), F.floor(bit / 8).cast("int") + 1, F.lit(1))
    return F.bit_get(F.conv(F.hex(byte), 16, 10).cast("int"), (bit % 8).cast("int")) == 1


def refine(docs: DataFrame, with_digest: bool = False, prefix_chars: int = PREFIX_CHARS) -> DataFrame:
    """Per row of ``docs`` (doc_id, text): doc_id, fingerprint, keep_id, group_size, kept.

    Level 1 counts rows by length and level 2 by prefix hash within a length, in one
    aggregate of two integers a row. Only rows of groups that still hold two rows get
    the full hash (SHA-256 of the normalised text) of level 3. ``with_digest`` asks
    for that hash of every row as ``text_sha256``.

    Nulls: a null text is an empty one. A row with a null doc_id never becomes
    keep_id unless all ids of its group are null; it is kept only then. Rows that
    repeat a doc_id and its text stand or fall together. No rows give no rows.
    Other columns of ``docs`` are not read.
    """
    norm = docs.select("doc_id", normalised(F.col("text")).alias("norm"))
    sized = norm.select("doc_id", "norm", F.length("norm").alias("len"), F.xxhash64(F.substring("norm", 1, prefix_chars)).alias("pre"))
    by_prefix = sized.groupBy("len", "pre").agg(F.count("*").alias("n"))
    bits = _survivor_filter(by_prefix.where("n > 1").select(F.xxhash64("len", "pre").alias("g_key")))

    key = F.xxhash64("len", "pre")
    digest = F.sha2(F.col("norm"), 256)
    alone = F.concat(F.lit("alone "), F.xxhash64("len", "pre", "doc_id").cast("string"))
    rows = sized.select(
        "doc_id",
        F.xxhash64("norm").alias("fingerprint"),
        _may_survive(key, bits).alias("survives"),
        (digest if with_digest else F.when(_may_survive(key, bits), digest).otherwise(alone)).alias("full"),
    )
    rows = stage(rows, "exact-rows")
    groups = rows.where("survives").groupBy("full").agg(F.min("doc_id").alias("keep_id"), F.count("*").alias("group_size"))
    groups = stage(groups.where("group_size > 1"), "exact-groups")
    found = rows.join(groups, "full", "left").select(
        "doc_id",
        "fingerprint",
        F.when(F.col("group_size").isNull(), F.col("doc_id")).otherwise(F.col("keep_id")).alias("keep_id"),
        F.coalesce("group_size", F.lit(1)).cast("long").alias("group_size"),
        *([F.col("full").alias("text_sha256")] if with_digest else []),
    )
    return found.withColumn("kept", F.col("doc_id").eqNullSafe(F.col("keep_id")))


def drop_duplicates(docs: DataFrame) -> DataFrame:
    """The rows of ``docs``, all columns, without those whose text equals that of a smaller doc_id."""
    from catseries.llm.rows import without

    lost = refine(docs).where("not kept").select("doc_id", "fingerprint")
    return without(docs, lost, F.xxhash64(normalised(F.col("text"))))


def keep_one(docs: DataFrame) -> DataFrame:
    """The rows of ``docs``, all columns, exactly one of each group of equal texts: one with the smallest doc_id.

    Unlike ``drop_duplicates`` this also thins rows that repeat a doc_id and its text,
    and groups whose ids are all null.
    """
    from catseries.llm.rows import one_of, without

    found = stage(refine(docs), "exact-found")
    left = without(docs, found.where("not kept").select("doc_id", "fingerprint"), F.xxhash64(normalised(F.col("text"))))
    tied = found.where("kept AND group_size > 1").groupBy("doc_id", "fingerprint").agg(F.count("*").alias("n")).where("n > 1")
    return one_of(left, tied.select("doc_id", "fingerprint"), F.xxhash64(normalised(F.col("text"))))
