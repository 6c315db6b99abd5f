"""Row filters that several operators share."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from catseries.session import stage

#: Most rows of two integers that are broadcast (32 MB); beyond it the join is left to Spark.
BROADCAST_ROWS = 2_000_000


def sized(small: DataFrame) -> DataFrame:
    """``small``, a staged table, marked for broadcast if its counted rows stay within the bound."""
    return F.broadcast(small) if small.count() <= BROADCAST_ROWS else small


def sampled(df: DataFrame, rows: int, most: int, *key: str) -> DataFrame:
    """``df`` of ``rows`` rows, or about ``most`` of them, chosen by a hash of the columns ``key``.

    The bar is an integer of 62 bits, so it does not fall to zero however many rows there
    are. Rows that repeat the whole key are chosen together.
    """
    if rows <= most:
        return df
    return df.where(F.shiftrightunsigned(F.xxhash64(*key, F.lit("fit")), 2) < F.lit((most << 62) // rows))


def _held(docs: DataFrame, fingerprint: Column) -> DataFrame:
    """The rows of ``docs`` as one struct beside doc_id and a fingerprint, so that no name of theirs can clash."""
    return docs.select(F.struct(*docs.columns).alias("row"), F.col("doc_id").alias("own_id"), fingerprint.alias("own_print"))


def _pairs(some: DataFrame, name: str) -> DataFrame:
    return stage(some.select(F.col("doc_id").alias("id"), F.col("fingerprint").alias("print")).distinct(), name)


_SAME = "own_id <=> id AND own_print = print"


def without(docs: DataFrame, lost: DataFrame, fingerprint: Column) -> DataFrame:
    """``docs`` without the rows whose (doc_id, fingerprint) is in ``lost``; null ids match null ids."""
    return _held(docs, fingerprint).join(sized(_pairs(lost, "lost")), F.expr(_SAME), "left_anti").select("row.*")


def one_of(docs: DataFrame, tied: DataFrame, fingerprint: Column) -> DataFrame:
    """``docs`` with one row for each (doc_id, fingerprint) in ``tied``, all other rows as they are; null ids match null ids."""
    tied = _pairs(tied, "tied")
    if not tied.limit(1).count():
        return docs
    held = _held(docs, fingerprint)
    found = held.join(sized(tied), F.expr(_SAME), "left_semi").groupBy("own_id", "own_print").agg(F.first("row").alias("row"))
    return held.join(sized(tied), F.expr(_SAME), "left_anti").select("row.*").unionByName(found.select("row.*"))


def numbered(rows: DataFrame, keys: list[str]) -> DataFrame:
    """``rows``, a staged table with ``row_id`` (monotonically increasing when it was written), with ``nth`` from 1 within each of ``keys``.

    Copies are counted by written part first, so that a key with any number of rows is
    numbered by as many tasks as wrote it.
    """
    parted = rows.withColumn("row_part", F.shiftright("row_id", 33))
    counts = stage(parted.groupBy(*keys, "row_part").agg(F.count("*").alias("n")), "part-counts")
    before = F.sum("n").over(Window.partitionBy(*keys).orderBy("row_part").rowsBetween(Window.unboundedPreceding, -1))
    counts = counts.select(*(F.col(k).alias(f"c_{k}") for k in keys), F.col("row_part").alias("c_part"), F.coalesce(before, F.lit(0)).alias("before"))
    same = [F.col(k).eqNullSafe(F.col(f"c_{k}")) for k in keys] + [F.col("row_part") == F.col("c_part")]
    inside = F.row_number().over(Window.partitionBy(*keys, "row_part").orderBy("row_id"))
    found = parted.withColumn("inside", inside).join(sized(stage(counts, "parts-before")), reduce(lambda a, b: a & b, same))
    return found.withColumn("nth", F.col("before") + F.col("inside")).select(*rows.columns, "nth")
