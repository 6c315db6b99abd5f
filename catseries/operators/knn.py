"""Top-k with fixed ties."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def top(df: DataFrame, k: int, by: Sequence[str] = ("distance", "series_id")) -> DataFrame:
    """The first ``k`` rows by ``by``, with rank from 1: each task keeps k rows."""
    if k < 1:
        raise ValueError("k below 1")
    return df.orderBy(*by).limit(k).withColumn("rank", F.row_number().over(Window.orderBy(*by)).cast("long"))


def top_per(df: DataFrame, keys: Sequence[str], k: int, by: Sequence[str] = ("distance", "series_id")) -> DataFrame:
    """The first ``k`` rows of each group, with rank from 1."""
    if k < 1:
        raise ValueError("k below 1")
    rank = F.row_number().over(Window.partitionBy(*keys).orderBy(*by))
    return df.withColumn("rank", rank.cast("long")).where(F.col("rank") <= k)
