"""Hamming distances of packed frames, as columns that stay in generated code."""

from __future__ import annotations

from collections.abc import Iterable, Sequence
from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F

from catseries.functions.codec import FeatureCodec

Words = Sequence[Column]


def literal(words: Sequence[int]) -> list[Column]:
    return [F.lit(w).cast("long") for w in words]


def fold(x: Column, low: dict[int, int]) -> Column:
    """The lowest bit of each feature is set if any of its bits is; ``low`` has the lowest bits by width."""
    parts = []
    for width, mask in sorted(low.items()):
        spread = reduce(lambda a, b: a.bitwiseOR(b), [x, *(F.shiftrightunsigned(x, k) for k in range(1, width))])
        parts.append(spread.bitwiseAND(F.lit(mask).cast("long")))
    return reduce(lambda a, b: a.bitwiseOR(b), parts)


def count_hit_features(codec: FeatureCodec, words: Words, subspace: Iterable[str] | None = None) -> Column:
    """How many features of the subspace have any bit set. Words without such a feature are not read."""
    counts = [F.bit_count(fold(words[w], low)).cast("long") for w, low in enumerate(codec.low_masks(subspace)) if low]
    return reduce(lambda a, b: a + b, counts) if counts else F.lit(0).cast("long")


def masked_hamming(codec: FeatureCodec, a: Words, b: Words, subspace: Iterable[str] | None = None) -> Column:
    """How many features of the subspace differ."""
    return count_hit_features(codec, [x.bitwiseXOR(y) for x, y in zip(a, b, strict=True)], subspace)


def hamming(codec: FeatureCodec, a: Words, b: Words) -> Column:
    return masked_hamming(codec, a, b)


def identical(codec: FeatureCodec, a: Words, b: Words, subspace: Iterable[str] | None = None) -> Column:
    """Distance 0, as equality of masked words, by which Spark can hash and join."""
    return reduce(lambda p, q: p & q, [x == y for x, y in zip(masked(codec, a, subspace), masked(codec, b, subspace), strict=True)])


def masked(codec: FeatureCodec, words: Words, subspace: Iterable[str] | None = None) -> list[Column]:
    """The words of the subspace with all other bits cleared."""
    keep = [sum(codec.slot(n).bits for n in (codec.names if subspace is None else subspace) if codec.slot(n).word == w) for w in range(codec.n_words)]
    return [words[w].bitwiseAND(F.lit(m).cast("long")) for w, m in enumerate(keep) if m] or [F.lit(0).cast("long")]


def within(codec: FeatureCodec, a: Words, b: Words, subspace: Iterable[str] | None, tolerance: int) -> Column:
    """Distance of at most ``tolerance``."""
    return identical(codec, a, b, subspace) if tolerance == 0 else masked_hamming(codec, a, b, subspace) <= tolerance
