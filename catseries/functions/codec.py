"""Frames as bit words: features laid out from bit 0 upward, packed by shifts and masks.

A feature with 2 states has one bit, with 3 or 4 two, with 5 to 8 three. No feature
crosses a word, and a word holds at most 62 bits, so that it stays positive as BIGINT.
"""

from __future__ import annotations

from collections.abc import Iterable, Sequence
from dataclasses import dataclass
from functools import cached_property, reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

WORD_BITS = 62


@dataclass(frozen=True)
class FeatureSpec:
    name: str
    states: int

    @property
    def width(self) -> int:
        if not 2 <= self.states <= 8:
            raise ValueError(f"{self.name}: {self.states} states; 2 to 8 are possible")
        return (self.states - 1).bit_length()


@dataclass(frozen=True)
class Slot:
    """Where a feature lies."""

    word: int
    offset: int
    width: int
    states: int

    @property
    def bits(self) -> int:
        return ((1 << self.width) - 1) << self.offset


class FeatureCodec:
    """The layout of one kind of frame."""

    def __init__(self, specs: Iterable[FeatureSpec]) -> None:
        self.specs = tuple(specs)
        self.slots: dict[str, Slot] = {}
        word = offset = 0
        for spec in self.specs:
            if spec.name in self.slots:
                raise ValueError(f"feature {spec.name} twice")
            if offset + spec.width > WORD_BITS:
                word, offset = word + 1, 0
            self.slots[spec.name] = Slot(word, offset, spec.width, spec.states)
            offset += spec.width
        if not self.slots:
            raise ValueError("no features")
        self.n_words = word + 1

    @cached_property
    def words(self) -> list[str]:
        return [f"w{i}" for i in range(self.n_words)]

    @cached_property
    def names(self) -> list[str]:
        return [s.name for s in self.specs]

    @cached_property
    def used(self) -> list[int]:
        """Mask of the bits in use, by word."""
        return [sum(s.bits for s in self.slots.values() if s.word == w) for w in range(self.n_words)]

    def slot(self, name: str) -> Slot:
        try:
            return self.slots[name]
        except KeyError:
            raise ValueError(f"unknown feature {name}") from None

    def low_masks(self, subspace: Iterable[str] | None = None) -> list[dict[int, int]]:
        """By word: width -> mask of the lowest bit of every feature of the subspace that is so wide."""
        out: list[dict[int, int]] = [{} for _ in range(self.n_words)]
        for name in self.names if subspace is None else subspace:
            s = self.slot(name)
            out[s.word][s.width] = out[s.word].get(s.width, 0) | 1 << s.offset
        return out

    def encode(self, states: dict[str, int]) -> tuple[int, ...]:
        """Words of one frame; features that are not named are 0."""
        words = [0] * self.n_words
        for name, state in states.items():
            s = self.slot(name)
            if not 0 <= state < s.states:
                raise ValueError(f"{name} has no state {state}")
            words[s.word] |= state << s.offset
        return tuple(words)

    def pack(self, df: DataFrame, prefix: str = "f_", keep: Sequence[str] = ("series_id", "t")) -> DataFrame:
        """Feature columns ``f_<name>`` to words, beside the columns ``keep``.

        The words come out of a generator: Spark then computes them once a row, and does
        not write the expressions of all features into every place where a word is used.
        """
        words = F.struct(*(self.packed(w, lambda n: F.col(prefix + n)).alias(self.words[w]) for w in range(self.n_words)))
        return df.select(*keep, F.inline(F.array(words)))

    def packed(self, word: int, column) -> Column:
        parts = [F.shiftleft(column(n).cast("long"), s.offset) if s.offset else column(n).cast("long") for n, s in self.slots.items() if s.word == word]
        return reduce(lambda a, b: a.bitwiseOR(b), parts)

    def state(self, words: Sequence[Column], name: str) -> Column:
        s = self.slot(name)
        return F.shiftrightunsigned(words[s.word], s.offset).bitwiseAND(F.lit((1 << s.width) - 1))

    def unpack(self, df: DataFrame, prefix: str = "f_", keep: Sequence[str] = ("series_id", "t")) -> DataFrame:
        columns = [F.col(w) for w in self.words]
        return df.select(*keep, *(self.state(columns, n).cast("int").alias(prefix + n) for n in self.names))

    def columns(self, prefix: str = "") -> list[Column]:
        """The word columns, each name after ``prefix``."""
        return [F.col(prefix + w) for w in self.words]


def band(value: Column, low, high) -> Column:
    """0 below ``low``, 1 below ``high``, else 2."""
    return F.when(value < low, 0).when(value < high, 1).otherwise(2)


def quantile_cuts(df: DataFrame, columns: Sequence[str], probabilities: Sequence[float], exact: bool = False) -> dict[str, list[float]]:
    """Cuts of each column at the given probabilities: one pass, approximate unless ``exact``."""
    at = F.array(*map(F.lit, probabilities))
    row = df.agg(*((F.percentile(c, at) if exact else F.percentile_approx(c, list(probabilities))).alias(c) for c in columns)).first()
    return {c: list(row[c]) for c in columns}
