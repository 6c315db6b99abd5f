"""Sketches: what a user asks of a frame, compiled to columns."""

from __future__ import annotations

from collections.abc import Mapping, Sequence
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from catseries.functions import distance
from catseries.functions.codec import FeatureCodec


@dataclass(frozen=True)
class Sketch:
    """A partial snapshot. Every part may be missing: ``example`` (words of a frame) with ``subspace`` (features that
    count; None: all), ``tol`` (largest distance; None: any) and ``clause`` (feature -> allowed states; None: any frame).
    With ``absent`` the frame to compare with does not exist, and nothing matches."""

    example: tuple[int, ...] | None = None
    subspace: frozenset[str] | None = None
    tol: int | None = None
    clause: Mapping[str, Sequence[int]] | None = None
    absent: bool = False

    def checked(self, codec: FeatureCodec) -> Sketch:
        if self.example is not None and len(self.example) != codec.n_words:
            raise ValueError(f"the example has {len(self.example)} words, frames have {codec.n_words}")
        if self.tol is not None and self.tol < 0:
            raise ValueError("negative tolerance")
        for name, states in (self.clause or {}).items():
            if not states or any(not 0 <= s < codec.slot(name).states for s in states):
                raise ValueError(f"states {list(states)} of {name}")
        for name in self.subspace or ():
            codec.slot(name)
        return self

    @staticmethod
    def from_frame(frames: DataFrame, codec: FeatureCodec, series_id: int, t: int, **rest) -> Sketch:
        """The sketch whose example is the frame at (series_id, t)."""
        return Sketch.from_frames(frames, codec, series_id, [t], **rest)[0]

    @staticmethod
    def from_frames(frames: DataFrame, codec: FeatureCodec, series_id: int, ts: Sequence[int], must_exist: bool = True, **rest) -> tuple[Sketch, ...]:
        """The sketches whose examples are the frames of a series at ``ts``, read together. Without ``must_exist`` one of no frame matches nothing."""
        rows = frames.where((F.col("series_id") == series_id) & F.col("t").isin(*ts)).select("t", *codec.words).collect()
        found = {row["t"]: tuple(row)[1:] for row in rows}
        for t in ts:
            if must_exist and t not in found:
                raise ValueError(f"no frame ({series_id}, {t})")
        return tuple(Sketch(example=found[t], **rest) if t in found else Sketch(absent=True, **rest) for t in ts)


@dataclass(frozen=True)
class SketchQuery:
    """Sketches in time order; two chosen frames are at most ``max_gap`` apart (None: any later frame)."""

    sketches: tuple[Sketch, ...]
    max_gap: int | None = 24

    def checked(self, codec: FeatureCodec) -> SketchQuery:
        if not self.sketches:
            raise ValueError("no sketches")
        if self.max_gap is not None and self.max_gap < 1:
            raise ValueError("max_gap below 1")
        for s in self.sketches:
            s.checked(codec)
        return self


def _all(parts: list[Column]) -> Column:
    return reduce(lambda a, b: a & b, parts) if parts else F.lit(True)


def clause_match(codec: FeatureCodec, words: Sequence[Column], clause: Mapping[str, Sequence[int]] | None) -> Column:
    """Every named feature is in one of its states. Single states of a word are one masked equality."""
    mask, want, parts = [0] * codec.n_words, [0] * codec.n_words, []
    for name, states in (clause or {}).items():
        slot = codec.slot(name)
        if len(set(states)) == 1:
            mask[slot.word] |= slot.bits
            want[slot.word] |= next(iter(states)) << slot.offset
        elif len(set(states)) < slot.states:
            parts.append(codec.state(words, name).isin(*sorted(set(states))))
    single = [words[w].bitwiseAND(F.lit(m).cast("long")) == F.lit(want[w]).cast("long") for w, m in enumerate(mask) if m]
    return _all(single + parts)


def sketch_match(codec: FeatureCodec, words: Sequence[Column], sketch: Sketch) -> Column:
    if sketch.absent:
        return F.lit(False)
    parts = [clause_match(codec, words, sketch.clause)] if sketch.clause else []
    if sketch.example is not None and sketch.tol is not None:
        parts.append(distance.within(codec, words, distance.literal(sketch.example), sketch.subspace, sketch.tol))
    return _all(parts)


def sketch_distance(codec: FeatureCodec, words: Sequence[Column], sketch: Sketch) -> Column:
    """Distance of a matching frame, 0 where there is no example; null stands for infinite."""
    value = F.lit(0).cast("long") if sketch.example is None else distance.masked_hamming(codec, words, distance.literal(sketch.example), sketch.subspace)
    return F.when(sketch_match(codec, words, sketch), value)
