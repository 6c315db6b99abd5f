"""Envelopes: runs of similar frames as (pattern, fixed mask), and the bounds they give.

Columns of a segment: series_id, seg_id (from 1), t_from, t_to, n, flex (unfixed bits),
p0.. (pattern: the first frame) and m0.. (fixed bits, those that all frames share).
"""

from __future__ import annotations

from collections.abc import Mapping, Sequence
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from catseries.functions import distance
from catseries.functions.codec import FeatureCodec
from catseries.functions.predicates import Sketch

DEFAULT_FLEX = 8


def patterns(codec: FeatureCodec, prefix: str = "") -> list[Column]:
    return [F.col(f"{prefix}p{i}") for i in range(codec.n_words)]


def masks(codec: FeatureCodec, prefix: str = "") -> list[Column]:
    return [F.col(f"{prefix}m{i}") for i in range(codec.n_words)]


def _check(codec: FeatureCodec, max_flex: int) -> None:
    if not 0 <= max_flex <= sum(u.bit_count() for u in codec.used):
        raise ValueError(f"max_flex {max_flex} is outside 0..{sum(u.bit_count() for u in codec.used)}")


def of_group(frames: DataFrame, codec: FeatureCodec, keys: Sequence[str], order: str = "t") -> DataFrame:
    """One envelope for each group of frames, whatever their order: a bit is fixed if AND and OR agree on it.

    The pattern is the frame with the smallest ``order``. All aggregates combine before the shuffle.
    """
    per_word = [
        part
        for i, w in enumerate(codec.words)
        for part in (
            F.min_by(w, order).alias(f"p{i}"),
            (F.bit_or(w).bitwiseXOR(F.bit_and(w))).bitwiseXOR(F.lit(-1).cast("long")).bitwiseAND(F.lit(codec.used[i]).cast("long")).alias(f"m{i}"),
        )
    ]
    out = frames.groupBy(*keys).agg(F.count("*").alias("n"), *per_word)
    return out.withColumn("flex", flexible(codec, masks(codec)))


def of_group_arrow(frames: DataFrame, codec: FeatureCodec, keys: Sequence[str], order: str = "t") -> DataFrame:
    """``of_group`` on Arrow tables, a group at a time: a cross-check, since a group must fit one task."""
    words, used = codec.words, np.array(codec.used, np.int64)

    def run(table: pa.Table) -> pa.Table:
        x = np.stack([table.column(w).to_numpy() for w in words], axis=1)
        first = x[int(np.argmin(table.column(order).to_numpy()))]
        fixed = used & ~(np.bitwise_or.reduce(x) ^ np.bitwise_and.reduce(x))
        made = [len(x), *first.tolist(), *fixed.tolist(), int(np.bitwise_count(used ^ fixed).sum())]
        return pa.table({**{k: table.column(k)[:1] for k in keys}, **{n: pa.array([v], pa.int64()) for n, v in zip(names, made, strict=True)}})

    names = ["n", *(f"p{i}" for i in range(len(words))), *(f"m{i}" for i in range(len(words))), "flex"]
    shape = ", ".join([f"{k} {frames.schema[k].dataType.simpleString()}" for k in keys] + [f"{n} long" for n in names])
    return frames.select(*keys, order, *words).groupBy(*keys).applyInArrow(run, shape)


def flexible(codec: FeatureCodec, fixed: Sequence[Column]) -> Column:
    used = [F.lit(u).cast("long") for u in codec.used]
    return reduce(lambda a, b: a + b, [F.bit_count(u.bitwiseXOR(f.bitwiseAND(u))).cast("long") for u, f in zip(used, fixed, strict=True)])


def bound(codec: FeatureCodec, example: Sequence[int], subspace=None, prefix: str = "") -> Column:
    """At most the distance of ``example`` to any frame of the envelope."""
    gaps = [m.bitwiseAND(p.bitwiseXOR(e)) for m, p, e in zip(masks(codec, prefix), patterns(codec, prefix), distance.literal(example), strict=True)]
    return distance.count_hit_features(codec, gaps, subspace)


def block_distance(codec: FeatureCodec, a: str = "a_", b: str = "b_", subspace=None) -> Column:
    """Distance of two envelopes: features on which bits fixed in both differ."""
    gaps = [p.bitwiseXOR(q).bitwiseAND(m).bitwiseAND(n) for p, q, m, n in zip(patterns(codec, a), patterns(codec, b), masks(codec, a), masks(codec, b), strict=True)]
    return distance.count_hit_features(codec, gaps, subspace)


def may_match(codec: FeatureCodec, clause: Mapping[str, Sequence[int]] | None, mode: str = "tight") -> Column:
    """False only if no frame of the envelope can be in the allowed states.

    ``loose``: a feature with any unfixed bit passes. ``tight``: some allowed state agrees with all its fixed bits.
    """
    if mode not in ("loose", "tight"):
        raise ValueError(mode)
    p, m, parts = patterns(codec), masks(codec), []
    for name, states in (clause or {}).items():
        s = codec.slot(name)
        bits = F.lit(s.bits).cast("long")
        if mode == "loose":
            parts.append((m[s.word].bitwiseAND(bits) != bits) | codec.state(p, name).isin(*states))
        else:
            agree = [p[s.word].bitwiseXOR(F.lit(x << s.offset).cast("long")).bitwiseAND(m[s.word]).bitwiseAND(bits) == 0 for x in sorted(set(states))]
            parts.append(reduce(lambda a, b: a | b, agree))
    return reduce(lambda a, b: a & b, parts) if parts else F.lit(True)


def survives(codec: FeatureCodec, sketch: Sketch, mode: str = "tight") -> Column:
    """Whether a run can hold a frame that matches ``sketch``."""
    if sketch.absent:
        return F.lit(False)
    keep = may_match(codec, sketch.clause, mode)
    if sketch.example is not None and sketch.tol is not None:
        keep = keep & (bound(codec, sketch.example, sketch.subspace) <= sketch.tol)
    return keep


def segment(frames: DataFrame, codec: FeatureCodec, max_flex: int = DEFAULT_FLEX, engine: str = "arrow", chunk_len: int | None = None) -> DataFrame:
    """Greedy runs of each series: a run grows until more than ``max_flex`` used bits would differ from its first frame.

    ``engine``: 'native' folds a sorted array in the JVM, 'arrow' works on arrays of words
    in Python, 'lag' (max_flex 0 only) is windows alone. ``chunk_len`` cuts long series
    at multiples of it, so that several tasks share one; every bound still holds.
    Null words do not occur (frames are packed); no rows give no rows.
    """
    _check(codec, max_flex)
    part = F.floor((F.col("t") - 1) / chunk_len) if chunk_len else F.lit(0)
    rows = frames.select("series_id", part.cast("long").alias("chunk"), "t", *codec.words)
    if engine == "lag":
        if max_flex:
            raise ValueError("engine 'lag' is for max_flex 0")
        runs = _collapse(rows, codec)
    elif engine == "native":
        runs = _fold(rows, codec, max_flex)
    elif engine == "arrow":
        runs = _arrow(rows, codec, max_flex)
    else:
        raise ValueError(engine)
    order = Window.partitionBy("series_id").orderBy("t_from")
    shape = ["t_from", "t_to", "n", "flex", *(f"p{i}" for i in range(codec.n_words)), *(f"m{i}" for i in range(codec.n_words))]
    return runs.select("series_id", F.row_number().over(order).cast("long").alias("seg_id"), *shape)


def _collapse(rows: DataFrame, codec: FeatureCodec) -> DataFrame:
    order = Window.partitionBy("series_id", "chunk").orderBy("t")
    new = reduce(lambda a, b: a | b, [F.lag(w).over(order).isNull() | (F.lag(w).over(order) != F.col(w)) for w in codec.words])
    marked = rows.withColumn("run", F.sum(new.cast("long")).over(order))
    out = marked.groupBy("series_id", "chunk", "run").agg(F.min("t").alias("t_from"), F.max("t").alias("t_to"), F.count("*").alias("n"), *(F.min(w).alias(f"p{i}") for i, w in enumerate(codec.words)))
    return out.withColumns({"flex": F.lit(0).cast("long"), **{f"m{i}": F.lit(u).cast("long") for i, u in enumerate(codec.used)}})


def _fold(rows: DataFrame, codec: FeatureCodec, max_flex: int) -> DataFrame:
    shape = ["t_from", "t_to", "n", "flex", *(f"p{i}" for i in range(codec.n_words)), *(f"m{i}" for i in range(codec.n_words))]
    run_type = "struct<" + ",".join(f"{c}:bigint" for c in shape) + ">"
    used = [F.lit(u).cast("long") for u in codec.used]

    def opened(f: Column) -> Column:
        one = F.lit(1).cast("long")
        values = [f["t"], f["t"], one, F.lit(0).cast("long"), *(f[w] for w in codec.words), *used]
        return F.struct(*(v.alias(c) for v, c in zip(values, shape, strict=True)))

    def step(state: Column, f: Column) -> Column:
        run = state["run"]
        fixed = [run[f"m{i}"].bitwiseAND(run[f"p{i}"].bitwiseXOR(f[w]).bitwiseXOR(F.lit(-1).cast("long"))) for i, w in enumerate(codec.words)]
        flex = flexible(codec, fixed)
        grown = F.struct(*(v.alias(c) for v, c in zip([run["t_from"], f["t"], run["n"] + 1, flex, *(run[f"p{i}"] for i in range(codec.n_words)), *fixed], shape, strict=True)))
        started, fits = run.isNotNull(), flex <= max_flex
        done = F.when(started & ~fits, F.concat(state["done"], F.array(run))).otherwise(state["done"])
        return F.struct(done.alias("done"), F.when(started & fits, grown).otherwise(opened(f)).alias("run"))

    start = F.struct(F.array().cast(f"array<{run_type}>").alias("done"), F.lit(None).cast(run_type).alias("run"))
    listed = rows.groupBy("series_id", "chunk").agg(F.array_sort(F.collect_list(F.struct("t", *codec.words))).alias("frames"))
    runs = F.aggregate("frames", start, step, lambda s: F.concat(s["done"], F.array(s["run"])))
    return listed.select("series_id", F.inline(runs))


def cut(words: np.ndarray, used: Sequence[int], max_flex: int) -> np.ndarray:
    """Starts of the greedy runs over frames (rows of ``words``), one vector step for each run and doubling of its length."""
    n, starts, start = len(words), [], 0
    mask = np.array(used, np.int64)
    while start < n:
        starts.append(start)
        span, seen = 32, np.zeros(words.shape[1], np.int64)
        at = start + 1
        while at < n:
            stop = min(n, at + span)
            differs = np.bitwise_or.accumulate((words[at:stop] ^ words[start]) & mask, axis=0) | seen
            over = np.bitwise_count(differs).sum(1) > max_flex
            if over.any():
                at += int(over.argmax())
                break
            seen, at, span = differs[-1], stop, span * 2
        start = at
    return np.array(starts, np.int64)


def _arrow(rows: DataFrame, codec: FeatureCodec, max_flex: int) -> DataFrame:
    words, used = codec.words, codec.used
    names = ["series_id", "t_from", "t_to", "n", "flex", *(f"p{i}" for i in range(len(words))), *(f"m{i}" for i in range(len(words)))]

    def run(table: pa.Table) -> pa.Table:
        table = table.sort_by("t")
        x = np.stack([table.column(w).to_numpy() for w in words], axis=1)
        t = table.column("t").to_numpy()
        starts = cut(x, used, max_flex)
        ends = np.append(starts[1:], len(x)) - 1
        first = x[starts]
        differs = np.bitwise_or.reduceat((x ^ np.repeat(first, ends - starts + 1, axis=0)) & np.array(used), starts, axis=0)
        columns = [np.full(len(starts), table.column("series_id")[0].as_py()), t[starts], t[ends], ends - starts + 1, np.bitwise_count(differs).sum(1).astype(np.int64), *first.T, *(np.array(used) & ~differs).T]
        return pa.table({n: pa.array(np.ascontiguousarray(c).astype(np.int64)) for n, c in zip(names, columns, strict=True)})

    return rows.groupBy("series_id", "chunk").applyInArrow(run, ", ".join(f"{n} long" for n in names))


def with_segments(frames: DataFrame, segments: DataFrame) -> DataFrame:
    """Frames with the seg_id of their run: the latest run that starts at or before each. Both sides share one partitioning."""
    starts = segments.select("series_id", F.col("t_from").alias("t"), "seg_id")
    order = Window.partitionBy("series_id").orderBy("t").rowsBetween(Window.unboundedPreceding, 0)
    return frames.join(starts, ["series_id", "t"], "left").withColumn("seg_id", F.last("seg_id", ignorenulls=True).over(order))


def nested(frames: DataFrame, segments: DataFrame, codec: FeatureCodec) -> DataFrame:
    """Segments with ``members``, the frames of the run inside its row: opening a run then needs no join."""
    inside = with_segments(frames, segments).groupBy("series_id", "seg_id").agg(F.array_sort(F.collect_list(F.struct("t", *codec.words))).alias("members"))
    return segments.join(inside, ["series_id", "seg_id"])


def stats(segments: DataFrame) -> DataFrame:
    """Number of runs, frames, mean run length and mean flexible bits; by flex with ``groupBy('flex')`` on the input."""
    return segments.agg(F.count("*").alias("segments"), F.sum("n").alias("frames"), F.avg("n").alias("mean_run"), F.avg("flex").alias("mean_flex"))


def of_frames(codec: FeatureCodec, frames: DataFrame) -> DataFrame:
    """Each frame as a run of its own, all bits fixed: frame-wise operands for block-wise operators."""
    own = {f"p{i}": F.col(w) for i, w in enumerate(codec.words)} | {f"m{i}": F.lit(u).cast("long") for i, u in enumerate(codec.used)}
    return frames.select("series_id", F.col("t").alias("seg_id"), F.col("t").alias("t_from"), F.col("t").alias("t_to"), F.lit(1).cast("long").alias("n"), F.lit(0).cast("long").alias("flex"), *(v.alias(k) for k, v in own.items()))


