"""Clip queries: series that hold the best warped match of an example clip."""

from __future__ import annotations

import heapq
from collections.abc import Callable, Iterator, Sequence
from dataclasses import dataclass
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from catseries.functions.codec import FeatureCodec
from catseries.operators import envelope, knn, warp
from catseries.session import small_batches

DEFAULT_FLEX = 4
GROUP = 32  # series that are aligned together with one query
GROUP_PAIRS = 1 << 13  # series times queries that are aligned together
Blocks = warp.Blocks


@dataclass(frozen=True)
class Clip:
    """A query clip as blocks; small, it travels with the tasks."""

    pattern: np.ndarray
    fixed: np.ndarray

    @staticmethod
    def of_words(codec: FeatureCodec, words: np.ndarray, max_flex: int | None = None) -> Clip:
        """From frames (rows of words): every frame a block, or greedy runs with ``max_flex``."""
        words, used = np.asarray(words, np.int64).reshape(-1, codec.n_words), np.array(codec.used, np.int64)
        if not len(words):
            raise ValueError("empty clip")
        if max_flex is None:
            return Clip(words, np.broadcast_to(used, words.shape))
        starts = envelope.cut(words, codec.used, max_flex)
        lengths = np.diff(np.append(starts, len(words)))
        differs = np.bitwise_or.reduceat((words ^ np.repeat(words[starts], lengths, axis=0)) & used, starts, axis=0)
        return Clip(words[starts], used & ~differs)

    @staticmethod
    def of_series(frames: DataFrame, codec: FeatureCodec, series_id: int, start: int = 1, stop: int | None = None, max_flex: int | None = None) -> Clip:
        """From frames start..stop of a series (one clip on the driver)."""
        rows = frames.where((F.col("series_id") == series_id) & (F.col("t") >= start))
        rows = rows.where(F.col("t") <= stop) if stop else rows
        return Clip.of_words(codec, np.array([tuple(r) for r in rows.orderBy("t").select(*codec.words).collect()]), max_flex)

    @property
    def blocks(self) -> Blocks:
        return self.pattern, self.fixed


def pack_series(segments: DataFrame, codec: FeatureCodec) -> DataFrame:
    """One row a series: series_id, n blocks, pat and fixed (words of all blocks in order). Stored once, read by every query."""
    parts = [f"{k}{i}" for k in "pm" for i in range(codec.n_words)]
    listed = segments.groupBy("series_id").agg(F.array_sort(F.collect_list(F.struct("seg_id", *parts))).alias("b"))
    words = lambda k: F.flatten(F.transform("b", lambda b: F.array(*(b[f"{k}{i}"] for i in range(codec.n_words)))))
    return listed.select("series_id", F.size("b").cast("long").alias("n"), words("p").alias("pat"), words("m").alias("fixed"))


def packed(frames: DataFrame, codec: FeatureCodec, max_flex: int | None = None, engine: str = "arrow") -> DataFrame:
    """``pack_series`` of frames: each a block of its own, or runs with ``max_flex``."""
    segments = envelope.of_frames(codec, frames) if max_flex is None else envelope.segment(frames, codec, max_flex, engine)
    return pack_series(segments, codec)


def _rows(batch: pa.RecordBatch, n_words: int) -> Iterator[tuple[int, Blocks]]:
    """(series_id, blocks) of each row, as views of the batch."""
    ids, columns = batch.column("series_id").to_pylist(), []
    for name in ("pat", "fixed"):
        column = batch.column(name)
        columns.append((column.flatten().to_numpy(), np.concatenate([[0], np.cumsum(column.value_lengths())])))
    for i, series in enumerate(ids):
        yield series, tuple(flat[ends[i] : ends[i + 1]].reshape(-1, n_words) for flat, ends in columns)


def each_series(db: DataFrame, codec: FeatureCodec, kernel: Callable[[Blocks], tuple], schema: str) -> DataFrame:
    """``kernel`` on the blocks of every packed series; ``schema`` are its results' columns after series_id."""
    names = [c.split()[0] for c in schema.split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = [(series, *kernel(blocks)) for series, blocks in _rows(batch, codec.n_words)]
            columns = list(zip(*out, strict=True)) or [()] * (len(names) + 1)
            yield pa.RecordBatch.from_arrays([pa.array([None if x is None else x.item() if hasattr(x, "item") else x for x in c], kind) for c, kind in zip(columns, kinds, strict=True)], names=["series_id", *names])

    kinds = [pa.int64(), *({"long": pa.int64(), "double": pa.float64(), "boolean": pa.bool_()}[c.split()[1]] for c in schema.split(", "))]
    return small_batches(db).select("series_id", "pat", "fixed").mapInArrow(run, "series_id long, " + schema)


def full_distance(db: DataFrame, codec: FeatureCodec, clip: Clip, subspace=None) -> DataFrame:
    """series_id, distance: the whole clip against the whole series."""
    return each_series(db, codec, lambda b: (warp.full(warp.block_costs(codec, b, clip.blocks, subspace)),), "distance long")


def sub_distance(db: DataFrame, codec: FeatureCodec, clip: Clip, cutoff: int | None = None, subspace=None, with_span: bool = False) -> DataFrame:
    """series_id, distance, cells: the clip against the best part of each series.

    ``cutoff`` abandons early: a distance above it is null. ``cells`` counts the cells of
    the cost matrix that were filled. ``with_span`` adds the first and last block of the best part.
    """
    if with_span:
        def spanned(b: Blocks) -> tuple:
            d, first, last = warp.sub_span(warp.block_costs(codec, b, clip.blocks, subspace))
            return (d, first + 1, last + 1) if cutoff is None or d <= cutoff else (None, None, None)

        return each_series(db, codec, spanned, "distance long, first long, last long")
    if cutoff is None:
        return _aligned(db, codec, clip, None, None, subspace)
    return each_series(db, codec, lambda b: warp.sub_pruned(warp.Costs(codec, b, clip.blocks, subspace), cutoff), "distance long, cells long")


def sub_runs(db: DataFrame, codec: FeatureCodec, clip: Clip, subspace=None) -> DataFrame:
    """series_id, distance by the naive way: every contiguous part of every series aligned anew. For short series."""
    return each_series(db, codec, lambda b: (warp.enumerate_subruns(warp.block_costs(codec, b, clip.blocks, subspace)),), "distance long")


def lockstep(db: DataFrame, codec: FeatureCodec, clip: Clip, subspace=None) -> DataFrame:
    """series_id, distance without warping: the best part of equal length; null for shorter series."""
    return each_series(db, codec, lambda b: (warp.lockstep(warp.block_costs(codec, b, clip.blocks, subspace)),), "distance long")


def cheap_bound(db: DataFrame, codec: FeatureCodec, clip: Clip, subspace=None) -> DataFrame:
    """series_id, bound: at most the sub-clip distance, without alignment."""
    return each_series(db, codec, lambda b: (warp.cheap_bound(warp.block_costs(codec, b, clip.blocks, subspace)),), "bound long")


def native_distance(db: DataFrame, codec: FeatureCodec, clip: Clip) -> DataFrame:
    """series_id, distance by two nested folds in the JVM; one word a frame, no Python."""
    if codec.n_words != 1:
        raise ValueError("the native kernel takes frames of one word")
    low, m = codec.low_masks()[0], len(clip.pattern)
    query = F.array(*(F.struct(F.lit(int(p)).cast("long").alias("p"), F.lit(int(f)).cast("long").alias("m")) for (p,), (f,) in zip(clip.pattern.tolist(), clip.fixed.tolist(), strict=True)))

    def hits(x: Column) -> Column:
        parts = [reduce(lambda a, b: a.bitwiseOR(b), [x, *(F.shiftrightunsigned(x, k) for k in range(1, width))]).bitwiseAND(F.lit(mask).cast("long")) for width, mask in low.items()]
        return F.bit_count(reduce(lambda a, b: a.bitwiseOR(b), parts)).cast("long")

    far = F.lit(1 << 40).cast("long")

    def column(prev: Column, block: Column) -> Column:
        cost = lambda q: hits(block["p"].bitwiseXOR(q["p"]).bitwiseAND(block["m"]).bitwiseAND(q["m"]))

        def cell(now: Column, q: Column) -> Column:
            j = F.size(now)
            below = F.when(j == 0, F.lit(0).cast("long")).otherwise(F.least(F.element_at(now, -1), F.element_at(prev, j + 1), F.element_at(prev, F.greatest(j, F.lit(1)))))
            return F.concat(now, F.array(cost(q) + below))

        return F.aggregate(query, F.array().cast("array<bigint>"), cell)

    start = F.struct(F.array_repeat(far, m).alias("column"), far.alias("best"))
    blocks = F.zip_with("pat", "fixed", lambda p, f: F.struct(p.alias("p"), f.alias("m")))

    def step(state: Column, block: Column) -> Column:
        now = column(state["column"], block)
        return F.struct(now.alias("column"), F.least(state["best"], F.element_at(now, -1)).alias("best"))

    return db.select("series_id", F.aggregate(blocks, start, step, lambda s: s["best"]).alias("distance"))


def seed_cutoff(db: DataFrame, codec: FeatureCodec, clip: Clip, k: int, subspace=None) -> int | None:
    """The kth distance among the k series of least wide bound; None if there are fewer. Only k rows come to the driver."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = warp.CostTable(codec, clip.blocks, subspace)
        for batch in batches:
            ids, blocks = zip(*_rows(batch, codec.n_words), strict=True) if batch.num_rows else ((), ())
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(warp.wide_bounds(codec, blocks, clip.blocks, subspace, table), pa.int64())], names=["series_id", "bound"])

    bounds = small_batches(db).select("series_id", "pat", "fixed").mapInArrow(run, "series_id long, bound long")
    seeds = [r["series_id"] for r in bounds.orderBy("bound", "series_id").limit(k).collect()]
    if len(seeds) < k:
        return None
    rows = sub_distance(db.where(F.col("series_id").isin(*seeds)), codec, clip, subspace=subspace).collect()
    return max(r["distance"] for r in rows)


def nearest(db: DataFrame, codec: FeatureCodec, clip: Clip, k: int = 4, exclude: Sequence[int] = (), abandon: bool = True, mode: str = "sub", subspace=None, with_cells: bool = False, seed: bool = True) -> DataFrame:
    """The ``k`` series of least distance to the clip, ties by series_id: series_id, distance, rank.

    With ``abandon`` a cutoff comes from the k series of least bound (``seed``); then every
    task takes its series by ascending bound, stops at the first bound above the cutoff
    or its own kth best, and fills matrices no further than that allows. A series left
    out so is never among the k best. ``with_cells`` gives all series instead, with the cells compared for each.
    """
    if k < 1:
        raise ValueError("k below 1")
    rows = db.where(~F.col("series_id").isin(*exclude)) if exclude else db
    if mode == "full":
        return knn.top(full_distance(rows, codec, clip, subspace), k)
    found = _aligned(rows, codec, clip, k if abandon else None, seed_cutoff(rows, codec, clip, k, subspace) if abandon and seed else None, subspace)
    if with_cells:
        return found
    return knn.top(found.where("distance IS NOT NULL").select("series_id", "distance"), k)


def _best_first(codec: FeatureCodec, series: list[tuple[int, Blocks]], query: Blocks, k: int, best: list[int], cutoff: int | None, subspace=None, table: warp.CostTable | None = None) -> Iterator[tuple[int, int | None, int]]:
    """(series_id, distance or None beyond the cutoff, cells) of every series, the most promising first.

    ``best`` holds the k least distances seen so far, negated; it goes on from call to call.
    """
    limit = int(warp.INF) if cutoff is None else cutoff
    limit = min(limit, -best[0]) if len(best) == k else limit
    table = table or warp.CostTable(codec, query, subspace)
    bounds = warp.wide_bounds(codec, [b for _, b in series], query, subspace, table)
    ranked = sorted((bound, i) for i, bound in enumerate(bounds))
    tested = [len(query[0]) * -(-len(b[0]) // warp.WIDE) if len(b[0]) > warp.WIDE else 0 for _, b in series]  # cells of the bounds
    at = 0
    while at < len(ranked) and ranked[at][0] <= limit:
        group = [i for bound, i in ranked[at : at + (GROUP if len(best) == k else k)] if bound <= limit]
        found, cells = warp.sub_many(codec, [series[i][1] for i in group], query, None if limit == warp.INF else limit, subspace, table)
        for i, d in zip(group, found.tolist(), strict=True):
            yield series[i][0], d if d < warp.INF else None, tested[i] + cells // len(group)
            if d < warp.INF:
                heapq.heappush(best, -d)
                if len(best) > k:
                    heapq.heappop(best)
        limit = min(limit, -best[0]) if len(best) == k else limit
        at += len(group)
    for _, i in ranked[at:]:
        yield series[i][0], None, tested[i]


def _aligned(db: DataFrame, codec: FeatureCodec, clip: Clip, k: int | None, cutoff: int | None, subspace) -> DataFrame:
    """series_id, distance, cells; with ``k`` the distance is null beyond the kth best of a task."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        best: list[int] = []
        table = None if k is None else warp.CostTable(codec, clip.blocks, subspace)
        for batch in batches:
            series = list(_rows(batch, codec.n_words))
            if k is not None:
                out = list(_best_first(codec, series, clip.blocks, k, best, cutoff, subspace, table))
            else:
                found = warp.sub_each(codec, [b for _, b in series], [clip.blocks], subspace)[:, 0]
                out = [(s, d, len(b[0]) * len(clip.pattern)) for (s, b), d in zip(series, found.tolist(), strict=True)]
            ids, ds, cells = zip(*out, strict=True) if out else ((), (), ())
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(ds, pa.int64()), pa.array(cells, pa.int64())], names=["series_id", "distance", "cells"])

    return small_batches(db).select("series_id", "pat", "fixed").mapInArrow(run, "series_id long, distance long, cells long")


#: Most series of one block of queries, and of one block of the database, that a task compares.
QUERY_BLOCK, SERIES_BLOCK = 256, 512


def nearest_of_each(db: DataFrame, codec: FeatureCodec, queries: DataFrame, k: int = 1, leave_one_out: bool = True, abandon: bool = True) -> DataFrame:
    """query_id, series_id, distance, rank: the ``k`` nearest other series of each packed query series, ties by series_id.

    ``queries`` (query_id, own_id, pat, fixed); own_id is the series a query must not find.
    Both sides are dealt into blocks of a bounded number of rows and every two blocks meet
    in a task, so neither side is collected, and a task keeps k rows for each query.
    """
    if k < 1:
        raise ValueError("k below 1")
    q_count, s_count, tasks = queries.count(), db.count(), 4 * db.sparkSession.sparkContext.defaultParallelism
    q_blocks = max(1, -(-q_count // QUERY_BLOCK))
    s_blocks = max(1, -(-s_count // SERIES_BLOCK), min(s_count, -(-tasks // q_blocks)))
    deal = lambda c, n: F.pmod(F.xxhash64(c, F.lit("deal")), F.lit(n)).cast("int")
    every = lambda n: F.explode(F.sequence(F.lit(0), F.lit(n - 1)))
    left = db.select("series_id", "pat", "fixed", deal("series_id", s_blocks).alias("s_block"), every(q_blocks).alias("q_block"))
    right = queries.select("query_id", "own_id", "pat", "fixed", deal("query_id", q_blocks).alias("q_block"), every(s_blocks).alias("s_block"))

    def meet(rows: pa.Table, asked: pa.Table) -> pa.Table:
        out: list[tuple[int, int, int]] = []
        if len(rows) and len(asked):
            batch = lambda t, name: pa.RecordBatch.from_arrays([t.column(c).combine_chunks() for c in (name, "pat", "fixed")], names=["series_id", "pat", "fixed"])
            series, given = (list(_rows(batch(t, name), codec.n_words)) for t, name in ((rows, "series_id"), (asked, "query_id")))
            owns = asked.column("own_id").to_pylist() if leave_one_out else [None] * len(given)
            whole = None if abandon else _all_pairs(codec, series, [b for _, b in given])
            for i, ((query, blocks), own) in enumerate(zip(given, owns, strict=True)):
                if abandon:
                    found = [(d, s) for s, d, _ in _best_first(codec, [x for x in series if x[0] != own], blocks, k, [], None) if d is not None]
                else:
                    found = [(d, s) for (s, _), d in zip(series, whole[:, i].tolist(), strict=True) if s != own]
                out += [(query, s, d) for d, s in heapq.nsmallest(k, found)]
        columns = list(zip(*out, strict=True)) or [(), (), ()]
        return pa.table({n: pa.array(c, pa.int64()) for n, c in zip(("query_id", "series_id", "distance"), columns, strict=True)})

    keys = ["q_block", "s_block"]
    parts = min(q_blocks * s_blocks, 10_000)  # given, since Spark would put these small but costly blocks into few tasks
    left, right = left.repartition(parts, *keys), right.repartition(parts, *keys)
    found = left.groupBy(*keys).cogroup(right.groupBy(*keys)).applyInArrow(meet, "query_id long, series_id long, distance long")
    return knn.top_per(found, ["query_id"], k)


def _all_pairs(codec: FeatureCodec, series: list[tuple[int, Blocks]], queries: list[Blocks]) -> np.ndarray:
    """Distances of a block of series (rows) to a block of queries, series of like length together."""
    if all(warp.LEAST_ROWS <= len(q[0]) <= warp.MOST_ROWS for q in queries):
        return (warp.sub_grid if len(queries) >= warp.LEAST_QUERIES else warp.sub_each)(codec, [b for _, b in series], queries)
    out = np.empty((len(series), len(queries)), np.int64)
    order = sorted(range(len(series)), key=lambda i: len(series[i][1][0]))
    group = max(1, GROUP_PAIRS // len(queries))
    for at in range(0, len(order), group):
        part = order[at : at + group]
        out[part] = warp.sub_cross(codec, [series[i][1] for i in part], queries)
    return out


def classify_1nn(db: DataFrame, codec: FeatureCodec, queries: DataFrame, leave_one_out: bool = True, abandon: bool = True) -> DataFrame:
    """query_id, series_id, distance: the nearest other series of each packed query series."""
    return nearest_of_each(db, codec, queries, 1, leave_one_out, abandon).drop("rank")


def nearest_refined(db_blocks: DataFrame, db_frames: DataFrame, codec: FeatureCodec, words: np.ndarray, max_flex: int, k: int = 4) -> DataFrame:
    """Frame-wise k nearest, exactly, by way of block distances, which are never larger.

    The k best by blocks give a frame-wise cutoff; only series whose block distance stays within it are aligned frame by frame.
    """
    blocks, frames = Clip.of_words(codec, words, max_flex), Clip.of_words(codec, words)
    rough = sub_distance(db_blocks, codec, blocks)
    seeds = [r["series_id"] for r in rough.orderBy("distance", "series_id").limit(k).collect()]
    exact = [r["distance"] for r in sub_distance(db_frames.where(F.col("series_id").isin(*seeds)), codec, frames).collect()]
    if len(exact) >= k:
        rough = rough.where(F.col("distance") <= max(exact))
    alive = db_frames.join(rough.select("series_id"), "series_id", "left_semi")
    return knn.top(sub_distance(alive, codec, frames).select("series_id", "distance"), k)


def chunked_distance(frames: DataFrame, codec: FeatureCodec, clip: Clip, chunk_len: int) -> DataFrame:
    """series_id, distance of very long series: chunks become min-plus matrices in parallel, a fold puts them together."""
    blocks = envelope.of_frames(codec, frames).withColumn("chunk", F.floor((F.col("t_from") - 1) / chunk_len).cast("long"))
    parts = [f"{k}{i}" for k in "pm" for i in range(codec.n_words)]
    m = len(clip.pattern)

    def transfer(table: pa.Table) -> pa.Table:
        table = table.sort_by("seg_id")
        p, f = (np.stack([table.column(f"{k}{i}").to_numpy() for i in range(codec.n_words)], axis=1) for k in "pm")
        matrix, best = warp.chunk_transfer(warp.block_costs(codec, (p, f), clip.blocks))
        return pa.table({"series_id": pa.array([table.column("series_id")[0].as_py()], pa.int64()), "chunk": pa.array([table.column("chunk")[0].as_py()], pa.int64()), "cells": pa.array([np.concatenate([matrix.ravel(), best]).tolist()], pa.list_(pa.int64()))})

    def fold(table: pa.Table) -> pa.Table:
        table = table.sort_by("chunk")
        rows = [np.array(c, np.int64) for c in table.column("cells").to_pylist()]
        d = warp.compose([(c[: -(m + 1)].reshape(m + 1, m), c[-(m + 1) :]) for c in rows])
        return pa.table({"series_id": table.column("series_id")[:1], "distance": pa.array([int(d)], pa.int64())})

    moved = blocks.select("series_id", "chunk", "seg_id", *parts).groupBy("series_id", "chunk").applyInArrow(transfer, "series_id long, chunk long, cells array<long>")
    return moved.groupBy("series_id").applyInArrow(fold, "series_id long, distance long")
