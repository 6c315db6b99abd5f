"""Approximate nearest neighbours: a hierarchical k-means tree, searched best bin first."""

from __future__ import annotations

import heapq
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from catseries.llm.rows import sampled, sized
from catseries.session import stage

FIT_ROWS = 20_000  # most vectors the tree is fitted on, chosen by a hash of their ids
BRANCHES = 8
LEAF_ROWS = 1024  # rows of a leaf that fitting aims at, as far as the sample can be split
LEAST_SAMPLE = 4  # sampled vectors of a leaf, at least
BLOCK_ROWS = 2048  # rows of a leaf that one task compares; a fuller leaf is dealt to several
RECALL = 0.97  # of the five nearest, at which calibration stops widening
CALIBRATE = 256  # sampled vectors that stand in as queries
K = 5


def matrix(column: pa.Array, width: int | None = None) -> tuple[np.ndarray, np.ndarray]:
    """(rows with a usable vector, their vectors in double precision): not null, of the width, finite, not zero."""
    lengths = column.value_lengths().fill_null(0).to_numpy(zero_copy_only=False)
    if width is None:
        seen, times = np.unique(lengths[lengths > 0], return_counts=True)
        width = int(seen[times.argmax()]) if len(seen) else 1
    rows = np.flatnonzero((lengths == width) & column.is_valid().to_numpy(zero_copy_only=False))
    flat = column.take(pa.array(rows)).flatten().cast(pa.float64()).fill_null(np.nan).to_numpy(zero_copy_only=False)
    values = flat.reshape(len(rows), width)
    good = np.isfinite(values).all(1) & (values != 0).any(1)
    return rows[good], values[good]


def _unit(x: np.ndarray) -> np.ndarray:
    return x / np.linalg.norm(x, axis=1, keepdims=True)


@dataclass
class Tree:
    """Nodes of the k-means tree: centres (unit vectors), children of each node (none: a leaf)."""

    centres: list[np.ndarray] = field(default_factory=list)
    children: list[list[int]] = field(default_factory=list)
    visits: int = 1
    width: int = 1

    def grow(self, x: np.ndarray, most: int, rng: np.random.Generator, centre: np.ndarray) -> int:
        """A node over the unit vectors ``x``, split until no more than ``most`` are left."""
        at = len(self.centres)
        self.centres.append(centre)
        self.children.append([])
        if len(x) > most:
            means = x[rng.choice(len(x), min(BRANCHES, len(x)), replace=False)]
            for _ in range(8):
                near = (x @ means.T).argmax(1)
                means = np.stack([_unit(x[near == b].sum(0, keepdims=True))[0] if (near == b).any() and np.any(x[near == b].sum(0)) else means[b] for b in range(len(means))])
            near = (x @ means.T).argmax(1)
            parts = [(x[near == b], means[b]) for b in range(len(means)) if (near == b).any()]
            if len(parts) > 1:
                self.children[at] = [self.grow(part, most, rng, mean) for part, mean in parts]
        return at

    def leaf_of(self, x: np.ndarray) -> np.ndarray:
        """The leaf of each unit vector: the nearest child, again and again."""
        out = np.zeros(len(x), np.int64)
        todo = [(0, np.arange(len(x)))]
        while todo:
            node, rows = todo.pop()
            if not self.children[node] or not len(rows):
                out[rows] = node
                continue
            near = (x[rows] @ np.stack([self.centres[c] for c in self.children[node]]).T).argmax(1)
            todo += [(c, rows[near == b]) for b, c in enumerate(self.children[node])]
        return out

    def order(self, q: np.ndarray, most: int) -> list[int]:
        """The first ``most`` leaves for a unit vector, best bin first: a queue of all branches passed by."""
        queue, out = [(0.0, 0)], []
        while queue and len(out) < most:
            _, node = heapq.heappop(queue)
            while self.children[node]:
                kids = self.children[node]
                near = np.stack([self.centres[c] for c in kids]) @ q
                best = int(near.argmax())
                for b, c in enumerate(kids):
                    if b != best:
                        heapq.heappush(queue, (-float(near[b]), c))
                node = kids[best]
            out.append(node)
        return out


def usable(vectors: DataFrame, width: int | None = None) -> DataFrame:
    """vec_id (long) and embedding of the rows with an id and a vector without null or non-finite components that is not zero throughout."""
    rows = vectors.where("vec_id IS NOT NULL AND size(embedding) > 0" if width is None else f"vec_id IS NOT NULL AND size(embedding) = {width}")
    finite = F.forall("embedding", lambda x: x.isNotNull() & ~F.isnan(x.cast("double")) & (F.abs(x.cast("double")) < float("inf")))
    return rows.select(F.col("vec_id").cast("long").alias("vec_id"), "embedding").where(finite & F.exists("embedding", lambda x: x != 0))


def fit(vectors: DataFrame, rows: int, fit_rows: int = FIT_ROWS, recall: float = RECALL) -> Tree:
    """A tree over about ``fit_rows`` of the ``rows`` usable vectors at most, with the leaf visits that reach ``recall`` on it.

    Calibration asks for the nearest neighbours of some sampled vectors among the
    sample, and widens the visits until that share of them is found.
    """
    # repeated rows are chosen together, so the number that comes to the driver is bounded once more
    got = sampled(vectors, rows, fit_rows, "vec_id", "embedding").limit(2 * fit_rows).toArrow().column("embedding")
    if not len(got):  # as good as never, with an expected number of fit_rows
        got = vectors.limit(fit_rows).toArrow().column("embedding")
    _, x = matrix(pa.concat_arrays(got.chunks))
    unit = _unit(x)
    tree = Tree(width=x.shape[1])
    most = max(LEAST_SAMPLE, LEAF_ROWS * len(x) // max(rows, 1))
    tree.grow(unit, most, np.random.default_rng(7), unit.mean(0))
    leaf = tree.leaf_of(unit)
    leaves = len(set(leaf.tolist()))
    picks = np.random.default_rng(8).choice(len(unit), min(CALIBRATE, len(unit)), replace=False)
    near = unit[picks] @ unit.T
    near[np.arange(len(picks)), picks] = -2
    needed = []  # how many visits each true neighbour takes
    for i, p in enumerate(picks):
        place = {node: n + 1 for n, node in enumerate(tree.order(unit[p], leaves))}
        needed += [place.get(int(leaf[j]), leaves) for j in np.argsort(-near[i])[: min(K, len(unit) - 1)]]
    tree.visits = int(np.quantile(needed, recall, method="higher")) if needed else 1
    return tree


def _index(vectors: DataFrame, shared) -> DataFrame:
    """(leaf, vec_id, vector) of every usable row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tree = shared.value
        for batch in batches:
            rows, x = matrix(batch.column("embedding"), tree.width)
            if len(rows):
                offsets = pa.array(np.arange(0, x.size + 1, tree.width, dtype=np.int32))
                yield pa.RecordBatch.from_arrays([pa.array(tree.leaf_of(_unit(x))), batch.column("vec_id").take(pa.array(rows)), pa.ListArray.from_arrays(offsets, pa.array(x.ravel()))], names=["leaf", "vec_id", "vector"])

    return vectors.select(F.col("vec_id").cast("long").alias("vec_id"), "embedding").mapInArrow(run, "leaf long, vec_id long, vector array<double>")


def _visits(queries: DataFrame, shared, every: bool = False) -> DataFrame:
    """(query_id, query, leaf) for every leaf that a query visits, or for every leaf there is."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tree = shared.value
        most = len(tree.centres) if every else tree.visits
        for batch in batches:
            rows, x = matrix(batch.column("embedding"), tree.width)
            ids, unit = batch.column("vec_id").take(pa.array(rows)).to_numpy(zero_copy_only=False), _unit(x) if len(x) else x
            step = max(1, (1 << 16) // most)
            for start in range(0, len(rows), step):
                found = [tree.order(q, most) for q in unit[start : start + step]]
                times = [len(f) for f in found]
                wide = np.repeat(x[start : start + step], times, axis=0)
                offsets = pa.array(np.arange(0, wide.size + 1, tree.width, dtype=np.int32))
                yield pa.RecordBatch.from_arrays([pa.array(np.repeat(ids[start : start + step], times)), pa.ListArray.from_arrays(offsets, pa.array(wide.ravel())), pa.array(np.concatenate(found).astype(np.int64))], names=["query_id", "query", "leaf"])

    return queries.select("vec_id", "embedding").mapInArrow(run, "query_id long, query array<double>, leaf long")


def nearest(ids: np.ndarray, x: np.ndarray, query_ids: np.ndarray, q: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(query, row, cosine) of the ``k`` best rows of each query, its own left out, ties to the smaller id.

    A matrix product finds what can be among the best; those cosines are then summed
    anew row by row, so that equal vectors get equal values.
    """
    sizes, own = np.linalg.norm(x, axis=1), np.linalg.norm(q, axis=1)
    out: list[tuple[np.ndarray, ...]] = []
    for i, rough in enumerate((q @ x.T) / own[:, None] / sizes):
        rough[ids == query_ids[i]] = -np.inf
        able = int((rough > -np.inf).sum())
        if not able:
            continue
        bar = np.partition(rough, len(rough) - min(k, able))[len(rough) - min(k, able)]
        rows = np.flatnonzero(rough >= bar - 1e-9)
        exact = (x[rows] * q[i]).sum(1) / (np.sqrt((q[i] * q[i]).sum()) * np.sqrt((x[rows] * x[rows]).sum(1)))
        best = np.lexsort((ids[rows], -exact))[:k]
        out.append((np.full(len(best), query_ids[i]), ids[rows[best]], exact[best]))
    if not out:
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0)
    return tuple(np.concatenate(c) for c in zip(*out, strict=True))


def _compared(indexed: DataFrame, parts: DataFrame, asked: DataFrame, width: int, k: int) -> DataFrame:
    """query_id, vec_id, score: the best rows of every part of a leaf for each query that visits it."""
    rows = indexed.join(sized(parts), "leaf").select("leaf", F.pmod(F.xxhash64("vec_id"), "parts").cast("int").alias("part"), "vec_id", "vector")
    asked = asked.join(sized(parts), "leaf").select("leaf", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("part"), "query_id", "query")

    def compare(left: pa.Table, right: pa.Table) -> pa.Table:
        values = lambda t, c: t.column(c).combine_chunks().flatten().to_numpy(zero_copy_only=False).reshape(len(t), width)
        ids, x, query_ids, q = left.column("vec_id").to_numpy(), values(left, "vector"), right.column("query_id").to_numpy(), values(right, "query")
        found = [nearest(ids, x, query_ids[s : s + 256], q[s : s + 256], k) for s in range(0, len(q), 256)] if len(ids) else []
        a, b, c = (np.concatenate([p[n] for p in found]) if found else np.zeros(0, t) for n, t in enumerate((np.int64, np.int64, float)))
        return pa.table({"query_id": pa.array(a, pa.int64()), "vec_id": pa.array(b, pa.int64()), "score": pa.array(c, pa.float64())})

    found = rows.groupBy("leaf", "part").cogroup(asked.groupBy("leaf", "part")).applyInArrow(compare, "query_id long, vec_id long, score double")
    # an id that is given several vectors counts with the nearest of them
    return found.groupBy("query_id", "vec_id").agg(F.max("score").alias("score"))


def search(vectors: DataFrame, queries: DataFrame, k: int = K, fit_rows: int = FIT_ROWS) -> DataFrame:
    """query_id, rank, vec_id, score: for each row of ``queries`` its ``k`` best found rows of ``vectors`` by cosine.

    Both have vec_id and embedding. Every usable row of ``vectors`` is put into its leaf
    of the tree; a query goes to as many leaves as calibration says, and is compared in
    double precision with all rows there. A full leaf is dealt to several tasks. A
    query whose leaves hold fewer than ``k`` others goes to all leaves.

    Vectors that are null, zero, of another width than most or hold null or non-finite
    components take no part; nor do rows without an id. An id that repeats counts once,
    as a row with its nearest vector, as a query with its least one. A query never finds
    its own id; ties go to the smaller id. No usable rows give no rows. Other columns are
    not read.
    """
    spark = vectors.sparkSession
    good = usable(vectors)
    most = good.groupBy(F.size("embedding").alias("width")).agg(F.count("*").alias("n")).orderBy(F.desc("n"), "width").first()
    if most is None:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    rows, width = most["n"], most["width"]
    tree = fit(good.where(F.size("embedding") == width), rows, fit_rows)
    shared = spark.sparkContext.broadcast(tree)
    indexed = stage(_index(vectors.where(f"vec_id IS NOT NULL AND size(embedding) = {width}"), shared), "ann-rows")
    # a row for each leaf; the tree, and so the number of leaves, is bounded by the sample
    parts = stage(indexed.groupBy("leaf").agg(F.ceil(F.count("*") / BLOCK_ROWS).cast("int").alias("parts")), "ann-leaves")
    queries = stage(usable(queries, width).groupBy("vec_id").agg(F.min("embedding").alias("embedding")), "ann-queries")
    found = stage(_compared(indexed, parts, _visits(queries, shared), width, k), "ann-found")
    enough = found.groupBy(F.col("query_id").alias("full_id")).agg(F.count("*").alias("n")).where(F.col("n") >= k)
    lacking = stage(queries.join(enough, F.col("vec_id") == F.col("full_id"), "left_anti"), "ann-lacking")
    if rows > k and lacking.limit(1).count():
        wider = _compared(indexed, parts, _visits(lacking, shared, every=True), width, k)
        found = found.join(lacking.select(F.col("vec_id").alias("query_id")), "query_id", "left_anti").unionByName(wider)
    best = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
