"""Near-duplicates: banded MinHash candidates, sequential Bayesian verification, exact confirmation."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from catseries.llm.components import components
from catseries.llm.rows import one_of, sized, without
from catseries.llm.wordhash import hash_words, mix, text_groups
from catseries.session import small_batches, stage, unstage

SET_BITS = 52  # of a shingle's hash; the texts of a group are told apart by the other 12 bits
_GROUP_TEXTS = 1 << 12


@dataclass(frozen=True)
class Settings:
    """A document's set: its distinct shingles of ``shingle`` words. Linked: percent * union <= 100 * intersection.

    ``bands`` x ``rows`` hashes propose pairs; a pair at the threshold is missed with
    probability (1 - s**rows)**bands. A proposed pair is dropped after a batch of
    hashes once its posterior chance of reaching the threshold is below ``miss``.
    """

    shingle: int = 5
    percent: int = 80
    bands: int = 32
    rows: int = 4
    batch: int = 32
    miss: float = 1e-7
    block: int = 1024  # documents that one task compares with as many others
    block_bytes: int = 1 << 25  # and bytes of their sets
    seed: int = 11
    name_bits: int = 64  # of the first half of a set's name; tests shorten it

    @property
    def hashes(self) -> int:
        return self.bands * self.rows


def _shingles(words: np.ndarray, sizes: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """(sorted distinct hashes of each text's shingles one after another, their number for each text); at most _GROUP_TEXTS texts."""
    texts = len(sizes)
    parts, owners = [], []
    owner = np.repeat(np.arange(texts, dtype=np.uint64), sizes)
    n = len(words) - k + 1
    if n > 0:
        sums = np.zeros(n, np.uint64)
        for i in range(k):
            sums *= np.uint64(0x9E3779B97F4A7C15)
            sums += words[i : n + i]
        whole = owner[:n] == owner[k - 1 :]
        parts.append(mix(sums[whole]))
        owners.append(owner[:n][whole])
    short = np.flatnonzero((sizes > 0) & (sizes < k))
    if len(short):
        begins = np.concatenate([[0], np.cumsum(sizes)])[short]
        sums = sizes[short].astype(np.uint64) * np.uint64(0xA0761D6478BD642F)
        for i in range(k - 1):
            has = sizes[short] > i
            sums[has] = sums[has] * np.uint64(0xE7037ED1A0B428DB) + words[begins[has] + i]
        parts.append(mix(sums))
        owners.append(short.astype(np.uint64))
    if not parts:
        return np.zeros(0, np.uint64), np.zeros(texts, np.int64)
    keys = (np.concatenate(owners) << np.uint64(SET_BITS)) | (np.concatenate(parts) >> np.uint64(64 - SET_BITS))
    keys.sort()
    keys = keys[np.concatenate([[True], keys[1:] != keys[:-1]])]
    return keys & np.uint64((1 << SET_BITS) - 1), np.bincount((keys >> np.uint64(SET_BITS)).astype(np.int64), minlength=texts)


def _sets(column: pa.Array, k: int) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """(first row, shingle hashes, their number for each row)."""
    for start, data, edges in text_groups(column):
        for part in range(0, len(edges) - 1, _GROUP_TEXTS):
            own = edges[part : part + _GROUP_TEXTS + 1]
            words, sizes = hash_words(data[own[0] : own[-1]], own - own[0])
            yield start + part, *_shingles(words, sizes, k)


def _names(elements: np.ndarray, counts: np.ndarray, bits: int) -> tuple[np.ndarray, np.ndarray]:
    """Two independent 64-bit names of each set, the first cut to ``bits``; 0 and 0 for an empty one."""
    out = []
    full = np.flatnonzero(counts)
    for by, plus in ((0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F), (0xD6E8FEB86659FD93, 0xA0761D6478BD642F)):
        names = np.zeros(len(counts), np.uint64)
        if len(full):
            starts = np.concatenate([[0], np.cumsum(counts[full])[:-1]])
            sums = np.add.reduceat(mix(elements * np.uint64(by) + np.uint64(plus)), starts)
            names[full] = mix(sums + counts[full].astype(np.uint64) * np.uint64(plus))
        out.append(names)
    out[0][full] = (out[0][full] >> np.uint64(64 - bits)) | np.uint64(1)
    return out[0].view(np.int64), out[1].view(np.int64)


def _signatures(elements: np.ndarray, counts: np.ndarray, s: Settings) -> np.ndarray:
    """(rows with a set) x hashes, uint32 minima."""
    rng = np.random.default_rng(s.seed)
    by = rng.integers(0, 1 << 32, s.hashes, dtype=np.uint32) | np.uint32(1)
    plus = rng.integers(0, 1 << 32, s.hashes, dtype=np.uint32)
    x = (mix(elements) >> np.uint64(32)).astype(np.uint32)
    starts = (np.cumsum(counts) - counts)[counts > 0]
    out = np.empty((len(starts), s.hashes), np.uint32)
    work = np.empty_like(x)
    for k in range(s.hashes if len(starts) else 0):
        np.multiply(x, by[k], out=work)
        work += plus[k]
        out[:, k] = np.minimum.reduceat(work, starts)
    return out


def sketch(docs: DataFrame, s: Settings) -> DataFrame:
    """doc_id, fingerprint (hash of the text), n_shingles, node and check (names of the set), sig (minima, 4 bytes each), bands; node 0 and nulls for empty sets."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        salt = mix(np.arange(1, s.bands + 1, dtype=np.uint64) * np.uint64(0x8CB92BA72F3D8DD7))
        for batch in batches:
            for start, elements, counts in _sets(batch.column("text"), s.shingle):
                minima = _signatures(elements, counts, s)
                bands = np.tile(salt, (len(minima), 1))
                for r in range(s.rows):
                    bands = mix(bands * np.uint64(0x9E3779B97F4A7C15) + minima[:, r :: s.rows][:, : s.bands])
                full = counts > 0
                at = np.cumsum(full) - 1
                raw = minima.tobytes()
                width = 4 * s.hashes
                sigs = [raw[i * width : (i + 1) * width] if f else None for i, f in zip(at.tolist(), full.tolist(), strict=True)]
                sizes = np.where(full, s.bands, 0)
                lists = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(sizes)]).astype(np.int32)), pa.array(bands.view(np.int64).ravel()))
                yield pa.RecordBatch.from_arrays(
                    [*(batch.column(c).slice(start, len(counts)) for c in ("doc_id", "fingerprint")), pa.array(counts.astype(np.int64)), *map(pa.array, _names(elements, counts, s.name_bits)), pa.array(sigs, pa.binary()), lists],
                    names=["doc_id", "fingerprint", "n_shingles", "node", "check", "sig", "bands"],
                )

    return small_batches(docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("text").alias("fingerprint"), "text")).mapInArrow(run, "doc_id long, fingerprint long, n_shingles long, node long, check long, sig binary, bands array<long>")


def full_sets(docs: DataFrame, s: Settings) -> DataFrame:
    """node, check and items (its shingle hashes, sorted, 8 bytes each) of every text of ``docs`` that has any."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for _, elements, counts in _sets(batch.column("text"), s.shingle):
                stops = np.concatenate([[0], np.cumsum(counts)]).tolist()
                items = [elements[a:b].tobytes() for a, b in zip(stops, stops[1:], strict=False)]
                yield pa.RecordBatch.from_arrays([*map(pa.array, _names(elements, counts, s.name_bits)), pa.array(items, pa.binary())], names=["node", "check", "items"])

    return small_batches(docs.select("text")).mapInArrow(run, "node long, check long, items binary").where("node != 0")


def _told_apart(rows: DataFrame, twins: DataFrame | None) -> DataFrame:
    """``rows`` (node, check, ...), where different sets with one node get nodes of their own. ``twins``: node and its least check, or None."""
    if twins is None:
        return rows
    both = rows.join(sized(twins), F.col("node") == F.col("twin"), "left")
    own = F.when(F.col("twin").isNotNull() & (F.col("check") != F.col("least")), F.xxhash64("node", "check")).otherwise(F.col("node"))
    return both.withColumn("node", own).drop("twin", "least")


def least_matches(s: Settings) -> list[tuple[int, int]]:
    """(hashes seen, fewest equal ones with which a pair stays): the posterior of its similarity, from a flat prior, decides."""
    grid = (np.arange(4000) + 0.5) / 4000
    out = []
    for seen in range(s.batch, s.hashes + 1, s.batch):
        for equal in range(seen + 1):
            log = equal * np.log(grid) + (seen - equal) * np.log1p(-grid)
            mass = np.exp(log - log.max())
            if mass[grid >= s.percent / 100].sum() / mass.sum() >= s.miss:
                out.append((seen, equal))
                break
    return out


def _alike(left: np.ndarray, right: np.ndarray, least: list[tuple[int, int]]) -> np.ndarray:
    """Which rows of two arrays of minima survive every batch of hashes."""
    alive, equal, before = np.arange(len(left)), np.zeros(len(left), np.int64), 0
    for seen, fewest in least:
        equal[alive] += (left[alive, before:seen] == right[alive, before:seen]).sum(1)
        alive, before = alive[equal[alive] >= fewest], seen
    return alive


def _linked(a: np.ndarray, b: np.ndarray, percent: int) -> bool:
    if not len(a) or min(len(a), len(b)) * 100 < percent * max(len(a), len(b)):
        return False
    both = len(a) + len(b) - len(np.union1d(a, b))
    return 100 * both >= percent * (len(a) + len(b) - both)


def _likely(pairs: DataFrame, sigs: DataFrame, s: Settings) -> DataFrame:
    """Those of ``pairs`` (a, b) that the Bayesian test keeps."""
    least = least_matches(s)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sides = [np.frombuffer(b"".join(batch.column(c).to_pylist()), np.uint32).reshape(len(batch), s.hashes) for c in ("sa", "sb")]
            kept = pa.array(_alike(*sides, least))
            yield pa.RecordBatch.from_arrays([batch.column("a").take(kept), batch.column("b").take(kept)], names=["a", "b"])

    left, right = sigs.select(F.col("node").alias("a"), F.col("sig").alias("sa")), sigs.select(F.col("node").alias("b"), F.col("sig").alias("sb"))
    return pairs.join(left, "a").join(right, "b").select("a", "b", "sa", "sb").mapInArrow(run, "a long, b long")


def _confirmed(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Those of ``pairs`` whose full sets reach the threshold."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            kept = [_linked(np.frombuffer(x.as_py(), np.uint64), np.frombuffer(y.as_py(), np.uint64), percent) for x, y in zip(batch.column("ia"), batch.column("ib"), strict=True)]
            mask = pa.array(kept, pa.bool_())
            yield pa.RecordBatch.from_arrays([batch.column("a").filter(mask), batch.column("b").filter(mask)], names=["a", "b"])

    left, right = sets.select(F.col("node").alias("a"), F.col("items").alias("ia")), sets.select(F.col("node").alias("b"), F.col("items").alias("ib"))
    return pairs.join(left, "a").join(right, "b").select("a", "b", "ia", "ib").mapInArrow(run, "a long, b long")


def _links_of_blocks(rows: DataFrame, s: Settings) -> DataFrame:
    """Links between documents of a unit that no link joins yet, from rows (unit, pair, side, node, label, sig, items).

    A task gets two blocks of one unit. It links with a forest: pairs go from most
    to least equal hashes, a pair already joined is skipped, every other one that
    the Bayesian test keeps is held against the full sets.
    """
    least = least_matches(s)

    def run(table: pa.Table) -> pa.Table:
        side, nodes, labels = (table.column(c).to_numpy() for c in ("side", "node", "label"))
        sigs = np.frombuffer(b"".join(table.column("sig").to_pylist()), np.uint32).reshape(len(nodes), s.hashes)
        items = [np.frombuffer(x, np.uint64) for x in table.column("items").to_pylist()]
        parent = {x: x for x in labels.tolist()}

        def root(x: int) -> int:
            while parent[x] != x:
                parent[x] = x = parent[parent[x]]
            return x

        apart = len(set(side.tolist())) > 1
        found, likely = [], [np.zeros((3, 0), np.int32)]  # less equal hashes, row, other row
        for i in range(len(nodes)):
            others = np.flatnonzero((side > side[i]) & (labels != labels[i])) if apart else np.arange(i + 1, len(nodes))[labels[i + 1 :] != labels[i]]
            if len(others):
                others = others[_alike(np.broadcast_to(sigs[i], (len(others), s.hashes)), sigs[others], least)]
                equal = (sigs[others] == sigs[i]).sum(1)
                likely.append(np.stack([-equal, np.full(len(others), i), others]).astype(np.int32))
        pairs = np.concatenate(likely, axis=1)
        del likely
        order = np.lexsort(pairs[::-1])
        for at in range(0, len(order), 4096):
            for i, j in pairs[1:, order[at : at + 4096]].T.tolist():
                a, b = root(labels[i]), root(labels[j])
                if a != b and _linked(items[i], items[j], s.percent):
                    parent[a] = b
                    found.append((nodes[i], nodes[j]))
        return pa.table({"a": pa.array([x for x, _ in found], pa.int64()), "b": pa.array([y for _, y in found], pa.int64())})

    return rows.groupBy("unit", "pair").applyInArrow(run, "a long, b long")


def _units(crowded: DataFrame) -> DataFrame:
    """(bucket, node, label) -> (unit, node, label): buckets that share most of their nodes become one unit.

    The bands of a group repeat its buckets. All buckets that hang together are compared
    as one unit if that takes no more comparisons than bucket by bucket; a unit's pairs
    include those of its buckets. Otherwise each bucket is a unit.
    """
    counted = stage(crowded.groupBy("bucket").agg(F.min("node").alias("first"), F.count("*").alias("rows")), "bucket-sizes")
    hung = components(crowded.join(counted, "bucket").select(F.col("first").alias("a"), F.col("node").alias("b")))
    together = hung.groupBy("label").agg(F.count("*").alias("nodes"))
    apart = counted.join(hung, F.col("first") == F.col("node")).groupBy("label").agg(F.sum(F.col("rows") * F.col("rows")).alias("squares"))
    whole = together.join(apart, "label").where("nodes * nodes <= squares").select(F.col("label").alias("unit"))
    merged = stage(hung.join(whole, F.col("label") == F.col("unit")).select(F.col("node").alias("unit_node"), "unit"), "units")
    rows = crowded.join(sized(merged), F.col("node") == F.col("unit_node"), "left")
    return rows.select(F.coalesce("unit", "bucket").alias("unit"), "node", "label").distinct()


def _blocks(rows: DataFrame, s: Settings) -> DataFrame:
    """(unit, node, label, items, ...) -> also pair and side: every two blocks of a unit meet in one pair.

    A block holds about s.block documents and s.block_bytes of sets at most.
    """
    size = F.greatest(F.count("*") / s.block, F.sum(F.octet_length("items")) / s.block_bytes)
    counted = rows.groupBy("unit").agg(F.ceil(size).cast("int").alias("parts"))
    part = F.pmod(F.xxhash64("node", F.lit("part")), F.col("parts")).cast("int")
    own = rows.join(sized(stage(counted, "unit-parts")), "unit").withColumn("part", part)
    other = F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("other")
    own = own.select("*", other)
    low, high = F.least("part", "other"), F.greatest("part", "other")
    return own.select("unit", (low.cast("long") * (1 << 31) + high).alias("pair"), (F.col("part") > low).cast("int").alias("side"), "node", "label", "sig", "items")


def near_duplicates(docs: DataFrame, s: Settings = Settings()) -> DataFrame:
    """Per row of ``docs`` (doc_id, text): doc_id, fingerprint, n_shingles, component_id, linked, kept.

    1. Texts with equal sets (128 bits of names) become one node. 2. Nodes that share a band are
    candidates: every node of a bucket is held against two of them, its least and its
    greatest. 3. What that leaves apart in buckets of three or more is compared block
    by block, so that no candidate pair of different components goes untested.
    4. Components of confirmed links get their smallest doc_id.

    A text without words has an empty set and links with nothing. A null doc_id is
    never a component_id unless no row of the component has an id; such rows are kept
    only then. Rows that repeat a doc_id and its text stand or fall
    together. ``linked`` names the component of a text that is not alone, also where
    component_id is null; it is null for others. No rows give no rows.
    """
    held: list[DataFrame] = []

    def hold(df: DataFrame, name: str) -> DataFrame:
        held.append(stage(df, name))
        return held[-1]

    def name_sets(every: DataFrame) -> DataFrame:
        checks = [F.min("check").alias("least"), F.max("check").alias("most")]
        return hold(every.where("node != 0").groupBy("node").agg(F.min("doc_id").alias("first_id"), F.count("*").alias("copies"), *checks), "nodes")

    every = stage(sketch(docs, s), "sketch")
    named = name_sets(every)
    twins = None
    if named.where("least != most").limit(1).count():  # 128 bits tell sets apart, not the 64 that rows are joined by
        twins = hold(named.where("least != most").select(F.col("node").alias("twin"), "least"), "twins")
        every = stage(_told_apart(every, twins), "sketch-apart")
        named = name_sets(every)
    whole = named.where("copies > 1").select("node", "first_id")
    copies = hold(every.where("node != 0").select("node", "doc_id").join(whole, "node").where("NOT doc_id <=> first_id").select("node", "doc_id"), "copies")

    # one row for each set: copies stay out, except where the ids themselves repeat
    single = every.where("node != 0").join(sized(copies.withColumnsRenamed({"node": "n2", "doc_id": "d2"})), F.expr("node = n2 AND doc_id <=> d2"), "left_anti")
    in_band = single.select("node", F.explode("bands").alias("bucket"))
    buckets = in_band.groupBy("bucket").agg(F.min("node").alias("low"), F.max("node").alias("high")).where("low < high")
    buckets = hold(buckets, "buckets")
    members = hold(in_band.join(buckets, "bucket").select("bucket", "node", "low", "high"), "members")
    pairs = members.select("node", F.explode(F.array("low", "high")).alias("other")).where("node != other")
    pairs = hold(pairs.select(F.least("node", "other").alias("a"), F.greatest("node", "other").alias("b")).distinct(), "pairs")
    sigs = hold(single.select("node", "sig").join(sized(hold(pairs.select(F.explode(F.array("a", "b")).alias("node")).distinct(), "pair-nodes")), "node", "left_semi").dropDuplicates(["node"]), "sigs")
    likely = hold(_likely(pairs, sigs, s), "likely")

    def sets_of(nodes: DataFrame) -> DataFrame:
        ids = hold(nodes.join(named, "node").where("first_id IS NOT NULL").select("first_id").distinct(), "set-ids")
        texts = docs.select("doc_id", "text").join(sized(ids), docs["doc_id"] == ids["first_id"], "left_semi")
        if nodes.join(named, "node").where("first_id IS NULL").limit(1).count():
            texts = texts.unionByName(docs.select("doc_id", "text").where("doc_id IS NULL"))
        return hold(_told_apart(full_sets(texts, s), twins).select("node", "items").dropDuplicates(["node"]), "sets")

    sets = sets_of(likely.select(F.explode(F.array("a", "b")).alias("node")).distinct())
    links = hold(_confirmed(likely, sets, s.percent), "links-1")
    labels = components(links)
    labelled = members.where("node != low AND node != high").join(labels, "node", "left")
    labelled = labelled.select("bucket", "node", F.coalesce("label", "node").alias("label"))
    labelled = hold(labelled, "labelled")
    # written first, so that Spark can broadcast it or split a bucket that holds very many rows
    apart = hold(labelled.groupBy("bucket").agg(F.min("label").alias("l"), F.max("label").alias("h")).where("l < h").select("bucket"), "apart")
    crowded = hold(labelled.join(sized(apart), "bucket").select("bucket", "node", "label"), "crowded")
    if crowded.limit(1).count():
        units = hold(_units(crowded), "unit-rows")
        own_sets = sets_of(units.select("node").distinct())
        more = _links_of_blocks(_blocks(units.join(sigs, "node").join(own_sets, "node"), s), s)
        links = hold(links.union(more), "links-2")
        labels = components(links)

    # the smallest doc_id of each component, then of each node that is not alone
    joined = labels.join(named.select("node", "first_id"), "node")
    firsts = hold(joined.groupBy("label").agg(F.min("first_id").alias("component")), "firsts")
    moved = joined.join(firsts, "label").select("node", "component", F.col("label").alias("linked"))
    alone = whole.join(labels, "node", "left_anti").select("node", F.col("first_id").alias("component"), F.col("node").alias("linked"))
    told = stage(moved.union(alone).withColumnRenamed("node", "told_node"), "told")
    for table in held:  # the result reads ``every`` and ``told`` alone
        unstage(table)
    out = every.select("doc_id", "fingerprint", "n_shingles", "node").join(sized(told), F.col("node") == F.col("told_node"), "left")
    out = out.select("doc_id", "fingerprint", "n_shingles", F.when(F.col("told_node").isNull(), F.col("doc_id")).otherwise(F.col("component")).alias("component_id"), "linked")
    return out.withColumn("kept", F.col("doc_id").eqNullSafe(F.col("component_id")))


def drop_near_duplicates(docs: DataFrame, s: Settings = Settings()) -> DataFrame:
    """The rows of ``docs``, all columns, of which each component keeps exactly one: of those with the smallest doc_id the one with the least text hash."""
    found = stage(near_duplicates(docs, s).where("linked IS NOT NULL").select("doc_id", "fingerprint", "linked", "kept"), "near-found")
    # rows that tie on the smallest doc_id: repeated ids, or ids that are all null
    ties = found.where("kept").groupBy("linked").agg(F.min("fingerprint").alias("least"), F.count("*").alias("n")).where("n > 1")
    ties = stage(ties.select(F.col("linked").alias("tie"), "least"), "near-ties")
    among = found.where("kept").join(sized(ties), F.col("linked") == F.col("tie"))
    lost = found.where("not kept").select("doc_id", "fingerprint").union(among.where("fingerprint != least").select("doc_id", "fingerprint"))
    left = without(docs, lost, F.xxhash64("text"))
    return one_of(left, among.where("fingerprint = least").select("doc_id", "fingerprint").distinct(), F.xxhash64("text"))
