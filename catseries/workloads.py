"""The experiments, re-expressed on the given tables: one row for each point of a sweep.

Each takes (spark, sf_dir) and options and returns a DataFrame with the parameters, the
results, times where times are the point, and counts of work that do not depend on the machine.
"""

from __future__ import annotations

import time
from collections.abc import Callable, Sequence
from functools import reduce

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from catseries import oracles as O
from catseries.functions.codec import FeatureCodec
from catseries.functions.predicates import Sketch, SketchQuery
from catseries.operators import clip, envelope, frame_match, measures, rawscan
from catseries.operators import sketch as sketches
from catseries.session import shared_folder, stage, table, wide_rows
from catseries.sources import series as S
from catseries.sources.series import SETS

USAGE, SUPPLY, VECTORS, TOKENS, ORDERS = (SETS[n] for n in ("usage_grid", "supply_line", "vector_tracks", "token_stream", "order_book"))
CHAIN_SERIES, CHAIN = 7, (100, 112, 124, 136, 148)


def _rows(spark: SparkSession, rows: list[dict]) -> DataFrame:
    kinds = {bool: "boolean", int: "long", float: "double", str: "string"}
    seen = {c: next((type(r[c]) for r in rows if r.get(c) is not None), float) for r in rows for c in r}
    schema = ", ".join(f"{c} {kinds[k]}" for c, k in seen.items())
    return spark.createDataFrame([tuple(r.get(c) for c in seen) for r in rows], schema)


def _seconds(run: Callable[[], object]) -> float:
    start = time.perf_counter()
    run()
    return time.perf_counter() - start


def _usage(spark: SparkSession, sf_dir: str) -> DataFrame:
    return stage(USAGE.frames(spark, sf_dir), "usage")


def _chain(frames: DataFrame, tol: int, max_gap: int = 24, k: Sequence[int] = CHAIN) -> SketchQuery:
    return SketchQuery(tuple(Sketch.from_frame(frames, USAGE.codec, CHAIN_SERIES, t, tol=tol) for t in k), max_gap)


def planted(frames: DataFrame, codec: FeatureCodec, series_id: int, copies: int = 9, flips: int = 2, first_id: int = 1_000_000) -> DataFrame:
    """Noised, stretched copies of one series, chosen by hashes: frames repeat or go, and up to ``flips`` two-state features change.

    The copies are what a query by that series should find.
    """
    two = [codec.slot(s.name) for s in codec.specs if s.states == 2 and codec.slot(s.name).word == 0]
    own = frames.where(F.col("series_id") == series_id)
    each = own.crossJoin(F.broadcast(frames.sparkSession.range(1, copies + 1).withColumnRenamed("id", "copy")))  # one series times a few copies
    luck = lambda salt, n: F.pmod(F.xxhash64("copy", "t", F.lit(salt)), F.lit(n))
    times = F.when(luck("drop", 12) == 0, 0).when(luck("repeat", 8) == 0, 2).otherwise(1)
    noised = F.col("w0")
    for i in range(flips):
        bit = F.element_at(F.array(*(F.lit(1 << s.offset).cast("long") for s in two)), (luck(f"bit{i}", len(two)) + 1).cast("int"))
        noised = F.when(luck(f"flip{i}", 4) == 0, noised.bitwiseXOR(bit)).otherwise(noised)
    rows = each.withColumn("w0", noised).withColumn("again", F.explode(F.when(times == 0, F.array().cast("array<int>")).otherwise(F.sequence(F.lit(1), times))))
    order = sketches.Window.partitionBy("copy").orderBy("t", "again")
    return rows.select((F.col("copy") - 1 + first_id).alias("series_id"), F.row_number().over(order).cast("long").alias("t"), *codec.words)


def w1_snapshot(spark: SparkSession, sf_dir: str, sets: Sequence[str] = ("usage_grid", "vector_tracks")) -> DataFrame:
    """Snapshot search: categorical at tolerance 0, and range queries of like selectivity on the numbers, from disk and in memory."""
    rows = []
    for name in sets:
        codec = SETS[name].codec
        at = {"usage_grid": (7, 200), "vector_tracks": (1000, 1)}[name]
        subspace = {"usage_grid": frozenset(n for n in codec.names if n.startswith("seen_")), "vector_tracks": frozenset(codec.names[:4])}[name]
        path = f"{shared_folder(spark)}/raw-{time.time_ns()}"
        (S.usage_raw if name == "usage_grid" else S.vector_raw)(spark, sf_dir).select("series_id", "t", "v").write.parquet(path)
        packed = stage(SETS[name].frames(spark, sf_dir), "packed").persist()
        frames = packed.count()
        sketch = Sketch.from_frame(packed, codec, *at, tol=0, subspace=subspace)
        matches = frame_match.scan(packed, codec, sketch).count()
        raw = spark.read.parquet(path)
        point = list(raw.where(f"series_id = {at[0]} AND t = {at[1]}").first()["v"])
        radius = rawscan.calibrate_radius(raw, point, max(1, matches))
        bits = sum(u.bit_count() for u in codec.used)
        shared = {"set": name, "frames": frames}
        rows.append(shared | {"method": "raw, disk", "matches": rawscan.range_query(raw, point, radius).count(), "seconds": measures.timed(lambda: rawscan.range_query(raw, point, radius)), "bytes_per_frame": 8 * len(point)})
        memory = rawscan.in_memory(spark.read.parquet(path), len(point))
        rows.append(shared | {"method": "raw, memory", "matches": rawscan.range_query(memory, point, radius).count(), "seconds": measures.timed(lambda: rawscan.range_query(memory, point, radius)), "bytes_per_frame": 8 * len(point)})
        memory.unpersist()
        rows.append(shared | {"method": "categorical", "matches": matches, "seconds": measures.timed(lambda: frame_match.scan(packed, codec, sketch)), "bytes_per_frame": -(-bits // 8)})
        packed.unpersist()
    return _rows(spark, rows)


def _spread(groups: DataFrame, kind: str) -> DataFrame:
    """kind, pairs, rms_distance over all pairs within the groups, from sums alone: n * sum |v|^2 - |sum v|^2 is the sum over pairs."""
    squares = F.col("n") * F.col("norms") - F.aggregate("sums", F.lit(0.0), lambda s, x: s + x * x)
    pairs = F.sum((F.col("n") * (F.col("n") - 1) / 2).cast("long"))
    return groups.agg(pairs.alias("pairs"), F.round(F.sqrt(F.sum(squares) / pairs), 6).alias("rms_distance")).select(F.lit(kind).alias("kind"), "pairs", "rms_distance")


def w2_zero_pairs(spark: SparkSession, sf_dir: str, features: int = 6) -> DataFrame:
    """Pairs of frames at categorical distance 0 on a subspace, of one track, and of all frames: how far apart are their numbers? No pair is formed."""
    raw = S.vector_raw(spark, sf_dir)
    words = VECTORS.codec.pack(S.vector_features(spark, sf_dir))
    rows = stage(words.join(raw, ["series_id", "t"]), "both")
    keys = [k.alias(f"k{i}") for i, k in enumerate(frame_match.distance.masked(VECTORS.codec, VECTORS.codec.columns(), VECTORS.codec.names[:features]))]
    names = [f"k{i}" for i in range(len(keys))]
    parts = [F.col("v")[i].cast("double") for i in range(S.VECTOR_DIMS)]
    held = rows.select("series_id", *keys, *(x.alias(f"x{i}") for i, x in enumerate(parts)), reduce(lambda a, b: a + b, [x * x for x in parts]).alias("norm"))
    summary = [F.count("*").alias("n"), F.sum("norm").alias("norms"), F.array(*(F.sum(f"x{i}") for i in range(S.VECTOR_DIMS))).alias("sums")]
    same, track, every = (held.groupBy(*by).agg(*summary) for by in (names, ["series_id"], []))
    return _spread(same, "distance 0").unionByName(_spread(track, "same track")).unionByName(_spread(every, "all"))


def w3_tolerance(spark: SparkSession, sf_dir: str, tolerances: Sequence[int] = range(0, 13), max_flex: int = 8, times: bool = False) -> DataFrame:
    """Frame search with and without envelopes as tolerance grows: frames tested by either, and seconds with ``times``."""
    frames = _usage(spark, sf_dir)
    sketch = Sketch.from_frame(frames, USAGE.codec, 7, 200)
    runs = stage(envelope.segment(frames, USAGE.codec, max_flex), "runs")
    held = stage(envelope.with_segments(frames, runs), "held") if times else None
    total = frames.count()
    counted = {r["tolerance"]: r for r in measures.pruning(runs, USAGE.codec, sketch, list(tolerances)).collect()}
    found = {r["tolerance"]: r["matches"] for r in measures.selectivity(frames, USAGE.codec, sketch, list(tolerances)).collect()}
    rows = []
    for tol in tolerances:
        one, c = Sketch(sketch.example, None, tol), counted[tol]
        row = {"tolerance": tol, "matches": found[tol], "scan_tests": total, "runs_tested": c["runs"], "members_tested": c["members_tested"], "pruned_tests": c["runs"] + c["members_tested"]}
        if times:
            row |= {"scan_seconds": measures.timed(lambda: frame_match.scan(frames, USAGE.codec, one), 1), "pruned_seconds": measures.timed(lambda: frame_match.pruned(runs, held, USAGE.codec, one), 1)}
        rows.append(row)
    return _rows(spark, rows)


def w4_max_flex(spark: SparkSession, sf_dir: str, candidates: Sequence[int] = (1, 2, 4, 6, 7, 8, 9, 10, 12, 14, 16, 20, 24, 28), tolerance: int = 8, queries: int = 8) -> DataFrame:
    """Work of the pruned search over the cap of flexible bits, mean of several sketches: few long loose runs or many short tight ones."""
    frames = _usage(spark, sf_dir)
    given = [Sketch.from_frame(frames, USAGE.codec, 7, 60 + 80 * q, tol=tolerance) for q in range(queries)]
    rows = []
    for flex in candidates:
        runs = envelope.segment(frames, USAGE.codec, flex)
        opened = [F.coalesce(F.sum(F.when(envelope.survives(USAGE.codec, s) & (F.col("flex") > 0), F.col("n"))), F.lit(0)) for s in given]
        row = runs.agg(F.count("*"), *opened).first()
        members = sum(row[1:]) / queries
        rows.append({"max_flex": flex, "runs": row[0], "members_tested": float(members), "tests": float(row[0] + members)})
    return _rows(spark, rows)


def w5_sketch_knn(spark: SparkSession, sf_dir: str, tol: int = 12, k: int = 10) -> DataFrame:
    """10 nearest series to five key frames of one; nine noised copies of it are the relevant ones, the series itself is left out.

    At this tolerance series that are no copies have chains too, so the tenth rank shows how far they stay behind.
    """
    frames = _usage(spark, sf_dir)
    both = frames.unionByName(planted(frames, USAGE.codec, CHAIN_SERIES))
    query = _chain(frames, tol)
    return sketches.nearest(both, USAGE.codec, query, k, exclude=[CHAIN_SERIES]).withColumn("relevant", F.col("series_id") >= 1_000_000)


def w6_incremental(spark: SparkSession, sf_dir: str, tolerances: Sequence[int] = range(0, 11, 2), times: bool = False) -> DataFrame:
    """Frames tested by independent scans and by incremental matching; with ``times`` the seconds of all three plans."""
    frames = _usage(spark, sf_dir)
    rows = []
    for tol in tolerances:
        query = _chain(frames, tol)
        steps = sketches.work(frames, USAGE.codec, query).collect()
        row = {"tolerance": tol, "join_tests": sum(s["frames"] for s in steps), "incremental_tests": sum(s["frames_tested"] for s in steps), "scan_matches": sum(s["scan_matches"] for s in steps), "survivors": steps[-1]["survivors"]}
        if times:
            for plan in ("join", "incremental", "window"):
                row[f"{plan}_seconds"] = _seconds(lambda plan=plan: measures.run_noop(sketches.distances(frames, USAGE.codec, query, plan)))
        rows.append(row)
    return _rows(spark, rows)


def _classes(frames: DataFrame, codec: FeatureCodec, classes: int, members: int, length: int, flips: int, first_id: int = 1_000_000) -> DataFrame:
    """``members`` noised, stretched copies of the first ``length`` frames of ``classes`` series: ids first_id + 1000 * series + copy.

    Features change for a dozen frames at a time, and each frame in one more.
    """
    two = [codec.slot(s.name) for s in codec.specs if s.states == 2 and codec.slot(s.name).word == 0]
    ids = [r[0] for r in frames.groupBy("series_id").count().where(F.col("count") >= length).orderBy(F.xxhash64("series_id"), "series_id").limit(classes).select("series_id").collect()]
    own = frames.where(F.col("series_id").isin(*ids) & (F.col("t") <= length))
    each = own.withColumn("copy", F.explode(F.sequence(F.lit(1), F.lit(members))))
    luck = lambda salt, n, at="t": F.pmod(F.xxhash64("series_id", "copy", at, F.lit(salt)), F.lit(n))
    stretch = F.floor(F.col("t") / 12)
    word = F.col("w0")
    for i in range(flips + 1):
        by = luck(f"bit{i}", len(two), "t" if i == flips else stretch)
        word = word.bitwiseXOR(F.element_at(F.array(*(F.lit(1 << s.offset).cast("long") for s in two)), (by + 1).cast("int")))
    again = F.explode(F.when(luck("drop", 12) == 0, F.array().cast("array<int>")).when(luck("repeat", 8) == 0, F.array(F.lit(1), F.lit(2))).otherwise(F.array(F.lit(1))))
    rows = each.withColumn("w0", word).withColumn("again", again).withColumn("series_id", F.col("series_id") * 1000 + F.col("copy") + first_id)
    order = sketches.Window.partitionBy("series_id").orderBy("t", "again")
    return rows.withColumn("at", F.row_number().over(order).cast("long")).select("series_id", F.col("at").alias("t"), *codec.words)


def w7_one_nn(spark: SparkSession, sf_dir: str, caps: Sequence[int | None] = (None, 0, 2, 4, 6, 8, 12, 16), queries: int = 72, length: int = 300, flips: int = 16, sets: Sequence[str] = ("usage_grid", "supply_line")) -> DataFrame:
    """1-NN classification, a query's own series left out, frame-wise (max_flex -1) and by blocks.

    Classes of three noised copies of a series' first frames, beside all other series of the set as
    distractors. Every pair is aligned in full, so that times show what the blocks save.
    """
    rows = []
    for name in sets:
        codec = SETS[name].codec
        frames = stage(SETS[name].frames(spark, sf_dir), "frames")
        asked = stage(_classes(frames, codec, -(-queries // 3), 3, length, flips), "classes")
        # the source of a class is no member of it: it goes, so that only noised copies can be found
        sources = asked.select(F.floor((F.col("series_id") - 1_000_000) / 1000).alias("series_id")).distinct()
        every = stage(frames.join(sources, "series_id", "left_anti").unionByName(asked), "every")
        label = F.when(F.col("series_id") > 1_000_000, F.floor((F.col("series_id") - 1_000_000) / 1000)).otherwise(-F.col("series_id") - 1)
        for flex in caps:
            db, given = stage(clip.packed(every, codec, flex), "db"), clip.packed(asked, codec, flex)
            given = stage(given.select(F.col("series_id").alias("query_id"), F.col("series_id").alias("own_id"), "pat", "fixed"), "given")
            start = time.perf_counter()
            found = stage(clip.classify_1nn(db, codec, given, abandon=False), "found")
            seconds = time.perf_counter() - start
            classed = measures.error_rate(found.select("query_id", label.alias("label")), given.select("query_id", F.col("query_id").alias("series_id")).select("query_id", label.alias("label"))).first()
            cells = db.agg(F.sum("n")).first()[0] * given.agg(F.sum(F.size("pat"))).first()[0] // codec.n_words
            rows.append({"set": name, "max_flex": -1 if flex is None else flex, "queries": classed["queries"], "wrong": classed["wrong"], "error": classed["error_rate"], "cells": int(cells), "seconds": seconds})
    return _rows(spark, rows)


def w8_abandoning(spark: SparkSession, sf_dir: str, ks: Sequence[int] = (1, 2, 4, 8, 16), length: int = 300, max_flex: int | None = None, sets: Sequence[str] = ("usage_grid", "supply_line")) -> DataFrame:
    """kNN clip search with and without early abandoning, the own series left out: cells compared (those of the bounds too) and seconds.

    Nine noised copies of the series are among the others, as similar recordings are in a database of motions.
    """
    rows = []
    for name in sets:
        codec = SETS[name].codec
        frames = stage(SETS[name].frames(spark, sf_dir), "frames")
        own = frames.agg(F.min("series_id")).first()[0]
        db = stage(clip.packed(frames.unionByName(planted(frames, codec, own)), codec, max_flex), "db")
        example = clip.Clip.of_series(frames, codec, own, 1, length, max_flex)
        ask = lambda k, abandon, cells=False: clip.nearest(db, codec, example, k, exclude=[own], abandon=abandon, with_cells=cells)
        # every frame meets every block of the example, so no alignment is needed to count the cells
        cells = db.where(F.col("series_id") != own).agg(F.sum("n")).first()[0] * len(example.pattern)
        complete = measures.timed(lambda: ask(max(ks), False))
        for k in ks:
            early = stage(ask(k, True, True), "early")
            rows.append({"set": name, "k": k, "cells": cells, "cells_abandoning": early.agg(F.sum("cells")).first()[0], "series_aligned": early.where("distance IS NOT NULL").count(), "complete_seconds": complete, "abandoning_seconds": measures.timed(lambda k=k: ask(k, True), warm=True)})
    return _rows(spark, rows)


def w9_raw_clip(spark: SparkSession, sf_dir: str, k: int = 4, length: int = 100, max_flex: int = 4) -> DataFrame:
    """4-NN clip search on the numbers of usage_grid, frame by frame, against blocks of categories; seconds and cells of either."""
    raw = stage(rawscan.pack_raw(S.usage_raw(spark, sf_dir)), "raw")  # dealt by user already: packed without another exchange
    frames = _usage(spark, sf_dir)
    db = stage(clip.packed(frames, USAGE.codec, max_flex), "db")
    example = clip.Clip.of_series(frames, USAGE.codec, CHAIN_SERIES, 100, 99 + length, max_flex)
    longest, vectors = raw.agg(F.max("n"), F.sum("n")).first()
    with wide_rows(spark, longest * S.USAGE_NUMBERS):
        given = np.array(raw.where(f"series_id = {CHAIN_SERIES}").select(F.slice("vs", 100, length)).first()[0], float)
        seconds = measures.timed(lambda: rawscan.clip_nearest(raw, given, k), 1)
    ask = lambda abandon, cells=False: clip.nearest(db, USAGE.codec, example, k, abandon=abandon, with_cells=cells)
    rows = [{"method": "raw", "seconds": seconds, "cells": vectors * length, "bytes_per_frame": 8 * given.shape[1]}]
    for abandon in (True, False):
        cells = ask(abandon, True).agg(F.sum("cells")).first()[0]
        rows.append({"method": "blocks" if abandon else "blocks, complete", "seconds": measures.timed(lambda a=abandon: ask(a), 1, warm=True), "cells": cells, "bytes_per_frame": 7})
    return _rows(spark, rows)


#: Numbers of a frame before it is cut into categories; of usage_grid those of 31 joints in three dimensions.
NUMBERS = {"vector_tracks": S.VECTOR_DIMS, "usage_grid": 93, "supply_line": 24, "order_book": 8}


def w10_compression(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bits of a frame packed against the numbers it stands for, in double precision."""
    rows = []
    for name, numbers in NUMBERS.items():
        r = measures.storage_bits(SETS[name].codec, SETS[name].frames(spark, sf_dir), numbers).first()
        rows.append({"set": name, "frames": r["frames"], "packed_bits": r["packed_bits"], "original_bits": r["original_bits"], "ratio": round(r["ratio"], 6)})
    return _rows(spark, rows)


def w11_layouts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Frames in series order, a dictionary of words with places, and runs: rows of each, and seconds of one search."""
    frames = _usage(spark, sf_dir)
    sketch = Sketch.from_frame(frames, USAGE.codec, 7, 200, tol=4)
    words = stage(frame_match.dictionary(frames, USAGE.codec), "dictionary")
    runs = stage(envelope.segment(frames, USAGE.codec, 8), "runs")
    inside = stage(envelope.nested(frames, runs, USAGE.codec), "nested")
    plans = {"series order": (frames, lambda: frame_match.scan(frames, USAGE.codec, sketch)), "dictionary": (words, lambda: frame_match.by_dictionary(words, USAGE.codec, sketch)), "nested runs": (inside, lambda: frame_match.in_nested(inside, USAGE.codec, sketch))}
    return _rows(spark, [{"layout": n, "rows": df.count(), "matches": run().count(), "seconds": measures.timed(run, 1)} for n, (df, run) in plans.items()])


def w12_passages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Benchmark items as clips over the documents: for each item that a document holds verbatim, how many of these are at distance 0, and how many others?"""
    docs, bench = table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark")
    frames, items = stage(TOKENS.frames(spark, sf_dir), "frames"), stage(TOKENS.codec.pack(S.token_features(bench, "item_id")), "items")
    zero = frame_match.sequences(frames, items, TOKENS.codec).select(F.col("query_id").alias("item_id"), F.col("series_id").alias("doc_id")).distinct().withColumn("at_0", F.lit(1))
    held = _holding(docs, bench).withColumn("holds", F.lit(1))
    both = held.join(zero, ["item_id", "doc_id"], "full")
    count = lambda c: F.count(F.when(c, 1))
    holds, at_0 = F.col("holds").isNotNull(), F.col("at_0").isNotNull()
    return both.groupBy("item_id").agg(count(holds).alias("holding"), count(holds & at_0).alias("found"), count(at_0 & ~holds).alias("others_at_0")).where("holding > 0")


def _holding(docs: DataFrame, bench: DataFrame) -> DataFrame:
    """item_id, doc_id where the text of a document contains that of an item: candidates share the item's inner words, by an equality join."""
    words = lambda c: F.regexp_extract_all(F.coalesce(c, F.lit("")), F.lit(S.TOKEN), F.lit(0))
    item = bench.select("item_id", F.col("text").alias("item"), words(F.col("text")).alias("ws")).where("length(item) > 0")
    # the first and last word of an item may be part of longer ones in a document; one of three words or fewer is looked for in every text
    long, short = item.where(F.size("ws") > 3), item.where(F.size("ws") <= 3)
    keyed = long.select("item_id", "item", F.array_join(F.slice("ws", F.lit(2), F.least(F.lit(4), F.size("ws") - 2)), " ").alias("key"), F.least(F.lit(4), F.size("ws") - 2).alias("width"))
    listed = docs.select("doc_id", words(F.col("text")).alias("ws"))
    widths = [r["width"] for r in keyed.select("width").distinct().collect()]  # 2, 3 or 4
    found = [docs.join(F.broadcast(short), F.expr("contains(text, item)")).select("item_id", "doc_id")] if short.limit(1).count() else []
    for width in widths:
        grams = F.when(F.size("ws") >= width, F.transform(F.sequence(F.lit(1), F.size("ws") - width + 1), lambda at: F.array_join(F.slice("ws", at, F.lit(width)), " ")))
        keys = listed.select("doc_id", F.explode(F.array_distinct(grams)).alias("key"))
        pairs = keys.join(keyed.where(F.col("width") == width), "key").select("item_id", "item", "doc_id").distinct()
        found.append(pairs.join(docs.select("doc_id", "text"), "doc_id").where(F.contains("text", "item")).select("item_id", "doc_id"))
    return reduce(DataFrame.unionByName, found).distinct() if found else docs.sparkSession.createDataFrame([], "item_id long, doc_id long")


WORKLOADS = {f.__name__: f for f in (w1_snapshot, w2_zero_pairs, w3_tolerance, w4_max_flex, w5_sketch_knn, w6_incremental, w7_one_nn, w8_abandoning, w9_raw_clip, w10_compression, w11_layouts, w12_passages)}


def _counts(workload: Callable[..., DataFrame], columns: Sequence[str], **options) -> Callable[[SparkSession, str], DataFrame]:
    """A workload without its times: what is left is the same on every machine."""
    return lambda spark, sf_dir: workload(spark, sf_dir, **options).select(*columns)


_USAGE_AT = "series_id = 7 AND t = 200"
_USED = USAGE.codec.used[0]
_W10 = " UNION ALL ".join(
    f"SELECT '{n}' AS \"set\", count(*) AS frames, CAST(count(*) * {(b := sum(u.bit_count() for u in SETS[n].codec.used))} AS BIGINT) AS packed_bits, CAST(count(*) * {64 * numbers} AS BIGINT) AS original_bits, CAST(round({64.0 * numbers} / {b}, 6) AS DOUBLE) AS ratio FROM {frames}"
    for (n, numbers), frames in zip(NUMBERS.items(), ("embeddings", f"(SELECT DISTINCT user_id FROM events), range({S.GRID_HOURS})", "lineitem", "orders"), strict=True)
)
_W3 = f"""WITH RECURSIVE {O.runs('usage_grid', 8)}, x AS (SELECT w0 FROM w WHERE {_USAGE_AT}), k AS (SELECT CAST(unnest(range(0, 13)) AS BIGINT) AS tolerance),
    b AS (SELECT {O.fixed_hits(USAGE.codec, 'm0', 'p0', 'x.w0')} AS b, n, bit_count(xor(m0, {_USED})) AS flex FROM runs, x), d AS (SELECT {O.fixed_hits(USAGE.codec, '-1', 'w.w0', 'x.w0')} AS d FROM w, x)
    SELECT tolerance, (SELECT count(*) FROM d WHERE d <= tolerance) AS matches, (SELECT count(*) FROM d) AS scan_tests, (SELECT count(*) FROM b) AS runs_tested,
        CAST((SELECT coalesce(sum(n), 0) FROM b WHERE b <= tolerance AND flex > 0) AS BIGINT) AS members_tested, CAST((SELECT count(*) FROM b) + (SELECT coalesce(sum(n), 0) FROM b WHERE b <= tolerance AND flex > 0) AS BIGINT) AS pruned_tests FROM k"""


def _w6_sql(tolerances: Sequence[int]) -> str:
    """Matches of each key frame, buckets that the first ones reach, and ends of chains, for each tolerance."""
    reach, m = 24 * (len(CHAIN) - 1), len(CHAIN)
    found = " UNION ALL ".join(f"SELECT {j} AS j, series_id, t, d FROM (SELECT w.series_id, w.t, {O.fixed_hits(USAGE.codec, '-1', 'w.w0', 'x.w0')} AS d FROM w, (SELECT w0 FROM w WHERE series_id = {CHAIN_SERIES} AND t = {t}) x) WHERE d <= {max(tolerances)}" for j, t in enumerate(CHAIN))
    ends = "".join(f", e{j} AS MATERIALIZED (SELECT DISTINCT tolerance, m.series_id, m.t FROM m JOIN " + (f"e{j - 1} e ON e.series_id = m.series_id AND m.t > e.t AND m.t <= e.t + 24 AND m.d <= e.tolerance WHERE m.j = {j})" if j else "k ON m.d <= tolerance WHERE m.j = 0)") for j in range(m))
    return f"""WITH {O.packed_words('usage_grid')}, k AS (SELECT CAST(unnest([{', '.join(map(str, tolerances))}]) AS BIGINT) AS tolerance), m AS MATERIALIZED ({found}){ends},
        b AS (SELECT DISTINCT tolerance, series_id, unnest([t // {reach}, t // {reach} + 1]) AS g FROM e0), n AS (SELECT tolerance, count(*) AS near FROM b JOIN w ON w.series_id = b.series_id AND w.t // {reach} = b.g GROUP BY tolerance)
        SELECT tolerance, CAST({m} * (SELECT count(*) FROM w) AS BIGINT) AS join_tests, CAST((SELECT count(*) FROM w) + {m - 1} * coalesce((SELECT near FROM n WHERE n.tolerance = k.tolerance), 0) AS BIGINT) AS incremental_tests,
            (SELECT count(*) FROM m WHERE d <= tolerance) AS scan_matches, (SELECT count(*) FROM e{m - 1} e WHERE e.tolerance = k.tolerance) AS survivors FROM k"""


_W12 = O.passage_places("""
    SELECT t.item_id, count(*) AS holding, count(*) FILTER (at_0) AS found, (SELECT count(DISTINCT h.doc_id) FROM hits h WHERE h.item_id = t.item_id AND NOT EXISTS (SELECT 1 FROM documents d2 JOIN benchmark b2 ON b2.item_id = h.item_id WHERE d2.doc_id = h.doc_id AND contains(d2.text, b2.text))) AS others_at_0
    FROM (SELECT b.item_id, d.doc_id, EXISTS (SELECT 1 FROM hits h WHERE h.item_id = b.item_id AND h.doc_id = d.doc_id) AS at_0 FROM benchmark b JOIN documents d ON contains(d.text, b.text) WHERE length(b.text) > 0) t GROUP BY t.item_id""")
_W2_KEY = ", ".join(f"f_{n}" for n in VECTORS.codec.names[:6])
_W2 = f"""WITH f AS ({O.vector()}), r AS ({O.TRACKS}), v AS MATERIALIZED (SELECT f.*, r.v FROM f JOIN r USING (series_id, t)),
    z AS (SELECT 'distance 0' AS kind, list_distance(a.v, b.v) AS d FROM v a JOIN v b USING ({_W2_KEY}) WHERE (a.series_id, a.t) < (b.series_id, b.t)
        UNION ALL SELECT 'same track', list_distance(a.v, b.v) FROM v a JOIN v b USING (series_id) WHERE a.t < b.t UNION ALL SELECT 'all', list_distance(a.v, b.v) FROM v a JOIN v b ON (a.series_id, a.t) < (b.series_id, b.t))
    SELECT kind, count(*) AS pairs, round(sqrt(avg(d * d)), 6) AS rms_distance FROM z GROUP BY kind"""

_W6_TOLERANCES = (0, 4, 8)
#: The counts of the experiments, registered beside them, with their SQL.
COUNTS = {
    "counts_w2": (_counts(w2_zero_pairs, ["kind", "pairs", "rms_distance"]), _W2),
    "counts_w3": (_counts(w3_tolerance, ["tolerance", "matches", "scan_tests", "runs_tested", "members_tested", "pruned_tests"]), _W3),
    "counts_w6": (_counts(w6_incremental, ["tolerance", "join_tests", "incremental_tests", "scan_matches", "survivors"], tolerances=_W6_TOLERANCES), _w6_sql(_W6_TOLERANCES)),
    "counts_w10": (_counts(w10_compression, ["set", "frames", "packed_bits", "original_bits", "ratio"]), _W10),
    "counts_w12": (_counts(w12_passages, ["item_id", "holding", "found", "others_at_0"]), _W12),
}
