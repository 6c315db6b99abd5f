"""Worked examples, guarantees, equality of plans and edge cases."""

import itertools

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from catseries.functions import distance
from catseries.functions.codec import FeatureCodec, FeatureSpec, quantile_cuts
from catseries.functions.predicates import Sketch, SketchQuery, sketch_match
from catseries.operators import clip, envelope, frame_match, knn, measures, ops, rawscan, sketch, warp
from catseries.plans import planner
from catseries.sources import layout
from catseries.sources.series import SETS

# seven features in eight bits, the last one two bits wide
SMALL = FeatureCodec([FeatureSpec(f"d{i}", 2) for i in range(1, 7)] + [FeatureSpec("d7", 4)])
BITS = FeatureCodec([FeatureSpec(f"b{i}", 2) for i in range(8)])
MIXED = FeatureCodec([FeatureSpec(f"x{i}", 2 + i % 7) for i in range(40)])


def word(bits: str) -> int:
    """Bits as printed from the top: the first is bit 0."""
    return sum(int(b) << i for i, b in enumerate(bits))


def frames_of(spark, codec, *series):
    return ops.from_rows(spark, codec, {i: [w if isinstance(w, tuple) else (w,) for w in s] for i, s in enumerate(series, 1)})


def collected(df, *columns):
    return sorted(map(tuple, df.select(*columns).collect() if columns else df.collect()))


# --- codec and distances --------------------------------------------------------------------------


def test_layout():
    assert [s.width for s in MIXED.specs] == [1, 2, 2, 3, 3, 3, 3] * 5 + [1, 2, 2, 3, 3]
    assert MIXED.n_words == 2 and all(u < 1 << 62 for u in MIXED.used)
    with pytest.raises(ValueError):
        FeatureSpec("a", 9).width
    with pytest.raises(ValueError):
        FeatureCodec([])
    with pytest.raises(ValueError):
        BITS.encode({"nope": 1})


@settings(max_examples=60, deadline=None)
@given(st.lists(st.integers(0, 1), min_size=40, max_size=40), st.data())
def test_numpy_distance_counts_features(_, data):
    a, b = ({s.name: data.draw(st.integers(0, s.states - 1)) for s in MIXED.specs} for _ in range(2))
    subspace = data.draw(st.sets(st.sampled_from(MIXED.names)))
    x = np.array([MIXED.encode(a)], np.int64) ^ np.array([MIXED.encode(b)], np.int64)
    assert warp.count_hits(x, MIXED.low_masks(subspace))[0] == sum(a[n] != b[n] for n in subspace)


def test_spark_distance_counts_features(spark):
    rng = np.random.default_rng(0)
    states = [[{s.name: int(rng.integers(s.states)) for s in MIXED.specs} for _ in range(2)] for _ in range(60)]
    rows = [(i, *MIXED.encode(a), *MIXED.encode(b)) for i, (a, b) in enumerate(states)]
    df = spark.createDataFrame(rows, "i long, a0 long, a1 long, b0 long, b1 long")
    a, b = ([F.col(f"{s}{w}") for w in range(2)] for s in "ab")
    subspace = MIXED.names[::3]
    for r in df.select("i", distance.hamming(MIXED, a, b).alias("h"), distance.masked_hamming(MIXED, a, b, subspace).alias("m"), distance.identical(MIXED, a, b, subspace).alias("same"), distance.within(MIXED, a, b, subspace, 3).alias("near")).collect():
        x, y = states[r["i"]]
        m = sum(x[n] != y[n] for n in subspace)
        assert (r["h"], r["m"], r["same"], r["near"]) == (sum(x[n] != y[n] for n in x), m, m == 0, m <= 3)
    assert df.select(distance.masked_hamming(MIXED, a, b, [])).first()[0] == 0


def test_pack_and_unpack(spark):
    rng = np.random.default_rng(1)
    rows = [(1, t, *(int(rng.integers(s.states)) for s in MIXED.specs)) for t in range(1, 20)]
    df = spark.createDataFrame(rows, "series_id long, t long, " + ", ".join(f"f_{n} int" for n in MIXED.names))
    assert collected(MIXED.unpack(MIXED.pack(df))) == collected(df)


def test_quantile_cuts(spark):
    df = spark.range(1, 101).withColumn("x", F.col("id").cast("double"))
    assert quantile_cuts(df, ["x"], [0.25, 0.75], exact=True) == {"x": [25.75, 75.25]}


# --- envelopes ------------------------------------------------------------------------------------

FIRST, SECOND, THIRD = word("01001100"), word("01001101"), word("01011100")
QUERY, SUBSPACE = word("11010011"), ("d1", "d2", "d3", "d5", "d7")


def test_worked_envelope(spark):
    """Three frames share all but the fourth and the eighth bit; the bound of the query frame is 3."""
    df = frames_of(spark, SMALL, [FIRST, SECOND, THIRD])
    env = envelope.of_group(df, SMALL, ["series_id"])
    r = env.first()
    assert (r["p0"], r["m0"], r["flex"]) == (FIRST, word("11101110"), 2)
    assert (r["m0"] & (QUERY ^ r["p0"])) == word("10001110")
    assert env.select(envelope.bound(SMALL, (QUERY,), SUBSPACE)).first()[0] == 3


def test_worked_segmentation(spark):
    df = frames_of(spark, BITS, [0, 0, 1, 3, 3, 7, 4])
    for engine in ("native", "arrow"):
        runs = envelope.segment(df, BITS, 1, engine).orderBy("seg_id").collect()
        assert [(r["t_from"], r["t_to"], r["p0"], r["flex"]) for r in runs] == [(1, 3, 0, 1), (4, 6, 3, 1), (7, 7, 4, 0)]


@pytest.fixture(scope="module")
def noisy(spark):
    rng = np.random.default_rng(3)
    out = []
    for n in (1, 2, 30, 75):
        now, series = int(rng.integers(256)), []
        for _ in range(n):
            series.append(now & SMALL.used[0])
            now ^= 1 << int(rng.integers(8)) if rng.random() < 0.6 else 0
        out.append(series)
    return out, frames_of(spark, SMALL, *out).cache()


@pytest.mark.parametrize("flex", [0, 2, 5, 8])
def test_segments_tile_and_bound(spark, noisy, flex):
    series, df = noisy
    native, arrow = (envelope.segment(df, SMALL, flex, e) for e in ("native", "arrow"))
    assert collected(native) == collected(arrow)
    if flex == 0:
        assert collected(envelope.segment(df, SMALL, 0, "lag")) == collected(arrow)
    chunked = envelope.segment(df, SMALL, flex, chunk_len=10)
    for runs in (arrow, chunked):
        for sid, own in itertools.groupby(sorted(runs.collect(), key=lambda r: (r["series_id"], r["seg_id"])), key=lambda r: r["series_id"]):
            own, frames = list(own), series[sid - 1]
            assert [r["t_from"] for r in own] == [1] + [r["t_to"] + 1 for r in own[:-1]] and own[-1]["t_to"] == len(frames)
            for r in own:
                part = frames[r["t_from"] - 1 : r["t_to"]]
                fixed = SMALL.used[0]
                for f in part:
                    fixed &= ~(f ^ part[0])
                assert r["m0"] == fixed and r["flex"] == 8 - fixed.bit_count() <= flex and r["n"] == len(part)
                for q in (0, 37, 255):
                    low = warp.count_hits(np.array([[r["m0"] & (q ^ r["p0"])]]), SMALL.low_masks(SUBSPACE))[0]
                    assert low <= min(warp.count_hits(np.array([[q ^ f]]), SMALL.low_masks(SUBSPACE))[0] for f in part)
    with pytest.raises(ValueError):
        envelope.segment(df, SMALL, 9)


@pytest.mark.parametrize("mode", ["loose", "tight"])
def test_clause_on_runs_is_safe(spark, noisy, mode):
    _, df = noisy
    runs = envelope.segment(df, SMALL, 3).cache()
    held = envelope.with_segments(df, runs)
    for clause in ({"d7": [1]}, {"d7": [0, 3], "d2": [1]}, {"d1": [0, 1]}):
        matching = held.where(sketch_match(SMALL, SMALL.columns(), Sketch(clause=clause))).select("series_id", "seg_id").distinct()
        assert matching.join(runs.where(envelope.may_match(SMALL, clause, mode)), ["series_id", "seg_id"], "left_anti").count() == 0


# --- frame search ---------------------------------------------------------------------------------


@pytest.mark.parametrize("sk", [Sketch((37,), tol=2), Sketch((37,), frozenset(SUBSPACE), 1, {"d7": [0, 1]}), Sketch(clause={"d3": [1]}), Sketch((5,)), Sketch()])
def test_plans_find_the_same_frames(spark, noisy, sk):
    _, df = noisy
    want = collected(frame_match.scan(df, SMALL, sk))
    for flex in (0, 3):
        runs = envelope.segment(df, SMALL, flex)
        held = envelope.with_segments(df, runs)
        assert collected(frame_match.pruned(runs, held, SMALL, sk)) == want
        assert collected(frame_match.pruned(runs, held, SMALL, sk, dense=False)) == want
        assert collected(frame_match.in_nested(envelope.nested(df, runs, SMALL), SMALL, sk)) == want
    assert collected(frame_match.by_dictionary(frame_match.dictionary(df, SMALL), SMALL, sk)) == want


def test_planner(spark, noisy):
    _, df = noisy
    runs = envelope.segment(df, SMALL, 3)
    assert planner.choose_frame_plan(runs, SMALL, Sketch((37,), tol=8)).name == "scan"
    assert planner.choose_frame_plan(runs, SMALL, Sketch((37,), tol=0)).name == "pruned"
    best, costs = planner.tune_max_flex(df, SMALL, [Sketch((37,), tol=1)], range(0, 9))
    assert costs[best] == min(costs.values()) and len(costs) == 9


# --- sketch queries -------------------------------------------------------------------------------

VALUES = FeatureCodec([FeatureSpec(f"v{i}", 2) for i in range(12)])


def ones(n: int) -> int:
    return (1 << n) - 1


def test_worked_chain(spark):
    """Five sketches, several predecessors each; a cheaper frame lies just beyond max_gap, the best total is 7."""
    # distance of a frame to sketch j is the number of its bits, which only its own clause lets through
    series = [ones(1) | 1 << 8, ones(0) | 1 << 8, ones(3) | 1 << 9, ones(2) | 1 << 9, ones(1) | 1 << 10, ones(2) | 1 << 11, ones(2), ones(0)]
    clauses = [{"v8": [1]}, {"v9": [1]}, {"v10": [1]}, {"v11": [1]}, {"v8": [0], "v9": [0], "v10": [0], "v11": [0]}]
    body = frozenset(f"v{i}" for i in range(8))
    sketches = tuple(Sketch((0,), body, clause=c) for c in clauses)
    df = frames_of(spark, VALUES, series, series[:6], series[::-1])
    for gap, want in ((3, {1: 5}), (2, {1: 5})):
        query = SketchQuery(sketches, gap)
        for plan in ("window", "join", "incremental"):
            assert dict(collected(sketch.distances(df, VALUES, query, plan))) == want
    # without the cheap last frame in reach the total is 7
    query = SketchQuery((*sketches[:4], Sketch((0,), body, clause=clauses[4])), 1)
    tight = frames_of(spark, VALUES, [ones(0) | 1 << 8, ones(2) | 1 << 9, ones(1) | 1 << 10, ones(2) | 1 << 11, ones(2), ones(0)])
    for plan in ("window", "join", "incremental"):
        found = sketch.distances(tight, VALUES, query, plan, with_picks=True).collect()
        assert [(r["distance"], r["picks"]) for r in found] == [(7, [1, 2, 3, 4, 5])]


@pytest.mark.parametrize("gap", [1, 4, None])
def test_chains_equal_brute_force(spark, noisy, gap):
    series, df = noisy
    parts = (Sketch((37,), tol=3), Sketch((200,), frozenset(SUBSPACE), 2), Sketch(clause={"d7": [0, 1]}))
    query = SketchQuery(parts, gap)

    def value(s, f):
        if any((f >> SMALL.slot(n).offset & ((1 << SMALL.slot(n).width) - 1)) not in states for n, states in (s.clause or {}).items()):
            return None
        d = 0 if s.example is None else int(warp.count_hits(np.array([[f ^ s.example[0]]]), SMALL.low_masks(s.subspace))[0])
        return d if s.tol is None or s.example is None or d <= s.tol else None

    want = {}
    for sid, frames in enumerate(series, 1):
        ds = [[value(s, f) for f in frames] for s in parts]
        for picks in itertools.combinations(range(len(frames)), 3):
            cost = [ds[j][t] for j, t in enumerate(picks)]
            if None not in cost and (gap is None or all(b - a <= gap for a, b in itertools.pairwise(picks))):
                now = (sum(cost), [t + 1 for t in picks])
                want[sid] = min(want.get(sid, now), now)
    runs = envelope.segment(df, SMALL, 3)
    held = envelope.with_segments(df, runs)
    for plan, options in (("window", {}), ("join", {}), ("incremental", {}), ("join", {"segments": runs}), ("incremental", {"segments": runs})):
        got = sketch.distances(held, SMALL, query, plan, with_picks=True, **options)
        assert {r["series_id"]: (r["distance"], r["picks"]) for r in got.collect()} == want
    every = {r["series_id"]: r["distance"] for r in sketch.distances(df, SMALL, query, keep_unmatched=True).collect()}
    assert every == {i: want[i][0] if i in want else None for i in range(1, len(series) + 1)}
    if gap:
        ends = planner.chunked_chains(df, SMALL, query, 7).groupBy("series_id").agg(F.min("cum"))
        assert dict(collected(ends)) == {i: w[0] for i, w in want.items()}
        assert dict(collected(sketch.within(df, SMALL, query, 2))) == {i: w[0] for i, w in want.items() if w[0] <= 2}


def test_query_errors(spark, noisy):
    _, df = noisy
    for bad in (SketchQuery(()), SketchQuery((Sketch(),), 0), SketchQuery((Sketch((1, 2)),)), SketchQuery((Sketch(clause={"d7": [4]}),)), SketchQuery((Sketch(tol=-1),))):
        with pytest.raises(ValueError):
            sketch.distances(df, SMALL, bad)
    with pytest.raises(ValueError):
        knn.top(df, 0)
    with pytest.raises(ValueError):
        Sketch.from_frame(df, SMALL, 99, 1)


# --- clips ----------------------------------------------------------------------------------------


class Known:
    def __init__(self, cost):
        self.cost, self.shape = cost, cost.shape

    def __call__(self, i, a, b):
        return self.cost[i, a:b]


def test_worked_alignment():
    cost = np.abs(np.array([4, 1, 9, 1, 2])[:, None] - np.array([1, 2, 9])[None])
    assert warp.sub(cost) == 1


def test_worked_abandoning():
    """Cutoff 7, a column (3, 6, beyond) and costs 4, 5, 6: the next column stops at 12 and its limit is 2."""
    cost = np.array([[3, 3, 9], [4, 5, 6], [9, 9, 9]])
    best, cells = warp.sub_pruned(Known(cost), 7)
    # first column: 3, 6, then 15 over the cutoff; second: 4, 8, 12; third starts with limit 2 and stops
    assert best is None and cells == 3 + 3 + 2


@settings(max_examples=300, deadline=None)
@given(st.integers(1, 9), st.integers(1, 7), st.integers(0, 10**6), st.integers(0, 25))
def test_kernels_agree(n, m, seed, cutoff):
    cost = np.random.default_rng(seed).integers(0, 7, (n, m))
    want = int(warp.sub(cost))
    assert want == warp.sub_scan(cost) == warp.enumerate_subruns(cost) == warp.sub_batch([cost[:1], cost])[1]
    assert want == min(warp.full(cost[i:j]) for i in range(n) for j in range(i + 1, n + 1))
    d, first, last = warp.sub_span(cost)
    assert d == want == warp.full(cost[first : last + 1])
    assert warp.cheap_bound(cost) <= want
    half = max(1, n // 2)
    assert warp.compose([warp.chunk_transfer(c) for c in (cost[:half], cost[half:]) if len(c)]) == want
    best, cells = warp.sub_pruned(Known(cost), cutoff)
    assert best == (want if want <= cutoff else None) and cells <= n * m


def test_clip_plans_agree(spark, noisy):
    series, df = noisy
    example = np.array(series[2][5:17])[:, None]
    frames = clip.Clip.of_words(SMALL, example)
    db = clip.packed(df, SMALL).cache()
    want = {sid: int(warp.sub(warp.block_costs(SMALL, (np.array(s)[:, None], np.full((len(s), 1), SMALL.used[0])), frames.blocks))) for sid, s in enumerate(series, 1)}
    assert dict(collected(clip.sub_distance(db, SMALL, frames), "series_id", "distance")) == want
    assert want[3] == 0
    assert dict(collected(clip.native_distance(db, SMALL, frames))) == want
    assert dict(collected(clip.chunked_distance(df, SMALL, frames, 9))) == want
    for cutoff in (0, 5, 30):
        got = dict(collected(clip.sub_distance(db, SMALL, frames, cutoff=cutoff), "series_id", "distance"))
        assert got == {i: d if d <= cutoff else None for i, d in want.items()}
    ranked = sorted((d, i) for i, d in want.items())
    for k in (1, 3, 10):
        for abandon in (True, False):
            assert [(r["distance"], r["series_id"]) for r in clip.nearest(db, SMALL, frames, k, abandon=abandon).orderBy("rank").collect()] == ranked[:k]
    for flex in (0, 2, 6):
        blocks = clip.packed(df, SMALL, flex)
        rough = dict(collected(clip.sub_distance(blocks, SMALL, clip.Clip.of_words(SMALL, example, flex)), "series_id", "distance"))
        assert all(rough[i] <= want[i] for i in want)
        assert [(r["distance"], r["series_id"]) for r in clip.nearest_refined(blocks, db, SMALL, example, flex, 2).orderBy("rank").collect()] == ranked[:2]
    part = frozenset(SUBSPACE)
    narrow = dict(collected(clip.sub_distance(db, SMALL, frames, subspace=part), "series_id", "distance"))
    assert all(narrow[i] <= want[i] for i in want)
    with pytest.raises(ValueError):
        clip.Clip.of_words(SMALL, np.zeros((0, 1)))


def test_lockstep_and_full(spark, noisy):
    series, df = noisy
    frames = clip.Clip.of_words(SMALL, np.array(series[2][3:9])[:, None])
    db = clip.packed(df, SMALL)
    got = dict(collected(clip.lockstep(db, SMALL, frames)))
    assert got[1] is None and got[2] is None and got[3] == 0
    whole = clip.Clip.of_words(SMALL, np.array(series[2])[:, None])
    assert dict(collected(clip.full_distance(db, SMALL, whole)))[3] == 0


@settings(max_examples=30, deadline=None)
@given(st.integers(1, 9), st.integers(0, 1000), st.one_of(st.none(), st.integers(0, 30)))
def test_kernels_of_many_series(count, seed, cutoff):
    """Series and queries of unequal length together, on lazily compared blocks, give what each gives alone."""
    rng = np.random.default_rng(seed)
    blocks = lambda: clip.Clip.of_words(SMALL, rng.integers(0, SMALL.used[0] + 1, rng.integers(1, 40))[:, None] & SMALL.used[0], int(rng.integers(0, 4))).blocks
    series, queries = [blocks() for _ in range(count)], [blocks() for _ in range(3)]
    want = np.array([[warp.sub_scan(warp.block_costs(SMALL, s, q)) for q in queries] for s in series])
    assert (warp.sub_cross(SMALL, series, queries) == want).all()
    found, cells = warp.sub_many(SMALL, series, queries[0], cutoff)
    assert found.tolist() == [d if cutoff is None or d <= cutoff else warp.INF for d in want[:, 0].tolist()]
    assert 0 < cells and all(warp.wide_bound(SMALL, s, queries[0], None) <= d for s, d in zip(series, want[:, 0], strict=True))
    best = [(d, i) for i, d, _ in clip._best_first(SMALL, list(enumerate(series)), queries[0], 2, [], None) if d is not None]
    assert sorted(best)[:2] == sorted((d, i) for i, d in enumerate(want[:, 0].tolist()))[:2]


def test_nearest_of_each(spark, noisy):
    series, df = noisy
    db = clip.packed(df, SMALL)
    asked = db.select(F.col("series_id").alias("query_id"), F.col("series_id").alias("own_id"), "pat", "fixed")
    words = {s: np.array(w)[:, None] for s, w in enumerate(series, 1)}
    cost = lambda a, b: warp.block_costs(SMALL, clip.Clip.of_words(SMALL, words[a]).blocks, clip.Clip.of_words(SMALL, words[b]).blocks)
    want = sorted((q, s, int(d), r) for q in words for r, (d, s) in enumerate(sorted((warp.sub_scan(cost(s, q)), s) for s in words if s != q)[:2], 1))
    for abandon in (True, False):
        assert collected(clip.nearest_of_each(db, SMALL, asked, 2, abandon=abandon), "query_id", "series_id", "distance", "rank") == want


def test_sequences(spark):
    docs = frames_of(spark, BITS, [1, 1, 2, 3, 3, 4, 1, 2, 3, 4], [5], [2, 2, 3], [])
    items = frames_of(spark, BITS, [1, 2, 3, 4], [2, 3, 3], [9, 9], [5, 5], [3])
    found = collected(frame_match.sequences(docs, items, BITS), "query_id", "series_id", "at")
    lists = {1: [1, 2, 3, 4, 1, 2, 3, 4], 2: [5], 3: [2, 3]}
    wanted = {1: [1, 2, 3, 4], 2: [2, 3], 3: [9], 4: [5], 5: [3]}
    assert found == sorted((q, s, i + 1) for q, x in wanted.items() for s, y in lists.items() for i in range(len(y)) if y[i : i + len(x)] == x)


def test_links_of_equal_words(spark):
    frames = frames_of(spark, BITS, [1, 3, 5, 5, 129], [131, 9])
    got = collected(frame_match.identical_pairs(frames, BITS, ["b0", "b1"]), "a_w0", "a_frames", "b_w0", "b_frames")
    assert got == [(1, 1, 5, 2), (1, 1, 9, 1), (1, 1, 129, 1), (3, 1, 131, 1)]


def test_cutoff_from_a_part(spark, noisy):
    _, df = noisy
    query = SketchQuery((Sketch((37,), tol=5), Sketch((200,), tol=5)), 6)
    want = collected(sketch.nearest(df, SMALL, query, 2))
    for plan in ("window", "join", "incremental"):
        assert collected(sketch.nearest(df, SMALL, query, 2, seed_parts=1, plan=plan)) == want


def test_one_nn_and_measures(spark, noisy):
    _, df = noisy
    db = clip.packed(df, SMALL)
    found = clip.classify_1nn(db, SMALL, db.select(F.col("series_id").alias("query_id"), F.col("series_id").alias("own_id"), "pat", "fixed")).collect()
    assert len(found) == 4 and all(r["query_id"] != r["series_id"] for r in found)
    truth = spark.createDataFrame([(1, "a"), (2, "b"), (3, "c")], "query_id long, label string")
    predicted = spark.createDataFrame([(1, "a"), (2, "x")], "query_id long, label string")
    assert tuple(measures.error_rate(predicted, truth).first()) == (3, 2, 2 / 3)
    ranked = spark.createDataFrame([(1, 1, 1), (2, 7, 2), (3, 26, 3)], "series_id long, distance long, rank long")
    relevant = spark.createDataFrame([(1,), (2,)], "series_id long")
    assert tuple(measures.separation(ranked, relevant).first()) == (7, 26, 19)
    assert tuple(measures.precision_at(ranked, relevant, 3).first()) == (2, 2 / 3)
    assert measures.speedup(10, 2) == 5


def test_raw_search(spark):
    raw = spark.createDataFrame([(s, t, [float(s), float(t)]) for s in (1, 2) for t in (1, 2, 3)], "series_id long, t long, v array<double>")
    radius = rawscan.calibrate_radius(raw, [1.0, 1.0], 2)
    assert radius == 1.0 and rawscan.range_query(raw, [1.0, 1.0], radius).count() == 3
    found = rawscan.clip_nearest(rawscan.pack_raw(raw), np.array([[1.0, 2.0], [1.0, 3.0]]), 2).collect()
    assert [r["series_id"] for r in found] == [1, 2] and [r["distance"] for r in found] == pytest.approx([0.0, 2.0])


# --- around the methods ---------------------------------------------------------------------------


def test_stores(spark, noisy, tmp_path):
    _, df = noisy
    runs = envelope.segment(df, SMALL, 3)
    layout.write_segments(runs, df, str(tmp_path / "store"))
    segments, frames = layout.read_segments(spark, str(tmp_path / "store"))
    sk = Sketch((37,), tol=3)
    assert collected(frame_match.pruned(segments, frames, SMALL, sk)) == collected(frame_match.scan(df, SMALL, sk))
    assert collected(layout.read(spark, str(tmp_path / "store/frames"), [3]), "series_id", "t", "w0") == collected(df.where("series_id = 3"), "series_id", "t", "w0")


def test_joins(spark):
    left = spark.createDataFrame([(1, 5, "a"), (1, 1, "b"), (2, 9, "c")], "k long, at long, name string")
    right = spark.createDataFrame([(1, 1, 10), (1, 4, 40), (2, 10, 99)], "k long, at long, value int")
    assert collected(ops.asof(left, right, ["k"], "at", ["value"]), "name", "value") == [("a", 40), ("b", 10), ("c", None)]
    pairs = ops.gap_join(left, right, 3, "at", "k").select("l.name", "r.at")
    assert collected(pairs) == [("b", 4), ("c", 10)]
    seen = ops.trailing(right, ["k"], "at", 3, total=F.sum("value")).orderBy("k", "at")
    assert [r["total"] for r in seen.collect()] == [10, 50, 99]
    frames = frames_of(spark, BITS, [1], [2])
    assert collected(ops.restrict(frames, spark.createDataFrame([(1, "x"), (2, "y")], "id long, c string"), "id", "c = 'y'"), "series_id") == [(2,)]


def test_queries_from_files(spark, tmp_path):
    (tmp_path / "q.json").write_text('{"query_id": 1, "seq": 2, "clause": {"b1": [1]}}\n{"query_id": 1, "seq": 1, "example": [5], "tol": 2, "subspace": ["b0"]}\n')
    assert ops.read_sketches(spark, str(tmp_path / "q.json")) == {1: [Sketch((5,), frozenset({"b0"}), 2, None), Sketch(clause={"b1": [1]})]}
    (tmp_path / "c.json").write_text('{"series_id": 1, "t": 1, ' + ", ".join(f'"f_b{i}": {i % 2}' for i in range(8)) + "}\n")
    assert collected(ops.read_clip(spark, BITS, str(tmp_path / "c.json"))) == [(1, 1, 0b10101010)]


def test_sql_functions(spark, noisy):
    from catseries.functions import sqlfuncs

    _, df = noisy
    sqlfuncs.install(spark, SMALL, "small")
    df.createOrReplaceTempView("small_frames")
    want = collected(df.select("series_id", "t", distance.hamming(SMALL, SMALL.columns(), distance.literal((37,)))))
    assert collected(spark.sql("SELECT series_id, t, small_hamming(w0, 37) FROM small_frames")) == want
    assert spark.sql("SELECT small_state(CAST(192 AS BIGINT), 'd7')").first()[0] == 3
    runs = spark.sql("SELECT s.series_id, r.* FROM (SELECT series_id, transform(array_sort(collect_list(struct(t, w0))), x -> x.w0) AS ws FROM small_frames GROUP BY series_id) s, LATERAL small_runs(s.ws, 3) r")
    assert collected(runs, "series_id", "t_from", "t_to", "pattern", "fixed", "flex") == collected(envelope.segment(df, SMALL, 3), "series_id", "t_from", "t_to", "p0", "m0", "flex")


def plan_of(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_plan_shapes(spark, noisy, tmp_path):
    _, df = noisy
    path = str(tmp_path / "frames")
    df.write.parquet(path)
    stored = spark.read.parquet(path)
    query = SketchQuery((Sketch((37,), tol=3), Sketch((200,), tol=3), Sketch((1,), tol=3)), 4)
    scan = plan_of(frame_match.scan(stored, SMALL, Sketch((37,), tol=2)))
    assert "Exchange" not in scan and "Python" not in scan and "Arrow" not in scan
    window = plan_of(sketch.distances(stored, SMALL, query))
    assert window.count("Exchange hashpartitioning") == 1 and "Python" not in window
    assert "TakeOrderedAndProject" in plan_of(sketch.distances(stored, SMALL, query).orderBy("distance", "series_id").limit(3))
    steps = plan_of(sketch.distances(stored, SMALL, query, "incremental"))
    assert "NestedLoop" not in steps and "Cartesian" not in steps


@pytest.mark.parametrize("name", sorted(SETS))
def test_series_sets_are_dense_and_ordered(spark, sf, name):
    frames = SETS[name].frames(spark, sf)
    bad = frames.groupBy("series_id").agg(F.count("*").alias("n"), F.min("t").alias("a"), F.max("t").alias("b"), F.countDistinct("t").alias("d")).where("a != 1 OR b != n OR d != n")
    assert bad.count() == 0
    used = SETS[name].codec.used
    assert frames.where(" OR ".join(f"w{i} & {~u} != 0 OR w{i} IS NULL" for i, u in enumerate(used))).count() == 0
