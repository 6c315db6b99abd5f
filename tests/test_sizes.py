"""Queries against their SQL on tables that the given sizes do not show."""

import duckdb
import numpy as np
import pytest

from catseries import queries, session
from catseries.operators import clip, rawscan, warp
from catseries.queries import ORACLES, ORDERS, QUERIES, TOKENS, VECTORS
from catseries.workloads import WORKLOADS
from tests.test_entry import plain


classify, nearest = clip.classify_1nn, clip.nearest


def agrees(spark, name, folder, tables):
    con = duckdb.connect()
    for t in tables:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{folder}/{t}.parquet/*.parquet'")
    want = con.sql(ORACLES[name])
    got = QUERIES[name](spark, str(folder)).select(*want.columns)
    key = lambda r: tuple((v is None, str(v)) for v in r)
    rows = sorted((tuple(map(plain, r)) for r in got.collect()), key=key)
    assert rows == sorted((tuple(map(plain, r)) for r in want.fetchall()), key=key)
    return rows


@pytest.fixture(scope="module")
def few_orders(spark, sf, tmp_path_factory):
    """Customer 7, whose orders are the key frames of the chain queries, has six of the eight that they name."""
    folder = tmp_path_factory.mktemp("few")
    orders = spark.read.parquet(f"{sf}/orders.parquet")
    own = orders.where("o_custkey = 7").orderBy("o_orderdate", "o_orderkey").limit(6)
    orders.where("o_custkey <> 7").unionByName(own).write.parquet(f"{folder}/orders.parquet")
    spark.read.parquet(f"{sf}/customer.parquet").write.parquet(f"{folder}/customer.parquet")
    return folder


CHAINS = "precision_at_10 separation sketch_both_sides sketch_chunked sketch_incremental_orders sketch_join_orders sketch_keep_unmatched sketch_knn_cutoff_incremental sketch_knn_cutoff_join sketch_knn_cutoff_window sketch_picks sketch_ranks sketch_segments sketch_unlimited_gap sketch_window_orders sketch_within".split()


@pytest.mark.parametrize("name", CHAINS)
def test_chains_without_a_key_frame(spark, few_orders, name):
    rows = agrees(spark, name, few_orders, ("orders", "customer"))
    series = spark.read.parquet(f"{few_orders}/orders.parquet").select("o_custkey").distinct().count()
    assert len(rows) == {"precision_at_10": 1, "separation": 1, "sketch_keep_unmatched": series}.get(name, 0)


@pytest.fixture(scope="module")
def no_customer(spark, sf, tmp_path_factory):
    """Neither customer 7 nor an order of that customer is there."""
    folder = tmp_path_factory.mktemp("none")
    spark.read.parquet(f"{sf}/orders.parquet").where("o_custkey <> 7").write.parquet(f"{folder}/orders.parquet")
    spark.read.parquet(f"{sf}/customer.parquet").where("c_custkey <> 7").write.parquet(f"{folder}/customer.parquet")
    return folder


@pytest.mark.parametrize("name", CHAINS)
def test_chains_without_the_customer(spark, no_customer, name):
    rows = agrees(spark, name, no_customer, ("orders", "customer"))
    series = spark.read.parquet(f"{no_customer}/orders.parquet").select("o_custkey").distinct().count()
    assert len(rows) == {"precision_at_10": 1, "separation": 1, "sketch_keep_unmatched": series}.get(name, 0)


@pytest.fixture(scope="module")
def repeated(spark, sf, tmp_path_factory):
    """Six copies whose keys lie between each other: customer 7 is a copy of customer 1, who has five orders."""
    folder, copies = tmp_path_factory.mktemp("six"), spark.range(6)
    spark.read.parquet(f"{sf}/orders.parquet").crossJoin(copies).selectExpr("o_orderkey * 6 + id AS o_orderkey", "o_custkey * 6 + id AS o_custkey", "o_orderstatus", "o_totalprice", "o_orderdate", "o_orderpriority").write.parquet(f"{folder}/orders.parquet")
    spark.read.parquet(f"{sf}/customer.parquet").crossJoin(copies).selectExpr("c_custkey * 6 + id AS c_custkey", "c_name", "c_nationkey", "c_acctbal", "c_mktsegment").write.parquet(f"{folder}/customer.parquet")
    return folder


@pytest.mark.parametrize("name", [n for n in CHAINS if n.startswith("sketch_") and n != "sketch_within"])
def test_chains_on_repeated_tables(spark, repeated, name):
    assert spark.read.parquet(f"{repeated}/orders.parquet").where("o_custkey = 7").count() == 5
    agrees(spark, name, repeated, ("orders", "customer"))


SKETCHES = [n for n in CHAINS if n.startswith("sketch_")]


@pytest.mark.parametrize("name", SKETCHES)
def test_chains_read_their_key_frames_together(spark, few_orders, monkeypatch, name):
    """One job for all key frames, also where some do not exist, instead of one for each."""
    asked, whole = [], queries.Sketch.from_frames
    monkeypatch.setattr(queries.Sketch, "from_frames", staticmethod(lambda *a, **k: asked.append(whole(*a, **k)) or asked[-1]))
    QUERIES[name](spark, str(few_orders))
    assert [[s.absent for s in found] for found in asked] == [[False, False, False, True]]


def test_span_starts_as_early_as_its_distance_allows():
    """Frames that cost nothing against the first of the query belong to the part."""
    assert warp.sub_span(np.array([[0, 9], [0, 9], [3, 1], [0, 1]])) == (1, 0, 2)
    luck = np.random.default_rng(5)
    for _ in range(300):
        cost = luck.integers(0, 3, (luck.integers(1, 7), luck.integers(1, 5)))
        parts = [(int(warp.full(cost[i : j + 1])), i, j) for i in range(len(cost)) for j in range(i, len(cost))]
        assert warp.sub_span(cost) == min(parts)


def test_recursive_runs_of_long_series(spark, tmp_path):
    """A customer with 130 orders: more levels than Spark's limit. The limit of rows is lifted with it."""
    con = duckdb.connect()
    (tmp_path / "orders.parquet").mkdir()
    con.sql(f"COPY (SELECT i AS o_orderkey, CASE WHEN i < 130 THEN 1 ELSE i END AS o_custkey, 'F' AS o_orderstatus, i * 3000.0 % 400000 AS o_totalprice, TIMESTAMP '2020-01-01' + to_days(CAST(i * 7 AS INTEGER)) AS o_orderdate, '1-URGENT' AS o_orderpriority FROM range(150) r(i)) TO '{tmp_path}/orders.parquet/a.parquet' (FORMAT parquet)")
    limits = {k: spark.conf.get(k) for k in session._RECURSION}
    spark.conf.set("spark.sql.cteRecursionRowLimit", 100)
    try:
        rows = agrees(spark, "segment_recursive", tmp_path, ("orders",))
        assert sum(r[4] for r in rows) == 150 and spark.conf.get("spark.sql.cteRecursionRowLimit") == "100"
    finally:
        spark.conf.set("spark.sql.cteRecursionRowLimit", limits["spark.sql.cteRecursionRowLimit"])


def test_cost_table_is_block_costs():
    """By one matrix product, with masks that leave bits open, several words, and a subspace."""
    luck, codec = np.random.default_rng(7), VECTORS.codec
    used = np.array(codec.used, np.int64)
    some = lambda n: tuple(luck.integers(0, 1 << 62, (n, codec.n_words)) & used for _ in range(2))
    a, b = some(30), some(20)
    for subspace in (None, {"x0", "x40"}):
        assert (warp.CostTable(codec, b, subspace)(a) == warp.block_costs(codec, a, b, subspace)).all()
    series, queries = ([tuple(x[i : i + n] for x in side) for i, n in ((0, 1), (3, 7), (9, 4))] for side in (a, b))
    want = [[warp.sub_scan(warp.block_costs(codec, s, q)) for q in queries] for s in series]
    assert (warp.sub_cross(codec, series, queries) == np.array(want)).all()


def test_alignments_by_diagonals_are_exact():
    """Of series and queries of unlike length, masks that leave bits open, one and several words; bounds of many series too."""
    luck = np.random.default_rng(11)
    for codec in (ORDERS.codec, VECTORS.codec):
        used = np.array(codec.used, np.int64)
        some = lambda n: (luck.integers(0, 1 << 62, (n, codec.n_words)) & used, (luck.integers(0, 1 << 62, (n, codec.n_words)) | luck.integers(0, 1 << 62, (n, codec.n_words))) & used)
        series, queries = [some(n) for n in (1, 90, 3, 40, 41, 17)], [some(n) for n in (24, 70, 30, 5)]
        want = np.array([[warp.sub_scan(warp.block_costs(codec, s, q)) for q in queries] for s in series])
        assert (warp.sub_each(codec, series, queries) == want).all()
        for i, q in enumerate(queries):
            cut = int(np.sort(want[:, i])[3])
            assert warp.sub_many(codec, series, q, cut)[0].tolist() == [d if d <= cut else warp.INF for d in want[:, i].tolist()]
            wide = [0 if len(s[0]) <= warp.WIDE else int(warp.block_costs(codec, warp.widened(s), q).min(0).sum()) for s in series]
            assert warp.wide_bounds(codec, series, q) == wide
    vectors = [luck.normal(size=(n, 5)) for n in (1, 50, 7, 33)]
    for m in (1, 6, 40):
        query = luck.normal(size=(m, 5))
        assert np.allclose(warp.sub_numbers(vectors, query), [warp.sub(warp.l2_costs(v, query)) for v in vectors], rtol=1e-13)


def test_complete_alignment_steps_a_batch_together(spark, sf, monkeypatch):
    """Queries as long as those of the experiments go through the diagonal kernel, a step for many series."""
    db = clip.packed(TOKENS.frames(spark, sf).where("series_id < 40"), TOKENS.codec)
    rows = [(r["series_id"], tuple(np.array(r[c], np.int64).reshape(-1, TOKENS.codec.n_words) for c in ("pat", "fixed"))) for r in db.collect()]
    long = [b for _, b in rows if warp.LEAST_ROWS <= len(b[0]) <= 400][:3]
    monkeypatch.setattr(warp, "sub_cross", None)
    want = [[warp.sub_scan(warp.block_costs(TOKENS.codec, b, q)) for q in long] for _, b in rows]
    assert len(long) == 3 and clip._all_pairs(TOKENS.codec, rows, long).tolist() == want


def test_many_queries_are_aligned_by_strips(monkeypatch):
    """All queries of a block together, of unlike length; equal frames in succession, masks that leave bits open, several words."""
    luck = np.random.default_rng(13)
    monkeypatch.setattr(warp, "sub_each", None)
    monkeypatch.setattr(warp, "LEAST_QUERIES", 8)
    for codec in (ORDERS.codec, VECTORS.codec):
        used = np.array(codec.used, np.int64)
        bits = lambda n: luck.integers(0, 1 << 62, (n, codec.n_words))
        some = lambda n: tuple(np.repeat(x, luck.integers(1, 40, n), axis=0)[:n] & used for x in (bits(n), bits(n) | bits(n)))
        pair = lambda n: tuple(x[: min(map(len, made))] for x in made) if (made := some(n)) else made
        series, asked = [pair(n) for n in (1, 90, 3, 40, 41, 33, 17, 130)], [pair(n) for n in (24, 70, 30, 33, 96, 64, 32, 25, 31, 65)]
        want = [[warp.sub_scan(warp.block_costs(codec, s, q)) for q in asked] for s in series]
        for name, value in (("GRID_BYTES", warp.GRID_BYTES), ("GRID_CELLS", 1), ("UNLIKE", 3), ("GRID_BYTES", 1)):
            monkeypatch.setattr(warp, name, value)
            assert clip._all_pairs(codec, list(enumerate(series)), asked).tolist() == want
        monkeypatch.setattr(warp, "GRID_BYTES", 1 << 26)
        few = set(codec.names[:2])
        assert warp.sub_grid(codec, series, asked, few).tolist() == [[warp.sub_scan(warp.block_costs(codec, s, q, few)) for q in asked] for s in series]


def test_abandoning_counts_cells_without_aligning(spark, sf, monkeypatch):
    """The complete search runs for its times alone, once to warm up and three times."""
    made = []
    monkeypatch.setattr(clip, "nearest", lambda *a, **k: made.append((k["abandon"], k["with_cells"])) or nearest(*a, **k))
    rows = WORKLOADS["w8_abandoning"](spark, sf, ks=(1,), length=20, sets=("supply_line",)).collect()
    assert made.count((False, True)) == 0 and made.count((False, False)) == 4 and made.count((True, False)) == 3 and len(rows) == 1


def test_snapshot_keeps_vectors_in_small_batches(spark, sf, monkeypatch):
    """In memory alone, in batches of at most 128 KB of numbers; the session's own size of a batch stays."""
    before, seen = spark.conf.get(rawscan.BATCH_ROWS), []
    whole = rawscan.range_query

    def watched(raw, point, radius):
        if raw.storageLevel.useMemory:
            held = spark._jsparkSession.sharedState().cacheManager().lookupCachedData(raw._jdf).get().cachedRepresentation().cacheBuilder().cachedColumnBuffers()
            seen.append((raw.storageLevel.useDisk, raw.count() * 8 * len(point) / held.count()))
        return whole(raw, point, radius)

    monkeypatch.setattr(rawscan, "range_query", watched)
    rows = WORKLOADS["w1_snapshot"](spark, sf, sets=("usage_grid",)).collect()
    assert {r["matches"] for r in rows if r["method"].startswith("raw")} == {next(r["matches"] for r in rows if r["method"] == "raw, disk")}
    assert seen and all(not disk and size <= rawscan.BATCH_BYTES for disk, size in seen) and spark.conf.get(rawscan.BATCH_ROWS) == before


def test_raw_clip_reads_few_series_at_once(spark, sf, monkeypatch):
    """Series of 720 frames of 30 numbers by batches of at most 4 MB, however many there are; the session's own size of a batch stays."""
    before, seen, whole = spark.conf.get(session.READ_ROWS), [], rawscan.clip_nearest
    monkeypatch.setattr(rawscan, "clip_nearest", lambda raw, *a: seen.append((int(spark.conf.get(session.READ_ROWS)), raw.agg({"n": "max"}).first()[0])) or whole(raw, *a))
    rows = {r["method"]: r for r in WORKLOADS["w9_raw_clip"](spark, sf).collect()}
    assert seen and all(rows_read * frames * 30 * 8 <= session.READ_BYTES for rows_read, frames in seen) and spark.conf.get(session.READ_ROWS) == before
    users = spark.read.parquet(f"{sf}/events.parquet").select("user_id").distinct().count()
    assert rows["raw"]["cells"] == users * 720 * 100 and rows["raw"]["bytes_per_frame"] == 240


def test_raw_clip_ranks_what_it_shows(spark, tmp_path):
    """Two tracks of one distance to four places, the nearer one with the larger id: ranked by id, as by SQL."""
    base = np.random.default_rng(2).normal(size=(10, 64))
    rows = []
    for label, off in ((0, 2e-6), (1, 1e-6), (2, 0.0), (3, 1.0), (4, 2.0)):
        for i in range(20):
            v = base[i % 10].copy() if i >= 10 or label != 2 else base[i % 10] + 5
            v[0] += off + (3 if label != 2 and i < 10 else 0)
            rows.append((label * 100 + i, label, v.tolist()))
    spark.createDataFrame(rows, "vec_id long, label int, embedding array<double>").write.parquet(f"{tmp_path}/embeddings.parquet")
    assert [r[0] for r in agrees(spark, "raw_clip_knn", tmp_path, ("embeddings",))][:3] == [1, 1001, 2001]


def test_one_nn_error_aligns_pairs_together(spark, sf, monkeypatch):
    """Not one query after the other with a step for each few series."""
    asked = []
    monkeypatch.setattr(clip, "classify_1nn", lambda *a, **k: asked.append(k) or classify(*a, **k))
    QUERIES["one_nn_error"](spark, sf).collect()
    assert asked == [{"abandon": False}]


def test_passages_that_five_documents_hold_are_not_aligned(spark, sf, monkeypatch, tmp_path):
    """One item stands in six documents, one in two: only the second is held against every document, with the same result as all pairs."""
    words = lambda *w: " ".join(w)
    held, rare = words("Some", "words", "that", "6", "documents", "hold,", "verbatim."), words("others", "are", "rare;", "A", "B2", "x@y", "end")
    texts = [f"go {held} on" for _ in range(6)] + [rare, f"no {rare}"] + [words(*(f"w{i}{j}" for j in range(9))) for i in range(5)]
    spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(1, held), (2, rare)], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    seen, whole = [], clip.nearest_of_each
    monkeypatch.setattr(clip, "nearest_of_each", lambda db, codec, asked, *a, **k: seen.append({r["query_id"] for r in asked.collect()}) or whole(db, codec, asked, *a, **k))
    got = {tuple(r) for r in QUERIES["passage_search"](spark, str(tmp_path)).collect()}
    assert seen == [{2}] and {r for r in got if r[0] == 1} == {(1, d, 0, d + 1) for d in range(5)}
    db = clip.packed(TOKENS.frames(spark, str(tmp_path)), TOKENS.codec)
    asked = queries.passages(spark, str(tmp_path)).selectExpr("series_id AS query_id", "CAST(NULL AS long) AS own_id", "pat", "fixed")
    assert got == {tuple(r) for r in whole(db, TOKENS.codec, asked, 5, leave_one_out=False, abandon=False).collect()}
