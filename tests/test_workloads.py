"""The shapes that the experiments should show, on the smallest tables."""

from catseries import workloads as W


def test_envelopes_pay_at_small_tolerance(spark, sf):
    rows = W.w3_tolerance(spark, sf, (0, 4, 30)).orderBy("tolerance").collect()
    tests = [r["pruned_tests"] for r in rows]
    assert tests[0] < rows[0]["scan_tests"] < tests[2] and tests == sorted(tests)


def test_longer_runs_then_looser_bounds(spark, sf):
    rows = W.w4_max_flex(spark, sf, (1, 8, 20, 40), tolerance=6, queries=3).orderBy("max_flex").collect()
    assert [r["runs"] for r in rows] == sorted((r["runs"] for r in rows), reverse=True)
    assert rows[-1]["members_tested"] > rows[0]["members_tested"] and min(r["tests"] for r in rows) < min(rows[0]["tests"], rows[-1]["tests"])


def test_relevant_series_come_first(spark, sf):
    rows = W.w5_sketch_knn(spark, sf).orderBy("rank").collect()
    flags = [r["relevant"] for r in rows]
    assert flags == sorted(flags, reverse=True) and sum(flags) >= 7


def test_incremental_tests_fewer_frames(spark, sf):
    rows = W.w6_incremental(spark, sf, (0, 8)).orderBy("tolerance").collect()
    assert all(r["incremental_tests"] < 0.5 * r["join_tests"] for r in rows)


def test_blocks_cost_less_and_err_more(spark, sf):
    rows = W.w7_one_nn(spark, sf, (None, 4, 40), queries=9, length=120, sets=("usage_grid",)).collect()
    assert [r["cells"] for r in rows] == sorted((r["cells"] for r in rows), reverse=True) and all(r["queries"] == 9 for r in rows)
    assert rows[0]["wrong"] <= rows[-1]["wrong"] and rows[-1]["wrong"] > 0


def test_smaller_k_fills_fewer_cells(spark, sf):
    rows = W.w8_abandoning(spark, sf, (1, 4, 12), length=120, sets=("usage_grid",)).orderBy("k").collect()
    assert rows[0]["cells_abandoning"] <= rows[1]["cells_abandoning"] <= rows[2]["cells_abandoning"] and rows[1]["cells_abandoning"] < 0.7 * rows[1]["cells"]


def test_passages_are_found(spark, sf):
    rows = W.w12_passages(spark, sf).collect()
    assert rows and all(r["found"] <= r["holding"] for r in rows) and sum(r["found"] for r in rows) > 0


def test_other_tables(spark, sf):
    assert {r["method"] for r in W.w1_snapshot(spark, sf).collect()} == {"categorical", "raw, memory", "raw, disk"}
    apart = {r["kind"]: r["rms_distance"] for r in W.w2_zero_pairs(spark, sf).collect()}
    assert set(apart) == {"distance 0", "same track", "all"} and W.w9_raw_clip(spark, sf).count() == 3
    assert W.w10_compression(spark, sf).where("ratio > 25").count() == 4
    assert len({r["matches"] for r in W.w11_layouts(spark, sf).collect()}) == 1
