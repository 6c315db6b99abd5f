import datetime as dt

import numpy as np
import pytest
from pyspark.sql import functions as F

from catseries.functions.codec import FeatureCodec, FeatureSpec
from catseries.functions.predicates import Sketch, SketchQuery
from catseries.operators import clip as clips
from catseries.operators import envelope, sketch
from catseries.streaming import live, windows

CODEC = FeatureCodec([FeatureSpec(f"b{i}", 2) for i in range(6)] + [FeatureSpec("c", 3)])
START = dt.datetime(2024, 1, 1)
SCHEMA = "series_id long, ts timestamp, t long, w0 long"


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    """Three series of 40 frames in files of 10, each file out of order, and a last file that moves the watermark on."""
    rng = np.random.default_rng(5)
    path = str(tmp_path_factory.mktemp("frames"))
    rows = [(s, START + dt.timedelta(minutes=t), t, int(w) & CODEC.used[0]) for s in (1, 2, 3) for t, w in enumerate(rng.integers(0, 8, 40), 1)]
    for part in range(4):
        some = [r for r in rows if 10 * part < r[2] <= 10 * part + 10]
        rng.shuffle(some)
        spark.createDataFrame([tuple(x.item() if hasattr(x, "item") else x for x in r) for r in some], SCHEMA).coalesce(1).write.mode("append").parquet(path)
    for days in (2, 4):
        spark.createDataFrame([(99, START + dt.timedelta(days=days), 1, 0)], SCHEMA).coalesce(1).write.mode("append").parquet(path)
    return path


def _frames(spark, folder):
    return spark.read.parquet(folder).where("series_id < 99")


def _stream(spark, folder):
    return windows.source(spark, folder, SCHEMA, 1)


def test_segments_equal_batch(spark, folder):
    live_runs = windows.into_memory(live.segment(_stream(spark, folder), CODEC, 2, "30 minutes", idle_ms=3_600_000), "runs").where("series_id < 99")
    batch = envelope.segment(_frames(spark, folder), CODEC, 2)
    columns = ["series_id", "t_from", "t_to", "n", "flex", "p0", "m0"]
    got, want = (sorted(map(tuple, d.select(*columns).collect())) for d in (live_runs, batch))
    assert got == want


def test_sketch_equals_batch(spark, folder):
    query = SketchQuery((Sketch((1,), tol=1), Sketch((4,), tol=2), Sketch(clause={"b0": [1]})), 3)
    found = windows.into_memory(live.sketch(_stream(spark, folder), CODEC, query, "30 minutes"), "chains").where("series_id < 99")
    got = {r[0]: r[1] for r in found.groupBy("series_id").agg(F.min("distance")).collect()}
    assert got == {r["series_id"]: r["distance"] for r in sketch.distances(_frames(spark, folder), CODEC, query).collect()}


def test_clip_equals_batch(spark, folder):
    example = clips.Clip.of_words(CODEC, np.array([[1], [2], [7], [3]]))
    found = windows.into_memory(live.clip(_stream(spark, folder), CODEC, example, 100, "30 minutes"), "clips").where("series_id < 99")
    got = {r[0]: r[1] for r in found.groupBy("series_id").agg(F.min("distance")).collect()}
    batch = clips.sub_distance(clips.packed(_frames(spark, folder), CODEC), CODEC, example)
    assert got == {r["series_id"]: r["distance"] for r in batch.collect()}


def test_late_rows_are_dropped_and_counted(spark, tmp_path):
    path = str(tmp_path)
    for at, w in ((0, 1), (600, 2), (5, 7), (1200, 3), (9000, 0), (20000, 0)):
        spark.createDataFrame([(1, START + dt.timedelta(minutes=at), 1, w)], SCHEMA).coalesce(1).write.mode("append").parquet(path)
    found = windows.into_memory(live.segment(_stream(spark, path), CODEC, 0, "10 minutes"), "late").collect()
    assert 7 not in [r["p0"] for r in found]
    assert max(r["dropped"] for r in found) == 1


def test_windows_sessions_dedup_and_joins(spark, folder):
    stream = _stream(spark, folder)
    total = windows.into_memory(windows.counts(stream, CODEC, Sketch(clause={"b0": [1]}), "10 minutes", delay="1 minute"), "tumbling")
    frames = _frames(spark, folder)
    assert total.agg(F.sum("matches")).first()[0] == frames.where("w0 & 1 = 1").count()
    sliding = windows.into_memory(windows.counts(stream, CODEC, Sketch(clause={"b0": [1]}), "10 minutes", "5 minutes", "1 minute"), "sliding")
    assert sliding.agg(F.sum("matches")).first()[0] == 2 * frames.where("w0 & 1 = 1").count()
    found = windows.into_memory(windows.sessions(stream, "series_id", "1 hour", "1 minute"), "sessions").where("series_id < 99")
    assert {(r["series_id"], r["events"]) for r in found.collect()} == {(1, 40), (2, 40), (3, 40)}
    assert windows.into_memory(windows.dedup(stream, ["series_id", "t"], "1 minute"), "dedup").where("series_id < 99").count() == 120
    names = spark.createDataFrame([(1, "one")], "series_id long, name string")
    assert windows.into_memory(windows.enrich(stream, names, "series_id"), "enriched").where("name = 'one'").count() == 40
    pairs = windows.into_memory(windows.follow(stream.where("w0 & 1 = 1"), _stream(spark, folder).where("w0 & 2 = 2"), "series_id", "3 minutes", "1 minute"), "pairs").where("series_id < 99").count()
    a, b = frames.where("w0 & 1 = 1").alias("a"), frames.where("w0 & 2 = 2").alias("b")
    assert pairs == a.join(b, F.expr("a.series_id = b.series_id AND b.t > a.t AND b.t <= a.t + 3")).count()


def test_leaderboard(spark, folder, tmp_path):
    query = SketchQuery((Sketch((1,), tol=1), Sketch((4,), tol=2)), 3)
    running = windows.leaderboard(live.sketch(_stream(spark, folder), CODEC, query, "30 minutes"), f"{tmp_path}/top", 2, f"{tmp_path}/checkpoint")
    running.awaitTermination()
    last = max((p for p in (tmp_path / "top").iterdir()), key=lambda p: int(p.name[1:]))
    got = [tuple(r) for r in spark.read.parquet(str(last)).where("series_id < 99").orderBy("distance", "series_id").collect()]
    want = [tuple(r) for r in sketch.nearest(_frames(spark, folder), CODEC, query, 2).select("series_id", "distance").collect()]
    assert got == want
