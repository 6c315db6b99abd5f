"""Methods over live series: segmentation, sketch matching and clip monitoring, row by row in event time.

Rows (series_id, ts, words) of a series may come out of order. They wait in the state of
their series until the watermark has passed them and are then taken in order of ts. Rows
behind the watermark are dropped and counted. All state is one binary value a series.
"""

from __future__ import annotations

import pickle
from collections.abc import Callable, Iterator, Sequence

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from catseries.functions.codec import FeatureCodec
from catseries.functions.predicates import SketchQuery
from catseries.operators import warp
from catseries.operators.clip import Clip

#: What happens with one row: (own state, time in ms, words) -> rows to emit. The own state is a dict that it changes.
Step = Callable[[dict, int, tuple[int, ...]], list[tuple]]


def ordered(stream: DataFrame, codec: FeatureCodec, step: Step, columns: str, delay: str = "1 hour", idle_ms: int | None = None, flush: Callable[[dict], list[tuple]] | None = None) -> DataFrame:
    """series_id, the ``columns`` that ``step`` emits, and dropped (late rows of the series so far).

    A series silent for ``idle_ms`` of event time is closed: ``flush`` emits what is still open.
    """
    names = [c.split()[0] for c in columns.split(", ")]
    words = codec.words

    def run(key: tuple, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        held = pickle.loads(state.get[0]) if state.exists else {"wait": [], "own": {}, "late": 0, "seen": 0}
        passed = state.getCurrentWatermarkMs()
        out: list[tuple] = []
        if not state.hasTimedOut:
            for frame in frames:
                times = frame["ts"].to_numpy("datetime64[ms]").astype(np.int64)
                for at, *row in zip(times.tolist(), *(frame[w].tolist() for w in words), strict=True):
                    if at < passed:
                        held["late"] += 1
                    else:
                        held["wait"].append((at, *row))
        held["wait"].sort()
        ready = [r for r in held["wait"] if r[0] < passed]
        held["wait"] = held["wait"][len(ready) :]
        for at, *row in ready:
            held["seen"] = at
            out += step(held["own"], at, tuple(row))
        closed = False
        if state.hasTimedOut and not held["wait"] and not ready and flush is not None:
            out += flush(held["own"])
            closed = True
        if closed:
            state.remove()
        else:
            state.update((pickle.dumps(held),))
            if held["wait"]:
                state.setTimeoutTimestamp(max(passed, held["wait"][0][0]) + 1)
            elif idle_ms is not None and held["seen"]:
                state.setTimeoutTimestamp(max(passed, held["seen"] + idle_ms) + 1)
        if out:
            yield pd.DataFrame([(key[0], *r, held["late"]) for r in out], columns=["series_id", *names, "dropped"])

    rows = stream.select(F.col("series_id").cast("long").alias("series_id"), F.col("ts").cast("timestamp").alias("ts"), *words)
    return rows.withWatermark("ts", delay).groupBy("series_id").applyInPandasWithState(run, f"series_id long, {columns}, dropped long", "blob binary", "append", "EventTimeTimeout")


def segment(stream: DataFrame, codec: FeatureCodec, max_flex: int, delay: str = "1 hour", idle_ms: int | None = None) -> DataFrame:
    """Closed runs as they close: t_from, t_to (row numbers), n, flex, p0.., m0...; the run still open when a series falls idle is flushed."""
    used, n = codec.used, codec.n_words
    columns = ", ".join(f"{c} long" for c in ["t_from", "t_to", "n", "flex", *(f"p{i}" for i in range(n)), *(f"m{i}" for i in range(n))])

    def closed(own: dict) -> tuple:
        return own["from"], own["at"], own["at"] - own["from"] + 1, sum((u & ~m).bit_count() for u, m in zip(used, own["mask"], strict=True)), *own["first"], *own["mask"]

    def step(own: dict, at: int, frame: tuple[int, ...]) -> list[tuple]:
        out = []
        if own:
            mask = tuple(m & ~(p ^ w) for m, p, w in zip(own["mask"], own["first"], frame, strict=True))
            if sum((u & ~m).bit_count() for u, m in zip(used, mask, strict=True)) <= max_flex:
                own["mask"] = mask
                own["at"] += 1
                return out
            out.append(closed(own))
        now = own.get("at", 0) + 1
        own |= {"from": now, "at": now, "first": frame, "mask": tuple(used)}
        return out

    return ordered(stream, codec, step, columns, delay, idle_ms, lambda own: [closed(own)] if own else [])


def _distance(codec: FeatureCodec, query: SketchQuery) -> Callable[[int, tuple[int, ...]], int | None]:
    """Sketch distance of one frame, in Python: (step, words) -> distance or None."""
    lows = [codec.low_masks(s.subspace) for s in query.sketches]

    def value(j: int, frame: tuple[int, ...]) -> int | None:
        s = query.sketches[j]
        for name, states in (s.clause or {}).items():
            slot = codec.slot(name)
            if frame[slot.word] >> slot.offset & ((1 << slot.width) - 1) not in states:
                return None
        if s.example is None:
            return 0
        d = int(warp.count_hits(np.array([[a ^ b for a, b in zip(frame, s.example, strict=True)]], np.int64), lows[j])[0])
        return d if s.tol is None or d <= s.tol else None

    return value


def sketch(stream: DataFrame, codec: FeatureCodec, query: SketchQuery, delay: str = "1 hour") -> DataFrame:
    """t and distance whenever a series' cheapest chain gets cheaper. Gaps count rows.

    State of a step: (t, cum) pairs within max_gap of which none is both older and dearer
    than another, so the front is the least.
    """
    query.checked(codec)
    value, m, gap = _distance(codec, query), len(query.sketches), query.max_gap

    def step(own: dict, at: int, frame: tuple[int, ...]) -> list[tuple]:
        t = own["t"] = own.get("t", 0) + 1
        queues = own.setdefault("queues", [[] for _ in range(m)])
        fresh: list[int | None] = []
        for j in range(m):
            d = value(j, frame)
            if j and d is not None:
                before = [c for u, c in queues[j - 1] if gap is None or u >= t - gap]
                d = d + before[0] if before else None
            fresh.append(d)
        for queue, cum in zip(queues, fresh, strict=True):
            if gap is not None:
                while queue and queue[0][0] < t + 1 - gap:
                    queue.pop(0)
            if cum is not None:
                if gap is None:
                    if not queue or cum < queue[0][1]:
                        queue[:] = [(t, cum)]
                else:
                    while queue and queue[-1][1] >= cum:
                        queue.pop()
                    queue.append((t, cum))
        if fresh[-1] is not None and fresh[-1] < own.get("best", 1 << 60):
            own["best"] = fresh[-1]
            return [(t, fresh[-1])]
        return []

    return ordered(stream, codec, step, "t long, distance long", delay)


def clip(stream: DataFrame, codec: FeatureCodec, example: Clip, cutoff: int, delay: str = "1 hour", subspace: Sequence[str] | None = None) -> DataFrame:
    """t and distance whenever the best match of a clip in a series, at most ``cutoff``, gets better. State: one matrix column."""
    low, used, m = codec.low_masks(subspace), np.array(codec.used, np.int64), len(example.pattern)

    def step(own: dict, at: int, frame: tuple[int, ...]) -> list[tuple]:
        t = own["t"] = own.get("t", 0) + 1
        costs = warp.count_hits((example.pattern ^ np.array(frame, np.int64)) & example.fixed & used, low)
        prev = own.get("column")
        if prev is None:
            prev = np.full(m, warp.INF)
        now = np.minimum(warp._step(prev, costs, 0), warp.INF)
        own["column"] = now
        if now[-1] <= cutoff and now[-1] < own.get("best", warp.INF):
            own["best"] = int(now[-1])
            return [(t, int(now[-1]))]
        return []

    return ordered(stream, codec, step, "t long, distance long", delay)
