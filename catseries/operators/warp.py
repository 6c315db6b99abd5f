"""Alignment kernels on cost matrices (series blocks x query blocks), in numpy.

A path starts anywhere on the first query row, moves by one block of the series, of the
query, or of both, and ends on the last query row. Its cost is the sum over the cells it visits.
"""

from __future__ import annotations

from collections.abc import Callable, Sequence

import numpy as np

from catseries.functions.codec import FeatureCodec

INF = np.int64(1) << 60
Blocks = tuple[np.ndarray, np.ndarray]  # patterns and fixed masks, a row of words each


def count_hits(words: np.ndarray, low: Sequence[dict[int, int]]) -> np.ndarray:
    """Features with any set bit, of words along the last axis; ``low`` as in FeatureCodec.low_masks."""
    out = np.zeros(words.shape[:-1], np.int64)
    for w, masks in enumerate(low):
        x, seen = words[..., w], None
        for width, mask in masks.items():
            spread = x
            for k in range(1, width):
                spread = spread | (x >> k)
            # the lowest bits of features do not overlap, so one count does for all widths
            seen = spread & mask if seen is None else seen | (spread & mask)
        if seen is not None:
            out += np.bitwise_count(seen)
    return out


def block_costs(codec: FeatureCodec, a: tuple[np.ndarray, np.ndarray], b: tuple[np.ndarray, np.ndarray], subspace=None) -> np.ndarray:
    """Distances of all blocks of ``a`` (pattern, fixed mask; rows of words) to all of ``b``."""
    (pa, ma), (pb, mb) = a, b
    return count_hits((pa[:, None] ^ pb[None]) & ma[:, None] & mb[None], codec.low_masks(subspace))


def l2_costs(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Euclidean distances of all rows of ``a`` to all of ``b``."""
    return np.sqrt(((a[:, None, :] - b[None, :, :]) ** 2).sum(2))


def sub(cost: np.ndarray):
    """Cheapest alignment of the query with any contiguous part of the series: the plain recursion."""
    best = prev = None
    for column in cost:
        now = [column[0]]
        for j in range(1, len(column)):
            options = [now[j - 1]] if prev is None else [now[j - 1], prev[j], prev[j - 1]]
            now.append(column[j] + min(options))
        best = now[-1] if best is None else min(best, now[-1])
        prev = now
    return best


def _step(prev: np.ndarray, column: np.ndarray, entry) -> np.ndarray:
    """The next column by prefix sums: P + running minimum of (cheapest way in - P before). Last axis: query."""
    sums = np.cumsum(column, axis=-1, dtype=column.dtype)
    ways = np.empty_like(prev)
    ways[..., 0] = entry
    np.minimum(prev[..., 1:], prev[..., :-1], out=ways[..., 1:])
    ways[..., 1:] -= sums[..., :-1]
    return sums + np.minimum.accumulate(ways, axis=-1)


def _far(shape, dtype) -> np.ndarray:
    return np.full(shape, np.inf if np.issubdtype(dtype, np.floating) else INF, dtype)


def sub_scan(cost: np.ndarray):
    """``sub`` with one vector step a column."""
    prev, best = _far(cost.shape[1], cost.dtype), None
    for column in cost:
        prev = _step(prev, column, 0)
        best = prev[-1] if best is None else min(best, prev[-1])
    return best


def sub_batch(costs: Sequence[np.ndarray]) -> np.ndarray:
    """``sub`` of several series with one query, stepped together."""
    order = np.argsort([-len(c) for c in costs], kind="stable")
    m, dtype = costs[0].shape[1], costs[0].dtype
    lengths = np.array([len(costs[i]) for i in order])
    whole = np.zeros((lengths[0], len(costs), m), dtype)
    for row, i in enumerate(order):
        whole[: len(costs[i]), row] = costs[i]
    prev, best = _far((len(costs), m), dtype), _far(len(costs), dtype)
    for at in range(lengths[0]):
        alive = int(np.searchsorted(-lengths, -at, "left"))
        prev[:alive] = _step(prev[:alive], whole[at, :alive], 0)
        best[:alive] = np.minimum(best[:alive], prev[:alive, -1])
    out = np.empty_like(best)
    out[order] = best
    return out


def sub_span(cost: np.ndarray) -> tuple[int, int, int]:
    """(distance, first and last block of the best part, from 0): cells carry their start beside the cost; integer costs.

    Of parts of one distance the earliest start counts, then the earliest end: where a path stands on the first query row
    at no cost, it may go on from there instead of starting anew.
    """
    prev, best, wide = np.full(cost.shape[1], INF), (INF, 0), np.int64(1) << 32
    for i, column in enumerate(cost.astype(np.int64)):
        prev = _step(np.minimum(prev, INF), column * wide, min(prev[0], i))
        best = min(best, (prev[-1], i))
    return int(best[0] >> 32), int(best[0] & (wide - 1)), best[1]


def full(cost: np.ndarray):
    """Cheapest alignment of the whole query with the whole series."""
    prev = np.cumsum(cost[0])
    for column in cost[1:]:
        prev = _step(prev, column, prev[0])
    return prev[-1]


def sub_pruned(cost, cutoff) -> tuple[object, int]:
    """(distance if at most ``cutoff``, else None; cells filled).

    ``cost(i, a, b)`` gives query rows a..b of column i, so that only cells within the
    row limit are ever compared. Above the limit of a column nothing can be cheap enough:
    a column is filled up to the limit before, then on while its cells stay within the cutoff.
    """
    n, m = cost.shape
    best, limit, prev, cells = None, 1, None, 0
    for i in range(n):
        column = cost(i, 0, limit)
        before = _far(limit, column.dtype) if prev is None else _reach(prev, limit)
        now = _step(before, column, 0)
        if now[-1] <= cutoff and limit < m:
            more = [now]
            last, below = now[-1], _value(prev, limit - 1)
            while limit < m and last <= cutoff:
                left = _value(prev, limit)
                last = cost(i, limit, limit + 1)[0] + min(last, left, below)
                more.append(np.array([last], now.dtype))
                below, limit = left, limit + 1
            now = np.concatenate(more)
        cells += len(now)
        if len(now) == m and now[-1] <= cutoff:
            best = now[-1] if best is None else min(best, now[-1])
        inside = np.flatnonzero(now[: m - 1] <= cutoff)  # from the top row nothing new is reached
        limit = int(inside[-1]) + 2 if len(inside) else 1
        prev = now
    return best, cells


def _value(column, j: int):
    return INF if column is None or j >= len(column) else column[j]


def _reach(column: np.ndarray, n: int) -> np.ndarray:
    """The first n cells of a column, those never filled as infinite."""
    return column[:n] if len(column) >= n else np.concatenate([column, _far(n - len(column), column.dtype)])


class Costs:
    """Cells of a cost matrix, computed when asked for."""

    def __init__(self, codec: FeatureCodec, series: tuple[np.ndarray, np.ndarray], query: tuple[np.ndarray, np.ndarray], subspace=None) -> None:
        self.low, self.series, self.query = codec.low_masks(subspace), series, query
        self.shape = len(series[0]), len(query[0])

    def __call__(self, i: int, a: int, b: int) -> np.ndarray:
        (p, m), (q, n) = self.series, self.query
        return count_hits((p[i] ^ q[a:b]) & m[i] & n[a:b], self.low)


def _stacked(series: Sequence[tuple[np.ndarray, np.ndarray]]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(order by falling length, lengths in that order, patterns, masks), the shorter ones filled up."""
    order = np.argsort([-len(p) for p, _ in series], kind="stable")
    lengths = np.array([len(series[i][0]) for i in order])
    shape = len(series), int(lengths[0]), series[0][0].shape[1]
    p, m = np.zeros(shape, np.int64), np.zeros(shape, np.int64)
    for row, i in enumerate(order):
        p[row, : lengths[row]], m[row, : lengths[row]] = series[i]
    return order, lengths, p, m


#: Rows above the limit that a column is filled to at once, and frames whose factors of costs are made together.
AHEAD, FRAMES = 2, 1 << 13


def sub_many(codec: FeatureCodec, series: Sequence[tuple[np.ndarray, np.ndarray]], query: tuple[np.ndarray, np.ndarray], cutoff: int | None = None, subspace=None, table: CostTable | None = None) -> tuple[np.ndarray, int]:
    """(``sub`` of several series with one query, INF beyond ``cutoff``; cells compared), all series stepped together.

    No cost matrix is kept: a column is compared when it is reached, and only up to the rows
    that some series can still reach within the cutoff (the rule of ``sub_pruned``, a few rows at a time).
    """
    table = table or CostTable(codec, query, subspace)
    order, lengths, patterns, fixed = _stacked(series)
    count, m = len(series), len(query[0])
    kind = _kind(len(codec.names if subspace is None else subspace), m)
    far = np.iinfo(kind).max
    bar = kind(far - 1 if cutoff is None else min(cutoff, far - 1))
    prev, best = np.full((count, m), far, kind), np.full(count, far, kind)
    limit, cells = (m if cutoff is None else 1), 0
    alive_at = np.searchsorted(-lengths, -np.arange(lengths[0]), "left")
    wide = max(1, FRAMES // count)
    for at, alive in enumerate(alive_at.tolist()):
        if at % wide == 0:
            sides = table.sides(tuple(x[:, at : at + wide].reshape(-1, x.shape[2]) for x in (patterns, fixed))).reshape(count, -1, len(table.given))
        top = min(m, limit + AHEAD)
        while True:
            now = _step(prev[:alive, :top], (sides[:alive, at % wide] @ table.given[:, :top]).astype(kind), 0)
            cells += alive * top
            if top == m or (now[:, -1] > bar).all():
                break
            top = min(m, 2 * top)
        prev[:alive, :top] = now
        prev[:alive, top:] = far
        if top == m:
            np.minimum(best[:alive], now[:, -1], out=best[:alive])
        if cutoff is not None:
            inside = np.flatnonzero((now <= bar).any(0))
            limit = int(inside[-1]) + 2 if len(inside) else 1
    out = np.empty(count, np.int64)
    out[order] = np.where(best <= bar, best.astype(np.int64), INF)
    return out, cells


#: Bytes of the table of costs that ``sub_cross`` keeps, and frame pairs compared at once for it.
TABLE_BYTES, PAIRS = 1 << 26, 1 << 20
#: Bits of a word that ``CostTable`` looks up together, and vectors that ``sub_numbers`` compares at once.
LOOKUP_BITS, COLUMNS = 6, 512


def _unlike(p: np.ndarray, m: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(patterns, masks, number of each row) of the distinct blocks among rows of words."""
    keys = np.concatenate([p, m], axis=1)
    order = np.lexsort(keys.T)
    new = np.concatenate([[True], (keys[order[1:]] != keys[order[:-1]]).any(1)])
    of = np.empty(len(keys), np.int64)
    of[order] = np.cumsum(new) - 1
    keys = keys[order[new]]
    return keys[:, : p.shape[1]], keys[:, p.shape[1] :], of


class CostTable:
    """``block_costs`` against given blocks by one matrix product: a column for each feature and way but one that it occurs in them.

    The ways of a feature are its fixed bits and their values. A given block has a one in the column of its way, the
    other side holds there how many features differ more than from the way left out, whose differences are a column
    of their own. Features of a few successive bits are looked up together.
    """

    def __init__(self, codec: FeatureCodec, given: tuple[np.ndarray, np.ndarray], subspace=None) -> None:
        slots = sorted((codec.slot(n) for n in (codec.names if subspace is None else subspace)), key=lambda s: (s.word, s.offset))
        self.parts: list[tuple[int, int, int, int, np.ndarray]] = []  # word, offset, width, first column, table of a lookup
        columns, at = [np.ones((1, len(given[0])), np.float32)], 1
        while slots:
            first = slots[0]
            held = [s for s in slots if s.word == first.word and s.offset + s.width <= first.offset + max(LOOKUP_BITS, first.width)]
            slots = slots[len(held) :]
            width = held[-1].offset + held[-1].width - first.offset
            every, tables = np.arange(1 << 2 * width), [np.zeros((1 << 2 * width, 1), np.float32)]
            pattern, fixed = every & (1 << width) - 1, every >> width
            for slot in held:
                bits, down = (1 << slot.width) - 1, slot.offset - first.offset
                ways, of = np.unique(self._ways(slot.word, slot.offset, slot.width, *given), return_inverse=True)
                differs = ((((pattern >> down)[:, None] ^ ways) & bits & (fixed >> down)[:, None] & (ways >> slot.width)) != 0).astype(np.float32)
                tables[0] += differs[:, :1]
                tables.append(differs[:, 1:] - differs[:, :1])
                columns.append((of.reshape(1, -1) == np.arange(1, len(ways))[:, None]).astype(np.float32))
            self.parts.append((first.word, first.offset, width, at, np.concatenate(tables, axis=1)))
            at += sum(t.shape[1] for t in tables[1:])
        self.given = np.concatenate(columns)

    @staticmethod
    def _ways(word: int, offset: int, width: int, p: np.ndarray, m: np.ndarray) -> np.ndarray:
        bits = (1 << width) - 1
        return (p[:, word] >> offset & bits) | (m[:, word] >> offset & bits) << width

    def sides(self, blocks: tuple[np.ndarray, np.ndarray]) -> np.ndarray:
        """What the given blocks are multiplied with: a row for each of ``blocks``."""
        out = np.zeros((len(blocks[0]), len(self.given)), np.float32)
        for word, offset, width, at, table in self.parts:
            found = np.take(table, self._ways(word, offset, width, *blocks), axis=0, mode="clip")
            out[:, 0] += found[:, 0]
            out[:, at : at + table.shape[1] - 1] = found[:, 1:]
        return out

    def __call__(self, blocks: tuple[np.ndarray, np.ndarray], top: int | None = None) -> np.ndarray:
        """Distances of ``blocks`` (rows) to the given ones, or the first ``top``; whole numbers, which single precision holds exactly."""
        return self.sides(blocks) @ self.given[:, :top]


def _kind(features: int, m: int):
    """A number type that holds all cells of ``m`` query rows: none costs more than the way straight down from the first row."""
    return np.int16 if features * (m + 2) < 1 << 15 else np.int64


#: Cells that ``sub_diagonals`` steps at once, query rows between which it is used, and bytes of factors that ``sub_each`` keeps.
LANES, LEAST_ROWS, MOST_ROWS, FACTOR_BYTES = 1 << 14, 24, 1500, 1 << 26


def sub_diagonals(costs_of: Callable[[int, int], np.ndarray], lengths: np.ndarray, m: int, kind) -> np.ndarray:
    """``sub`` of several series (by falling length) with one query of ``m`` rows, a diagonal of all cost matrices at a time.

    ``costs_of(start, stop)`` has the costs of frames from start to before stop: query rows times frames times series. Cells of one
    diagonal do not depend on each other, so each is a plain minimum. Costs are kept for as many diagonals as the query has rows.
    """
    n, count, far = int(lengths[0]), len(lengths), np.inf if np.issubdtype(kind, np.floating) else np.iinfo(kind).max
    size = max(m, 32)
    costs = np.zeros((size + m, m, count), kind)  # diagonal, query row, series
    by_row = costs.strides[0] + costs.strides[1], costs.strides[0], costs.strides[2]
    older, old, now = (np.full((m + 1, count), far, kind) for _ in range(3))
    for column in (older, old, now):
        column[0] = 0  # a path begins anew at no cost
    best = np.full(count, far, kind)
    alive_at = np.searchsorted(-lengths, -np.arange(n), "left").tolist()
    for start in range(0, n + m - 1, size):
        if start < n:
            stop = min(start + size, n)
            np.lib.stride_tricks.as_strided(costs, (m, stop - start, count), by_row)[...] = costs_of(start, stop)
        for d in range(start, min(start + size, n + m - 1)):
            low, high = max(0, d - n + 1), min(m - 1, d) + 1
            here = now[low + 1 : high + 1]
            np.minimum(old[low + 1 : high + 1], old[low:high], out=here)
            np.minimum(here, older[low:high], out=here)
            np.add(here, costs[d - start, low:high], out=here)
            if d >= m - 1:
                alive = alive_at[d - m + 1]
                np.minimum(best[:alive], now[m, :alive], out=best[:alive])
            older, old, now = old, now, older
        costs[:m] = costs[size:]
    return best


def sub_each(codec: FeatureCodec, series: Sequence[tuple[np.ndarray, np.ndarray]], queries: Sequence[tuple[np.ndarray, np.ndarray]], subspace=None) -> np.ndarray:
    """``sub`` of every series with every query (rows: series), series of like length together.

    Diagonal by diagonal where a query has LEAST_ROWS to MOST_ROWS rows and the factors of a series fit; else ``sub_many``.
    """
    table = CostTable(codec, tuple(np.concatenate([q[side] for q in queries]) for side in (0, 1)), subspace)
    ends = np.cumsum([0, *(len(q[0]) for q in queries)]).tolist()
    features, out = len(codec.names if subspace is None else subspace), np.empty((len(series), len(queries)), np.int64)
    order = sorted(range(len(series)), key=lambda i: -len(series[i][0]))
    at = 0
    while at < len(order):
        longest = len(series[order[at]][0])
        fit = FACTOR_BYTES // (4 * len(table.given) * longest)
        part = order[at : at + max(1, min(fit, max(8, LANES // max(len(q[0]) for q in queries))))]
        at += len(part)
        held = [series[i] for i in part]
        if fit:
            _, lengths, p, m = _stacked(held)
            turned = tuple(x.swapaxes(0, 1).reshape(-1, x.shape[2]) for x in (p, m))
            sides = table.sides(turned).reshape(longest, len(part), -1)
        for q, (a, b) in enumerate(zip(ends[:-1], ends[1:], strict=True)):
            if fit and LEAST_ROWS <= b - a <= MOST_ROWS:
                costs_of = lambda start, stop, given=table.given[:, a:b].T: (given @ sides[start:stop].reshape(-1, sides.shape[2]).T).reshape(len(given), stop - start, -1)
                out[part, q] = sub_diagonals(costs_of, lengths, b - a, _kind(features, b - a))
            else:
                out[part, q] = sub_many(codec, held, queries[q], None, subspace)[0]
    return out


#: Of ``sub_grid``: cells that are stepped at once, query rows of a strip, ways in which blocks may differ within a part of the features,
#: bytes of the tables of these ways, cells between two strips, and queries from which on it is used.
GRID_CELLS, STRIP, UNLIKE, GRID_BYTES, BETWEEN, LEAST_QUERIES = 1 << 16, 32, 512, 1 << 26, 1 << 23, 32


def _numbered(x: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """(number of each of ``x``, which are below ``n``, equal ones alike; a place of each number)."""
    places = np.full(n, -1, np.int64)
    places[x] = np.arange(len(x))
    held = np.flatnonzero(places >= 0)
    numbers = np.zeros(n, np.int64)
    numbers[held] = np.arange(len(held))
    return numbers[x], places[held]


def _parts(codec: FeatureCodec, p: np.ndarray, m: np.ndarray, subspace=None) -> list[tuple[list, np.ndarray, np.ndarray]]:
    """(features, number of each block, a block of each number): features together as long as the blocks differ on them in UNLIKE ways at most."""
    parts: list[tuple[list, np.ndarray, np.ndarray]] = []
    for slot in sorted((codec.slot(n) for n in (codec.names if subspace is None else subspace)), key=lambda s: (s.word, s.offset)):
        of, places = _numbered(CostTable._ways(slot.word, slot.offset, slot.width, p, m), 1 << 2 * slot.width)
        if parts:
            slots, before, held = parts[-1]
            both = _numbered(before * len(places) + of, len(held) * len(places))
            if len(both[1]) <= UNLIKE:
                parts[-1] = [*slots, slot], *both
                continue
        parts.append(([slot], of, places))
    return parts


def _part_table(slots: list, p: np.ndarray, m: np.ndarray, given: Blocks, kind) -> np.ndarray:
    """``block_costs`` of blocks on some features against given ones (arrays of any shape, then words): a row for each block."""
    table = np.zeros((len(p), given[0][..., 0].size), kind)
    for s in slots:
        asked = CostTable._ways(s.word, s.offset, s.width, *(x.reshape(-1, x.shape[-1]) for x in given))
        ways, of = np.unique(CostTable._ways(s.word, s.offset, s.width, p, m), return_inverse=True)
        bits = (1 << s.width) - 1
        differs = np.stack([((asked ^ w) & bits & (asked >> s.width) & (w >> s.width)) != 0 for w in ways]).astype(kind)
        for at in range(0, len(p), 64):
            table[at : at + 64] += differs[of[at : at + 64]]
    return table


def sub_grid(codec: FeatureCodec, series: Sequence[Blocks], queries: Sequence[Blocks], subspace=None) -> np.ndarray:
    """``sub`` of every series with every query (rows: series), for many queries: all of them, and series of like length, are stepped together.

    Costs are sums of a few looked-up rows of small numbers, one for each part of the features; a row has all query blocks
    of a strip. Strips of query rows are aligned one after the other, so that what they step stays in a processor's cache.
    """
    features, out = len(codec.names if subspace is None else subspace), np.empty((len(series), len(queries)), np.int64)
    p, m = (np.concatenate([s[side] for s in series]) for side in (0, 1))
    firsts = np.cumsum([0, *(len(s[0]) for s in series)])
    parts = _parts(codec, p, m, subspace)
    order, turn = (sorted(range(len(x)), key=lambda i: -len(x[i][0])) for x in (series, queries))
    most = GRID_BYTES // sum(len(places) for _, _, places in parts)
    while turn:
        rows = len(queries[turn[0]][0])
        asked, turn = turn[: max(1, most // rows)], turn[max(1, most // rows) :]
        ends, kind = np.array([len(queries[i][0]) - 1 for i in asked]), _kind(features, rows)
        given = tuple(np.zeros((rows, len(asked), p.shape[1]), np.int64) for _ in (0, 1))  # a shorter query is filled up by blocks that cost nothing
        for column, i in enumerate(asked):
            for side in (0, 1):
                given[side][: ends[column] + 1, column] = queries[i][side]
        tables = [[_part_table(slots, p[places], m[places], tuple(x[a : a + STRIP] for x in given), np.uint8 if features < 256 else kind) for slots, _, places in parts] for a in range(0, rows, STRIP)]
        at = 0
        while at < len(order):
            count = max(1, min(GRID_CELLS // (min(STRIP, rows) * len(asked)), BETWEEN // (len(series[order[at]][0]) * len(asked))))
            held = np.array(order[at : at + count])
            at += len(held)
            lengths = firsts[held + 1] - firsts[held]
            places = np.minimum(np.arange(lengths[0])[:, None], lengths - 1) + firsts[held]
            out[np.ix_(held, asked)] = _by_strips(tables, [of[places] for _, of, _ in parts], lengths, ends, kind)
    return out


def _by_strips(tables: list[list[np.ndarray]], keys: list[np.ndarray], lengths: np.ndarray, ends: np.ndarray, kind) -> np.ndarray:
    """``sub`` of series (by falling length) with queries that end in rows ``ends``, by diagonals of each strip of query rows.

    ``tables`` has the tables of costs of each strip, ``keys`` the row of each of them for every frame and series.
    """
    n, count, width, far, size = int(lengths[0]), len(lengths), len(ends), np.iinfo(kind).max, STRIP
    best, above = np.full((count, width), far, kind), np.zeros((n, count, width), kind)  # above: the row before a strip; a path begins anew at no cost
    fresh = np.ones((n, count), bool)
    fresh[1:] = np.any([of[1:] != of[:-1] for of in keys], axis=0)
    fresh[::size] = True  # equal frames in succession are compared once in every ``size``
    for strip, held in enumerate(tables):
        a, s = strip * STRIP, held[0].shape[1] // width
        # costs of the frames before and of those at hand take turns in the two halves
        costs, more = (np.zeros((x * size * count, s * width), held[0].dtype) for x in (2, 1))
        rows = np.zeros((2 * size, count), np.int64)  # where the costs of a frame stand
        by_diagonal = np.lib.stride_tricks.as_strided(rows[size:], (size, count, s), (*rows.strides, -rows.strides[0]))
        along = np.empty((size, count, s, width), costs.dtype)
        older, old, now = (np.full((count, s + 1, width), far, kind) for _ in range(3))
        older[:, 0], old[:, 0] = (far if a else 0), above[0]
        last = np.flatnonzero((ends >= a) & (ends < a + s))
        stand, reached = ends[last] - a, np.full((n + s - 1, count, len(last)), far, kind)
        for start in range(0, n + s - 1, size):
            stop, half = min(start + size, n), start // size % 2 * size * count
            rows[:size] = rows[size:]
            if start < stop:
                new = fresh[start:stop]
                made = costs[half : half + np.count_nonzero(new)]
                for k, (table, of) in enumerate(zip(held, keys, strict=True)):
                    np.take(table, of[start:stop][new], axis=0, out=more[: len(made)] if k else made, mode="clip")
                    if k:
                        np.add(made, more[: len(made)], out=made)
                numbers = np.zeros(new.shape, np.int64)
                numbers[new] = np.arange(half, half + len(made))
                np.maximum.accumulate(numbers, axis=0, out=rows[size : size + stop - start])
            np.take(costs.reshape(-1, width), (by_diagonal * s + np.arange(s)).reshape(-1), axis=0, out=along.reshape(-1, width), mode="clip")
            for d in range(start, min(start + size, n + s - 1)):
                low, high = max(0, d - n + 1), min(s - 1, d) + 1
                here = now[:, low + 1 : high + 1]
                np.minimum(old[:, low + 1 : high + 1], old[:, low:high], out=here)
                np.minimum(here, older[:, low:high], out=here)
                np.add(here, along[d - start, :, low:high], out=here)
                if d + 1 < n:
                    now[:, 0] = above[d + 1]
                if d >= s - 1:
                    above[d - s + 1] = now[:, s]
                if len(last):
                    reached[d] = now[:, stand + 1, last]
                older, old, now = old, now, older
        if len(last):
            frame = np.arange(len(reached))[:, None, None] - stand
            best[:, last] = np.where((frame >= 0) & (frame < lengths[:, None]), reached, far).min(0)
    return best


def sub_numbers(series: Sequence[np.ndarray], query: np.ndarray) -> np.ndarray:
    """``sub`` of several series of vectors with one query, by Euclidean costs in double precision."""
    out, m = np.empty(len(series)), len(query)
    order = sorted(range(len(series)), key=lambda i: -len(series[i]))
    at = 0
    while at < len(order):
        longest = len(series[order[at]])
        part = order[at : at + max(1, min(LANES // m, FACTOR_BYTES // (8 * query.shape[1] * longest)))]
        at += len(part)
        held = np.zeros((query.shape[1], longest, len(part)))
        for row, i in enumerate(part):
            held[:, : len(series[i]), row] = series[i].T

        def costs_of(start: int, stop: int, held: np.ndarray = held) -> np.ndarray:
            flat = held[:, start:stop].reshape(len(held), -1)
            costs = np.zeros((m, flat.shape[1]))
            for a in range(0, flat.shape[1], COLUMNS):
                total = costs[:, a : a + COLUMNS]
                for x, y in zip(query.T, flat[:, a : a + COLUMNS], strict=True):
                    apart = x[:, None] - y
                    apart *= apart
                    total += apart
            return np.sqrt(costs, out=costs).reshape(m, stop - start, -1)

        out[part] = sub_diagonals(costs_of, np.array([len(series[i]) for i in part]), m, np.float64)
    return out


def sub_cross(codec: FeatureCodec, series: Sequence[tuple[np.ndarray, np.ndarray]], queries: Sequence[tuple[np.ndarray, np.ndarray]], subspace=None) -> np.ndarray:
    """``sub`` of every series with every query (rows: series), all stepped together; a shorter query ends in its own row.

    Equal blocks are compared once for as many columns as a table of their costs holds. A cell is then one plain
    minimum over all series and queries at once, in numbers no wider than the largest distance needs.
    """
    order, lengths, patterns, fixed = _stacked(series)
    turn = sorted(range(len(queries)), key=lambda i: len(queries[i][0]))
    m = len(queries[turn[-1]][0])
    features = len(codec.names if subspace is None else subspace)
    # no cell costs more than the way straight down from the first row
    kind = np.int16 if features * m < 1 << 15 else np.int64
    q_p, q_m, q_of = _unlike(*(np.concatenate([queries[i][side] for i in turn]) for side in (0, 1)))
    costs = CostTable(codec, (q_p, q_m), subspace)
    place, at = np.zeros((m, len(turn)), np.int64), 0  # which distinct block stands in a row of a query
    for column, i in enumerate(turn):
        n = len(queries[i][0])
        place[:n, column] = q_of[at : at + n]
        at += n
    ends = np.array([len(queries[i][0]) - 1 for i in turn])
    rows, firsts = np.unique(ends, return_index=True)
    finish = list(zip(rows.tolist(), firsts.tolist(), [*firsts[1:].tolist(), len(turn)], strict=True))
    far = np.iinfo(kind).max
    prev, now = (np.full((m, len(series), len(turn)), far, kind) for _ in range(2))
    best, way, cost = (np.full((len(series), len(turn)), far, kind) for _ in range(3))
    alive_at = np.searchsorted(-lengths, -np.arange(lengths[0]), "left").tolist()
    wide = max(1, TABLE_BYTES // max(1, m * len(turn) * np.dtype(kind).itemsize * len(series)))
    for start in range(0, int(lengths[0]), wide):
        count, stop = alive_at[start], min(start + wide, int(lengths[0]))
        flat = [x[:count, start:stop].reshape(-1, x.shape[2]) for x in (patterns, fixed)]
        s_p, s_m, s_of = _unlike(*flat)
        s_of = s_of.reshape(count, stop - start)
        table = np.empty((m, len(s_p), len(turn)), kind)
        step = max(1, PAIRS // len(q_p))
        for i in range(0, len(s_p), step):
            part = costs((s_p[i : i + step], s_m[i : i + step])).astype(kind)
            for j in range(m):
                np.take(part, place[j], axis=1, out=table[j, i : i + step], mode="clip")
        for at in range(start, stop):
            alive = alive_at[at]
            here, w, c = s_of[:alive, at - start], way[:alive], cost[:alive]
            for j in range(m):
                np.take(table[j], here, axis=0, out=c, mode="clip")
                if j:
                    np.minimum(prev[j, :alive], prev[j - 1, :alive], out=w)
                    np.minimum(w, now[j - 1, :alive], out=w)
                    np.add(w, c, out=now[j, :alive])
                else:
                    now[0, :alive] = c  # a path begins anew at no cost, which no other way undercuts
            for j, a, b in finish:
                np.minimum(best[:alive, a:b], now[j, :alive, a:b], out=best[:alive, a:b])
            prev, now = now, prev
    out = np.empty(best.shape, np.int64)
    out[np.ix_(order, turn)] = best
    return out


#: Blocks of a series that one wider envelope stands for in ``wide_bound``.
WIDE = 16


def widened(blocks: tuple[np.ndarray, np.ndarray], size: int = WIDE) -> tuple[np.ndarray, np.ndarray]:
    """Envelopes of ``size`` successive blocks each: bits that are fixed and equal in all of them."""
    p, m = blocks
    starts = np.arange(0, len(p), size)
    lengths = np.diff(np.append(starts, len(p)))
    differs = np.bitwise_or.reduceat(p ^ np.repeat(p[starts], lengths, axis=0), starts, axis=0)
    return p[starts], np.bitwise_and.reduceat(m, starts, axis=0) & ~differs


def wide_bounds(codec: FeatureCodec, series: Sequence[tuple[np.ndarray, np.ndarray]], query: tuple[np.ndarray, np.ndarray], subspace=None, table: CostTable | None = None) -> list[int]:
    """At most ``sub``, of each series: every query block pays at least its cheapest wide envelope; WIDE times fewer cells than ``cheap_bound``.

    0 for a series of one wide envelope, whose alignment costs no more than its bound.
    """
    out, held = [0] * len(series), [i for i, b in enumerate(series) if len(b[0]) > WIDE]
    if held:
        table = table or CostTable(codec, query, subspace)
    while held:
        sizes = np.cumsum([-(-len(series[i][0]) // WIDE) for i in held])
        part = held[: max(1, int(np.searchsorted(sizes, FRAMES)))]
        held = held[len(part) :]
        wide = [widened(series[i]) for i in part]
        costs = table(tuple(np.concatenate([w[side] for w in wide]) for side in (0, 1)))
        least = np.minimum.reduceat(costs, np.cumsum([0, *(len(w[0]) for w in wide[:-1])]), axis=0)
        for i, bound in zip(part, least.sum(1, dtype=np.int64).tolist(), strict=True):
            out[i] = bound
    return out


def wide_bound(codec: FeatureCodec, blocks: tuple[np.ndarray, np.ndarray], query: tuple[np.ndarray, np.ndarray], subspace=None) -> int:
    """``wide_bounds`` of one series."""
    return wide_bounds(codec, [blocks], query, subspace)[0]


def enumerate_subruns(cost: np.ndarray):
    """Every contiguous part of the series against the query, each start aligned anew: the naive way."""
    best = None
    for i in range(len(cost)):
        prev = np.cumsum(cost[i])
        best = prev[-1] if best is None else min(best, prev[-1])
        for column in cost[i + 1 :]:
            prev = _step(prev, column, prev[0])
            best = min(best, prev[-1])
    return best


def lockstep(cost: np.ndarray):
    """Cheapest equal-length part without warping; None if the series is shorter than the query."""
    n, m = cost.shape
    sums = [np.trace(cost[i : i + m]) for i in range(n - m + 1)]
    return min(sums) if sums else None


def cheap_bound(cost: np.ndarray):
    """At most ``sub``: every query block pays at least its cheapest series block."""
    return cost.min(0).sum()


def chunk_transfer(cost: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Min-plus matrix of a chunk of a long series: rows are where a path enters (query row of the column before, or last: inside),
    columns where it stands at the end; and for each entry the cheapest finish inside the chunk."""
    m = cost.shape[1]
    prev = _far((m + 1, m), cost.dtype)
    prev[np.arange(m), np.arange(m)] = 0
    entry = _far(m + 1, cost.dtype)
    entry[m] = 0
    best = _far(m + 1, cost.dtype)
    for column in cost:
        ways = np.minimum(entry, prev[:, 0])
        prev = np.minimum(_step(prev, np.broadcast_to(column, prev.shape), ways), INF if prev.dtype.kind == "i" else np.inf)
        best = np.minimum(best, prev[:, -1])
    return prev, best


def compose(chunks: Sequence[tuple[np.ndarray, np.ndarray]]):
    """``sub`` of a series from the transfers of its chunks, in order."""
    at, answer = None, None
    for matrix, best in chunks:
        m = matrix.shape[1]
        finish, now = best[m], matrix[m]
        if at is not None:
            finish = min(finish, (at + best[:m]).min())
            now = np.minimum(now, (at[:, None] + matrix[:m]).min(0))
        at = np.minimum(now, INF if matrix.dtype.kind == "i" else np.inf)
        answer = finish if answer is None else min(answer, finish)
    return answer
