"""Byte-level BPE by merge replay over groups of texts, and its decoding."""

from __future__ import annotations

import base64
import heapq
from collections.abc import Iterable, Iterator
from itertools import chain

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame

from catseries.session import small_batches

GROUP_CHARS = 1 << 20  # characters whose distinct words are merged together
MOST_PAIRS = 4_000  # right tokens remembered of one left token
MOST_WORDS = 300_000  # words in each of two generations that a Python worker remembers (about 65 MB); it serves many tasks


def load_ranks(path: str) -> dict[bytes, int]:
    """A rank file: base64 of a token's bytes and its rank on each line."""
    with open(path, "rb") as lines:
        return {base64.b64decode(token): int(rank) for token, rank in (line.split() for line in lines if line.strip())}


class Merger:
    """Applies the merges of a rank table to many words at once."""

    def __init__(self, ranks: dict[bytes, int]) -> None:
        self.ranks = ranks
        self.token = {rank: token for token, rank in ranks.items()}
        self.of_byte = np.array([ranks[bytes([b])] for b in range(256)], np.int64)
        self.after: list[dict[int, int]] = [{} for _ in range(max(ranks.values()) + 1)]  # left token -> right token -> what they merge to, or -1

    def pair(self, left: int, right: int) -> int:
        """The id of what two tokens merge to, or -1."""
        found = self.ranks.get(self.token[left] + self.token[right], -1)
        row = self.after[left]
        if len(row) > MOST_PAIRS:
            row.clear()
        row[right] = found
        return found

    def encode_words(self, words: list[bytes]) -> list[bytes]:
        """The ids of each word (bytes of int32), as merging the lowest rank (leftmost first) of each word again and again gives them.

        ``places`` is an inverted index from what a pair merges to, to the positions of
        all its pairs in all words. Ranks are taken up in ascending order; a merge
        touches its two neighbours only and enters the pairs they make.
        """
        lengths = np.fromiter(map(len, words), np.int64, len(words))
        raw = np.frombuffer(b"".join(words), np.uint8)
        ids = self.of_byte[raw]
        ends = np.cumsum(lengths)
        last = np.zeros(len(raw), bool)
        last[ends - 1] = True
        table = self._byte_pairs()
        first = np.where(last[:-1], -1, table[raw[:-1], raw[1:]]) if len(raw) > 1 else np.zeros(0, np.int64)
        at = np.flatnonzero(first >= 0)
        order = at[np.argsort(first[at], kind="stable")]
        places: dict[int, list[int]] = {}
        if len(order):
            values, starts = np.unique(first[order], return_index=True)
            for value, where in zip(values.tolist(), np.split(order, starts[1:]), strict=True):
                places[value] = where.tolist()
        tokens = ids.tolist()
        after = np.where(last, -1, np.arange(1, len(raw) + 1)).tolist()
        begins = np.concatenate([[0], ends[:-1]])
        before_first = np.arange(-1, len(raw) - 1)
        before_first[begins] = -1
        before = before_first.tolist()
        queue = list(places)
        heapq.heapify(queue)
        pair, pairs, push = self.pair, self.after, heapq.heappush
        while queue:
            rank = heapq.heappop(queue)
            todo = places.pop(rank, None)
            if not todo:
                continue
            todo.sort()
            own = pairs[rank]
            stopped_until = -1  # a lower rank came up in this word: the rest of it waits
            for i in todo:
                left = tokens[i]
                j = after[i]
                if left < 0 or j < 0:
                    continue
                if i < stopped_until:
                    if rank in places:
                        places[rank].append(i)
                    else:
                        places[rank] = [i]
                        push(queue, rank)
                    continue
                right = tokens[j]
                found = pairs[left].get(right)
                if (pair(left, right) if found is None else found) != rank:
                    continue
                tokens[i] = rank
                tokens[j] = -1
                k = after[i] = after[j]
                lower = False
                if k >= 0:
                    before[k] = i
                    right = tokens[k]
                    new = own.get(right)
                    if new is None:
                        new = pair(rank, right)
                    if new >= 0:
                        if new in places:
                            places[new].append(i)
                        else:
                            places[new] = [i]
                            push(queue, new)
                        lower = new <= rank
                h = before[i]
                if h >= 0:
                    left = tokens[h]
                    new = pairs[left].get(rank)
                    if new is None:
                        new = pair(left, rank)
                    if new >= 0:
                        if new in places:
                            places[new].append(h)
                        else:
                            places[new] = [h]
                            push(queue, new)
                        lower = lower or new <= rank
                if lower:
                    stopped_until = int(ends[np.searchsorted(ends, i, "right")])
        flat = np.array(tokens, np.int64)
        alive = flat >= 0
        kept = flat[alive].astype(np.int32).tobytes()
        stops = (4 * np.concatenate([[0], np.cumsum(alive)[ends - 1]])).tolist()
        return [kept[a:b] for a, b in zip(stops, stops[1:], strict=False)]

    def _byte_pairs(self) -> np.ndarray:
        if not hasattr(self, "_pairs"):
            self._pairs = np.full((256, 256), -1, np.int64)
            for token, rank in self.ranks.items():
                if len(token) == 2:
                    self._pairs[token[0], token[1]] = rank
        return self._pairs


class Memory:
    """Words and their ids (as bytes of int32), in two generations: what the younger one lacks is taken over from the older."""

    def __init__(self, most: int = MOST_WORDS) -> None:
        self.young: dict[str, bytes] = {}
        self.old: dict[str, bytes] = {}
        self.most = most

    def lookup(self, words: set[str], merger: Merger) -> dict[str, bytes]:
        """A mapping that holds all of ``words``."""
        if len(self.young) + len(words) > self.most:
            self.old, self.young = self.young, {}
        young, old = self.young, self.old
        new = []
        for word in words.difference(young):
            ids = old.get(word)
            if ids is None:
                new.append(word)
            else:
                young[word] = ids
        raw = [w.encode("utf-8", "surrogatepass") for w in new]
        whole = [merger.ranks.get(r) for r in raw]
        parts = [r for r, w in zip(raw, whole, strict=True) if w is None]
        merged = iter(merger.encode_words(parts)) if parts else iter(())
        for word, single in zip(new, whole, strict=True):
            young[word] = next(merged) if single is None else single.to_bytes(4, "little")
        return young


def encode_texts(texts: Iterable[str], merger: Merger, split: regex.Pattern, memory: Memory) -> Iterator[np.ndarray]:
    """The ids of each text. ``memory`` remembers words from one call to the next."""
    find, group, size = split.findall, [], 0

    def flush() -> Iterator[np.ndarray]:
        get = memory.lookup(set(chain.from_iterable(group)), merger).__getitem__
        for pieces in group:
            yield np.frombuffer(b"".join(map(get, pieces)), np.int32)

    for text in texts:
        group.append(find(text))
        size += len(text)
        if size > GROUP_CHARS:
            yield from flush()
            group, size = [], 0
    yield from flush()


def _batch(first: pa.Array, lists: list[np.ndarray]) -> pa.RecordBatch:
    offsets = np.concatenate([[0], np.cumsum([len(x) for x in lists])]).astype(np.int32)
    return pa.RecordBatch.from_arrays([first, pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.concatenate(lists)))], names=["doc_id", "ids"])


_SHARED: dict[str, tuple[Merger, Memory]] = {}  # of a Python worker, which serves many tasks


def encode(docs: DataFrame, ranks_path: str, pattern: str, with_decoded: bool = False) -> DataFrame:
    """doc_id and ids (array of int) of every whole text of ``docs`` (doc_id, text), without special tokens.

    ``with_decoded`` adds what ``decode`` makes of the ids, in the same Python task.

    Each match of ``pattern`` is a word. A task takes the distinct words of many texts
    and merges them together; nothing is shuffled. Null or empty text: no ids. Repeated
    rows and null ids stay as they are; no rows give no rows; other columns are not read.
    The rank table (fixed size) is read by the driver and broadcast.
    """
    ranks = docs.sparkSession.sparkContext.broadcast(load_ranks(ranks_path))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if ranks_path not in _SHARED:
            _SHARED[ranks_path] = Merger(ranks.value), Memory()
        merger, memory = _SHARED[ranks_path]
        made = lambda first, lists: _with_decoded(_batch(first, lists), merger.token) if with_decoded else _batch(first, lists)
        split = regex.compile(pattern)
        for batch in batches:
            texts, done = (x.as_py() or "" for x in batch.column("text")), 0
            lists, size = [], 0
            for one in encode_texts(texts, merger, split, memory):
                lists.append(one)
                size += len(one)
                if size > GROUP_CHARS:
                    yield made(batch.column("doc_id").slice(done, len(lists)), lists)
                    done, lists, size = done + len(lists), [], 0
            if lists:
                yield made(batch.column("doc_id").slice(done, len(lists)), lists)

    slim = docs.select(docs["doc_id"].cast("long").alias("doc_id"), docs["text"].alias("text"))
    return small_batches(slim).mapInArrow(run, "doc_id long, ids array<int>" + ", decoded binary" * with_decoded)


def _with_decoded(batch: pa.RecordBatch, token: dict[int, bytes]) -> pa.RecordBatch:
    column, get = batch.column("ids"), token.__getitem__
    flat, offsets = column.flatten().to_numpy(), np.concatenate([[0], np.cumsum(column.value_lengths().fill_null(0))]).tolist()
    raw = pa.array((b"".join(map(get, flat[a:b].tolist())) for a, b in zip(offsets, offsets[1:], strict=False)), pa.binary())
    return pa.RecordBatch.from_arrays([batch.column("doc_id"), column, raw], names=["doc_id", "ids", "decoded"])


def decode(encoded: DataFrame, ranks_path: str) -> DataFrame:
    """The rows of ``encoded`` (doc_id, ids) with ``decoded``, the bytes their ids stand for; null or no ids: empty."""
    ranks = encoded.sparkSession.sparkContext.broadcast(load_ranks(ranks_path))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        token = {rank: raw for raw, rank in ranks.value.items()}
        for batch in batches:
            yield _with_decoded(batch, token)

    return small_batches(encoded.select("doc_id", "ids")).mapInArrow(run, "doc_id long, ids array<int>, decoded binary")
