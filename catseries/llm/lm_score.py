"""Language-model scores from a hashed maximum-entropy model with a class-factored softmax.

P(word | before) = P(class | before) * P(part | class, before) * P(word | part). The first two
factors are softmaxes over WAYS outcomes with one weight row for each hashed feature of the
words before: the last word, the one before it (a skip), and both; the second hashes the class
along, so that every class has weights of its own. The third is a softmax inside the part whose
only feature is the word itself; its best weights are the logarithms of the word's share.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import StructType

from catseries.llm.wordhash import hash_words, mix, text_groups
from catseries.session import small_batches, stage

HEAD = 1 << 17  # most tokens whose counts are broadcast (under 4 MB) and whose classes are learned; all others are joined
WAYS = 16  # classes, and parts of a class
LEAVES = WAYS * WAYS
SLOT_BITS = 20  # of the table that finds head tokens
LEAST_BITS, MOST_BITS = 12, 15  # of the rows of a weight table, which grow with the vocabulary in between
SKETCH = 12  # numbers a head word's neighbours are summed up in, for classes and parts
ROUNDS = 1  # passes of gradient updates over the training texts
RATE, DAMP = 0.7, 8.0
ADD = 0.1
END = np.uint64(0x5851F42D4C957F2D)  # the token at the end of a text
_BEGIN = np.uint64(0x14057B7EF767814F)
TABLES = 3  # features of a token
FAR = np.float32(60)  # a logit goes no further
_ONES = np.ones(WAYS, np.float32)


def tokens(column: pa.Array) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """(first row, token hashes of all texts one after another, their number for each text): words, then one end."""
    for start, data, edges in text_groups(column):
        words, sizes = hash_words(data, edges)
        yield start, np.insert(words, np.cumsum(sizes), END), sizes + 1


def hashed_leaf(toks: np.ndarray) -> np.ndarray:
    """The leaf (class and part) of tokens beyond the head: eight bits of their hash."""
    return ((toks >> np.uint64(8)) & np.uint64(LEAVES - 1)).astype(np.int64)


@dataclass
class Model:
    """What scoring needs. ``head`` is sorted; the tables grow with the vocabulary up to HEAD and 2**MOST_BITS rows."""

    head: np.ndarray
    counts: np.ndarray
    total: int  # tokens in training
    distinct: int
    bits: int = LEAST_BITS
    leaves: np.ndarray = field(default_factory=lambda: np.zeros(0, np.int64))  # of each head token: class * WAYS + part
    leaf_log: np.ndarray = field(default_factory=lambda: np.zeros(LEAVES))  # log10 of what a leaf's smoothed counts sum to
    bias: tuple[np.ndarray, np.ndarray] | None = None  # of classes; of parts, a row for each class
    weights: tuple[np.ndarray, np.ndarray] | None = None  # TABLES * 2**bits rows for classes, and as many for parts
    slots: np.ndarray | None = None  # by the first bits of a hash, a head token with them

    def __getstate__(self) -> dict:
        return vars(self) | {"slots": None}

    def find(self, toks: np.ndarray) -> np.ndarray:
        """Place of each token in the head, or -1: by a table of slots, and by search where two head tokens share a slot."""
        if not len(self.head):
            return np.full(len(toks), -1)
        if self.slots is None:  # made once in each worker
            self.slots = np.full(1 << SLOT_BITS, -1, np.int32)
            self.slots[(self.head >> np.uint64(64 - SLOT_BITS)).astype(np.int64)] = np.arange(len(self.head), dtype=np.int32)
        out = self.slots[(toks >> np.uint64(64 - SLOT_BITS)).astype(np.int64)]
        other = np.flatnonzero((out >= 0) & (self.head[out] != toks))
        if len(other):
            asked = toks[other]
            at = np.minimum(np.searchsorted(self.head, asked), len(self.head) - 1)
            out[other] = np.where(self.head[at] == asked, at, -1)
        return out

    def leaf_of(self, toks: np.ndarray, at: np.ndarray) -> np.ndarray:
        out = hashed_leaf(toks)
        known = at >= 0
        out[known] = self.leaves[at[known]]
        return out

    def rows(self, hashes: list[np.ndarray], classes: np.ndarray | None) -> list[np.ndarray]:
        """Row in each table of a level; those of parts depend on the class too."""
        shift = np.uint64(64 - self.bits)
        if classes is not None:
            salt = (classes.astype(np.uint64) + np.uint64(1)) * np.uint64(0x9E3779B97F4A7C15)
            hashes = [mix(h ^ salt) for h in hashes]
        return [(h >> shift).astype(np.uint16) for h in hashes]

    def logits(self, level: int, rows: list[np.ndarray], classes: np.ndarray | None) -> np.ndarray:
        out = self.bias[0][None].repeat(len(rows[0]), 0) if classes is None else self.bias[1][classes]
        for k, row in enumerate(rows):
            out += self.weights[level][row.astype(np.int32) + (k << self.bits)]
        return np.clip(out, -FAR, FAR, out=out)  # no exponential of it leaves single precision

    def leaf_logs(self, toks: np.ndarray, sizes: np.ndarray, leaves: np.ndarray) -> np.ndarray:
        """log10 P(leaf | words before) of every token."""
        hashes, out = contexts(toks, sizes), np.zeros(len(toks))
        each = np.arange(len(toks))
        for level, (classes, chosen) in enumerate(((None, leaves // WAYS), (leaves // WAYS, leaves % WAYS))):
            logits = self.logits(level, self.rows(hashes, classes), classes)
            out += logits[each, chosen]
            out -= np.log(np.exp(logits, out=logits) @ _ONES)
        return out / np.log(10)


def contexts(toks: np.ndarray, sizes: np.ndarray) -> list[np.ndarray]:
    """Hashes of the features of each token: last word, the one before it, both."""
    starts = np.concatenate([[0], np.cumsum(sizes)[:-1]])
    last, skip = np.empty_like(toks), np.empty_like(toks)
    last[1:], last[starts] = toks[:-1], _BEGIN
    skip[2:] = toks[:-2]
    skip[starts] = _BEGIN
    second = starts[sizes > 1] + 1
    skip[second] = _BEGIN
    return [last, skip, mix(last * np.uint64(0x9E3779B97F4A7C15) + skip)]


def count_tokens(docs: DataFrame) -> DataFrame:
    """(h, n): how often each token stands in ``docs``; grows with the vocabulary and is never gathered in one place."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held_h, held_n, size = [], [], 0
        for batch in batches:
            for _, toks, _ in tokens(batch.column("text")):
                h, n = np.unique(toks, return_counts=True)
                held_h.append(h)
                held_n.append(n)
                size += len(h)
                if size > 1 << 21:
                    h, n = _summed(held_h, held_n)
                    if len(h) > 1 << 20:
                        yield _pairs(h, n)
                        h, n = h[:0], n[:0]
                    held_h, held_n, size = [h], [n], len(h)
        if held_h:
            yield _pairs(*_summed(held_h, held_n))

    return small_batches(docs).select("text").mapInArrow(run, "h long, n long").groupBy("h").agg(F.sum("n").alias("n"))


def _summed(hs: list[np.ndarray], ns: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    h, n = np.concatenate(hs), np.concatenate(ns)
    order = np.argsort(h)
    h, n = h[order], n[order]
    new = np.flatnonzero(np.concatenate([[True], h[1:] != h[:-1]])) if len(h) else np.zeros(0, np.int64)
    return h[new], np.add.reduceat(n, new) if len(h) else n


def _pairs(h: np.ndarray, n: np.ndarray) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(h.view(np.int64)), pa.array(n.astype(np.int64))], names=["h", "n"])


def _columns(prefix: str, n: int) -> list[str]:
    return [f"{prefix}{i}" for i in range(n)]


def _head_of(counts: DataFrame) -> Model:
    top = counts.orderBy(F.desc("n"), "h").limit(HEAD).toPandas()
    whole = counts.agg(F.sum("n").alias("n"), F.count("*").alias("v")).first()
    h = top["h"].to_numpy(np.int64).view(np.uint64)
    order = np.argsort(h)
    distinct = int(whole["v"])
    bits = int(np.clip(np.ceil(np.log2(max(distinct, 2))) - 3, LEAST_BITS, MOST_BITS))
    return Model(h[order], top["n"].to_numpy(np.int64)[order], int(whole["n"] or 0), distinct, bits)


def _neighbour_sketch(docs: DataFrame, shared) -> np.ndarray:
    """For each head token, sums over its occurrences of a random +-1 code of the token before and of the one after in its text."""
    names = _columns("s", SKETCH)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model: Model = shared.value
        sums = np.zeros((SKETCH, len(model.head)))
        for batch in batches:
            for _, toks, sizes in tokens(batch.column("text")):
                at = model.find(toks)
                ends = np.zeros(len(toks) + 1, bool)  # where a text begins; true behind the last token too
                ends[np.concatenate([[0], np.cumsum(sizes)])] = True
                for shift, first in ((-1, 0), (1, SKETCH // 2)):
                    here = np.flatnonzero((at >= 0) & ~(ends[:-1] if shift < 0 else ends[1:]))
                    code, own = toks[here + shift], at[here]
                    for b in range(SKETCH // 2):
                        sign = ((code >> np.uint64(b)) & np.uint64(1)).astype(np.float64) * 2 - 1
                        sums[first + b] += np.bincount(own, sign, len(model.head))
        rows = np.flatnonzero(np.abs(sums).sum(0) > 0)
        yield pa.RecordBatch.from_arrays([pa.array(rows), *(pa.array(sums[i, rows]) for i in range(SKETCH))], names=["at", *names])

    out = np.zeros((len(shared.value.head), SKETCH))
    summed = small_batches(docs).select("text").mapInArrow(run, "at long, " + ", ".join(f"{n} double" for n in names))
    got = summed.groupBy("at").agg(*(F.sum(n).alias(n) for n in names)).toArrow()  # at most HEAD rows
    at = got.column("at").to_numpy()
    for i, n in enumerate(names):
        out[at, i] = got.column(n).to_numpy()
    return out


def _cluster(sketches: np.ndarray, counts: np.ndarray, k: int) -> np.ndarray:
    """Classes of head tokens: weighted k-means of their mean neighbour codes."""
    x = sketches / (counts[:, None] + 4.0)
    if len(x) < 4 * k:
        return np.arange(len(x)) % k
    spread = max(1, min(8, len(x) // k))
    means = x[np.argsort(-counts, kind="stable")[: spread * k : spread]].copy()
    for _ in range(15):
        near = (means @ x.T * -2 + (means**2).sum(1)[:, None]).argmin(0)
        for c in range(k):
            mine = near == c
            if mine.any():
                means[c] = np.average(x[mine], axis=0, weights=counts[mine])
    return near


def _leaves(sketches: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """Class and part of every head token: clusters, and clusters inside each."""
    classes = _cluster(sketches, counts, WAYS)
    out = classes * WAYS
    for c in range(WAYS):
        mine = np.flatnonzero(classes == c)
        if len(mine):
            out[mine] += _cluster(sketches[mine], counts[mine], WAYS)
    return out


def _softmax(logits: np.ndarray) -> np.ndarray:
    np.exp(logits, out=logits)
    logits *= (1 / (logits @ _ONES))[:, None]
    return logits


def _updates(docs: DataFrame, shared) -> DataFrame:
    """One pass of gradient updates: every task goes on from the shared weights over its texts; their changes are averaged by use of each row."""
    names = _columns("d", WAYS)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model: Model = shared.value
        start = model.weights
        model = replace(model, weights=tuple(w.copy() for w in start))
        used = [np.zeros(TABLES << model.bits) for _ in start]
        for batch in batches:
            for _, toks, sizes in tokens(batch.column("text")):
                leaves, hashes, each = model.leaf_of(toks, model.find(toks)), contexts(toks, sizes), np.arange(len(toks))
                for level, (classes, chosen) in enumerate(((None, leaves // WAYS), (leaves // WAYS, leaves % WAYS))):
                    rows = model.rows(hashes, classes)
                    error = -_softmax(model.logits(level, rows, classes))
                    error[each, chosen] += 1
                    for k, row in enumerate(rows):
                        order = np.argsort(row, kind="stable")  # rows fit 16 bits, which numpy sorts by radix
                        ordered = row[order]
                        heads = np.flatnonzero(np.concatenate([[True], ordered[1:] != ordered[:-1]]))
                        at_row, times = ordered[heads].astype(np.int64) + (k << model.bits), np.diff(np.append(heads, len(ordered)))
                        used[level][at_row] += times
                        # the step of a row shrinks with how often it was met so far
                        model.weights[level][at_row] += RATE * np.add.reduceat(error[order], heads, axis=0) / (DAMP + used[level][at_row] ** 0.75 * times**0.25)[:, None]
        for level in range(len(start)):
            rows = np.flatnonzero(used[level])
            change = ((model.weights[level] - start[level])[rows] * used[level][rows, None]).astype(np.float32)
            yield pa.RecordBatch.from_arrays([pa.array(rows + (level * TABLES << model.bits)), pa.array(used[level][rows]), *(pa.array(np.ascontiguousarray(change[:, i])) for i in range(WAYS))], names=["row", "used", *names])

    out = small_batches(docs).select("text").mapInArrow(run, "row long, used double, " + ", ".join(f"{n} float" for n in names))
    return out.groupBy("row").agg(F.sum("used").alias("used"), *((F.sum(n) / F.sum("used")).cast("float").alias(n) for n in names))


def train(docs: DataFrame, rounds: int = ROUNDS) -> tuple[Model, DataFrame]:
    """(model, table of all token counts) from all texts of ``docs``.

    Counts of every token stay distributed. Head counts, neighbour sketches, sums of the
    leaves and weights come to the driver; their sizes are bounded by HEAD, SKETCH, LEAVES
    and MOST_BITS. Tokens beyond the head have their leaf from their hash, so every token
    has a place in the softmax. Tasks train side by side from the same weights, so other
    splits of the texts give slightly other weights.

    Null texts count as empty: one end token. Repeated rows count each time. No rows: a
    model to which every token is unknown.
    """
    context = docs.sparkSession.sparkContext
    counts = stage(count_tokens(docs), "token-counts")
    model = _head_of(counts)
    if len(model.head):
        shared = context.broadcast(model)
        model.leaves = _leaves(_neighbour_sketch(docs, shared), model.counts)
        shared.destroy()
    mass, distinct = _leaf_sums(counts, model)
    model.leaf_log = np.log10(mass + ADD * (distinct + 1))
    by_class = (mass + 1).reshape(WAYS, WAYS)
    model.bias = tuple(np.log(b).astype(np.float32) for b in (by_class.sum(1) / by_class.sum(), by_class / by_class.sum(1, keepdims=True)))
    model.weights = tuple(np.zeros((TABLES << model.bits, WAYS), np.float32) for _ in range(2))
    for _ in range(rounds if model.total else 0):
        shared = context.broadcast(model)
        got = _updates(docs, shared).toArrow()  # at most 2 * TABLES * 2**MOST_BITS rows
        shared.destroy()
        rows = got.column("row").to_numpy()
        for level, weights in enumerate(model.weights):
            own = np.flatnonzero(rows // (TABLES << model.bits) == level)
            for i, n in enumerate(_columns("d", WAYS)):
                weights[rows[own] - (level * TABLES << model.bits), i] += got.column(n).to_numpy()[own]
        del got
    return model, counts


def _leaf_sums(counts: DataFrame, model: Model) -> tuple[np.ndarray, np.ndarray]:
    """(tokens, distinct tokens) of each leaf: the head by its learned leaves, all others by their hash."""
    own = F.shiftright("h", 8).bitwiseAND(F.lit(LEAVES - 1))
    mass, distinct = np.zeros(LEAVES), np.zeros(LEAVES)
    for r in counts.groupBy(own.alias("leaf")).agg(F.sum("n").alias("n"), F.count("*").alias("v")).collect():  # at most LEAVES rows
        mass[r["leaf"]], distinct[r["leaf"]] = r["n"], r["v"]
    by_hash = hashed_leaf(model.head)
    mass += np.bincount(model.leaves, model.counts, LEAVES) - np.bincount(by_hash, model.counts, LEAVES)
    distinct += np.bincount(model.leaves, minlength=LEAVES) - np.bincount(by_hash, minlength=LEAVES)
    return mass, distinct


def score(docs: DataFrame, model: Model, counts: DataFrame, extra: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """Columns ``extra``, n_tokens, n_known, base_score (smoothed unigram) and score (the model's), log10, of every row of ``docs``.

    Tokens of the head are counted where the text is read; the others are joined with
    the table of all counts. Null or empty text: one end token. Repeated rows and
    null ids stay as they are; no rows give no rows; no training text: every token unknown.
    """
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m: Model = shared.value
        head_log = np.log10(m.counts + ADD)
        for batch in batches:
            for start, toks, sizes in tokens(batch.column("text")):
                starts = np.concatenate([[0], np.cumsum(sizes)[:-1]])
                at = m.find(toks)
                known = at >= 0
                leaves = m.leaf_of(toks, at)
                model_log = m.leaf_logs(toks, sizes, leaves) - m.leaf_log[leaves]
                base = np.where(known, head_log[at] if len(m.head) else 0.0, 0.0)
                n_head = np.add.reduceat(known.astype(np.int64), starts)
                rest = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(sizes - n_head)]).astype(np.int32)), pa.array(toks[~known].view(np.int64)))
                kept = [batch.column(f"e{i}").slice(start, len(sizes)) for i in range(len(extra))]
                yield pa.RecordBatch.from_arrays([*kept, pa.array(sizes), pa.array(n_head), pa.array(np.add.reduceat(base, starts)), pa.array(np.add.reduceat(model_log, starts)), rest], schema=schema)

    chosen = docs.select(*(F.col(c).alias(f"e{i}") for i, c in enumerate(extra)), F.col("text").alias("text"))
    made = ", ".join(["n_tokens long", "n_head long", "head_log double", "model_log double", "rest array<long>"])
    out = StructType(chosen.drop("text").schema.fields + StructType.fromDDL(made).fields)
    schema = to_arrow_schema(out)
    # numbers are given when the rows are written, and stay with them from then on
    read = stage(small_batches(chosen).mapInArrow(run, out).withColumn("row", F.monotonically_increasing_id()), "lm-rows")
    rare = read.select("row", F.explode("rest").alias("h")).join(counts, "h", "left")
    sums = rare.groupBy("row").agg(F.sum(F.log10(F.coalesce("n", F.lit(0)) + ADD)).alias("rest_log"), F.count("n").alias("rest_known"))
    joined = read.drop("rest").join(sums, "row", "left")
    counted = F.col("head_log") + F.coalesce("rest_log", F.lit(0.0))
    whole = float(np.log10(model.total + ADD * (model.distinct + 1)))
    return joined.select(
        *(F.col(f"e{i}").alias(c) for i, c in enumerate(extra)),
        "n_tokens",
        (F.col("n_head") + F.coalesce("rest_known", F.lit(0))).alias("n_known"),
        (counted - F.col("n_tokens") * whole).alias("base_score"),
        (F.col("model_log") + counted).alias("score"),
    )
