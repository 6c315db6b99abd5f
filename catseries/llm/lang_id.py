"""Language identification: multinomial naive Bayes over hashed character n-grams."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema

from catseries.llm.rows import sampled
from catseries.session import small_batches

ORDERS = (2, 3)
BUCKET_BITS = 16  # of all orders together
FIT_ROWS = 20_000  # most labelled documents to fit on, chosen by a hash of id and text
SMOOTH = 0.5
GROUP_CHARS = 1 << 20  # characters handled at once


def fold(doc_id: Column, folds: int) -> Column:
    """crc32 of the id as text, modulo ``folds``; a null id counts as empty text."""
    return F.crc32(F.coalesce(doc_id.cast("string"), F.lit(""))) % folds


def slices(batches: Iterator[pa.RecordBatch], rows: int = 256) -> Iterator[pa.RecordBatch]:
    """The batches in parts of a few rows, so that no more texts than these are Python objects at once."""
    for batch in batches:
        for start in range(0, len(batch), rows):
            yield batch.slice(start, rows)


def _groups(texts: list[str]) -> Iterator[tuple[int, list[str]]]:
    """Runs of texts with about GROUP_CHARS characters; a longer text is a group by itself."""
    start = size = 0
    for i, text in enumerate(texts):
        if i > start and size + len(text) > GROUP_CHARS:
            yield start, texts[start:i]
            start, size = i, 0
        size += len(text)
    if start < len(texts):
        yield start, texts[start:]


def _buckets(texts: list[str]) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """For each order: the bucket of every n-gram that lies within one text, and the number of n-grams of each text."""
    points = np.frombuffer("".join(texts).encode("utf-32-le", "surrogatepass"), np.uint32)
    lengths = np.fromiter(map(len, texts), np.int64, len(texts))
    ends = np.cumsum(lengths)
    for order in ORDERS:
        grams = np.maximum(lengths - order + 1, 0)
        n = len(points) - order + 1
        if n <= 0:
            yield np.zeros(0, np.uint32), np.zeros(len(texts), np.int64)
            continue
        mixed = np.full(n, order * 0x9E3779B1 & 0xFFFFFFFF, np.uint32)
        for k in range(order):
            mixed ^= points[k : n + k]
            mixed *= np.uint32(0x85EBCA6B)
            mixed ^= mixed >> np.uint32(15)
        mixed *= np.uint32(0xC2B2AE35)
        buckets = mixed >> np.uint32(32 - BUCKET_BITS)
        across = np.zeros(n + 1, bool)  # n-grams that run over the end of a text
        for k in range(1, order):
            at = ends - k
            across[at[(at >= 0) & (at < n)]] = True
        if (lengths < order).any():  # short texts: mark by position instead
            which = np.repeat(np.arange(len(texts)), lengths)
            across[:n] = which[:n] != which[order - 1 :]
        yield buckets[~across[:n]], grams


def _counts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(lang, text) -> (lang, bucket, n) of one task."""
    total: dict[str, np.ndarray] = {}
    for batch in slices(batches):
        langs = np.array(batch.column("lang").to_pylist(), object)
        texts = np.array(batch.column("text").to_pylist(), object)
        for lang in set(langs):
            mine = [t for t in texts[langs == lang]]
            sums = total.setdefault(lang, np.zeros(1 << BUCKET_BITS, np.int64))
            for _, group in _groups(mine):
                for buckets, _ in _buckets(group):
                    sums += np.bincount(buckets, minlength=1 << BUCKET_BITS)
    for lang, sums in total.items():
        at = np.flatnonzero(sums)
        yield pa.RecordBatch.from_arrays([pa.array([lang] * len(at), pa.string()), pa.array(at.astype(np.int32)), pa.array(sums[at])], names=["lang", "bucket", "n"])


def fit(labelled: DataFrame, fit_rows: int = FIT_ROWS) -> tuple[list[str], np.ndarray, np.ndarray]:
    """(languages, log prior, log probability of each bucket by language) from rows (doc_id, text, lang).

    Fits on about ``fit_rows`` rows at most, chosen by a hash of doc_id and text; rows whose lang or
    text is null are left out. What comes to the driver is one number per language and
    bucket. Without rows there are no languages.
    """
    known = labelled.where("lang IS NOT NULL AND text IS NOT NULL").select("doc_id", "text", "lang")
    rows = known.count()
    known = sampled(known, rows, fit_rows, "doc_id", "text")
    grams = small_batches(known.select("lang", "text")).mapInArrow(_counts, "lang string, bucket int, n long")
    found = grams.groupBy("lang", "bucket").agg(F.sum("n").alias("n")).toPandas()
    langs = sorted(found["lang"].unique())
    counts = np.full((1 << BUCKET_BITS, max(1, len(langs))), SMOOTH)
    counts[found["bucket"], found["lang"].map({x: i for i, x in enumerate(langs)})] += found["n"]
    share = dict(known.groupBy("lang").count().collect())
    prior = np.log(np.array([share[x] for x in langs], float)) if langs else np.zeros(1)
    return langs, prior, np.log(counts / counts.sum(0)).astype(np.float32)


def score_texts(texts: list[str], prior: np.ndarray, weights: np.ndarray) -> np.ndarray:
    """Log joint probability of each text with each language."""
    out = np.tile(prior, (len(texts), 1))
    for start, group in _groups(texts):
        for buckets, grams in _buckets(group):
            full = np.flatnonzero(grams)
            if len(full):
                starts = np.concatenate([[0], np.cumsum(grams[full])[:-1]])
                out[start + full] += np.add.reduceat(weights[buckets], starts, axis=0, dtype=np.float64)
    return out


def predict(docs: DataFrame, model: tuple[list[str], np.ndarray, np.ndarray], extra: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """Columns ``extra`` of ``docs``, with lang_pred and score (posterior of that language), from the whole text.

    ``und`` with score 0 for a text that is null, empty or without any letter, or if the
    model knows no language. The matrix is broadcast; its size is languages x 2**BUCKET_BITS.
    Rows stay as they are, repeated ones and null ids too; no rows give no rows.
    """
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        langs, prior, weights = shared.value
        for batch in slices(batches):
            texts = [t or "" for t in batch.column("text").to_pylist()]
            joint = score_texts(texts, prior, weights)
            best = joint.argmax(1)
            score = 1 / np.exp(joint - joint.max(1, keepdims=True)).sum(1)
            known = [bool(langs) and any(map(str.isalpha, t)) for t in texts]
            names = pa.array([langs[b] if k else "und" for b, k in zip(best, known, strict=True)], pa.string())
            kept = [batch.column(f"e{i}") for i in range(len(extra))]
            yield pa.RecordBatch.from_arrays([*kept, names, pa.array(np.where(known, score, 0.0))], schema=schema)

    chosen = docs.select(*(F.col(c).alias(f"e{i}") for i, c in enumerate(extra)), F.col("text").alias("text"))
    out = chosen.drop("text").withColumn("lang_pred", F.lit("")).withColumn("score", F.lit(0.0)).schema
    schema = to_arrow_schema(out)
    return small_batches(chosen).mapInArrow(run, out).withColumnsRenamed({f"e{i}": c for i, c in enumerate(extra)})


def keep_known(docs: DataFrame) -> DataFrame:
    """The rows of ``docs`` (documents), all columns, whose text has a language: those predicted ``und`` go.

    The model is fitted on the rows whose lang is known, as in ``fit``. A row without
    any letter, or with a null text, is what naive Bayes cannot place and is rejected.
    """
    model = fit(docs)
    held = docs.select(F.struct(*docs.columns).alias("whole"), F.col("text").alias("text"))
    return predict(held, model, ("whole",)).where("lang_pred != 'und'").select("whole.*")
