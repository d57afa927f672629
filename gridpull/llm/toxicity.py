"""Toxicity by class-conditional Kneser-Ney models with shared backoff counts.

Two models of words are kept, one of toxic and one of ordinary writing. Their highest order has counts
of its own, everything below is shared, so a rare expression that neither class has enough of gets the
same probability in both. Even a toxic document is ordinary for the most part, so a toxic writer is taken
to draw a share of the words from the toxic model and the rest from the ordinary one. A document's
evidence is the difference of its log-likelihoods under these two writers, divided by its number of
words: a single figure. It is compared with a threshold, given as the middle of a logistic curve; the
curve and the share (one of ``SHARES``) are fitted on labelled documents that the counts did not use.

Labels are learnt only from rows whose crc32 of the id is not 0 modulo 5, and from at most
``TOXIC_DOCS`` and ``ORDINARY_DOCS`` of them (those with the smallest hashes of their ids). That bound
makes the model small enough to broadcast. Scores depend on the text alone.

Null and empty texts get the score of a text without evidence. Repeated rows get a row each, null ids
are kept, labels that are null are not used. Without usable labels every score is 0. An empty table
gives an empty result. Other columns are ignored by ``scored`` and kept by ``drop_toxic``.
"""

from __future__ import annotations

import io
import re
from collections.abc import Callable, Iterable, Iterator
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from gridpull.llm.common import slices
from gridpull.llm.kneser_ney import class_model, word_ratios
from gridpull.sources.ship import ship

#: Characters of the longest n-gram.
ORDER = 10
#: Bound of the labelled sample, by class.
TOXIC_DOCS, ORDINARY_DOCS = 4_000, 8_000
#: Shares of words that toxic writing may draw from the toxic model.
SHARES = (0.002, 0.005, 0.01, 0.02, 0.05)
#: The evidence is a small number; the curve reads it in this unit.
UNIT = 0.01
#: Words whose ratio a worker remembers.
REMEMBERED = 300_000
#: Longest word read as one.
WORD_CHARS = 200
_WORD = re.compile(r"\w+")


def words_of(text: str) -> list[str]:
    """The words of the whole text in lower case; longer runs are cut into pieces of ``WORD_CHARS``, all of which count."""
    words = _WORD.findall(text.lower())
    if max(map(len, words), default=0) <= WORD_CHARS:
        return words
    return [w[i : i + WORD_CHARS] for w in words for i in range(0, len(w), WORD_CHARS)]


def against_ordinary(ratios: np.ndarray, share: float) -> np.ndarray:
    """Log-likelihood ratio of each word under the toxic writer, who takes ``share`` of the words from the toxic model."""
    return np.log1p(share * np.expm1(np.minimum(ratios, 15.0)))


def logistic(x: np.ndarray, y: np.ndarray, ridge: float = 1e-2, rounds: int = 50) -> np.ndarray:
    """Weights of a logistic curve, the constant last, by Newton steps."""
    x = np.column_stack([x, np.ones(len(x))])
    w = np.zeros(x.shape[1])
    penalty = ridge * np.diag([1.0] * (x.shape[1] - 1) + [1e-6])
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        step = np.linalg.solve((x * (p * (1 - p))[:, None]).T @ x + penalty + 1e-9 * np.eye(len(w)), x.T @ (y - p) - penalty @ w)
        w = w + np.clip(step, -5, 5)
        if np.abs(step).max() < 1e-8:
            break
    return w


def fit(rows: list[tuple[str, int, int]]) -> tuple[tuple, np.ndarray, float] | None:
    """Model, curve and share from (words joined by spaces, label, fold); fold 1 fits curve and share, the others the counts."""
    if len({y for _, y, f in rows if f != 1}) < 2 or len({y for _, y, f in rows if f == 1}) < 2:
        return None
    number: dict[str, int] = {}
    at, label = [], []
    for words, y, f in rows:
        if f != 1:
            own = [number.setdefault(w, len(number)) for w in words.split(" ") if w]
            at += own
            label += [y] * len(own)
    counts = np.zeros((len(number), 2))
    np.add.at(counts, (np.array(at, np.int64), np.array(label, np.int64)), 1.0)
    model = class_model(list(number), counts, ORDER)
    number, at, n, y = {}, [], [], []
    for words, label_, f in rows:
        if f == 1:
            own = [number.setdefault(w, len(number)) for w in words.split(" ") if w]
            at += own
            n.append(len(own))
            y.append(label_)
    ratio, y = word_ratios(list(number), model, ORDER), np.array(y, float)
    at, of, n = np.array(at, np.int64), np.repeat(np.arange(len(n)), n), np.maximum(np.array(n), 1)
    best = None
    for share in SHARES:
        x = np.bincount(of, against_ordinary(ratio, share)[at], len(n)) / n / UNIT
        curve = logistic(x[:, None], y)
        loss = np.logaddexp(0, np.where(y > 0, -1, 1) * (x * curve[0] + curve[1])).sum()
        if best is None or loss < best[0]:
            best = loss, curve, share
    return model, best[1], best[2]


def _fit_task(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    rows = sorted(r for b in batches for r in zip(*(b.column(i).to_pylist() for i in range(3)), strict=True))
    found = fit(rows)
    if found:
        (top, ratio, contexts, weight), curve, share = found
        out = io.BytesIO()
        np.savez(out, top=top, ratio=ratio.astype(np.float32), contexts=contexts, weight=weight.astype(np.float32), curve=curve, share=np.array(share))
        yield pa.RecordBatch.from_arrays([pa.array([out.getvalue()], pa.large_binary() if out.tell() > 1 << 30 else pa.binary())], names=["model"])


def _word_lists(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch, texts in slices(batches):
        yield pa.RecordBatch.from_arrays([pa.array([" ".join(words_of(t)) for t in texts]), batch.column(1).cast(pa.int32()), batch.column(2).cast(pa.int32())], names=["words", "toxic", "fold"])


def fold(doc_id: str = "doc_id") -> Column:
    """crc32 of the id as text, modulo 5."""
    return (F.crc32(F.col(doc_id).cast("string").cast("binary")) % 5).cast("int")


def sample(labels: DataFrame, doc_id: str = "doc_id", toxic: str = "toxic") -> DataFrame:
    """The bounded sample of labels: doc_id, toxic, fold."""
    usable = labels.where(F.col(toxic).isin(0, 1) & F.col(doc_id).isNotNull()).groupBy(F.col(doc_id).alias("doc_id")).agg(F.max(toxic).cast("int").alias("toxic"))
    usable = usable.withColumn("fold", fold("doc_id")).where("fold <> 0")
    by_hash = [F.xxhash64("doc_id"), F.col("doc_id")]
    return usable.where("toxic = 1").orderBy(*by_hash).limit(TOXIC_DOCS).unionByName(usable.where("toxic = 0").orderBy(*by_hash).limit(ORDINARY_DOCS))


def train(docs: DataFrame, labels: DataFrame, text: str = "text", doc_id: str = "doc_id") -> bytes | None:
    """The fitted model in NumPy's archive format; None if the labels do not allow one."""
    ship(docs.sparkSession)
    narrow = docs.select(F.col(doc_id).alias("doc_id"), F.col(text).alias("text"))
    joined = narrow.join(F.broadcast(sample(labels)), "doc_id").select("text", "toxic", "fold")
    lists = joined.mapInArrow(_word_lists, "words string, toxic int, fold int")
    rows = lists.repartition(1).mapInArrow(_fit_task, "model binary").collect()
    return bytes(rows[0][0]) if rows else None


def scorer(model: bytes | None) -> Callable[[list[str]], np.ndarray]:
    """Scores of texts by a fitted model."""
    if model is None:
        return lambda texts: np.zeros(len(texts))
    arrays = np.load(io.BytesIO(model))
    parts, curve, share = tuple(arrays[k] for k in ("top", "ratio", "contexts", "weight")), arrays["curve"], float(arrays["share"])
    memory: dict[str, float] = {}

    def score(texts: list[str]) -> np.ndarray:
        own = [words_of(t) for t in texts]
        new = list(set(chain.from_iterable(own)).difference(memory))
        memory.update(zip(new, against_ordinary(word_ratios(new, parts, ORDER), share).tolist(), strict=True))
        x = np.array([sum(map(memory.__getitem__, ws)) / max(len(ws), 1) for ws in own]) / UNIT
        if len(memory) > REMEMBERED:
            memory.clear()
        return 1 / (1 + np.exp(-np.clip(x * curve[0] + curve[1], -30, 30)))

    return score


def scored(docs: DataFrame, labels: DataFrame, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """doc_id, held_out, score and predicted of every document."""
    spark = docs.sparkSession
    model = spark.sparkContext.broadcast(train(docs, labels, text, doc_id))

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        score = scorer(model.value)
        for batch, texts in slices(batches):
            s = score(texts)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(s), pa.array((s >= 0.5).astype(np.int32))], names=["doc_id", "score", "predicted"])

    narrow = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text"))
    out = narrow.mapInArrow(run, "doc_id long, score double, predicted int")
    return out.select("doc_id", F.coalesce(fold() == 0, F.lit(False)).alias("held_out"), "score", "predicted")


def drop_toxic(docs: DataFrame, labels: DataFrame, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """The documents that are not predicted toxic, with all their columns."""
    model = docs.sparkSession.sparkContext.broadcast(train(docs, labels, text, doc_id))

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        score = scorer(model.value)
        for batch, texts in slices(batches, text):
            yield batch.filter(pa.array(score(texts) < 0.5))

    return docs.mapInArrow(run, docs.schema)
