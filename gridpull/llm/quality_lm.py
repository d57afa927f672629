"""Quality classifier: perplexity under a Kneser-Ney model of trusted text.

The model is over the characters of running text (see ``kneser_ney``): words with a space between them,
with n-grams that run across the spaces, so the order of words counts. One pass over the corpus counts
how often trusted documents use each n-gram of the corpus, and count joins dealt out by n-gram and by
context give each of them its interpolated probability, order by order, with
no n-gram table on the driver. The probabilities then meet the texts again: broadcast if there are at
most ``BROADCAST_GRAMS`` of them, else in blocks of texts that ask the sharded table for the n-grams they
hold. Both ways give the same perplexities. A document is kept if its perplexity is at most the
``QUANTILE`` of the trusted documents of its language (of all trusted documents where a language has
none).

Null and empty texts, and texts of white space, have no perplexity and are not kept. Repeated rows get a
row each; null ids and languages are kept, a null language is a language of its own. With no trusted
document nothing is measured and every text that has words is kept. An empty table gives an empty
result. Other columns are ignored.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridpull.llm.common import slices
from gridpull.llm.kneser_ney import BEGIN, END, Grams, discounts, find, hash_strings, runs
from gridpull.sources.ship import ship
from gridpull.sources.workspace import materialise

ORDER = 5
#: Most n-grams that are broadcast (12 bytes each); beyond it, blocks of texts ask for theirs.
BROADCAST_GRAMS = 8_000_000
#: Most ids of trusted documents that are broadcast; beyond it they are joined by id.
BROADCAST_IDS = 5_000_000
#: Share of a language's trusted documents that its threshold lets through.
QUANTILE = 0.995
#: Words that a worker counts before it passes them on.
HELD = 300_000
#: N-grams that a worker counts before it folds them, and passes them on if as many are left.
HELD_GRAMS = 1_000_000
#: Longest word read as one; longer runs are cut into words of this length.
WORD_CHARS = 200


def words_of(text: str) -> list[str]:
    """Words at white space; marks that the model reserves are replaced, and very long runs are cut."""
    words = text.replace(BEGIN, "\x1a").replace(END, "\x1a").split()
    if any(len(w) > WORD_CHARS for w in words):
        words = [w[i : i + WORD_CHARS] for w in words for i in range(0, len(w), WORD_CHARS)]
    return words


def running(text: str) -> str:
    """A text as one unit: its words with a space between them, however long they are."""
    return " ".join(text.replace(BEGIN, "\x1a").replace(END, "\x1a").split())


def _strings(chars: np.ndarray) -> list[str]:
    line = chars.tobytes().decode("utf-32-le", "surrogatepass")
    return [line[i : i + ORDER] for i in range(0, len(line), ORDER)]


def _characters(g: Grams, places: np.ndarray) -> np.ndarray:
    return np.stack([g.codes[g.at[places] - j] for j in range(ORDER - 1, -1, -1)], 1).astype(np.uint32) - np.uint32(1)


class _Folded:
    """Different n-grams of running texts with summed weights; folded when ``HELD_GRAMS`` are held."""

    def __init__(self):
        self.parts, self.held = [], 0

    def add(self, texts: list[str], weights: np.ndarray) -> None:
        for pieces, owners in runs([running(t) for t in texts], ORDER):
            g = Grams(pieces, ORDER, padded=True)
            h, first, inverse = np.unique(g.hashes(ORDER), return_index=True, return_inverse=True)
            self.parts.append((h, np.bincount(inverse, weights[owners[g.word]], len(h)), _characters(g, first)))
            self.held += len(h)
            if self.held > HELD_GRAMS:
                self.fold()

    def fold(self) -> None:
        if len(self.parts) > 1:
            hashes, n, chars = (np.concatenate(x) for x in zip(*self.parts, strict=True))
            h, first, inverse = np.unique(hashes, return_index=True, return_inverse=True)
            self.parts = [(h, np.bincount(inverse, n, len(h)), chars[first])]
            self.held = len(h)

    def take(self) -> tuple[np.ndarray, np.ndarray]:
        """Counts and characters of all n-grams held, which are then forgotten."""
        self.fold()
        out = self.parts[0][1:] if self.parts else (np.zeros(0), np.zeros((0, ORDER), np.uint32))
        self.parts, self.held = [], 0
        return out


def _count_running(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    folded = _Folded()

    def out() -> Iterator[pa.RecordBatch]:
        n, chars = folded.take()
        for i in range(0, len(n), 50_000):
            yield pa.RecordBatch.from_arrays([pa.array(_strings(chars[i : i + 50_000]), pa.string()), pa.array(n[i : i + 50_000].astype(np.int64))], names=["gram", "n"])

    for batch, texts in slices(batches):
        folded.add(texts, np.array(batch.column(1).to_pylist(), float))
        if folded.held > HELD_GRAMS:
            yield from out()
    yield from out()


def running_grams(flagged: DataFrame) -> DataFrame:
    """gram, n: every n-gram of the corpus, across its words, and how often trusted text has it."""
    return flagged.select("text", "trusted").mapInArrow(_count_running, "gram string, n long").groupBy("gram").agg(F.sum("n").alias("n"))


def _count_words(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    held: Counter[str] = Counter()

    def out() -> Iterator[pa.RecordBatch]:
        names, counts = list(held), list(held.values())
        for i in range(0, len(names), 20_000):
            yield pa.RecordBatch.from_arrays([pa.array(names[i : i + 20_000]), pa.array(counts[i : i + 20_000], pa.int64())], names=["word", "n"])
        held.clear()

    for batch, texts in slices(batches):
        for text, trusted in zip(texts, batch.column(1).to_pylist(), strict=True):
            words = words_of(text)
            held.update(words if trusted else dict.fromkeys(words, 0))
        if len(held) > HELD:
            yield from out()
    yield from out()


def _grams(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """N-grams of counted words, folded by batch."""
    for batch in batches:
        words, n = batch.column(0).to_pylist(), batch.column(1).to_numpy()
        g = Grams(words, ORDER)
        _, first, inverse = np.unique(g.hashes(ORDER), return_index=True, return_inverse=True)
        counts = np.bincount(inverse, n[g.word], len(first)).astype(np.int64)
        yield pa.RecordBatch.from_arrays([pa.array(_strings(_characters(g, first)), pa.string()), pa.array(counts)], names=["gram", "n"])


def corpus_grams(flagged: DataFrame) -> DataFrame:
    """gram, n: as ``running_grams``, but of single words, each between marks of its own."""
    words = flagged.select("text", "trusted").mapInArrow(_count_words, "word string, n long").groupBy("word").agg(F.sum("n").alias("n"))
    return words.mapInArrow(_grams, "gram string, n long").groupBy("gram").agg(F.sum("n").alias("n"))


def probabilities(grams: DataFrame) -> DataFrame:
    """gram, logp: interpolated modified Kneser-Ney probability of every n-gram's last character.

    An order's count of an n-gram is its count in trusted text at the highest order and the number of its
    distinct left extensions there below; n-grams of the corpus that trusted text lacks count 0, and take
    what their context's discounts leave to the order below.
    """
    levels = {ORDER: materialise(grams, "grams")}
    for k in range(ORDER - 1, 0, -1):
        lower = levels[k + 1].groupBy(F.substring("gram", 2, k).alias("gram")).agg(F.sum((F.col("n") > 0).cast("long")).alias("n"))
        levels[k] = materialise(lower, f"grams{k}")
    seen = None
    for k, level in levels.items():
        row = level.agg(F.lit(k).alias("k"), *(F.sum((F.col("n") == i).cast("long")).alias(f"n{i}") for i in (1, 2, 3, 4)), F.count("*").alias("all"))
        seen = row if seen is None else seen.unionByName(row)
    counts = {r["k"]: r for r in seen.collect()}  # a row an order
    p = None
    for k in range(1, ORDER + 1):
        r = counts[k]
        d1, d2, d3 = discounts(*((r[f"n{i}"] or 0) for i in (1, 2, 3, 4)))
        n = F.col("n")
        level = levels[k].withColumn("d", F.when(n == 0, 0.0).when(n == 1, d1).when(n == 2, d2).otherwise(d3)).withColumn("context", F.substring("gram", 1, k - 1))
        contexts = level.groupBy("context").agg(F.sum("n").alias("total"), F.sum("d").alias("left"))
        level = level.join(contexts, "context")
        if p is None:
            level = level.withColumn("below", F.lit(1.0 / (r["all"] + 1)))
        else:
            level = level.withColumn("suffix", F.substring("gram", 2, k - 1)).join(p.select(F.col("gram").alias("suffix"), F.col("p").alias("below")), "suffix")
        value = F.when(F.col("total") > 0, (n - F.col("d")) / F.col("total") + F.col("left") / F.col("total") * F.col("below")).otherwise(F.col("below"))
        p = materialise(level.select("gram", value.alias("p")), f"kn{k}")
    return p.select("gram", F.log("p").alias("logp"))


def _score(texts: list[str], look: Callable[[np.ndarray], np.ndarray]) -> list[tuple[float, int]]:
    """Log probability and number of characters and ends of each text."""
    units = [running(t) for t in texts]
    sums = np.zeros(len(units))
    for pieces, owners in runs(units, ORDER):
        g = Grams(pieces, ORDER, padded=True)
        h, inverse = np.unique(g.hashes(ORDER), return_inverse=True)
        sums += np.bincount(owners[g.word], look(h)[inverse], len(units))
    return [(s, len(u) + 1 if u else 0) for s, u in zip(sums.tolist(), units, strict=True)]


def _lookup(keys: np.ndarray, logp: np.ndarray) -> Callable[[np.ndarray], np.ndarray]:
    return lambda hashes: find(keys, logp, hashes, 0.0)


_SCORES = "doc_id long, lang string, trusted boolean, log_prob double, n_units long"


def _scores(meta: list[pa.Array], rows: list[tuple[float, int]]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([*meta, pa.array([r[0] for r in rows], pa.float64()), pa.array([r[1] for r in rows], pa.int64())], names=["doc_id", "lang", "trusted", "log_prob", "n_units"])


def _score_broadcast(flagged: DataFrame, logp: DataFrame) -> DataFrame:
    table = logp.toArrow()
    keys = np.concatenate([np.zeros(0, np.uint64), *(hash_strings(c.to_pylist()) for c in table.column("gram").chunks)])
    order = np.argsort(keys)
    shared = flagged.sparkSession.sparkContext.broadcast((keys[order], table.column("logp").to_numpy()[order].astype(np.float32)))

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        look = _lookup(*shared.value)
        for batch, texts in slices(batches):
            yield _scores([batch.column(2), batch.column(3), batch.column(1)], _score(texts, look))

    return flagged.select("text", "trusted", "doc_id", "lang").mapInArrow(run, _SCORES)


def _blocks(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """A row a run of texts: the rows themselves, compressed, and the n-grams they ask for."""
    for batch, texts in slices(batches):
        folded = _Folded()
        folded.add(texts, np.zeros(len(texts)))
        _, chars = folded.take()
        sink = pa.BufferOutputStream()
        with pa.ipc.new_stream(sink, batch.schema) as w:
            w.write_batch(batch)
        blob = zstandard.compress(sink.getvalue().to_pybytes())
        yield pa.RecordBatch.from_arrays([pa.array([blob], pa.binary()), pa.array([_strings(chars)], pa.list_(pa.string()))], names=["rows", "grams"])


def _answer(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for rows, grams, logp in zip(*(batch.column(i).to_pylist() for i in range(3)), strict=True):
            keys = hash_strings(grams)
            order = np.argsort(keys)
            look = _lookup(keys[order], np.array(logp, np.float32)[order])
            for own in pa.ipc.open_stream(zstandard.decompress(rows)):
                texts = [t or "" for t in own.column(0).to_pylist()]
                yield _scores([own.column(2), own.column(3), own.column(1)], _score(texts, look))


def _score_blocks(flagged: DataFrame, logp: DataFrame) -> DataFrame:
    blocks = flagged.select("text", "trusted", "doc_id", "lang").mapInArrow(_blocks, "rows binary, grams array<string>")
    blocks = materialise(blocks.withColumn("block", F.monotonically_increasing_id()), "blocks")
    asked = blocks.select("block", F.explode("grams").alias("gram")).join(logp, "gram")
    answers = asked.groupBy("block").agg(F.collect_list(F.struct("gram", F.col("logp").cast("float").alias("logp"))).alias("a"))
    both = blocks.select("block", "rows").join(answers, "block", "left")
    empty_grams, empty_logp = F.array().cast("array<string>"), F.array().cast("array<float>")
    return both.select("rows", F.coalesce("a.gram", empty_grams).alias("grams"), F.coalesce("a.logp", empty_logp).alias("logp")).mapInArrow(_answer, _SCORES)


def flag_trusted(docs: DataFrame, labels: DataFrame, text: str = "text", doc_id: str = "doc_id", lang: str = "lang", quality: str = "quality") -> DataFrame:
    """doc_id, text, lang and whether a label calls the document good."""
    good = labels.where(F.col(quality) == 1).select(F.col(doc_id).alias("doc_id")).distinct()
    narrow = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text"), F.col(lang).cast("string").alias("lang"))
    good = materialise(good, "trusted")
    few = good.count() <= BROADCAST_IDS
    good = good.withColumn("trusted", F.lit(True))
    return narrow.join(F.broadcast(good) if few else good, "doc_id", "left").withColumn("trusted", F.coalesce("trusted", F.lit(False)))


def perplexities(docs: DataFrame, labels: DataFrame, text: str = "text", doc_id: str = "doc_id", lang: str = "lang", quality: str = "quality", broadcast_grams: int = BROADCAST_GRAMS) -> DataFrame:
    """doc_id, lang, trusted, log_prob, n_units, perplexity of every document."""
    ship(docs.sparkSession)
    flagged = flag_trusted(docs, labels, text, doc_id, lang, quality)
    logp = probabilities(running_grams(flagged))
    few = logp.count() <= broadcast_grams
    scores = _score_broadcast(flagged, logp) if few else _score_blocks(flagged, logp)
    return scores.withColumn("perplexity", F.when(F.col("n_units") > 0, F.exp(-F.col("log_prob") / F.col("n_units"))))


def classified(docs: DataFrame, labels: DataFrame, quantile: float = QUANTILE, **names) -> DataFrame:
    """One row per document: doc_id, lang, perplexity, threshold, kept."""
    scores = materialise(perplexities(docs, labels, **names), "perplexities")
    trusted = scores.where("trusted AND perplexity IS NOT NULL")
    by_lang = trusted.groupBy("lang").agg(F.percentile_approx("perplexity", quantile, 100_000).alias("own"))
    whole = trusted.agg(F.percentile_approx("perplexity", quantile, 100_000).alias("whole"))
    limits = scores.join(by_lang, scores["lang"].eqNullSafe(by_lang["lang"]), "left").drop(by_lang["lang"]).crossJoin(F.broadcast(whole))
    threshold = F.coalesce("own", "whole")
    kept = F.col("perplexity").isNotNull() & (threshold.isNull() | (F.col("perplexity") <= threshold))
    return limits.select("doc_id", "lang", "log_prob", "n_units", "perplexity", threshold.alias("threshold"), kept.alias("kept"))
