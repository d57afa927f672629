"""Quality rules as a short-circuit cascade.

The counts of the base check are taken for every whole text. The further rules form a conjunction, so
their order changes cost and never the verdict: on a bounded sample of documents each rule's seconds
and rejections are measured, rules are ordered by rejections per second, and every text stops at the
first rule that rejects it. Texts that fail the base check skip the cascade.

Words are runs of characters other than space and ``\\t`` to ``\\r``. Null and empty texts have no words
and fail the base check. Repeated rows get a row each; null ids are kept. Other columns are ignored by
``verdicts`` and kept by ``keep_good``. An empty table gives an empty result.
"""

from __future__ import annotations

import time
from collections.abc import Callable, Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridpull.llm.common import slices
from gridpull.sources.ship import ship

#: Documents on which costs and rejections of the rules are estimated (the estimate orders rules only).
SAMPLE_ROWS = 400
MIN_WORDS = 50
SYMBOLS = b"#*$%&|<>"


@dataclass(frozen=True)
class Counts:
    """What the base check counts in a text."""

    n_words: int
    word_chars: int
    n_symbols: int
    n_dup_lines: int
    n_repeat_words: int

    @property
    def base_failed(self) -> bool:
        return self.n_words < MIN_WORDS or 100 * self.n_repeat_words > 50 * self.n_words


@dataclass(frozen=True)
class View:
    """A text as the rules see it."""

    raw: bytes
    words: list[bytes]
    counts: Counts


def repeated_words(words: list[bytes]) -> int:
    """Words inside 3-word windows that occur twice or more."""
    n = len(words)
    if n < 4:
        return 0
    number: dict[bytes, int] = {}
    ids = np.fromiter((number.setdefault(w, len(number)) for w in words), np.int64, n)
    _, pairs = np.unique(ids[:-1] * len(number) + ids[1:], return_inverse=True)
    _, window, seen = np.unique(pairs[:-1] * len(number) + ids[2:], return_inverse=True, return_counts=True)
    again = seen[window] > 1
    inside = np.zeros(n, bool)
    for shift in range(3):
        inside[shift : n - 2 + shift] |= again
    return int(inside.sum())


def look(text: str) -> View:
    raw = text.encode("utf-8", "surrogatepass")
    words = raw.split()
    lines = [x for x in raw.split(b"\n") if x.strip()]
    white = len(raw) - sum(map(len, words))
    return View(raw, words, Counts(len(words), len(text) - white, sum(raw.count(SYMBOLS[i : i + 1]) for i in range(len(SYMBOLS))), len(lines) - len(set(lines)), repeated_words(words)))


def _word_length(v: View) -> bool:
    return v.counts.word_chars < 2 * v.counts.n_words or v.counts.word_chars > 15 * v.counts.n_words


def _symbols(v: View) -> bool:
    return 10 * v.counts.n_symbols > v.counts.n_words


def _lines(v: View) -> bool:
    return 10 * v.counts.n_dup_lines > 7 * sum(1 for x in v.raw.split(b"\n") if x.strip())


def _shouts(v: View) -> bool:
    return 10 * v.raw.count(b"!") > 3 * v.counts.n_words


def _stutter(v: View) -> bool:
    w = v.words
    return 10 * sum(a == b for a, b in zip(w, w[1:], strict=False)) > 3 * len(w)


def _digits(v: View) -> bool:
    return 10 * sum(v.raw.count(b"%d" % i) for i in range(10)) > 3 * v.counts.word_chars


#: Rules by name; each returns True for a text that it rejects.
RULES: dict[str, Callable[[View], bool]] = {
    "word_length": _word_length,
    "symbols": _symbols,
    "duplicate_lines": _lines,
    "exclamation": _shouts,
    "stutter": _stutter,
    "digits": _digits,
}


def measure(texts: Iterable[str], rules: dict[str, Callable[[View], bool]] = RULES) -> list[tuple[str, float, float]]:
    """(rule, seconds a text, share rejected) on a sample, best rejection per cost first."""
    views = [v for v in map(look, texts) if not v.counts.base_failed]
    out = []
    for name, rule in rules.items():
        start = time.perf_counter()
        rejected = sum(map(rule, views))
        cost = (time.perf_counter() - start) / max(len(views), 1)
        out.append((name, cost, rejected / max(len(views), 1)))
    return sorted(out, key=lambda x: (-x[2] / max(x[1], 1e-9), x[1], x[0]))


def plan(docs: DataFrame, text: str = "text", sample: int = SAMPLE_ROWS) -> list[str]:
    """Order of the rules, estimated on at most ``sample`` documents of at most 20,000 characters each."""
    rows = docs.select(F.substring(F.coalesce(F.col(text), F.lit("")), 1, 20_000)).limit(sample).collect()
    return [name for name, _, _ in measure(r[0] for r in rows)]


SCHEMA_SQL = "n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, kept boolean, rejected_by string"
_FIELDS = [pa.field(n, t) for n, t in (("n_words", pa.int64()), ("word_chars", pa.int64()), ("n_symbols", pa.int64()), ("n_dup_lines", pa.int64()), ("n_repeat_words", pa.int64()), ("base_failed", pa.bool_()), ("kept", pa.bool_()), ("rejected_by", pa.string()))]


def judge(text: str, order: list[str]) -> tuple:
    """The base counts, base_failed, kept and the name of what rejected the text."""
    v = look(text)
    c = v.counts
    why = "base" if c.base_failed else next((name for name in order if RULES[name](v)), None)
    return c.n_words, c.word_chars, c.n_symbols, c.n_dup_lines, c.n_repeat_words, c.base_failed, why is None, why


def _judged(order: list[str], text: str) -> Callable[[Iterable[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch, texts in slices(batches, text):
            columns = list(zip(*(judge(t, order) for t in texts), strict=True))
            arrays = [pa.array(c, f.type) for c, f in zip(columns, _FIELDS, strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column(0), *arrays], schema=pa.schema([pa.field(batch.schema.field(0).name, batch.column(0).type), *_FIELDS]))

    return run


def verdicts(docs: DataFrame, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """One row per document: doc_id, the base counts, base_failed, kept, rejected_by."""
    ship(docs.sparkSession)
    narrow = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text"))
    return narrow.mapInArrow(_judged(plan(docs, text), "text"), f"doc_id long, {SCHEMA_SQL}")


def keep_good(docs: DataFrame, text: str = "text") -> DataFrame:
    """The documents that pass every rule, with all their columns (the filter runs batch by batch; nothing is shuffled)."""
    ship(docs.sparkSession)
    order = plan(docs, text)

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch, texts in slices(batches, text):
            yield batch.filter(pa.array([judge(t, order)[6] for t in texts], pa.bool_()))

    return docs.mapInArrow(run, docs.schema)
