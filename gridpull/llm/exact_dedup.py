"""Exact deduplication over a sharded cuckoo-filter index.

Texts are equal when the same characters remain after white space (space, tab, line feed, vertical
tab, form feed, carriage return) is deleted. Every partition folds its own rows by digest first, so a
text that fills a third of the table reaches the index as one row a partition. Digests are dealt to
parts by their leading bits, so many that a part has about ``PART_ROWS`` rows at any size of the table;
each part keeps an index of the digests that are live: a filter of 16-bit fingerprints answers "not seen"
alone, a hit is verified against the digests stored in the bucket, and a filter that overflows is rebuilt
at twice its size from the stored keys. Only groups of several rows are joined back to the rows.

Null texts count as empty; all empty texts are one group. Repeated rows are told apart by a row
number, so one of them stays. Null ids sort last. An empty table gives an empty result. Other columns
of the input are ignored here and kept by ``drop_copies``.
"""

from __future__ import annotations

import hashlib
import math
from collections.abc import Callable, Iterable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridpull.llm.common import BROADCAST_IDS, picked
from gridpull.sources.ship import ship
from gridpull.sources.workspace import materialise

#: Characters that do not count when texts are compared (fixed values).
WHITE = " \t\n\x0b\x0c\r"
#: Rows of a part on average; each part has an index of its own, and a task several parts.
PART_ROWS, TASK_ROWS = 50_000, 2_000_000
#: Partial groups that a partition holds before it passes them on.
HELD = 100_000

_SLOTS = 4
_KICKS = 200


class CuckooIndex:
    """Live keys (bytes) with values: a cuckoo filter in front of bucketed exact content."""

    def __init__(self, buckets: int = 64):
        self._make(buckets)

    def _make(self, buckets: int) -> None:
        self.buckets = 1 << max(1, (buckets - 1).bit_length())
        self.table: list[list[int]] = [[] for _ in range(self.buckets)]
        self.content: list[dict[bytes, object]] = [{} for _ in range(self.buckets)]
        self.size = 0

    def _place(self, key: bytes) -> tuple[int, int, int]:
        h = int.from_bytes(hashlib.blake2b(key, digest_size=8).digest(), "little")
        mark = (h & 0xFFFF) or 1
        home = (h >> 16) & (self.buckets - 1)
        return mark, home, self._other(home, mark)

    def _other(self, bucket: int, mark: int) -> int:
        return (bucket ^ (mark * 0x5BD1E995)) & (self.buckets - 1)

    def get(self, key: bytes) -> object | None:
        """The value of a live key, or None. A fingerprint hit is checked against stored keys."""
        mark, one, two = self._place(key)
        if mark not in self.table[one] and mark not in self.table[two]:
            return None
        return self.content[one].get(key)

    def insert(self, key: bytes, value: object) -> None:
        """Add a key or replace its value."""
        mark, one, two = self._place(key)
        if (mark in self.table[one] or mark in self.table[two]) and key in self.content[one]:
            self.content[one][key] = value
            return
        self.content[one][key] = value
        self.size += 1
        if not self._add(mark, one, two):
            self._grow()

    def delete(self, key: bytes) -> bool:
        """Remove a live key; False if it is not live."""
        mark, one, two = self._place(key)
        if key not in self.content[one]:
            return False
        del self.content[one][key]
        self.size -= 1
        for b in (one, two):
            if mark in self.table[b]:
                self.table[b].remove(mark)
                break
        return True

    def _add(self, mark: int, one: int, two: int) -> bool:
        for b in (one, two):
            if len(self.table[b]) < _SLOTS:
                self.table[b].append(mark)
                return True
        bucket = one
        for kick in range(_KICKS):
            slot = kick % _SLOTS
            mark, self.table[bucket][slot] = self.table[bucket][slot], mark
            bucket = self._other(bucket, mark)
            if len(self.table[bucket]) < _SLOTS:
                self.table[bucket].append(mark)
                return True
        return False

    def _grow(self) -> None:
        """Double the filter and enter all stored keys anew, until none overflows."""
        kept, buckets = list(self.items()), self.buckets
        whole = False
        while not whole:
            buckets *= 2
            self._make(buckets)
            whole = True
            for key, value in kept:
                mark, one, two = self._place(key)
                self.content[one][key] = value
                self.size += 1
                if not self._add(mark, one, two):
                    whole = False
                    break

    def items(self) -> Iterator[tuple[bytes, object]]:
        for bucket in self.content:
            yield from bucket.items()


def digests(docs: DataFrame, text: str = "text", doc_id: str = "doc_id", row_no: str | None = None) -> DataFrame:
    """doc_id, rid (``row_no`` or a new number), digest (SHA-256 of the text without white space) and the text's code points."""
    whole = F.coalesce(F.col(text), F.lit(""))
    return docs.select(
        F.col(doc_id).cast("long").alias("doc_id"),
        (F.col(row_no) if row_no else F.monotonically_increasing_id()).alias("rid"),
        F.unhex(F.sha2(F.translate(whole, WHITE, ""), 256)).alias("digest"),
        F.length(whole).cast("long").alias("points"),
    )


#: Order of a group's rows: longest, smallest id (null last), first row.
def _better(a: tuple, b: tuple) -> bool:
    return (-a[0], a[1] is None, a[1] or 0, a[2]) < (-b[0], b[1] is None, b[1] or 0, b[2])


def _fold(index, key: bytes, count: int, best: tuple) -> None:
    seen = index.get(key)
    if seen is None:
        index.insert(key, (count, best))
    else:
        index.insert(key, (seen[0] + count, best if _better(best, seen[1]) else seen[1]))


class _Plain(dict):
    insert = dict.__setitem__


_PARTIAL = pa.schema([("digest", pa.binary()), ("n", pa.int64()), ("points", pa.int64()), ("doc_id", pa.int64()), ("rid", pa.int64())])
PARTIAL_SQL = "digest binary, n long, points long, doc_id long, rid long"


def _emit(items) -> Iterator[pa.RecordBatch]:
    rows = [(k, n, *best) for k, (n, best) in items]
    for i in range(0, len(rows), 10_000):
        cols = list(zip(*rows[i : i + 10_000], strict=True))
        yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(cols, _PARTIAL, strict=True)], schema=_PARTIAL)


def _rows(batch: pa.RecordBatch) -> Iterable[tuple]:
    return zip(*(batch.column(c).to_pylist() for c in ("digest", "n", "points", "doc_id", "rid")), strict=True)


def fold_partition(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Partial groups of one partition; the held ones are passed on when they are many."""
    held = _Plain()
    for batch in batches:
        for key, n, points, doc, rid in _rows(batch):
            _fold(held, key, n, (points, doc, rid))
        if len(held) > HELD:
            yield from _emit(held.items())
            held = _Plain()
    yield from _emit(held.items())


def part_bits(rows: int) -> int:
    """Leading bits of a digest that name its part: at least 8, at most 32."""
    return min(32, max(8, math.ceil(math.log2(max(rows, 1) / PART_ROWS))))


def index_shard(bits: int) -> Callable[[Iterable[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """Groups of one shard. Rows come sorted by their digest's leading bits: one index a part."""

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, index = None, CuckooIndex()
        for batch in batches:
            for key, n, points, doc, rid in _rows(batch):
                at = int.from_bytes(key[:4], "big") >> (32 - bits)
                if at != part:
                    yield from _emit(index.items())
                    part, index = at, CuckooIndex(max(64, index.buckets))
                _fold(index, key, n, (points, doc, rid))
        yield from _emit(index.items())

    return run


def indexed(table: DataFrame, rows: int) -> DataFrame:
    """One row per distinct digest of a table of ``rows`` rows with digest, points, doc_id, rid: its count and the row that stays."""
    ship(table.sparkSession)
    shards = max(int(table.sparkSession.conf.get("spark.sql.shuffle.partitions")), 8, -(-rows // TASK_ROWS))
    bits = part_bits(rows)
    part = F.shiftrightunsigned(F.conv(F.hex(F.substring("digest", 1, 4)), 16, 10).cast("long"), 32 - bits)
    partial = table.select("digest", F.lit(1).cast("long").alias("n"), "points", "doc_id", "rid").mapInArrow(fold_partition, PARTIAL_SQL)
    return partial.withColumn("part", part).repartition(shards, "part").sortWithinPartitions("part").drop("part").mapInArrow(index_shard(bits), PARTIAL_SQL)


def copies(docs: DataFrame, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """One row per row of ``docs``: doc_id, keep_id, group_size, kept, text_sha256, rid."""
    table = materialise(digests(docs, text, doc_id), "digests")
    groups = indexed(table, table.count()).where("n > 1").select("digest", F.struct("n", "doc_id", "rid").alias("group"))
    groups = materialise(groups, "groups")
    few = groups.count() <= BROADCAST_IDS // 8
    alone = F.struct(F.lit(1).cast("long").alias("n"), "doc_id", "rid")
    rows = table.join(F.broadcast(groups) if few else groups, "digest", "left").withColumn("group", F.coalesce("group", alone))
    return rows.select(
        "doc_id", F.col("group.doc_id").alias("keep_id"), F.col("group.n").alias("group_size"), (F.col("rid") == F.col("group.rid")).alias("kept"), F.lower(F.hex("digest")).alias("text_sha256"), "rid"
    )


def drop_copies(docs: DataFrame, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """The rows of ``docs`` that stay, with all their columns.

    The staying row of each group is found by its row number, so a repeated row stays once.
    """
    numbered = materialise(docs.select(F.struct("*").alias("row"), F.monotonically_increasing_id().alias("row_no")), "numbered")
    plain = numbered.select(F.col("row")[doc_id].alias("doc_id"), F.col("row")[text].alias("text"), "row_no")
    table = digests(plain, row_no="row_no")
    kept = materialise(indexed(table, numbered.count()).select(F.col("rid").alias("row_no")), "kept_rows")
    return picked(numbered, kept, "row_no").select("row.*")
