"""Byte-level BPE: encoding and decoding through two tiers.

Tier one resolves a whole pre-token that is itself in the vocabulary by a minimal perfect hash (a table
of displacements, one slot a key, the stored key compared). Tier two merges the bytes of the others: a
linked list of pieces and a heap of adjacent pairs by rank, so a pre-token of n bytes costs n log n.
Resolved pre-tokens are remembered in a table of bounded size.

Null texts count as empty (no ids). Every row gives a row; other columns are ignored.
"""

from __future__ import annotations

import base64
import hashlib
import heapq
from collections.abc import Iterable, Iterator
from functools import lru_cache
from itertools import chain

import numpy as np
import pyarrow as pa
import regex
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridpull.llm.common import slices
from gridpull.sources.ship import ship

#: Pre-tokens that a worker remembers; the memory is emptied when it holds more.
REMEMBERED = 400_000
_MASK = (1 << 64) - 1


class PerfectHash:
    """Minimal perfect hash of a fixed list of distinct byte strings: as many slots as keys."""

    def __init__(self, keys: list[bytes]):
        n = self.n = len(keys)
        self.buckets = max(1, n // 3)
        members: list[list[int]] = [[] for _ in range(self.buckets)]
        hashes = [xxhash.xxh3_64_intdigest(k) for k in keys]
        for i, h in enumerate(hashes):
            members[h % self.buckets].append(i)
        self.shift = [0] * self.buckets
        self.slot_key: list[int] = [-1] * n
        for b in sorted(range(self.buckets), key=lambda b: -len(members[b])):
            own = members[b]
            if len(own) < 2:
                break
            d = 1
            while True:
                slots = {self._slot(hashes[i], d) for i in own}
                if len(slots) == len(own) and all(self.slot_key[s] < 0 for s in slots):
                    break
                d += 1
            self.shift[b] = d
            for i in own:
                self.slot_key[self._slot(hashes[i], d)] = i
        free = (s for s in range(n) if self.slot_key[s] < 0)
        for b, own in enumerate(members):
            if len(own) == 1:  # a key alone in its bucket takes any slot that is left
                s = next(free)
                self.shift[b] = -1 - s
                self.slot_key[s] = own[0]

    def _slot(self, h: int, d: int) -> int:
        x = ((h ^ (d * 0x9E3779B97F4A7C15)) * 0xBF58476D1CE4E5B9) & _MASK
        return (x ^ (x >> 29)) % self.n

    def slot(self, key: bytes) -> int:
        """The slot of a key; some slot for a string that is none."""
        h = xxhash.xxh3_64_intdigest(key)
        d = self.shift[h % self.buckets]
        return -1 - d if d < 0 else self._slot(h, d)


class Bpe:
    """Ranks, pattern and the two tiers."""

    def __init__(self, ranks: dict[bytes, int], pattern: str):
        self.ranks = ranks
        self.pattern = regex.compile(pattern)
        keys = list(ranks)
        self.hash = PerfectHash(keys)
        self.slot_bytes = [keys[i] for i in self.hash.slot_key]
        self.slot_rank = [ranks[k] for k in self.slot_bytes]
        self.token = {r: k for k, r in ranks.items()}
        self.memory = _Memory(self)

    def whole(self, piece: bytes) -> int | None:
        """Tier one: the id of a pre-token that is in the vocabulary."""
        s = self.hash.slot(piece)
        return self.slot_rank[s] if self.slot_bytes[s] == piece else None

    def merge(self, piece: bytes) -> list[int]:
        """Tier two: lowest rank first, leftmost among equals."""
        n = len(piece)
        rank = self.ranks.get
        end = list(range(1, n + 1))  # where the piece that begins here ends; 0 once it is merged away
        before = list(range(-1, n - 1))
        heap = []
        for i in range(n - 1):
            r = rank(piece[i : i + 2])
            if r is not None:
                heap.append((r, i, i + 2))
        heapq.heapify(heap)
        while heap:
            r, i, stop = heapq.heappop(heap)
            mid = end[i]
            if not mid or mid >= stop or end[mid] != stop:
                continue  # one of the two has changed since
            end[i], end[mid] = stop, 0
            if stop < n:
                before[stop] = i
                r = rank(piece[i : end[stop]])
                if r is not None:
                    heapq.heappush(heap, (r, i, end[stop]))
            left = before[i]
            if left >= 0:
                r = rank(piece[left:stop])
                if r is not None:
                    heapq.heappush(heap, (r, left, stop))
        out, i = [], 0
        while i < n:
            out.append(self.ranks[piece[i : end[i]]])
            i = end[i]
        return out

    def piece_ids(self, piece: str) -> tuple[int, ...]:
        raw = piece.encode("utf-8", "replace")
        one = self.whole(raw)
        return (one,) if one is not None else tuple(self.merge(raw))

    def encode(self, text: str) -> list[int]:
        ids = list(chain.from_iterable(map(self.memory.__getitem__, self.pattern.findall(text))))
        if len(self.memory) > REMEMBERED:
            self.memory.clear()
        return ids

    def decode(self, ids: Iterable[int]) -> bytes:
        return b"".join(map(self.token.__getitem__, ids))


class _Memory(dict):
    def __init__(self, bpe: Bpe):
        super().__init__()
        self.bpe = bpe

    def __missing__(self, piece: str) -> tuple[int, ...]:
        ids = self.bpe.piece_ids(piece)
        if len(piece) < 100:
            self[piece] = ids
        return ids


def read_ranks(path: str) -> dict[bytes, int]:
    """A rank file: base64 of the bytes and the rank on each line."""
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in (line.split() for line in f if line.strip())}


@lru_cache(maxsize=2)
def load(path: str, pattern: str) -> Bpe:
    """One coder a worker process and vocabulary."""
    return Bpe(read_ranks(path), pattern)


def coded(docs: DataFrame, path: str, pattern: str, text: str = "text", doc_id: str = "doc_id", with_ids: bool = False) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256 (and the ids) of every whole text. ``path`` is the same on all machines."""
    ship(docs.sparkSession)
    fields = [pa.field("doc_id", pa.int64()), pa.field("n_tokens", pa.int64()), pa.field("ids_sha256", pa.string()), pa.field("decoded_sha256", pa.string())]
    if with_ids:
        fields.append(pa.field("ids", pa.list_(pa.int32())))

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = load(path, pattern)
        for batch, texts in slices(batches):
            rows = []
            for t in texts:
                ids = bpe.encode(t)
                rows.append((len(ids), hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256(bpe.decode(ids)).hexdigest(), *([np.array(ids, np.int32)] if with_ids else [])))
            arrays = [batch.column(0), *(pa.array(c, f.type) for c, f in zip(zip(*rows, strict=True), fields[1:], strict=True))]
            yield pa.RecordBatch.from_arrays(arrays, schema=pa.schema(fields))

    narrow = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text"))
    return narrow.mapInArrow(run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string" + (", ids array<int>" if with_ids else ""))
