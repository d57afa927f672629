"""Packing of token ids into windows of several lengths.

Every document becomes its ids and a closing id. Whole windows of the longest size are taken off it; the
rest is routed to the tier whose window is the shortest that holds it. Tiers are packed from the longest
down: a window opens with the longest piece of its tier, its gap takes the longest pieces of shorter
tiers that fit, and what is left of the gap is filled by cutting a shorter piece. Windows of a tier are
therefore exactly as long as the tier (a power of two, so they need no padding); only the last windows of
a partition are padded. Windows of a tier are dealt to step groups of ``STEP_TOKENS`` tokens; the windows
that fill no group of their tier are dealt, over all tiers, to groups of nearly equal size at the end of
the partition, so the largest of these has less than twice the tokens of a whole group.

Ids are those of the tokenizer library without the tokens that it would add around a text; the string of
a special token inside a text becomes that token, as the library has it.

Packing runs where the text is read: nothing is shuffled, and a worker holds ``HELD_IDS`` ids and one
document at most. Null texts count as empty (the closing id alone). Repeated rows are packed each. Null
ids are kept. Other columns are ignored. An empty table gives an empty result.
"""

from __future__ import annotations

import heapq
import json
import zlib
from collections.abc import Iterable, Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from gridpull._tokenizer_assets import PATTERN
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridpull.llm.common import slices
from gridpull.sources.ship import ship

TIERS = (1024, 512, 256, 128)
CLOSING_ID = 0
#: Ids that a worker gathers before it packs them.
HELD_IDS = 1 << 21
#: Tokens of a step group.
STEP_TOKENS = 1 << 16
#: Characters of a run of texts.
RUN_CHARS = 1 << 20


class Tokens:
    """Ids of texts by a byte-level BPE tokenizer file, as little-endian 32-bit bytes.

    The file's vocabulary and merges are read from its JSON. Where the n-th merge makes the n-th token
    after the bytes, ids are ranks, and the rank coder gives the same ids in a quarter of the time and
    with a few kilobytes a text; any other file is run by the tokenizer library itself.
    """

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            whole = json.load(f)
        model, added = whole["model"], whole.get("added_tokens") or []
        merged = ["".join(m.split(" ") if isinstance(m, str) else m) for m in model["merges"]]
        ids = model["vocab"]
        self.coder = self.tokenizer = None
        exact = not any(t[k] for t in added for k in ("single_word", "lstrip", "rstrip", "normalized"))  # found in a text as they stand
        if exact and all(ids.get(m) == 256 + i for i, m in enumerate(merged)):
            import tiktoken

            back = byte_of_letter()
            ranks = {bytes(back[c] for c in t): i for t, i in ids.items() if i < 256 + len(merged)}
            self.coder = tiktoken.Encoding("packing", pat_str=PATTERN, mergeable_ranks=ranks, special_tokens={t["content"]: t["id"] for t in added})
        else:
            from tokenizers import Tokenizer

            self.tokenizer = Tokenizer.from_file(path)

    def encode(self, texts: list[str]) -> Iterator[bytes]:
        """Ids of each text."""
        for t in texts:
            if self.coder:
                yield self.coder.encode_to_numpy(t, allowed_special="all").astype("<u4").tobytes()
            else:
                yield np.array(self.tokenizer.encode(t, add_special_tokens=False).ids, "<u4").tobytes()


def byte_of_letter() -> dict[str, int]:
    """The letters by which byte-level vocabularies print bytes: printable ones stand for themselves, the rest follow from 256."""
    printable = [*range(ord("!"), ord("~") + 1), *range(ord("\u00a1"), ord("\u00ac") + 1), *range(ord("\u00ae"), ord("\u00ff") + 1)]
    others = [b for b in range(256) if b not in set(printable)]
    return {chr(b): b for b in printable} | {chr(256 + i): b for i, b in enumerate(others)}


@lru_cache(maxsize=2)
def tokens(path: str) -> Tokens:
    return Tokens(path)


class Packer:
    """Pieces by length, and the windows made of them. A piece is (document, start, length)."""

    def __init__(self, tiers: tuple[int, ...] = TIERS):
        self.tiers = tiers
        self.longest = tiers[0]
        self.by_length: list[list[tuple]] = [[] for _ in range(self.longest + 1)]
        self.there = 0  # bit n is set if there are pieces of length n

    def add(self, document: object, length: int) -> Iterator[tuple[int, list[tuple]]]:
        """Whole windows come out at once; the rest waits in its tier."""
        start = 0
        while length - start >= self.longest:
            yield self.longest, [(document, start, self.longest)]
            start += self.longest
        if start < length:
            self._put((document, start, length - start))

    def _put(self, piece: tuple) -> None:
        self.by_length[piece[2]].append(piece)
        self.there |= 1 << piece[2]

    def _take(self, length: int) -> tuple:
        own = self.by_length[length]
        piece = own.pop()
        if not own:
            self.there ^= 1 << length
        return piece

    def pack(self) -> Iterator[tuple[int, list[tuple]]]:
        """(tier, pieces) of every window that can be filled; what is left waits."""
        for tier in self.tiers:
            floor = tier // 2 if tier != self.tiers[-1] else 0
            while (own := self.there & ((1 << (tier + 1)) - 1)) >> (floor + 1):
                pieces = [self._take(own.bit_length() - 1)]
                gap = tier - pieces[0][2]
                while gap:
                    fits = (self.there & ((1 << (gap + 1)) - 1)).bit_length() - 1
                    if fits > 0:
                        piece = self._take(fits)
                    else:
                        above = self.there >> (gap + 1)
                        if not above:
                            break
                        document, start, length = self._take(gap + (above & -above).bit_length())
                        piece = (document, start, gap)
                        self._put((document, start + gap, length - gap))
                    pieces.append(piece)
                    gap -= piece[2]
                if gap:
                    for piece in pieces:
                        self._put(piece)
                    break
                yield tier, pieces

    def rest(self) -> Iterator[tuple[int, list[tuple]]]:
        """The last windows, shorter than their tier."""
        yield from self.pack()
        pieces, free = [], self.longest
        while self.there:
            fits = (self.there & ((1 << (free + 1)) - 1)).bit_length() - 1
            if fits <= 0:
                yield self.longest, pieces
                pieces, free = [], self.longest
                continue
            pieces.append(self._take(fits))
            free -= fits
        if pieces:
            yield self.longest, pieces


class StepGroups:
    """Windows dealt to groups of ``tokens`` tokens: full windows of a tier among themselves, all that is left evenly."""

    def __init__(self, longest: int, tokens: int = STEP_TOKENS):
        self.longest, self.tokens = longest, tokens
        self.open: dict[int, list] = {}
        self.held: dict[int, int] = {}
        self.number = 0

    def add(self, tier: int, length: int, window: object) -> Iterator[tuple[int, object]]:
        """(group, window) of a group that is now full."""
        own = self.open.setdefault(tier, [])
        own.append((length, window))
        self.held[tier] = self.held.get(tier, 0) + length
        if self.held[tier] + tier > self.tokens:
            yield from ((self.number, w) for _, w in self.open.pop(tier))
            self.number += 1
            self.held[tier] = 0

    def rest(self) -> Iterator[tuple[int, object]]:
        """The windows of the groups that did not fill, longest first, each to the group with the fewest tokens."""
        left = sorted((x for own in self.open.values() for x in own), key=lambda x: -x[0])
        self.open = {}
        total = sum(n for n, _ in left)
        groups = -(-total // max(self.tokens - self.longest, self.longest))
        heap = [(0, self.number + i) for i in range(groups)]
        for n, window in left:
            held, number = heapq.heappop(heap)
            yield number, window
            heapq.heappush(heap, (held + n, number))
        self.number += groups


PIECES_SQL = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long, sequence_tokens long, step_group long"
_FIELDS = ("start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset", "sequence_tokens", "step_group")


def packed(docs: DataFrame, path: str, text: str = "text", doc_id: str = "doc_id", tiers: tuple[int, ...] = TIERS, closing: int | None = CLOSING_ID, with_ids: bool = False) -> DataFrame:
    """One row per piece of a document. ``with_ids`` adds the ids themselves."""
    ship(docs.sparkSession)
    schema = pa.schema([("doc_id", pa.int64()), *((f, pa.int64()) for f in _FIELDS)] + ([("ids", pa.list_(pa.int32()))] if with_ids else []))
    end = b"" if closing is None else closing.to_bytes(4, "little")

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder, packer, steps = tokens(path), Packer(tiers), StepGroups(tiers[0])
        at = TaskContext.get().partitionId() << 40
        sequence, held, rows = 0, 0, []

        def place(windows: Iterable[tuple[int, list[tuple]]]) -> None:
            nonlocal sequence
            for tier, pieces in windows:
                total, offset, window = sum(p[2] for p in pieces), 0, []
                for (doc, raw), start, length in pieces:
                    own = raw[4 * start : 4 * (start + length)]
                    window.append((doc, start, length, zlib.crc32(own), len(raw) // 4, at + sequence, offset, total, *([np.frombuffer(own, "<u4").astype(np.int32)] if with_ids else [])))
                    offset += length
                sequence += 1
                grouped(steps.add(tier, total, window))

        def grouped(found: Iterable[tuple[int, list[tuple]]]) -> None:
            rows.extend((*row[:8], at + group, *row[8:]) for group, window in found for row in window)

        def out() -> Iterator[pa.RecordBatch]:
            for i in range(0, len(rows), 20_000):
                yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows[i : i + 20_000], strict=True), schema, strict=True)], schema=schema)
            rows.clear()

        for batch, texts in slices(batches, chars=RUN_CHARS):
            for doc, raw in zip(batch.column(0).to_pylist(), coder.encode(texts), strict=True):
                raw += end
                held += len(raw) // 4
                place(packer.add((doc, raw), len(raw) // 4))
            if held >= HELD_IDS:
                place(packer.pack())
                held = 0
            yield from out()
        place(packer.rest())
        grouped(steps.rest())
        yield from out()

    narrow = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text"))
    return narrow.mapInArrow(run, PIECES_SQL + (", ids array<int>" if with_ids else ""))
