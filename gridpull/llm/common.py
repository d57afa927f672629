"""Small helpers that the operators of this subpackage share."""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Most characters of text that one step inside a Python worker holds, a single longer text aside.
SLICE_CHARS = 4 << 20


def slices(batches: Iterable[pa.RecordBatch], text: str = "text", chars: int = SLICE_CHARS) -> Iterator[tuple[pa.RecordBatch, list[str]]]:
    """Cut record batches into runs of rows of at most ``chars`` characters (one row at least); null texts become ''."""
    for batch in batches:
        texts = batch.column(batch.schema.get_field_index(text)).to_pylist()
        start, held = 0, 0
        for i, t in enumerate(texts):
            n = len(t) if t else 0
            if held and held + n > chars:
                yield batch.slice(start, i - start), [x or "" for x in texts[start:i]]
                start, held = i, 0
            held += n
        if start < len(texts):
            yield batch.slice(start), [x or "" for x in texts[start:]]


#: Most ids (8 bytes each) that are broadcast to pick rows; beyond it rows and ids are joined by shuffle.
BROADCAST_IDS = 4_000_000


def picked(rows: DataFrame, ids: DataFrame, key: str) -> DataFrame:
    """The rows whose ``key`` is among ``ids`` (a written table). Wide rows stay where they are while the ids are few."""
    few = ids.count() <= BROADCAST_IDS
    return rows.join(F.broadcast(ids) if few else ids, key, "left_semi")
