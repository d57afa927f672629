"""Near-duplicate classes by ProbMinHash.

A text is the multiset of its five-word shingles (words in lower case at white space; a text of fewer
words is one shingle). Each shingle sends a Poisson process of arrivals, as fast as it is frequent; an
arrival falls on one of ``REGISTERS`` registers, which keeps the earliest. A shingle stops once its next
arrival is later than all registers of the text. Two registers agree with the probability Jaccard
similarity of the two texts. Registers are grouped in bands; texts with an equal band are candidates,
and a pair links two classes if its exact probability Jaccard similarity is at least ``SIMILARITY``.

Equal texts fold into one node first. Each bucket's nodes are verified against its smallest node, and
these links are followed to classes. In buckets whose nodes still belong to several classes, every pair
across classes is compared by registers and then verified, in blocks of bounded size, so that no link
between different texts is lost to the choice of the first node; only links are emitted, not pairs. A pair
whose registers agree in so few places that 0.8 is four standard errors away (``ESTIMATE``) is not
verified: of the pairs at exactly 0.8, three in a hundred thousand go that way.

Null and empty texts, and texts of white space, have no shingles: they are one another's copies and
nothing else's. Repeated rows and null ids get a row each (null ids sort last in a class). An empty table
gives an empty result. Other columns are ignored by ``classes`` and kept by ``drop_near``.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridpull.llm.common import picked, slices
from gridpull.operators.graph import components
from gridpull.sources.ship import ship
from gridpull.sources.workspace import materialise

WORDS = 5
SIMILARITY = 0.8
BANDS, ROWS = 25, 5
REGISTERS = BANDS * ROWS
#: Pairs below this estimate are not verified: four standard errors under the similarity asked for.
ESTIMATE = SIMILARITY - 4 * (SIMILARITY * (1 - SIMILARITY) / REGISTERS) ** 0.5
#: Bytes of text in one side of a block of a bucket.
BLOCK_BYTES = 8 << 20
BLOCK_ROWS = 1500
#: Texts that a partition remembers to have sketched.
REMEMBERED = 500_000

_A, _B, _C = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective scrambling of 64-bit integers."""
    x = (x ^ (x >> np.uint64(30))) * _B
    x = (x ^ (x >> np.uint64(27))) * _C
    return x ^ (x >> np.uint64(31))


class _WordHash(dict):
    def __missing__(self, word: str) -> int:
        h = self[word] = xxhash.xxh3_64_intdigest(word.encode("utf-8", "surrogatepass"))
        return h


def shingles(words: list[str], hashes: dict[str, int]) -> tuple[np.ndarray, np.ndarray]:
    """Sorted hashes of a text's shingles and how often each occurs."""
    if not words:
        return np.zeros(0, np.uint64), np.zeros(0)
    own = np.fromiter(map(hashes.__getitem__, words), np.uint64, len(words))
    size = min(WORDS, len(own))
    out = np.full(len(own) - size + 1, size, np.uint64)
    for j in range(size):
        out = mix((out + own[j : len(own) - size + 1 + j]) * _A)
    found, n = np.unique(out, return_counts=True)
    return found, n.astype(float)


def similarity(a: tuple[np.ndarray, np.ndarray], b: tuple[np.ndarray, np.ndarray]) -> float:
    """Probability Jaccard similarity of two weighted sets."""
    (x, v), (y, w) = a, b
    if not len(x) or not len(y):
        return float(len(x) == len(y))
    _, i, j = np.intersect1d(x, y, assume_unique=True, return_indices=True)
    if not len(i):
        return 0.0
    common_v, common_w = v[i], w[j]
    only_v, only_w = v.sum() - common_v.sum(), w.sum() - common_w.sum()
    total = 0.0
    ratio = common_v / common_w
    for r in np.unique(ratio):
        own = ratio == r
        total += (common_v[own] / (only_v + r * only_w + np.maximum(common_v, r * common_w).sum())).sum()
    return float(total)


def signatures(sets: list[tuple[np.ndarray, np.ndarray]]) -> np.ndarray:
    """Registers of many weighted sets at once; a row of zeros for an empty set."""
    n = len(sets)
    best = np.full((n, REGISTERS), np.inf)
    who = np.zeros(n * REGISTERS, np.uint64)
    element = np.concatenate([s[0] for s in sets]) if n else np.zeros(0, np.uint64)
    weight = np.concatenate([s[1] for s in sets]) if n else np.zeros(0)
    of = np.repeat(np.arange(n), [len(s[0]) for s in sets]) if n else np.zeros(0, np.int64)
    time, flat, k = np.zeros(len(element)), best.reshape(-1), 0
    while len(element):
        k += 1
        draw = mix(element + np.uint64((k * int(_A)) & (2**64 - 1)))
        time = time - np.log(((draw >> np.uint64(11)).astype(float) + 0.5) * 2.0**-53) / weight
        slot = of * REGISTERS + (mix(draw ^ _C) % np.uint64(REGISTERS)).astype(np.int64)
        np.minimum.at(flat, slot, time)
        won = flat[slot] == time
        who[slot[won]] = element[won]
        there, at = np.unique(of, return_inverse=True)
        alive = time < best[there].max(axis=1)[at]
        element, weight, of, time = element[alive], weight[alive], of[alive], time[alive]
    return (mix(who.reshape(n, REGISTERS)) & np.uint64(0xFFFFFFFF)).astype(np.uint32)


def band_keys(registers: np.ndarray) -> np.ndarray:
    """A key for each band of each row."""
    out = np.zeros((len(registers), BANDS), np.uint64) + np.arange(1, BANDS + 1, dtype=np.uint64)
    cut = registers.reshape(len(registers), BANDS, ROWS).astype(np.uint64)
    for j in range(ROWS):
        out = mix((out + cut[:, :, j]) * _A)
    return out.view(np.int64)


_SKETCH = pa.schema([("doc_id", pa.int64()), ("rid", pa.int64()), ("print", pa.binary()), ("registers", pa.binary()), ("bands", pa.list_(pa.int64())), ("text", pa.string())])


def _sketch(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """A row a document; registers, bands and text only where the partition meets the text first."""
    seen: set[bytes] = set()
    for batch, texts in slices(batches):
        words = [t.lower().split() for t in texts]
        prints = [xxhash.xxh3_128_digest(" ".join(w).encode("utf-8", "surrogatepass")) for w in words]
        new = []
        for i, p in enumerate(prints):
            if p not in seen:
                seen.add(p)
                new.append(i)
        if len(seen) > REMEMBERED:
            seen.clear()
        hashes = _WordHash()
        registers = signatures([shingles(words[i], hashes) for i in new])
        keys = band_keys(registers)
        n = len(texts)
        own_registers, own_bands, own_text = [None] * n, [None] * n, [None] * n
        for r, k, i in zip(registers, keys, new, strict=True):
            own_registers[i], own_bands[i], own_text[i] = r.tobytes(), (k if words[i] else []), " ".join(words[i])
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), *(pa.array(x, f.type) for x, f in zip((prints, own_registers, own_bands, own_text), list(_SKETCH)[2:], strict=True))], schema=_SKETCH)


def _verify(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Pairs of nodes with their texts in, links out."""
    kept: dict[int, tuple] = {}
    hashes = _WordHash()
    for batch in batches:
        links = []
        for a, b, s, t in zip(*(batch.column(i).to_pylist() for i in range(4)), strict=True):
            if a not in kept:
                kept.clear()
                kept[a] = shingles(s.split(" "), hashes)
            if similarity(kept[a], shingles(t.split(" "), hashes)) >= SIMILARITY:
                links.append((a, b))
            if len(hashes) > 500_000:
                hashes.clear()
        yield pa.RecordBatch.from_arrays([pa.array([x[i] for x in links], pa.int64()) for i in (0, 1)], names=["src", "dst"])


def links_across(nodes: np.ndarray, classes: np.ndarray, sides: np.ndarray, registers: np.ndarray, texts: list[str]) -> list[tuple[int, int]]:
    """Links between nodes of different classes, of one block pair; one suffices for two classes.

    ``sides`` is 0 and 1 for the two blocks; pairs are taken across the sides, or among all where there
    is one side only.
    """
    now = classes.copy()  # the class of each node, after the links found so far
    two = len(set(sides.tolist())) > 1
    hashes, sets, links = _WordHash(), {}, []

    def set_of(k: int) -> tuple[np.ndarray, np.ndarray]:
        if k not in sets:
            sets[k] = shingles(texts[k].split(" "), hashes)
        return sets[k]

    for i in range(len(nodes) - 1):  # a node at a time: what is held does not grow with the pairs
        ok = now[i + 1 :] != now[i]
        if two:
            ok &= sides[i + 1 :] != sides[i]
        j = np.flatnonzero(ok) + i + 1
        if not len(j):
            continue
        agree = (registers[j] == registers[i]).mean(axis=1)
        good = agree >= ESTIMATE
        for k in j[good][np.argsort(-agree[good], kind="stable")].tolist():
            if now[k] != now[i] and similarity(set_of(i), set_of(k)) >= SIMILARITY:
                now[now == now[k]] = now[i]
                links.append((int(nodes[i]), int(nodes[k])))
        sets.pop(i, None)
    return links


def _across(table: pa.Table) -> pa.Table:
    table = table.sort_by("node")
    registers = np.frombuffer(b"".join(table.column("registers").to_pylist()), np.uint32).reshape(-1, REGISTERS)
    links = links_across(*(table.column(c).to_numpy() for c in ("node", "component", "side")), registers, table.column("text").to_pylist())
    return pa.table({"src": pa.array([x[0] for x in links], pa.int64()), "dst": pa.array([x[1] for x in links], pa.int64())})


def links(nodes: DataFrame, sketches: DataFrame) -> DataFrame:
    """src, dst: links that connect every class of nodes (node, bands); registers and texts are in the sketches, by rid.

    Texts are moved only for nodes that share a bucket with another.
    """
    buckets = nodes.select(F.explode("bands").alias("key"), "node")
    heads = buckets.groupBy("key").agg(F.min("node").alias("head"), F.count("*").alias("n")).where("n > 1")
    heads = materialise(heads, "heads")
    members = materialise(buckets.join(heads, "key"), "members")
    candidates = materialise(members.select("node").distinct(), "candidates")
    texts = materialise(picked(sketches.select(F.col("rid").alias("node"), "registers", "text"), candidates, "node"), "candidate_texts")
    star = members.where("node <> head").select("head", "node").distinct()
    pairs = star.join(texts.select("node", F.col("text").alias("t")), "node").join(texts.select(F.col("node").alias("head"), F.col("text").alias("s")), "head")
    first = materialise(pairs.select("head", "node", "s", "t").mapInArrow(_verify, "src long, dst long"), "star_links")
    found = materialise(components(first), "star_components")
    placed = members.join(found, "node", "left").select("key", "node", "n", F.coalesce("component", "node").alias("component"))
    placed = materialise(placed, "placed")
    size = placed.join(texts.select("node", F.length("text").alias("chars")), "node")
    open_ = size.groupBy("key").agg(F.min("component").alias("lo"), F.max("component").alias("hi"), F.sum("chars").alias("chars"), F.count("*").alias("rows")).where("lo <> hi AND rows > 2")
    blocks = F.greatest(F.ceil(F.col("chars") / BLOCK_BYTES), F.ceil(F.col("rows") / BLOCK_ROWS)).cast("int")
    open_ = materialise(open_.select("key", blocks.alias("blocks")), "open_buckets")
    rest = placed.select("key", "node", "component").join(open_, "key").withColumn("own", F.pmod(F.xxhash64("node"), F.col("blocks")).cast("int"))
    rest = rest.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    rest = rest.select("key", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), (F.col("own") > F.col("other")).cast("int").alias("side"), "node", "component")
    rest = rest.join(texts, "node")
    second = rest.groupBy("key", "i", "j").applyInArrow(_across, "src long, dst long")
    return first.union(materialise(second, "cross_links"))


def classes(docs: DataFrame, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """One row per document: doc_id, class_id (smallest id of its class), class_size, kept, rid."""
    ship(docs.sparkSession)
    narrow = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.monotonically_increasing_id().alias("rid"), F.col(text).alias("text"))
    sketches = materialise(narrow.mapInArrow(_sketch, "doc_id long, rid long, print binary, registers binary, bands array<long>, text string"), "sketches")
    folded = sketches.groupBy("print").agg(F.min(F.when(F.col("bands").isNotNull(), F.col("rid"))).alias("node"))
    folded = materialise(folded, "folded")
    nodes = sketches.where("bands IS NOT NULL").select(F.col("rid").alias("node"), "bands").join(folded.select("node"), "node", "left_semi")
    found = components(links(materialise(nodes, "nodes"), sketches))
    classed = folded.join(found, "node", "left").select("print", F.coalesce("component", "node").alias("class"))
    rows = materialise(sketches.select("doc_id", "rid", "print").join(classed, "print").select("doc_id", "rid", "class"), "classed")
    first = F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "rid"))
    heads = materialise(rows.groupBy("class").agg(first.alias("head"), F.count("*").alias("class_size")), "class_heads")
    return rows.join(heads, "class").select("doc_id", F.col("head.doc_id").alias("class_id"), "class_size", (F.col("rid") == F.col("head.rid")).alias("kept"), "rid")


def drop_near(docs: DataFrame, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """One document of each class, the one of the smallest id, with all its columns."""
    numbered = materialise(docs.select(F.struct("*").alias("row"), F.monotonically_increasing_id().alias("row_no")), "numbered")
    named = numbered.select(F.col("row_no").alias("doc_id"), F.col("row")[text].alias("text"), F.col("row")[doc_id].alias("own_id"))
    found = classes(named).select(F.col("doc_id").alias("row_no"), F.col("class_id"))
    ids = numbered.select("row_no", F.col("row")[doc_id].alias("own_id"))
    rows = materialise(found.join(ids, "row_no"), "class_rows")
    keep = rows.groupBy("class_id").agg(F.min(F.struct(F.col("own_id").isNull().alias("none"), "own_id", "row_no")).alias("head")).select(F.col("head.row_no").alias("row_no"))
    return picked(numbered, materialise(keep, "kept_rows"), "row_no").select("row.*")
