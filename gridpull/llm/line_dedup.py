"""Near-duplicate lines by an exact set-similarity join. DataFrame functions only.

A line is the set of its words (lower case, at ASCII white space). A line is removed if an earlier
line, by document id and line number, has a Jaccard similarity of ``4/5`` or more with it. Lines of fewer
than ``least_words`` different words are never removed; by default every line that has a word takes part.

Lines with equal sets are one set, at its first place. Words are ordered by how rare they are in all
documents: counts are kept in ``SKETCH`` hash cells, a bound that does not grow, and any order gives the
same result. Two similar sets of n and m words differ in at most d = (n + m) / 9 words and have 4d words or more in
common, so three common words follow each other in both sets, and the first such run starts after at most
``3n/5`` words of either: two common words for each one that differs, and those of its own that differ. The
prefix filter therefore joins on runs of three neighbouring words, which are far more selective than single
words or pairs: fewer of them meet by chance, however large the input. Only four words beside the same four
with a fifth need not share three in a row; those sizes also meet on pairs. Sets that meet must have sizes
within 4/5 of each other (length filter), enough words around the run (positional filter), and differ in at
most as many parity bits as words (bitmap filter); what passes is verified on all words.

Since one earlier match suffices, every set first meets the earliest set of each of its runs, its leaders, and
in a crowd (runs of more than ``CROWD`` sets under one leader) the most central earlier set of the crowd, the
one that has most of these runs for its size. Only what is left goes on to all earlier sets: by run where few sets have it, and once for each leader in a crowd, whose
sets share many runs. So the pairs of a large group of variants are neither listed nor met once a run. Where
the pairs themselves are wanted, ``linked`` joins all sets with all earlier ones and gives classes and links.

A word is 8 bits of rarity and 56 bits of its hash. Null texts count as empty; every text has one line at
least. Repeated rows are told apart by a row number; null ids sort last. An empty table gives an empty
result. Other columns are ignored by ``removals`` and kept by ``cleaned``.
"""

from __future__ import annotations

import math
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from gridpull.operators.graph import components
from gridpull.sources.workspace import discard, materialise, release

#: Least different words of a line that takes part, unless the caller names another number.
LEAST_WORDS = 1
#: Sets of fewer words are similar only to equal ones: 3 of 4 words are less than 4/5, 4 of 5 are not.
LEAST_PARTNERS = 4
#: Cells of the word counts.
SKETCH = 1 << 16
#: Sizes of sets that meet on pairs of words, the larger one on runs of three as well.
PAIRED = (4, 5)
#: Parts in which runs are counted one after the other, so that the shuffle files of one part are there at a time.
SLICES = 4
#: Parquet columns of the lines whose values hardly repeat, so a dictionary of them is not tried.
PLAIN = {f"parquet.enable.dictionary#{c}": "false" for c in ("runs.list.element", "k1", "k2", "bits", "more_bits")}
#: Columns of the parity bits of a set.
BITS = ("bits", "more_bits")
#: Most sets of a run that are compared run by run; larger groups are compared once for each leader.
CROWD = 8
#: Sets of a crowd, on average, among which the most central earlier one is looked for by one task.
BLOCK = 5_000
#: Places have so many bits beside them in the counts of runs, half for the size of a set and half for the place of the run in it.
SIDE = 16
#: Sizes and places from here on count as unknown there.
UNKNOWN = (1 << SIDE // 2) - 1
#: Most places or runs that are broadcast; beyond it they are joined by shuffle. A row takes up to 140 bytes of the driver's heap, and
#: about as much again while it is collected and sent.
BROADCAST_ROWS = 600_000
#: Most passes over the sets in which the runs of many sets are broadcast part by part, instead of a shuffle of all runs.
MOST_PASSES = 16


def _spaced(text: Column) -> Column:
    """Lower case, with a space for every other white space but the line feed."""
    out, odd = F.lower(text), F.lit(False)
    for c in "\t\x0b\f\r":
        out, odd = F.replace(out, F.lit(c), F.lit(" ")), odd | F.contains(text, F.lit(c))
    return F.when(odd, out).otherwise(F.lower(text))  # to look for a character costs less than to replace it


def rarity(docs: DataFrame, text: str = "text") -> list[int]:
    """A level for each cell, an eighth of an octave of the words counted there. Always ``SKETCH`` numbers below 128."""
    words = docs.select(F.explode(F.split(F.replace(_spaced(F.col(text)), F.lit("\n"), F.lit(" ")), " ")).alias("word"))
    rows = words.groupBy(F.xxhash64("word").bitwiseAND(F.lit(SKETCH - 1)).cast("int").alias("cell")).agg(F.count("*").alias("n")).collect()
    levels = [0] * SKETCH
    for cell, n in rows:
        levels[cell] = min(127, int(4 * math.log2(1 + n)))
    return levels


def _table(levels: list[int]) -> Column:
    """The levels as one literal."""
    return F.from_json(F.lit("[" + ",".join(map(str, levels)) + "]"), "array<bigint>")


def _ordered(line: Column, table: Column) -> Column:
    """The different words of a line of spaced text, rarest first; the hash decides among equals."""
    hashes = F.array_distinct(F.transform(F.array_remove(F.split(line, " "), ""), lambda w: F.xxhash64(w)))

    def word(h: Column) -> Column:
        level = F.coalesce(F.get(table, h.bitwiseAND(F.lit(SKETCH - 1)).cast("int")), F.lit(0).cast("long"))
        return F.shiftleft(level, 56).bitwiseOR(F.shiftrightunsigned(h, 8))

    return F.sort_array(F.transform(hashes, word))


def _runs() -> Column:
    """Hashes of the runs of neighbouring words that start in the prefix, for sets of four words at least."""
    n = F.least(F.expr("cast(n * 3 div 5 as int) + 1"), F.col("n") - 2)

    def hashed(n: Column) -> Column:
        return F.zip_with(F.slice("words", F.lit(1), n), F.slice("words", F.lit(2), n), lambda a, b: F.xxhash64(a, b))

    runs = F.zip_with(hashed(n), F.slice("words", F.lit(3), n), lambda ab, c: F.xxhash64(ab, c))
    two = hashed(F.expr("cast(n * 2 div 5 as int) + 1"))
    return F.when(F.col("n") == PAIRED[0], two).when(F.col("n") == PAIRED[1], F.concat(runs, two)).otherwise(runs)


def _place_in_set(i: Column) -> Column:
    """The word at which run ``i`` of a set starts; the pairs of the larger paired size follow its runs."""
    return F.when(F.col("n") == PAIRED[1], i % (PAIRED[1] - 2)).otherwise(i)


def _parity(half: int) -> Column:
    """One half of 128 bits: each word flips one of them, chosen by seven bits of its hash."""
    own = F.filter("words", lambda w: w.bitwiseAND(F.lit(64)) == 64 * half)
    return F.aggregate(own, F.lit(0).cast("long"), lambda acc, w: acc.bitwiseXOR(F.call_function("shiftleft", F.lit(1).cast("long"), w.bitwiseAND(F.lit(63)).cast("int"))))


def lines(docs: DataFrame, table: Column, text: str = "text", doc_id: str = "doc_id", least_words: int = LEAST_WORDS) -> DataFrame:
    """Every line: doc_id, rid, line_no, n_lines, n; for lines of enough words the set's key, and its runs and parity bits if it can have partners."""
    rows = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.monotonically_increasing_id().alias("rid"), F.split(_spaced(F.coalesce(F.col(text), F.lit(""))), "\n").alias("parts"))
    rows = rows.select("doc_id", "rid", F.size("parts").alias("n_lines"), F.posexplode("parts").alias("line_no", "line"))
    rows = rows.select("doc_id", "rid", "n_lines", "line_no", _ordered(F.col("line"), table).alias("words")).withColumn("n", F.size("words"))
    enough = F.col("n") >= max(1, least_words)
    keys = [F.when(enough, F.xxhash64("words")).alias("k1"), F.when(enough, F.xxhash64(F.lit(7), "words")).alias("k2")]
    meets = enough & (F.col("n") >= LEAST_PARTNERS)
    return rows.select("doc_id", "rid", "n_lines", "line_no", "n", *keys, F.when(meets, _runs()).alias("runs"), *(F.when(meets, _parity(half)).alias(c) for half, c in enumerate(BITS)))


class Places:
    """Places of lines as one column that sorts like (doc_id, line_no): a whole number where both fit into one."""

    def __init__(self, every: DataFrame):
        most = every.agg(F.max("line_no").alias("line"), F.min("doc_id").alias("low"), F.max("doc_id").alias("high")).first()
        self.bits = (most["line"] or 0).bit_length()
        bits = (most["high"] or 0).bit_length() + self.bits
        self.small = (most["low"] or 0) >= 0 and bits <= 62
        self.room = self.small and bits + SIDE <= 62

    def of(self) -> Column:
        if not self.small:
            return F.struct("doc_id", "line_no").alias("place")
        return F.shiftleft("doc_id", self.bits).bitwiseOR(F.col("line_no").cast("long")).alias("place")

    def apart(self, place: str = "place") -> list[Column]:
        """doc_id, line_no of a place."""
        if not self.small:
            return [F.col(f"{place}.doc_id").alias("doc_id"), F.col(f"{place}.line_no").alias("line_no")]
        line = F.col(place).bitwiseAND(F.lit((1 << self.bits) - 1)).cast("int")
        return [F.shiftright(place, self.bits).alias("doc_id"), line.alias("line_no")]

    def beside(self) -> Column:
        """The place, and beside it n and i where there is room; sorts like the place."""
        if not self.room:
            return F.col("place")
        n, i = (F.least(F.col(c), F.lit(UNKNOWN)).cast("long") for c in ("n", "i"))
        return F.shiftleft("place", SIDE).bitwiseOR(F.shiftleft(n, SIDE // 2)).bitwiseOR(i)

    def alone(self, value: str) -> Column:
        """The place of such a value."""
        return F.shiftright(value, SIDE) if self.room else F.col(value)

    def possible(self, one: Column, two: Column) -> Column:
        """Length and positional filter for two such values of a run."""
        if not self.room:
            return F.lit(True)
        n, m = (F.shiftright(v, SIDE // 2).bitwiseAND(F.lit(UNKNOWN)) for v in (one, two))
        i, j = (v.bitwiseAND(F.lit(UNKNOWN)) for v in (one, two))
        near = 9 * (F.least(i, j) + F.least(n - i, m - j)) >= 4 * (n + m)
        return (5 * F.least(n, m) >= 4 * F.greatest(n, m)) & ((F.greatest(n, m) == UNKNOWN) | near)


def _alike() -> Column:
    """Length filter; bitmap filter: each word that one set lacks flips one bit."""
    n, m = F.col("n"), F.col("t_n")
    flipped = sum((F.bit_count(F.col(c).bitwiseXOR(F.col(f"t_{c}"))) for c in BITS), F.lit(0))
    return (5 * F.least(n, m) >= 4 * F.greatest(n, m)) & (9 * flipped <= n + m)


def _fits() -> Column:
    """Length and bitmap filter; positional filter for a common run at places i: what can be common before it, and from it on."""
    n, m, i, j = (F.col(c) for c in ("n", "t_n", "i", "t_i"))
    most = F.least(i, j) + F.least(n - i, m - j)
    return _alike() & (9 * most >= 4 * (n + m))


def _verified(pairs: DataFrame, words: DataFrame) -> DataFrame:
    """The pairs (earlier, later) of places whose sets are similar."""
    one = words.select(F.col("place").alias("earlier"), F.col("words").alias("a"))
    two = words.select(F.col("place").alias("later"), F.col("words").alias("b"))
    common = F.size(F.array_intersect("a", "b"))
    return pairs.join(one, "earlier").join(two, "later").where(9 * common >= 4 * (F.size("a") + F.size("b"))).select("earlier", "later")


def _near(rows: DataFrame, small: DataFrame, on: list[str] | str, how: str) -> DataFrame:
    """A join with a written table of places or runs, broadcast while it is small."""
    return rows.join(F.broadcast(small) if small.count() <= BROADCAST_ROWS else small, on, how)


def _fetched(docs: DataFrame, wanted: DataFrame, places: Places, table: Column, text: str, doc_id: str) -> DataFrame:
    """place, words of the wanted places; only their documents are cut into lines."""
    wanted = materialise(wanted.select("place"), "wanted_places")
    ids = materialise(wanted.select(places.apart()[0]).distinct(), "wanted_ids")
    rows = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.coalesce(F.col(text), F.lit("")).alias("whole"))
    rows = _near(rows, ids, "doc_id", "left_semi").select("doc_id", F.posexplode(F.split("whole", "\n")).alias("line_no", "line"))
    found = _near(rows.select(places.of(), "line"), wanted, "place", "inner")
    return materialise(found.select("place", _ordered(_spaced(F.col("line")), table).alias("words")), "fetched")


def _ends(pairs: DataFrame) -> DataFrame:
    return pairs.select(F.explode(F.array("earlier", "later")).alias("place")).distinct()


def _with_words(docs: DataFrame, pairs: DataFrame, known: DataFrame | None, places: Places, table: Column, text: str, doc_id: str) -> DataFrame:
    """place, words of all places of the pairs; only those that are not known are fetched."""
    if known is None:
        return _fetched(docs, _ends(pairs), places, table, text, doc_id)
    ends = materialise(_ends(pairs), "pair_places")
    return _near(known, ends, "place", "left_semi").unionByName(_fetched(docs, ends.join(known.select("place"), "place", "left_anti"), places, table, text, doc_id))


def _counted(rows: DataFrame) -> DataFrame:
    """key, first, last, n_sets of runs (side, key). Most runs are alone, so rows are dealt out before they are grouped: groups of a task are as many and wider."""
    return rows.repartition("key").groupBy("key").agg(F.min("side").alias("first"), F.max("side").alias("last"), F.count("*").alias("n_sets"))


def _each_run(sets: DataFrame, *columns: str) -> DataFrame:
    """A row for each run: the columns, i (from 0), key."""
    return sets.select("n", *columns, F.posexplode("runs").alias("i", "key")).withColumn("i", _place_in_set(F.col("i")))


def _shared(sets: DataFrame, places: Places) -> DataFrame:
    """key, first, last, n_sets of the runs that several sets (place, n, runs, bits) have, counted in slices of the keys. Two sets that can't be similar are left out."""
    parts = []
    for part in range(SLICES):
        rows = _each_run(sets, "place").where(F.col("key").bitwiseAND(F.lit(SLICES - 1)) == part).select(places.beside().alias("side"), "key")
        found = _counted(rows).where((F.col("n_sets") > 2) | ((F.col("n_sets") == 2) & places.possible(F.col("first"), F.col("last"))))
        parts.append(materialise(found, "shared_runs"))
        del rows, found
        release(sets.sparkSession)  # the shuffle of all runs is the largest one
    return reduce(DataFrame.union, parts)


def _couples(sets: DataFrame, shared: DataFrame, places: Places) -> DataFrame:
    """earlier, later: the two sets of runs that two sets have, after the length and the bitmap filter."""
    rows = shared.where("n_sets = 2").select(places.alone("first").alias("earlier"), places.alone("last").alias("later"))
    rows = materialise(rows.distinct(), "couples")
    ends = materialise(_ends(rows), "couple_places")
    known = materialise(_near(sets.select("place", "n", *BITS), ends, "place", "left_semi"), "couple_sets")
    one = known.select(F.col("place").alias("earlier"), *(F.col(c).alias(f"t_{c}") for c in ("n", *BITS)))
    return rows.join(one, "earlier").join(known.withColumnRenamed("place", "later"), "later").where(_alike()).select("earlier", "later")


def _members(sets: DataFrame, shared: DataFrame, places: Places) -> DataFrame:
    """A row for each set of a run that more than two sets have: key, place, n, bits, i (from 0), head, the first set, led, whether that can be similar, and crowded."""
    many = materialise(shared.where("n_sets > 2").select("key", "first", (F.col("n_sets") > CROWD).alias("crowded")), "keys_of_many")
    rows = _each_run(sets, "place", *BITS)

    def met(rows: DataFrame, keys: DataFrame) -> DataFrame:
        led = places.possible(F.col("first"), places.beside()).alias("led")
        return _near(rows, keys, "key", "inner").select("key", "place", "n", *BITS, "i", places.alone("first").alias("head"), led, "crowded")

    passes = _passes(many.count())
    if passes == 1:
        out = materialise(met(rows, many), "members")
        discard(many)
        return out
    parts = []
    for part in range(passes):
        mine = F.col("key").bitwiseAND(F.lit(passes - 1)) == part
        keys = materialise(many.where(mine), "part_of_keys")
        parts.append(materialise(met(rows.where(mine), keys), "members"))
        discard(keys)
        release(sets.sparkSession)
    discard(many)
    return reduce(DataFrame.union, parts)


def _passes(keys: int) -> int:
    """A power of two of parts, each small enough to be broadcast at two thirds of the limit on average, ``MOST_PASSES`` at most."""
    passes = 1 if keys <= BROADCAST_ROWS else 2
    while passes > 1 and passes < MOST_PASSES and 3 * keys > 2 * passes * BROADCAST_ROWS:
        passes *= 2
    return passes


def meetings(sets: DataFrame, places: Places) -> tuple[DataFrame, DataFrame]:
    """Members of runs that more than two sets (place, n, runs, bits) have, and pairs of sets that share a run alone. Neither reads ``sets`` again."""
    shared = _shared(sets, places)
    return _members(sets, shared, places), _couples(sets, shared, places)


def _central(crowds: DataFrame) -> DataFrame:
    """earlier, later: each set of a crowd (head, place, n, bits, n_runs) and the earlier one of its block that shares most runs for its size, if they can be similar."""
    sizes = materialise(crowds.groupBy("head").agg(F.count("*").alias("size")), "crowd_sizes")
    rows = _near(crowds, sizes, "head", "inner").withColumn("block", F.pmod(F.xxhash64("place"), F.ceil(F.col("size") / BLOCK)))
    before = Window.partitionBy("head", "block").orderBy("place").rowsBetween(Window.unboundedPreceding, -1)
    best = F.max(F.struct((F.col("n_runs") / F.col("n")).alias("share"), F.col("place").alias("earlier"), *(F.col(c).alias(f"t_{c}") for c in ("n", *BITS)))).over(before)
    rows = rows.select("place", "n", *BITS, best.alias("best")).select(F.col("place").alias("later"), "n", *BITS, "best.*")
    return rows.where(_alike()).select("earlier", "later")


def matched(docs: DataFrame, members: DataFrame, couples: DataFrame, places: Places, table: Column, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """place of every set that an earlier set is similar to, of those that meet."""
    theirs = lambda rows, *more: rows.select(F.col("place").alias("earlier"), *more, *(F.col(c).alias(f"t_{c}") for c in ("n", *BITS)))
    heads = materialise(theirs(members.where("place = head")).distinct(), "heads")
    followers = members.where("head < place")
    crowds = followers.where("crowded").groupBy("head", "place", "n", *BITS).agg(F.count("*").alias("n_runs"))
    crowds = materialise(crowds, "crowds")
    led = _near(followers.where("led").withColumnRenamed("head", "earlier"), heads, "earlier", "inner").where(_alike())
    led = led.select("earlier", F.col("place").alias("later")).union(couples).union(_central(crowds))
    led = materialise(led.distinct(), "led_pairs")
    words = _with_words(docs, led, None, places, table, text, doc_id)
    settled = materialise(_verified(led, words).select(F.col("later").alias("place")).distinct(), "by_leader")

    few = followers.where(~F.col("crowded"))
    rest = _near(few, settled, "place", "left_anti").join(theirs(few, "key", F.col("i").alias("t_i")), "key").where((F.col("earlier") < F.col("place")) & _fits())
    many = _near(crowds, settled, "place", "left_anti").join(theirs(crowds, "head"), "head").where((F.col("earlier") < F.col("place")) & _alike())
    rest = rest.select("earlier", F.col("place").alias("later")).union(many.select("earlier", F.col("place").alias("later")))
    rest = materialise(rest.distinct(), "rest_pairs")
    words = _with_words(docs, rest, words, places, table, text, doc_id)
    return settled.union(_verified(rest, words).select(F.col("later").alias("place"))).distinct()


def _in_order(docs: DataFrame, text: str, doc_id: str) -> tuple[DataFrame, DataFrame]:
    """doc_id, text with places in the order of the ids for ids; own_id, own_rid, doc_id of each place."""
    own = materialise(docs.select(F.col(doc_id).cast("long").alias("own_id"), F.col(text).alias("text"), F.monotonically_increasing_id().alias("own_rid")), "repeated_ids")
    order = own.select("own_id", "own_rid").orderBy(F.col("own_id").isNull(), "own_id", "own_rid").select("own_id", "own_rid", F.monotonically_increasing_id().alias("doc_id"))
    order = materialise(order, "order_of_ids")
    return own.join(order.select("own_rid", "doc_id"), "own_rid").select("doc_id", "text"), order


def removed_lines(docs: DataFrame, text: str = "text", doc_id: str = "doc_id", least_words: int = LEAST_WORDS) -> tuple[DataFrame, DataFrame]:
    """doc_id, line_no of the lines that go, and doc_id, rid, n_lines of the documents, for ids that are unique and not null."""
    table = _table(rarity(docs, text))
    every = materialise(lines(docs, table, text, doc_id, least_words), "lines", options=PLAIN)
    places = Places(every)
    names = materialise(every.where("line_no = 0").select("doc_id", "rid", "n_lines"), "line_counts")
    some = every.where("k1 IS NOT NULL").select(places.of(), "n", "k1", "k2", "runs", *BITS)
    firsts = some.groupBy("k1", "k2").agg(F.min("place").alias("first"), F.max("place").alias("last")).where("first < last").select("k1", "k2", "first")
    again = _near(some.select("k1", "k2", "place"), materialise(firsts, "firsts"), ["k1", "k2"], "inner").where("first < place").select("place")
    again = materialise(again, "repeated_lines")
    members, couples = meetings(_near(some.where("runs IS NOT NULL").select("place", "n", "runs", *BITS), again, "place", "left_anti"), places)
    discard(every)
    found = matched(docs, members, couples, places, table, text, doc_id)
    return materialise(again.union(found).select(*places.apart()), "removed_lines"), names


def removals(docs: DataFrame, text: str = "text", doc_id: str = "doc_id", least_words: int = LEAST_WORDS) -> DataFrame:
    """One row per document: doc_id, n_lines, n_removed, removed_lines (numbers from 0, joined by commas).

    Ids that are null or repeat are first replaced by places in their order.
    """
    ids = docs.agg(F.count("*").alias("n"), F.count_distinct(doc_id).alias("d")).first()
    plain = ids["n"] == ids["d"]
    placed, order = (docs, None) if plain else _in_order(docs, text, doc_id)
    removed, names = removed_lines(placed, text if plain else "text", doc_id if plain else "doc_id", least_words)
    gone = removed.groupBy("doc_id").agg(F.array_sort(F.collect_list("line_no")).alias("gone"))
    if order is not None:
        names = names.join(order, "doc_id")
    own = F.col("doc_id" if plain else "own_id").alias("doc_id")
    return names.join(gone, "doc_id", "left").select(own, F.col("n_lines").cast("long").alias("n_lines"), F.coalesce(F.size("gone"), F.lit(0)).cast("long").alias("n_removed"), F.coalesce(F.array_join("gone", ","), F.lit("")).alias("removed_lines"))


def cleaned(docs: DataFrame, text: str = "text", doc_id: str = "doc_id", least_words: int = LEAST_WORDS) -> DataFrame:
    """The documents without their removed lines, with all their columns."""
    numbered = materialise(docs.select(F.struct("*").alias("row"), F.monotonically_increasing_id().alias("row_no")), "numbered")
    ids = numbered.select("row_no", F.col("row")[doc_id].cast("long").alias("own"))
    order = materialise(ids.orderBy(F.col("own").isNull(), "own", "row_no").select("row_no", F.monotonically_increasing_id().alias("doc_id")), "places_in_order")
    placed = numbered.join(order, "row_no")
    removed, _ = removed_lines(placed.select("doc_id", F.col("row")[text].alias("text")), least_words=least_words)
    gone = removed.groupBy("doc_id").agg(F.collect_set("line_no").alias("gone"))
    kept = F.array_join(F.filter(F.split(F.col("row")[text], "\n"), lambda x, i: F.coalesce(~F.array_contains("gone", i), F.lit(True))), "\n")
    return placed.join(gone, "doc_id", "left").select(*((kept.alias(c) if c == text else F.col("row")[c].alias(c)) for c in docs.columns))


def links(docs: DataFrame, sets: DataFrame, places: Places, table: Column, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """earlier, later: the places of all pairs of similar sets (place, n, runs, bits)."""
    members, couples = meetings(sets, places)
    theirs = members.select("key", F.col("place").alias("earlier"), *(F.col(c).alias(f"t_{c}") for c in ("n", "i", *BITS)))
    found = members.join(theirs, "key").where((F.col("earlier") < F.col("place")) & _fits())
    found = found.select("earlier", F.col("place").alias("later")).union(couples)
    found = materialise(found.distinct(), "all_pairs")
    words = _with_words(docs, found, None, places, table, text, doc_id)
    return materialise(_verified(found, words), "links")


def linked(docs: DataFrame, text: str = "text", doc_id: str = "doc_id", least_words: int = LEAST_WORDS) -> DataFrame:
    """doc_id, line_no, class_doc, class_line, class_lines, n_links of every line that takes part.

    Lines are in one class if equal or similar sets lead from one to the other. A class is named by its
    first line; ``n_links`` counts the other sets that a line's set is similar to, ``class_lines`` the
    lines of the class.
    """
    placed, order = _in_order(docs, text, doc_id)
    table = _table(rarity(placed))
    every = materialise(lines(placed, table, least_words=least_words).where("k1 IS NOT NULL"), "linked_lines")
    places = Places(every)
    every = every.select("doc_id", "line_no", places.of(), "n", "k1", "k2", "runs", *BITS)
    firsts = materialise(every.groupBy("k1", "k2").agg(F.min("place").alias("place")), "linked_sets")
    sets = every.where("runs IS NOT NULL").join(firsts.select("place"), "place", "left_semi").select("place", "n", "runs", *BITS)
    found = links(placed, sets, places, table)
    ends = found.select(F.explode(F.array("earlier", "later")).alias("place")).groupBy("place").agg(F.count("*").alias("n_links"))
    classes = components(found, "earlier", "later").withColumnsRenamed({"node": "place", "component": "class"})
    known = firsts.join(ends, "place", "left").join(classes, "place", "left")
    known = known.select("k1", "k2", F.coalesce("n_links", F.lit(0)).alias("n_links"), F.coalesce("class", "place").alias("class"))
    rows = materialise(every.select("k1", "k2", "doc_id", "line_no").join(known, ["k1", "k2"]), "linked_rows")
    size = rows.groupBy("class").agg(F.count("*").alias("class_lines"))
    first = [c.alias(f"first_{name}") for c, name in zip(places.apart("class"), ("doc", "line"), strict=True)]
    names = order.select("doc_id", "own_id")
    rows = rows.join(size, "class").join(names, "doc_id").select("own_id", "line_no", *first, "class_lines", "n_links")
    heads = names.select(F.col("doc_id").alias("first_doc"), F.col("own_id").alias("class_doc"))
    return rows.join(heads, "first_doc").select(F.col("own_id").alias("doc_id"), "line_no", "class_doc", F.col("first_line").alias("class_line"), "class_lines", "n_links")
