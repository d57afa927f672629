"""Point sets derived from the given tables, as stand-ins for the experiments' data.

Each is a table, a condition and column expressions that mean the same in Spark SQL and in DuckDB, so a
query and its SQL start from equal numbers. Planted sets are computed from the gapless order key.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridpull.operators.points import MICRO, PointSet
from gridpull.sources.tables import table

_U = "(((o_orderkey * 7919 + 13) % 10007) / 10007e0)"
_V = "(((o_orderkey * o_orderkey * 31 + o_orderkey * 17 + 7) % 10009) / 10009e0)"


@dataclass(frozen=True)
class Planted:
    """A point set by expressions: pid, coordinates in [0,1), truth."""

    source: str
    where: str
    pid: str
    xs: tuple[str, ...]
    truth: str = "CAST(NULL AS STRING)"
    clip: bool = False

    @property
    def d(self) -> int:
        return len(self.xs)

    def _columns(self, text: str) -> list[str]:
        xs = [f"CAST(floor(least(greatest({x}, 0e0), 0.999999e0) * {MICRO}) AS BIGINT) AS x{i}" for i, x in enumerate(self.xs)]
        return [f"CAST({self.pid} AS BIGINT) AS pid", *xs, "CAST(1 AS BIGINT) AS w", f"CAST({self.truth} AS {text}) AS truth"]

    def load(self, spark: SparkSession, sf_dir: str) -> PointSet:
        """Whole micro-units."""
        return PointSet(table(spark, sf_dir, self.source).where(self.where).selectExpr(*self._columns("STRING")), self.d, MICRO)

    def sql(self) -> str:
        """The same rows as a DuckDB query."""
        truth = self.truth.replace("AS STRING", "AS VARCHAR")
        cols = [*self._columns("VARCHAR")[:-1], f"CAST({truth} AS VARCHAR) AS truth"]
        return f"SELECT {', '.join(cols)} FROM {self.source} WHERE {self.where}"


_T = "(o_orderkey % 10)"
_SIGN = "(CASE WHEN o_orderkey % 2 = 0 THEN 1 ELSE -1 END)"
_W = f"(2 * {_U} - 1)"
_COS, _SIN = f"({_SIGN} * (1 - {_W} * {_W}) / (1 + {_W} * {_W}))", f"(2 * {_W} / (1 + {_W} * {_W}))"
_X = f"(0.15e0 + 0.7e0 * {_U})"

#: A cup half around a core, with noise.
CUP = Planted(
    "orders", "o_orderkey >= 0", "o_orderkey",
    (f"(CASE WHEN {_T} < 6 THEN {_X} WHEN {_T} < 9 THEN 0.42e0 + 0.16e0 * {_U} ELSE {_U} END)",
     f"(CASE WHEN {_T} < 6 THEN 0.12e0 + 2.6e0 * ({_X} - 0.5e0) * ({_X} - 0.5e0) + 0.08e0 * {_V} WHEN {_T} < 9 THEN 0.42e0 + 0.16e0 * {_V} ELSE {_V} END)"),
    f"CASE WHEN {_T} < 6 THEN 'cup' WHEN {_T} < 9 THEN 'core' ELSE 'noise' END",
)
#: Eight points around a grid vertex.
VERTEX = Planted("nation", "n_nationkey < 8", "n_nationkey", tuple(f"(CASE WHEN CAST(floor(n_nationkey / {2**i}e0) AS BIGINT) % 2 = 0 THEN 0.48e0 ELSE 0.52e0 END)" for i in range(3)), "'one'")
#: Two dense squares close together and a sparse field.
DENSITIES = Planted(
    "orders", "o_orderkey >= 0", "o_orderkey",
    (f"(CASE WHEN {_T} < 8 THEN 0.15e0 + 0.1e0 * {_U} ELSE 0.5e0 + 0.45e0 * {_U} END)", f"(CASE WHEN {_T} < 4 THEN 0.55e0 + 0.1e0 * {_V} WHEN {_T} < 8 THEN 0.75e0 + 0.1e0 * {_V} ELSE 0.1e0 + 0.8e0 * {_V} END)"),
    f"CASE WHEN {_T} < 4 THEN 'A' WHEN {_T} < 8 THEN 'B' ELSE 'C' END",
)
#: Even distribution. Rows have no short key: the pid is the line's four keys in one number.
EVEN = Planted("lineitem", "l_orderkey >= 0", "((l_orderkey * 10 + l_linenumber) * 100000 + l_partkey) * 10000 + l_suppkey", ("(l_quantity - 1) / 50e0", "l_extendedprice / 105000e0"))
EVEN3 = Planted("lineitem", "l_orderkey >= 0", EVEN.pid, (*EVEN.xs, "l_discount / 0.11e0"))
RING = Planted("orders", "o_orderkey >= 0", "o_orderkey", (f"(0.5e0 + (0.3e0 + 0.04e0 * ({_V} - 0.5e0)) * {_COS})", f"(0.5e0 + (0.3e0 + 0.04e0 * ({_V} - 0.5e0)) * {_SIN})"), "'ring'")
DISC = Planted("orders", "o_orderkey >= 0", "o_orderkey", (f"(0.5e0 + 0.3e0 * sqrt({_V}) * {_COS})", f"(0.5e0 + 0.3e0 * sqrt({_V}) * {_SIN})"), "'disc'")
_B = "(o_orderkey % 103)"


def _bridge(where: str) -> Planted:
    """Two blocks and a thin bridge of noise."""
    return Planted(
        "orders", where, "o_orderkey",
        (f"(CASE WHEN {_B} < 50 THEN 0.2e0 + 0.15e0 * {_U} WHEN {_B} < 100 THEN 0.65e0 + 0.15e0 * {_U} ELSE 0.35e0 + 0.3e0 * {_U} END)",
         f"(CASE WHEN {_B} < 100 THEN 0.4e0 + 0.2e0 * {_V} ELSE 0.49e0 + 0.02e0 * {_V} END)"),
        f"CASE WHEN {_B} < 50 THEN 'L' WHEN {_B} < 100 THEN 'R' ELSE 'noise' END",
    )


BRIDGE = _bridge("o_orderkey >= 0")
#: The same for the exact graphs on points, which list all pairs: a set of fixed size.
BRIDGE_SMALL = _bridge("o_orderkey < 1030")
_M = "(o_orderkey % 21)"
#: Four small boxes in two pairs, with noise.
NESTED = Planted(
    "orders", "o_orderkey >= 0", "o_orderkey",
    (f"(CASE WHEN {_M} < 5 THEN 0.2e0 + 0.04e0 * {_U} WHEN {_M} < 10 THEN 0.28e0 + 0.04e0 * {_U} WHEN {_M} < 15 THEN 0.62e0 + 0.04e0 * {_U} WHEN {_M} < 20 THEN 0.7e0 + 0.04e0 * {_U} ELSE {_U} END)",
     f"(CASE WHEN {_M} < 20 THEN 0.4e0 + 0.04e0 * {_V} ELSE {_V} END)"),
    f"CASE WHEN {_M} < 5 THEN 'A' WHEN {_M} < 10 THEN 'B' WHEN {_M} < 15 THEN 'C' WHEN {_M} < 20 THEN 'D' ELSE 'noise' END",
)
VALUES = Planted("events", "value IS NOT NULL", "event_id", ("value / 500e0",))
STREAM = Planted("events", "value IS NOT NULL", "event_id", ("value / 500e0", "hour(ts) / 24e0"), "event_type")

#: Letters with marks that count as letters (fixed values).
MARKED = "àâäéèêëïîôöùûüßñáíóú"


def _count(letters: str, duck: bool) -> str:
    if not duck and len(letters) == 1 and letters.isascii():
        return f"(octet_length(lower(text)) - octet_length(replace(lower(text), '{letters}', '')))"
    if duck:
        return f"length(regexp_replace(lower(text), '[^{letters}]', '', 'g'))"
    return f"length(regexp_replace(lower(text), '[^{letters}]+', ''))"  # a run is cut out at once


def letter_shares(names: tuple[str, ...], duck: bool) -> list[str]:
    """Shares of accented letters, of vowels, of single letters, and the ratio of distinct words, as expressions on ``text``."""
    letters = f"greatest(1, {_count('a-z' + MARKED, duck)})"
    out = []
    for n in names:
        if n == "distinct":
            words = "string_split(trim(lower(text)), ' ')" if duck else "split(trim(lower(text)), ' ', -1)"
            out.append(f"(len(list_distinct({words})) / CAST(len({words}) AS DOUBLE))" if duck else f"(size(array_distinct({words})) / CAST(size({words}) AS DOUBLE))")
        else:
            group = {"accented": MARKED, "vowel": "aeiou"}.get(n, n)
            out.append(f"({_count(group, duck)} / CAST({letters} AS DOUBLE))")
    return out


LETTERS2 = ("accented", "vowel")
LETTERS13 = ("accented", "vowel", "e", "a", "i", "o", "u", "n", "r", "s", "t", "l", "d")
LETTERS7 = ("accented", "vowel", "e", "a", "i", "o", "distinct")
LETTERS16 = (*LETTERS13, "c", "m", "p")


#: Factors of the shares; single letters and accented ones take 5.
STRETCH = {"vowel": 2.0, "distinct": 1.0}


@dataclass(frozen=True)
class Letters:
    """Texts as points of letter shares, each times a factor that spreads it over [0,1)."""

    names: tuple[str, ...]
    where: str = "text IS NOT NULL"
    labelled: bool = False

    @property
    def d(self) -> int:
        return len(self.names)

    def _cols(self, duck: bool) -> str:
        xs = letter_shares(self.names, duck)
        cols = [f"CAST(floor(least({x} * {STRETCH.get(n, 5.0)}e0, 0.999999e0) * {MICRO}) AS BIGINT) AS x{i}" for i, (n, x) in enumerate(zip(self.names, xs, strict=True))]
        truth = "lang || '-' || CAST(quality AS {0})".format("VARCHAR" if duck else "STRING") if self.labelled else "lang"
        return ", ".join(["doc_id AS pid", *cols, "CAST(1 AS BIGINT) AS w", f"{truth} AS truth"])

    def load(self, spark: SparkSession, sf_dir: str) -> PointSet:
        docs: DataFrame = table(spark, sf_dir, "documents").where(self.where)
        *numbers, truth = _split_columns(self._cols(False))
        docs = docs.selectExpr(*numbers, "lang")  # before the join, which then moves no text
        if self.labelled:
            docs = docs.join(table(spark, sf_dir, "labels").select(F.col("doc_id").alias("pid"), "quality"), "pid")
        return PointSet(docs.selectExpr("pid", *(f"x{i}" for i in range(self.d)), "w", truth), self.d, MICRO)

    def sql(self) -> str:
        source = "documents JOIN labels USING (doc_id)" if self.labelled else "documents"
        return f"SELECT {self._cols(True)} FROM {source} WHERE {self.where}"


def _split_columns(text: str) -> list[str]:
    """Split a column list at its top-level commas."""
    out, depth, quoted, start = [], 0, False, 0
    for i, c in enumerate(text):
        if c == "'":
            quoted = not quoted
        elif not quoted and c in "([":
            depth += 1
        elif not quoted and c in ")]":
            depth -= 1
        elif not quoted and c == "," and depth == 0:
            out.append(text[start:i].strip())
            start = i + 1
    return [*out, text[start:].strip()]


DOCS2 = Letters(LETTERS2)
DOCS13 = Letters(LETTERS13, "lang <> 'en'")
DOCS7 = Letters(LETTERS7, labelled=True)
DOCS16 = Letters(LETTERS16)


@dataclass(frozen=True)
class Vectors:
    """The first ``d`` entries of the embeddings, from [-1, 1] into [0, 1). Their labels carry no signal: a negative control."""

    d: int

    def _xs(self, entry) -> list[str]:
        return [f"CAST(floor(least(greatest((CAST({entry(i)} AS DOUBLE) + 1) / 2, 0e0), 0.999999e0) * {MICRO}) AS BIGINT) AS x{i}" for i in range(self.d)]

    def load(self, spark: SparkSession, sf_dir: str) -> PointSet:
        cols = ["vec_id AS pid", *self._xs(lambda i: f"embedding[{i}]"), "CAST(1 AS BIGINT) AS w", "CAST(label AS STRING) AS truth"]
        return PointSet(table(spark, sf_dir, "embeddings").selectExpr(*cols), self.d, MICRO)

    def sql(self) -> str:
        return f"SELECT vec_id AS pid, {', '.join(self._xs(lambda i: f'embedding[{i + 1}]'))}, CAST(1 AS BIGINT) AS w, CAST(label AS VARCHAR) AS truth FROM embeddings"
