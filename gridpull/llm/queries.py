"""The queries of this subpackage by name, and their SQL where SQL can express them."""

from __future__ import annotations

from collections.abc import Callable

from gridpull import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from gridpull.llm import bpe, exact_dedup, line_dedup, near_dedup, packing, quality_lm, quality_rules, sharding, toxicity, warc
from gridpull.sources.tables import table


def op1_quality_lm(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_lm.classified(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op2_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.scored(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op3_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dedup.classes(table(spark, sf_dir, "documents")).drop("rid")


def op4_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup.copies(table(spark, sf_dir, "documents")).drop("rid")


def op5_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.packed(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"))


def op6_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return line_dedup.removals(table(spark, sf_dir, "documents"))


def op7_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharding.sharded(table(spark, sf_dir, "documents"))


def op8_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.archived(table(spark, sf_dir, "pages"))


def op9_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_rules.verdicts(table(spark, sf_dir, "documents")).drop("rejected_by")


def op10_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.coded(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)


OP4_SQL = r"""
WITH d AS (
  SELECT doc_id, coalesce(text, '') AS t,
         sha256(regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]', '', 'g')) AS digest
  FROM documents),
r AS (
  SELECT doc_id, digest, length(t) AS points,
         count(*) OVER (PARTITION BY digest) AS group_size,
         first_value(doc_id) OVER (PARTITION BY digest ORDER BY length(t) DESC, doc_id) AS keep_id
  FROM d)
SELECT doc_id, keep_id, CAST(group_size AS BIGINT) AS group_size, doc_id = keep_id AS kept, digest AS text_sha256 FROM r
"""

OP6_SQL = r"""
WITH l AS (SELECT doc_id, u.i - 1 AS line_no, u.line AS line
           FROM (SELECT doc_id, unnest(list_transform(string_split(coalesce(text, ''), chr(10)), lambda x, i: {'i': i, 'line': x})) AS u FROM documents)),
t AS (SELECT doc_id, line_no, list_sort(list_distinct(list_filter(regexp_split_to_array(lower(line), '[\x20\x09-\x0D]+'), lambda x: x <> ''))) AS ws FROM l),
s AS (SELECT ws, len(ws) AS n, min({'d': doc_id, 'l': line_no}) AS f FROM t WHERE len(ws) >= 1 GROUP BY ws),
df AS (SELECT w, count(*) AS c FROM (SELECT unnest(ws) AS w FROM s) GROUP BY w),
p AS (SELECT f, n, ws, w FROM (SELECT f, n, ws, s1.w, row_number() OVER (PARTITION BY f ORDER BY c, s1.w) AS r
        FROM (SELECT f, n, ws, unnest(ws) AS w FROM s) s1 JOIN df ON df.w = s1.w)
      WHERE r <= n - ceil(n * 4 / 5.0) + 1),
c AS (SELECT DISTINCT a.f AS fa, b.f AS fb, a.ws AS wa, b.ws AS wb FROM p a JOIN p b ON a.w = b.w AND a.f < b.f
      AND 5 * least(a.n, b.n) >= 4 * greatest(a.n, b.n)),
g AS (SELECT DISTINCT fb FROM c WHERE 9 * len(list_intersect(wa, wb)) >= 4 * (len(wa) + len(wb))),
r AS (SELECT t.doc_id, t.line_no, s.f IS NOT NULL AND ({'d': t.doc_id, 'l': t.line_no} <> s.f OR g.fb IS NOT NULL) AS removed
      FROM t LEFT JOIN s ON s.ws = t.ws LEFT JOIN g ON g.fb = s.f)
SELECT doc_id, count(*) AS n_lines, CAST(count(*) FILTER (WHERE removed) AS BIGINT) AS n_removed,
       coalesce(string_agg(CAST(line_no AS VARCHAR), ',' ORDER BY line_no) FILTER (WHERE removed), '') AS removed_lines
FROM r GROUP BY doc_id
"""

OP9_SQL = r"""
WITH d AS (SELECT doc_id, coalesce(text, '') AS t FROM documents),
w AS (SELECT doc_id, t, list_filter(regexp_split_to_array(t, '[\x20\x09-\x0D]+'), lambda x: x <> '') AS ws,
             list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS ls FROM d),
b AS (SELECT doc_id, CAST(len(ws) AS BIGINT) AS n_words,
             CAST(length(regexp_replace(t, '[\x20\x09-\x0D]', '', 'g')) AS BIGINT) AS word_chars,
             CAST(length(regexp_replace(t, '[^#*$%&|<>]', '', 'g')) AS BIGINT) AS n_symbols,
             CAST(len(ls) - len(list_distinct(ls)) AS BIGINT) AS n_dup_lines, len(ls) AS n_lines,
             length(regexp_replace(t, '[^!]', '', 'g')) AS n_bang,
             length(regexp_replace(t, '[^0-9]', '', 'g')) AS n_digits,
             len(list_filter(generate_series(1, len(ws) - 1), lambda i: ws[i] = ws[i + 1])) AS n_stutter
      FROM w),
g AS (SELECT doc_id, i, ws[i] || ' ' || ws[i + 1] || ' ' || ws[i + 2] AS gram
      FROM (SELECT doc_id, ws, unnest(generate_series(1, len(ws) - 2)) AS i FROM w)),
a AS (SELECT doc_id, i FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, gram) AS n FROM g) WHERE n > 1),
r AS (SELECT doc_id, count(DISTINCT p) AS n_repeat_words FROM (SELECT doc_id, unnest([i, i + 1, i + 2]) AS p FROM a) GROUP BY doc_id),
f AS (SELECT b.*, CAST(coalesce(r.n_repeat_words, 0) AS BIGINT) AS n_repeat_words FROM b LEFT JOIN r USING (doc_id)),
x AS (SELECT *, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed FROM f)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
       NOT base_failed AND NOT (word_chars < 2 * n_words OR word_chars > 15 * n_words OR 10 * n_symbols > n_words
         OR 10 * n_dup_lines > 7 * n_lines OR 10 * n_bang > 3 * n_words OR 10 * n_stutter > 3 * n_words
         OR 10 * n_digits > 3 * word_chars) AS kept
FROM x
"""


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_quality_lm": op1_quality_lm,
        "op2_toxicity": op2_toxicity,
        "op3_near_dedup": op3_near_dedup,
        "op4_exact_dedup": op4_exact_dedup,
        "op5_packing": op5_packing,
        "op6_line_dedup": op6_line_dedup,
        "op7_sharding": op7_sharding,
        "op8_warc": op8_warc,
        "op9_quality_rules": op9_quality_rules,
        "op10_bpe": op10_bpe,
    }


def oracle_sql() -> dict[str, str]:
    return {"op4_exact_dedup": OP4_SQL, "op6_line_dedup": OP6_SQL, "op9_quality_rules": OP9_SQL}
