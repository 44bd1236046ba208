"""The registered queries of the corpus operators, each over its whole table."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import chat, decontamination, licenses, packing, pii, quality, rules, simhash, token_orc, toxicity
from ._common import held_out, table


def op1_winnowing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontamination.contamination_digest(
        decontamination.find_contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark")))


def op2_semi_markov_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.span_digest(pii.find_spans(table(spark, sf_dir, "documents")))


def op3_token_orc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_orc.token_ids_round_trip(table(spark, sf_dir, "documents"))


def op4_license_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licenses.license_digest(licenses.scan(table(spark, sf_dir, "documents")))


def op5_simhash_anchors(spark: SparkSession, sf_dir: str) -> DataFrame:
    groups = simhash.near_duplicate_groups(table(spark, sf_dir, "documents"))
    return groups.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def op6_subword_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    scored = quality.score(docs, quality.fit(docs, table(spark, sf_dir, "labels")))
    return scored.select("doc_id", held_out("doc_id").alias("held_out"), "score", (F.col("score") >= 0.3).cast("int").alias("predicted"))


def op7_noisy_or_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    scored = toxicity.score(docs, toxicity.fit(docs, table(spark, sf_dir, "labels")))
    return scored.select(
        "doc_id", held_out("doc_id").alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"),
        F.size("offences").cast("long").alias("n_offences"), F.array_max("offences.score").alias("worst_sentence"))


def op8_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(table(spark, sf_dir, "documents"))


def op9_perspective_rotation(spark: SparkSession, sf_dir: str) -> DataFrame:
    return chat.rotate_perspectives(table(spark, sf_dir, "conversations"))


def op10_line_frequency(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rules.judge(table(spark, sf_dir, "documents"))


QUERIES = {
    f.__name__: f
    for f in (
        op1_winnowing, op2_semi_markov_pii, op3_token_orc, op4_license_rules, op5_simhash_anchors, op6_subword_quality,
        op7_noisy_or_toxicity, op8_best_fit_packing, op9_perspective_rotation, op10_line_frequency)
}
_WORDS = r"regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"
OP1 = f"""
WITH i AS (SELECT item_id, {_WORDS} AS w FROM benchmark WHERE item_id IS NOT NULL),
sized AS (SELECT item_id, w, least(10, len(w)) AS size FROM i WHERE len(w) > 0),
iwin AS (SELECT DISTINCT item_id, size, array_to_string(w[k : k + size - 1], ' ') AS g FROM (SELECT *, unnest(range(1, len(w) - size + 2)) AS k FROM sized)),
d AS (SELECT doc_id, {_WORDS} AS w FROM documents),
dwin AS (SELECT doc_id, k, size, array_to_string(w[k : k + size - 1], ' ') AS g FROM
  (SELECT doc_id, w, size, unnest(range(1, len(w) - size + 2)) AS k FROM d CROSS JOIN (SELECT DISTINCT size FROM iwin))),
hit AS (SELECT doc_id, k, size, item_id FROM dwin JOIN iwin USING (size, g)),
places AS (SELECT doc_id, count(DISTINCT p) AS n FROM (SELECT doc_id, unnest(range(k, k + size)) AS p FROM hit) GROUP BY doc_id),
named AS (SELECT doc_id, count(*) AS n, string_agg(name, ',' ORDER BY name) AS names FROM (SELECT DISTINCT doc_id, CAST(item_id AS VARCHAR) AS name FROM hit) GROUP BY doc_id)
SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(p.n, 0) AS BIGINT) AS n_hit, CAST(coalesce(m.n, 0) AS BIGINT) AS n_items,
  sha256(coalesce(names, '')) AS items_sha256, coalesce(p.n, 0) > 0 AS contaminated
FROM d LEFT JOIN places p ON p.doc_id = d.doc_id LEFT JOIN named m ON m.doc_id = d.doc_id
"""
OP10 = r"""
WITH d AS (SELECT doc_id, source, coalesce(text, '') AS text FROM documents),
w AS (SELECT doc_id, text, regexp_extract_all(text, '[^\x20\x09-\x0D]+') AS w FROM d),
win AS (SELECT doc_id, k, array_to_string(w[k : k + 7], ' ') AS g FROM (SELECT doc_id, w, unnest(range(1, len(w) - 6)) AS k FROM w)),
dup AS (SELECT doc_id, k FROM (SELECT *, count(*) OVER (PARTITION BY doc_id, g) AS c FROM win) WHERE c > 1),
again AS (SELECT doc_id, count(DISTINCT p) AS n FROM (SELECT doc_id, unnest(range(k, k + 8)) AS p FROM dup) GROUP BY doc_id),
lines AS (SELECT doc_id, source, text, unnest(string_split(text, chr(10))) AS l FROM d),
twice AS (SELECT doc_id, count(*) - count(DISTINCT l) AS n FROM lines WHERE regexp_matches(l, '[^\x20\x09-\x0D]') GROUP BY doc_id),
plain AS (SELECT doc_id, source, text, lower(trim(regexp_replace(regexp_replace(l, '[\x20\x09-\x0D]+', ' ', 'g'), '[0-9]+', '0', 'g'))) AS l FROM lines),
hosts AS (SELECT source, count(DISTINCT text) AS t FROM d GROUP BY source),
seen AS (SELECT source, l, count(DISTINCT text) AS n FROM plain WHERE l <> '' GROUP BY source, l),
common AS (SELECT s.source, s.l FROM seen s JOIN hosts h USING (source) WHERE s.n >= 20 OR (s.n > 0.05 * h.t AND s.n >= 5)),
gone AS (SELECT doc_id, sum(length(l) - length(replace(l, ' ', '')) + 1) AS n FROM plain JOIN common USING (source, l) GROUP BY doc_id),
m AS (SELECT w.doc_id, len(w) AS n_words, length(array_to_string(w, '')) AS word_chars, length(regexp_replace(text, '[^#*$%&|<>]+', '', 'g')) AS n_symbols,
  coalesce(twice.n, 0) AS n_dup_lines, coalesce(again.n, 0) AS n_repeat_words, coalesce(gone.n, 0) AS g
  FROM w LEFT JOIN again USING (doc_id) LEFT JOIN twice USING (doc_id) LEFT JOIN gone USING (doc_id)),
b AS (SELECT *, n_words < 20 OR 100 * n_repeat_words > 30 * n_words AS base_failed FROM m)
SELECT doc_id, CAST(n_words AS BIGINT) AS n_words, CAST(word_chars AS BIGINT) AS word_chars, CAST(n_symbols AS BIGINT) AS n_symbols, CAST(n_dup_lines AS BIGINT) AS n_dup_lines,
  CAST(n_repeat_words AS BIGINT) AS n_repeat_words, base_failed, NOT base_failed AND NOT (g > 0 AND (n_words - g < 20 OR n_words - g < 0.3 * n_words)) AS kept, CAST(g AS BIGINT) AS n_removed_words
FROM b
"""
ORACLE_SQL: dict[str, str] = {"op1_winnowing": OP1, "op9_perspective_rotation": chat.ORACLE, "op10_line_frequency": OP10}
