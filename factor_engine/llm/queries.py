"""The queries opN_<name> over whole tables, with production parameters, and their SQL where SQL can express them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bpe, decontaminate, licenses, line_dedup, merkle, near_dedup, quality, sharding, substring, toxicity
from .base import documents_of

SHARDS = 40
LINE_RUN = 2
LICENSE_THRESHOLD = 0.8


def op1_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = substring.dedup_substrings(documents_of(spark, sf_dir, "doc_id", "text"), digest=True)
    return out.select("doc_id", "n_words", "n_removed", F.col("kept").alias("kept_sha256"))


OP1_SQL = r"""
WITH texts AS (
  SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS words FROM documents
), places AS (
  SELECT doc_id, unnest(words) AS word, generate_subscripts(words, 1) AS pos,
         CASE WHEN generate_subscripts(words, 1) + 49 <= len(words)
              THEN md5(array_to_string(words[generate_subscripts(words, 1) : generate_subscripts(words, 1) + 49], ' ')) END AS run
  FROM texts
), judged AS (
  SELECT *, run IS NOT NULL AND min(doc_id) OVER (PARTITION BY run) < doc_id AS late FROM places
), covered AS (
  SELECT *, bool_or(late) OVER (PARTITION BY doc_id ORDER BY pos ROWS BETWEEN 49 PRECEDING AND CURRENT ROW) AS gone FROM judged
), kept AS (
  SELECT doc_id, count(*) FILTER (gone) AS n_removed, string_agg(word, ' ' ORDER BY pos) FILTER (NOT gone) AS kept FROM covered GROUP BY doc_id
)
SELECT t.doc_id, len(words)::BIGINT AS n_words, coalesce(n_removed, 0)::BIGINT AS n_removed, sha256(coalesce(kept, '')) AS kept_sha256
FROM texts t LEFT JOIN kept USING (doc_id)
"""


def op2_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document, with the benchmark items that it holds."""
    docs = documents_of(spark, sf_dir, "doc_id", "text")
    marked = decontaminate.mark_documents(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
    n = F.size("leaked_items")
    return marked.select("doc_id", (n > 0).alias("contaminated"), n.alias("n_items"), F.array_join(F.col("leaked_items").cast("array<string>"), ",").alias("items"))


def op3_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Law `bytes`: 40 shards of nearly equal bytes in the order of (text hash, doc_id)."""
    sharded = sharding.shard_documents(documents_of(spark, sf_dir, "doc_id", "text"), SHARDS)
    return sharded.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))


def op4_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Runs of two or more lines stay where they stand first."""
    out = line_dedup.dedup_lines(documents_of(spark, sf_dir, "doc_id", "text"), LINE_RUN)
    return out.select("doc_id", "n_lines", "n_removed", F.sha2(F.coalesce("text", F.lit("")), 256).alias("kept_sha256"), "n_runs", "longest_run")


OP4_SQL = """
WITH texts AS (
  SELECT doc_id, string_split(coalesce(text, ''), chr(10)) AS parts FROM documents
), lines AS (
  SELECT doc_id, unnest(parts) AS line, generate_subscripts(parts, 1) - 1 AS pos FROM texts
), pairs AS (
  SELECT doc_id, pos, line, lead(line) OVER (PARTITION BY doc_id ORDER BY pos) AS follower FROM lines
), marked AS (
  SELECT *, follower IS NOT NULL AND row_number() OVER (PARTITION BY line, follower ORDER BY doc_id, pos) > 1 AS late FROM pairs
), judged AS (
  SELECT *, late OR coalesce(lag(late) OVER (PARTITION BY doc_id ORDER BY pos), false) AS gone FROM marked
), removed AS (
  SELECT doc_id, count(*)::BIGINT AS n_lines, count(*) FILTER (gone)::BIGINT AS n_removed,
         sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (NOT gone), '')) AS kept_sha256
  FROM judged GROUP BY doc_id
), keyed AS (
  SELECT doc_id, pos, depth, md5(array_to_string(parts[pos + 1 : pos + depth], chr(10))) AS key
  FROM (SELECT doc_id, parts, generate_subscripts(parts, 1) - 1 AS pos, unnest(parts) AS line FROM texts), (SELECT 2 * 4 ** i AS depth FROM generate_series(0, 12) g(i))
  WHERE pos + depth <= len(parts)
), ranked AS (
  SELECT *, first_value(doc_id) OVER w AS o_id, first_value(pos) OVER w AS o_pos FROM keyed WINDOW w AS (PARTITION BY depth, key ORDER BY doc_id, pos)
), deepest AS (
  SELECT doc_id, pos, arg_max(o_id, depth) AS o_id, arg_max(o_pos, depth) AS o_pos FROM ranked WHERE (doc_id, pos) != (o_id, o_pos) GROUP BY doc_id, pos
), starts AS (
  SELECT d.* FROM deepest d LEFT JOIN deepest b ON b.doc_id = d.doc_id AND b.pos = d.pos - 1 AND b.o_id = d.o_id AND b.o_pos = d.o_pos - 1 WHERE b.doc_id IS NULL
), compared AS (
  SELECT s.doc_id, s.pos, o.parts[o_pos + 1 :] AS theirs, t.parts[pos + 1 :] AS ours FROM starts s JOIN texts t ON t.doc_id = s.doc_id JOIN texts o ON o.doc_id = s.o_id
), measured AS (
  SELECT doc_id, pos, coalesce(min(k) FILTER (theirs[k] IS DISTINCT FROM ours[k]) - 1, max(k)) AS length
  FROM (SELECT *, unnest(range(1, 1 + least(len(theirs), len(ours)))) AS k FROM compared) GROUP BY doc_id, pos
), maximal AS (
  SELECT *, max(pos + length) OVER (PARTITION BY doc_id ORDER BY pos ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS reached FROM measured
), runs AS (
  SELECT doc_id, count(*) AS n_runs, max(length) AS longest_run FROM maximal WHERE reached IS NULL OR pos + length > reached GROUP BY doc_id
)
SELECT removed.*, coalesce(n_runs, 0)::BIGINT AS n_runs, coalesce(longest_run, 0)::BIGINT AS longest_run FROM removed LEFT JOIN runs USING (doc_id)
"""


def op5_licenses(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = licenses.scan_licenses(documents_of(spark, sf_dir, "doc_id", "text"), LICENSE_THRESHOLD)
    return out.select("doc_id", "n_words", "n_base", "first_word", "last_word", "base_labels", "labels", "score")


def op5_sql() -> str:
    """Brute force: every block of lines against every template, every word against every phrase."""
    quoted = lambda ws: "[" + ", ".join(f"'{w}'" for w in ws) + "]"
    templates = ", ".join(f"('{label}', {quoted(licenses.template_words(text))})" for label, text in licenses.TEMPLATES.items())
    phrases = ", ".join(f"('{label}', {quoted(phrase.split())})" for phrase, label in licenses.BASE_PHRASES.items())
    return rf"""
WITH low AS (
  SELECT doc_id, translate(coalesce(text, ''), '{licenses.UPPER}', '{licenses.LOWER}') AS low FROM documents
), worded AS (
  SELECT doc_id, low, regexp_extract_all(low, '{licenses.WORD}') AS words FROM low
), phrases(label, parts) AS (VALUES {phrases}), templates(label, parts) AS (VALUES {templates}),
places AS (
  SELECT doc_id, words, unnest(words) AS word, generate_subscripts(words, 1) AS place FROM worded
), base AS (
  SELECT doc_id, label, place - 1 AS start FROM places, phrases WHERE word = parts[1] AND words[place : place + len(parts) - 1] = parts
), blocks AS (
  SELECT doc_id, list_distinct(regexp_extract_all(array_to_string(parts[spot : spot + {licenses.BLOCK_LINES - 1}], ' '), '{licenses.WORD}')) AS words
  FROM (SELECT doc_id, parts, generate_subscripts(parts, 1) AS spot, unnest(parts) FROM (SELECT doc_id, string_split(low, chr(10)) AS parts FROM low))
), held AS (
  SELECT doc_id, label, len(list_intersect(words, parts)) AS shared, len(parts) AS size FROM blocks, templates
), own AS (
  SELECT doc_id, label, max(shared / size::DOUBLE) AS score FROM held WHERE shared >= ceil({LICENSE_THRESHOLD} * size - 1e-9) GROUP BY ALL
), b AS (
  SELECT doc_id, count(*) AS n_base, min(start) AS first_word, max(start) AS last_word FROM base GROUP BY doc_id
), bl AS (
  SELECT doc_id, string_agg(label, ',' ORDER BY label) AS labels FROM (SELECT DISTINCT doc_id, label FROM base) GROUP BY doc_id
), al AS (
  SELECT doc_id, string_agg(label, ',' ORDER BY label) AS labels
  FROM (SELECT doc_id, label FROM base UNION SELECT doc_id, label FROM own) GROUP BY doc_id
), s AS (SELECT doc_id, max(score) AS score FROM own GROUP BY doc_id)
SELECT w.doc_id, len(w.words)::BIGINT AS n_words, coalesce(n_base, 0)::BIGINT AS n_base, first_word::BIGINT AS first_word,
       last_word::BIGINT AS last_word, coalesce(bl.labels, '') AS base_labels, coalesce(al.labels, '') AS labels,
       CASE WHEN n_base > 0 THEN 1.0 ELSE coalesce(s.score, 0.0) END::DOUBLE AS score
FROM worded w LEFT JOIN b USING (doc_id) LEFT JOIN bl USING (doc_id) LEFT JOIN al USING (doc_id) LEFT JOIN s USING (doc_id)
"""


def op6_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Likeness is the share of distinct leaves that two trees have in common."""
    return merkle.edit_study(documents_of(spark, sf_dir, "doc_id", "text"))


def op7_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dedup.near_duplicates(documents_of(spark, sf_dir, "doc_id", "text"))


def op8_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.score_quality(documents_of(spark, sf_dir, "doc_id", "text"), spark.read.parquet(f"{sf_dir}/labels.parquet"))


def tokenizer_file() -> str:
    from factor_engine import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def op9_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.round_trip(documents_of(spark, sf_dir, "doc_id", "text"), tokenizer_file())


def op10_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = toxicity.score_toxicity(documents_of(spark, sf_dir, "doc_id", "text"), spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return out.select("doc_id", "held_out", "score", "predicted", "n_toxic", F.size("spans").alias("n_spans"))


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_substring_dedup": op1_substring_dedup,
        "op2_decontamination": op2_decontamination,
        "op3_sharding": op3_sharding,
        "op4_line_dedup": op4_line_dedup,
        "op5_licenses": op5_licenses,
        "op6_fingerprints": op6_fingerprints,
        "op7_near_dedup": op7_near_dedup,
        "op8_quality": op8_quality,
        "op9_bpe": op9_bpe,
        "op10_toxicity": op10_toxicity,
        "pipeline": pipeline,
    }


def oracle_sql() -> dict[str, str]:
    return {"op1_substring_dedup": OP1_SQL, "op4_line_dedup": OP4_SQL, "op5_licenses": op5_sql()}
