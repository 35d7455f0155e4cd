"""The operators' queries over whole tables, and SQL for those that SQL can express."""

from __future__ import annotations

from collections.abc import Callable

from sparseanon import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import host_quality, language_id, license_scan, line_dedup, packing, shingle_join, source_mixing, syncmers, token_counts, toxicity


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def op1_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return line_dedup.without_boilerplate(documents(spark, sf_dir).select("doc_id", "text", "source")).select("doc_id", "text", "n_removed")


def op2_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return source_mixing.mixed(documents(spark, sf_dir).select("doc_id", "source"))


def op3_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts.token_counts(documents(spark, sf_dir), _tokenizer_assets.path("piece_bpe_32k.model"))


def op4_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.toxicity_scores(documents(spark, sf_dir), spark.read.parquet(f"{sf_dir}/labels.parquet"))


def op5_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = license_scan.scan(documents(spark, sf_dir))
    base, hits = F.col("base"), F.col("found")
    names = lambda x: F.transform(x, lambda d: d["label"])
    joined = lambda x: F.array_join(F.sort_array(F.array_distinct(x)), ",")
    starts = F.transform(base, lambda d: d["w0"].cast("long"))
    best = F.coalesce(F.array_max(F.transform(hits, lambda d: d["priority"])), F.lit(0)) / 100.0
    return found.select(
        "doc_id",
        "n_words",
        F.size(base).cast("long").alias("n_base"),
        F.array_min(starts).alias("first_word"),
        F.array_max(starts).alias("last_word"),
        joined(names(base)).alias("base_labels"),
        joined(F.concat(names(base), names(hits))).alias("labels"),
        F.when(F.size(base) > 0, F.lit(1.0)).otherwise(best).cast("double").alias("score"),
    )


def op6_syncmers(spark: SparkSession, sf_dir: str) -> DataFrame:
    return syncmers.fingerprints(documents(spark, sf_dir))


def op7_host_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    names = ["doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "host_rate"]
    return host_quality.judged(documents(spark, sf_dir)).select(*names)


def op8_shingle_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shingle_join.near_duplicates(documents(spark, sf_dir)).select("doc_id", "n_shingles", "component_id")


def op9_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    ranks, json = _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.path("byte_bpe_50k.json")
    names = ["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"]
    return packing.packed_documents(documents(spark, sf_dir), ranks, json).select(*names)


def op10_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language_id.predicted_languages(documents(spark, sf_dir), _tokenizer_assets.path("piece_bpe_32k.model"))


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    own = [
        op1_line_dedup, op2_source_mixing, op3_token_counts, op4_toxicity, op5_license_scan, op6_syncmers,
        op7_host_quality, op8_shingle_join, op9_packing, op10_language_id, pipeline,
    ]
    return {f.__name__: f for f in own}


def oracle_sql() -> dict[str, str]:
    return {"op1_line_dedup": OP1_SQL, "op8_shingle_join": OP8_SQL}


OP1_SQL = f"""
WITH parts AS (SELECT doc_id, source, text, string_split(text, chr(10)) AS lines FROM documents),
flat AS (
  SELECT doc_id, source, i AS pos, lines[i] AS raw, trim(lines[i]) AS line
  FROM (SELECT doc_id, source, lines, unnest(range(1, len(lines) + 1)) AS i FROM parts)),
wide AS (
  SELECT line, min(doc_id) AS first_doc FROM flat WHERE length(line) > 0
  GROUP BY line HAVING count(DISTINCT source) >= CASE WHEN length(line) < {line_dedup.SHORT_CHARS} THEN {line_dedup.SHORT_SITES}
    WHEN length(line) - length(replace(line, ' ', '')) >= {line_dedup.LONG_WORDS - 1} THEN {line_dedup.LONG_SITES} ELSE {line_dedup.MIN_SITES} END),
gone AS (
  SELECT doc_id, list(pos) AS places FROM flat JOIN wide USING (line) WHERE doc_id > first_doc GROUP BY doc_id)
SELECT p.doc_id,
  CASE WHEN g.places IS NULL THEN p.text
    ELSE array_to_string([p.lines[i] FOR i IN range(1, len(p.lines) + 1) IF NOT list_contains(g.places, i)], chr(10)) END AS text,
  CAST(coalesce(len(g.places), 0) AS BIGINT) AS n_removed
FROM parts p LEFT JOIN gone g USING (doc_id)
"""

OP8_SQL = r"""
WITH RECURSIVE words AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w
  FROM documents),
grams AS (
  SELECT DISTINCT doc_id, g FROM (
    SELECT doc_id, unnest(CASE WHEN len(w) = 0 THEN CAST([] AS VARCHAR[]) WHEN len(w) < 5 THEN [array_to_string(w, ' ')]
      ELSE list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' ')) END) AS g FROM words)),
sizes AS (SELECT doc_id, count(*) AS n FROM grams GROUP BY doc_id),
links AS (
  SELECT a.doc_id AS x, b.doc_id AS y FROM grams a JOIN grams b ON a.g = b.g AND a.doc_id <> b.doc_id
  JOIN sizes s ON s.doc_id = a.doc_id JOIN sizes t ON t.doc_id = b.doc_id
  GROUP BY a.doc_id, b.doc_id, s.n, t.n HAVING 100 * count(*) >= 75 * (s.n + t.n - count(*))),
reach AS (
  SELECT doc_id AS x, doc_id AS y FROM documents UNION SELECT r.x, l.y FROM reach r JOIN links l ON l.x = r.y)
SELECT d.doc_id, CAST(coalesce(s.n, 0) AS BIGINT) AS n_shingles, c.component_id
FROM documents d LEFT JOIN sizes s USING (doc_id)
JOIN (SELECT x AS doc_id, min(y) AS component_id FROM reach GROUP BY x) c USING (doc_id)
"""
