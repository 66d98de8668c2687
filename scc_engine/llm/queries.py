"""The thin queries over the given tables, each by its operator, and their SQL where SQL can tell the result."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

import corpus_pipeline
from scc_engine.llm import exact_dedup, html_extract, language_model, line_dedup, mixing, near_dedup, neighbours, packing, secrets
from scc_engine.llm import toxicity as toxic
from scc_engine.llm.common import read


def op1_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = secrets.secret_scan(read(spark, sf_dir, "documents"))
    return found.select("doc_id", "n_assign", "n_access", "n_hex", F.sha2("base_spans", 256).alias("base_sha256"), "spans")


def op2_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = mixing.mix(read(spark, sf_dir, "documents")).per_document()
    return rows.select("doc_id", "size", "source_size", "target", "taken")


def op3_nearest_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    return neighbours.nearest_neighbours(read(spark, sf_dir, "embeddings"))


def op4_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = near_dedup.near_duplicates(read(spark, sf_dir, "documents"))
    return rows.withColumn("kept", F.col("doc_id").eqNullSafe(F.col("component_id")))


def op5_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup.exact_dedup(read(spark, sf_dir, "documents"))


def op6_html_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_extract.extract(read(spark, sf_dir, "pages")).withColumn("n_chars", F.char_length("text").cast("long"))


def op7_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = line_dedup.line_dedup(read(spark, sf_dir, "documents").select("doc_id", "text"))
    return rows.select("doc_id", "n_lines", "n_dropped", F.sha2("kept_text", 256).alias("kept_sha256"))


def op8_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxic.toxicity(read(spark, sf_dir, "documents"), read(spark, sf_dir, "labels"))


def tokenizer_path() -> str:
    from scc_engine import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def op9_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack_documents(read(spark, sf_dir, "documents"), tokenizer_path())


def op10_language_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language_model.language_scores(read(spark, sf_dir, "documents"))


OP2_SQL = r"""
WITH sized AS (
  SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS size,
         md5(concat_ws('|', 'mix', doc_id)) AS key FROM documents),
sources AS (
  SELECT source, CAST(sum(size) AS BIGINT) AS source_size,
         row_number() OVER (ORDER BY source NULLS LAST) - 1 AS place FROM sized GROUP BY source),
weighed AS (SELECT *, CASE place % 3 WHEN 0 THEN 5 WHEN 1 THEN 2 ELSE 1 END AS weight, 3 * source_size AS cap FROM sources),
ordered AS (
  SELECT *, sum(source_size) OVER () AS total, sum(weight) OVER () AS weights,
    sum(source_size) OVER () - coalesce(sum(cap) OVER before, 0) AS room,
    sum(weight) OVER () - coalesce(sum(weight) OVER before, 0) AS weights_left
  FROM weighed WINDOW before AS (ORDER BY CAST(cap AS DOUBLE) / weight, place ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
marked AS (SELECT *, CAST(cap AS DOUBLE) * weights_left <= CAST(room AS DOUBLE) * weight AS capped FROM ordered),
targets AS (
  SELECT source, place, source_size, total, CASE WHEN capped THEN CAST(cap AS DOUBLE) ELSE
    CAST(weight * (total - coalesce(sum(cap) FILTER (WHERE capped) OVER (), 0)) AS DOUBLE)
    / CAST(weights - coalesce(sum(weight) FILTER (WHERE capped) OVER (), 0) AS DOUBLE) END AS target FROM marked),
queued AS (
  SELECT s.doc_id, s.size, s.key, t.place, t.source_size, t.target, t.total, row_number() OVER () AS id,
    sum(s.size) OVER (PARTITION BY t.place ORDER BY s.key, s.size ROWS UNBOUNDED PRECEDING) - s.size AS begin
  FROM sized s JOIN targets t ON s.source IS NOT DISTINCT FROM t.source),
items AS (
  SELECT *, begin + e.epoch * source_size AS start, least(size, CAST(floor(target + 0.5) AS BIGINT) - (begin + e.epoch * source_size)) AS words
  FROM queued, (SELECT unnest([0, 1, 2]) AS epoch) e
  WHERE size > 0 AND begin + e.epoch * source_size < CAST(floor(target + 0.5) AS BIGINT)),
cut AS (
  SELECT id, greatest(0, least(words, total - (sum(words) OVER (ORDER BY CAST(start + words AS DOUBLE) / target, place, epoch, key, size ROWS UNBOUNDED PRECEDING) - words))) AS words
  FROM items)
SELECT q.doc_id, CAST(any_value(q.size) AS BIGINT) AS size, any_value(q.source_size) AS source_size, any_value(q.target) AS target,
       CAST(coalesce(sum(c.words), 0) AS BIGINT) AS taken
FROM queued q LEFT JOIN cut c ON q.id = c.id GROUP BY q.id, q.doc_id
"""

OP5_SQL = r"""
WITH d AS (
  SELECT doc_id, length(coalesce(text, '')) AS chars, sha256(regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]+', '', 'g')) AS text_sha256
  FROM documents),
w AS (
  SELECT *, count(*) OVER (PARTITION BY text_sha256) AS group_size,
    first_value(doc_id) OVER best AS keep_id, first_value(chars) OVER best AS keep_chars
  FROM d WINDOW best AS (PARTITION BY text_sha256 ORDER BY chars DESC, doc_id NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING))
SELECT doc_id, keep_id, group_size, (doc_id IS NOT DISTINCT FROM keep_id AND chars = keep_chars) AS kept, text_sha256 FROM w
"""

OP7_SQL = r"""
WITH lines AS (
  SELECT doc_id, unnest(string_split(coalesce(text, ''), chr(10))) AS line, generate_subscripts(string_split(coalesce(text, ''), chr(10)), 1) AS pos
  FROM documents),
keyed AS (SELECT *, translate(trim(line, ' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS key FROM lines),
common AS (SELECT key, max(doc_id) AS last FROM keyed WHERE length(key) >= 20 GROUP BY key HAVING count(DISTINCT doc_id) >= 3),
marked AS (SELECT k.*, c.key IS NOT NULL AND k.doc_id IS DISTINCT FROM c.last AS gone FROM keyed k LEFT JOIN common c ON k.key = c.key)
SELECT doc_id, count(*) AS n_lines, CAST(count(*) FILTER (WHERE gone) AS BIGINT) AS n_dropped,
       sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (WHERE NOT gone), '')) AS kept_sha256
FROM marked GROUP BY doc_id
"""


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict:
    return {"pipeline": pipeline} | {name: f for name, f in globals().items() if name[:2] == "op" and name[2].isdigit() and callable(f)}


def oracle_sql() -> dict:
    return {"op2_source_mixing": OP2_SQL, "op5_exact_dedup": OP5_SQL, "op7_line_dedup": OP7_SQL}
