"""One registered query per operator, over its whole table with production parameters."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

import corpus_pipeline
from graphsum.llm import chat, decontaminate, embeddings, language, license_scan, line_dedup, minhash, pieces, quality, urls


def _read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def op5_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return line_dedup.line_dedup(_read(spark, sf_dir, "documents"))


def op9_minhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return minhash.near_duplicates(_read(spark, sf_dir, "documents"), words=3, percent=85)


def op10_embedding_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return embeddings.near_duplicates(_read(spark, sf_dir, "embeddings"))


def op2_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return license_scan.license_scan(_read(spark, sf_dir, "documents"))


def op1_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pieces.encode(_read(spark, sf_dir, "documents"), keep_ids=False)


def op4_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.leaks(_read(spark, sf_dir, "documents"), _read(spark, sf_dir, "benchmark"))


def op7_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _read(spark, sf_dir, "documents")
    return language.identify(docs, language.fit(docs))


def op3_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _read(spark, sf_dir, "documents")
    return quality.score(docs, quality.fit(docs, _read(spark, sf_dir, "labels")))


def op8_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return urls.judge(_read(spark, sf_dir, "pages"))


def op6_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    return chat.format_chats(_read(spark, sf_dir, "conversations"))


QUERIES = {
    "pipeline": corpus_pipeline.run,
    "op6_chat_format": op6_chat_format,
    "op3_quality_classifier": op3_quality_classifier,
    "op8_url_filter": op8_url_filter,
    "op7_language_id": op7_language_id,
    "op4_decontamination": op4_decontamination,
    "op1_sentencepiece": op1_sentencepiece,
    "op2_license_scan": op2_license_scan,
    "op10_embedding_near_dedup": op10_embedding_near_dedup,
    "op9_minhash_near_dedup": op9_minhash_near_dedup,
    "op5_line_dedup": op5_line_dedup,
}

#: Upper and lower ASCII letters, for DuckDB's translate.
AZ = "'ABCDEFGHIJKLMNOPQRSTUVWXYZ','abcdefghijklmnopqrstuvwxyz'"

OP5_SQL = f"""
WITH l AS (
  SELECT doc_id, unnest(string_split(coalesce(text, ''), chr(10))) AS line,
         generate_subscripts(string_split(coalesce(text, ''), chr(10)), 1) AS pos
  FROM documents),
k AS (
  SELECT *, translate(trim(line, chr(9)||chr(10)||chr(11)||chr(12)||chr(13)||' '), {AZ}) AS key FROM l),
o AS (SELECT key, min(doc_id) AS owner FROM k WHERE length(key) >= 10 GROUP BY key),
j AS (
  SELECT k.doc_id, k.pos, k.line, (o.owner IS NOT NULL AND o.owner < k.doc_id) AS gone
  FROM k LEFT JOIN o ON k.key = o.key)
SELECT doc_id, count(*) AS n_lines, count(*) FILTER (gone) AS n_dropped,
       sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (NOT gone), '')) AS kept_sha256
FROM j GROUP BY doc_id
"""

OP9_SQL = f"""
WITH RECURSIVE w AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), {AZ}), '[^\\x20\\x09-\\x0D]+') AS w FROM documents),
g AS (
  SELECT doc_id, CASE WHEN len(w) < 3 THEN [array_to_string(w, ' ')]
         ELSE list_transform(range(1, len(w) - 1), lambda i: array_to_string(w[i:i+2], ' ')) END AS g
  FROM w WHERE len(w) > 0),
s AS (SELECT DISTINCT doc_id, unnest(g) AS h FROM g),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
i AS (
  SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS i FROM s a JOIN s b ON a.h = b.h AND a.doc_id < b.doc_id
  GROUP BY ALL),
e AS (
  SELECT a, b FROM i JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * i >= 85 * (x.n + y.n - i)),
e2 AS (SELECT a, b FROM e UNION ALL SELECT b, a FROM e),
r AS (SELECT doc_id AS d, doc_id AS c FROM documents UNION SELECT r.d, e2.b FROM r JOIN e2 ON r.c = e2.a),
m AS (SELECT d, min(c) AS c FROM r GROUP BY d)
SELECT d.doc_id, coalesce(n.n, 0) AS n_shingles, m.c AS component_id, d.doc_id = m.c AS kept
FROM documents d JOIN m ON m.d = d.doc_id LEFT JOIN n ON n.doc_id = d.doc_id
"""

OP10_SQL = """
WITH RECURSIVE v AS (
  SELECT vec_id, label, CAST(embedding AS DOUBLE[]) AS e, sqrt(list_inner_product(CAST(embedding AS DOUBLE[]), CAST(embedding AS DOUBLE[]))) AS n
  FROM embeddings
  WHERE label IS NOT NULL AND embedding IS NOT NULL AND len(embedding) > 0
    AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0 AND len(list_filter(embedding, lambda x: x <> 0)) > 0),
e AS (
  SELECT a.vec_id AS a, b.vec_id AS b FROM v a JOIN v b ON a.label = b.label AND a.vec_id <> b.vec_id AND len(a.e) = len(b.e)
  WHERE list_inner_product(a.e, b.e) / (a.n * b.n) >= 0.93),
n AS (SELECT a, count(*) AS n FROM e GROUP BY a),
r AS (SELECT vec_id AS d, vec_id AS c FROM embeddings UNION SELECT r.d, e.b FROM r JOIN e ON r.c = e.a),
m AS (SELECT d, min(c) AS c FROM r GROUP BY d)
SELECT x.vec_id, coalesce(n.n, 0) AS n_links, m.c AS component_id, x.vec_id = m.c AS kept
FROM embeddings x JOIN m ON m.d = x.vec_id LEFT JOIN n ON n.a = x.vec_id
"""

_TEMPLATE_ROWS = ", ".join(f"('{t['label']}', {t['base']}, {t['words']!r}, {t['phrase']!r}, {t['need']}, {t['step']})" for t in license_scan.templates())

OP2_SQL = f"""
WITH t(label, base, ws, phrase, need, step) AS (VALUES {_TEMPLATE_ROWS}),
d AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), {AZ}), '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+') AS w FROM documents),
p AS (
  SELECT d.doc_id, t.label, i - 1 AS s FROM d, t, unnest(range(1, len(w) + 1)) AS u(i)
  WHERE t.base AND w[i] = phrase[1] AND w[i:i + len(phrase) - 1] = phrase),
st AS (SELECT DISTINCT step FROM t),
b AS (SELECT doc_id, step, list_distinct(w[s + 1:s + 2 * step]) AS held FROM d, st, unnest(range(0, len(w), step)) AS u(s)),
h AS (
  SELECT doc_id, label, len(list_intersect(held, ws)) / len(ws) AS c FROM b JOIN t USING (step)
  WHERE NOT t.base AND len(list_intersect(held, ws)) >= need),
pp AS (SELECT doc_id, count(*) AS n, min(s) AS lo, max(s) AS hi, string_agg(DISTINCT label, ',' ORDER BY label) AS ls FROM p GROUP BY doc_id),
al AS (
  SELECT doc_id, string_agg(DISTINCT label, ',' ORDER BY label) AS ls
  FROM (SELECT doc_id, label FROM p UNION SELECT doc_id, label FROM h) GROUP BY doc_id),
hh AS (SELECT doc_id, max(c) AS c FROM h GROUP BY doc_id)
SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words, coalesce(pp.n, 0) AS n_base, pp.lo AS first_word, pp.hi AS last_word,
       coalesce(pp.ls, '') AS base_labels, coalesce(al.ls, '') AS labels,
       CASE WHEN pp.n > 0 THEN 1.0::DOUBLE ELSE coalesce(hh.c, 0.0)::DOUBLE END AS score
FROM d LEFT JOIN pp USING (doc_id) LEFT JOIN al USING (doc_id) LEFT JOIN hh USING (doc_id)
"""

ORACLES = {
    "op2_license_scan": OP2_SQL,
    "op10_embedding_near_dedup": OP10_SQL,
    "op9_minhash_near_dedup": OP9_SQL,
    "op5_line_dedup": OP5_SQL,
}
