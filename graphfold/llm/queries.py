"""One query per operator over the whole tables, with the SQL that states the same where SQL can."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphfold.llm import ann, langid, line_dedup, mixing, near_vectors, ngram_join, pii, piece_codec, secrets, viterbi_counts
from graphfold.llm.common import sha256_hex, table


def op1_embedding_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_vectors.near_vectors(table(spark, sf_dir, "embeddings"))


def op2_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = line_dedup.dedup_lines(table(spark, sf_dir, "documents"))
    return out.select("doc_id", "n_lines", "n_kept", sha256_hex(F.coalesce("text", F.lit(""))).alias("kept_sha256"))


def op3_piece_codec(spark: SparkSession, sf_dir: str) -> DataFrame:
    return piece_codec.digest(table(spark, sf_dir, "documents"))


def op4_source_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(table(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", "taken")


def op5_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return viterbi_counts.token_counts(table(spark, sf_dir, "documents"))


def op6_pii_pseudonyms(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.pseudonymize(table(spark, sf_dir, "documents"))


def op7_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return langid.identify(table(spark, sf_dir, "documents"))


def op8_nearest_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ann.nearest(table(spark, sf_dir, "embeddings"))


def op9_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ngram_join.ngram_components(table(spark, sf_dir, "documents"))


def op10_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secrets.scan(table(spark, sf_dir, "documents"))


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    ops = (op1_embedding_near_dedup, op2_line_dedup, op3_piece_codec, op4_source_mix, op5_token_counts, op6_pii_pseudonyms, op7_language_id, op8_nearest_neighbours, op9_ngram_join, op10_secret_scan, pipeline)
    return {f.__name__: f for f in ops}


_OP4 = r"""
WITH d AS (
  SELECT doc_id, source, md5(concat_ws('|', 'mix-1', CAST(doc_id AS VARCHAR))) AS key,
         CAST(coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0) AS BIGINT) AS size, coalesce(text, '') AS t
  FROM documents),
s AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size FROM d GROUP BY source),
w AS (SELECT *, CASE (row_number() OVER (ORDER BY source IS NULL, source) - 1) % 3 WHEN 0 THEN 5 WHEN 1 THEN 2 ELSE 1 END AS weight FROM s),
f AS (SELECT *, source_size * (10 // weight) AS fill FROM w),
o AS (
  SELECT *, sum(source_size) OVER () AS all_, sum(weight) OVER () AS weights,
         coalesce(sum(source_size) OVER (ORDER BY fill, source IS NULL, source ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS size_before,
         coalesce(sum(weight) OVER (ORDER BY fill, source IS NULL, source ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS weight_before FROM f),
c AS (SELECT *, all_ * 3 - size_before * 4 AS rest_, weights - weight_before AS open_, source_size * 4 * (weights - weight_before) <= (all_ * 3 - size_before * 4) * weight AS capped FROM o),
l AS (SELECT rest_ AS lr, open_ AS lo FROM c WHERE NOT capped ORDER BY fill, source IS NULL, source LIMIT 1),
p AS (
  SELECT source, source_size, CASE WHEN capped THEN CAST(source_size * 2 AS DOUBLE) ELSE CAST(weight * lr AS DOUBLE) / CAST(lo * 2 AS DOUBLE) END AS target
  FROM c LEFT JOIN l ON true),
b AS (SELECT *, CAST(floor(target) AS BIGINT) AS budget FROM p),
r AS (
  SELECT d.doc_id, d.size, b.source_size, b.target, b.budget,
         CASE WHEN b.source_size > 0 THEN b.budget // b.source_size ELSE 0 END AS passes,
         coalesce(sum(d.size) OVER (PARTITION BY d.source ORDER BY d.key, d.t, d.size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS start_
  FROM d JOIN b ON d.source IS NOT DISTINCT FROM b.source)
SELECT doc_id, size, source_size, target, CAST(passes * size + greatest(0, least(size, budget - passes * source_size - start_)) AS BIGINT) AS taken FROM r
"""

_OP1 = """
WITH RECURSIVE v AS (
  SELECT vec_id, label, CAST(embedding AS DOUBLE[]) AS e FROM embeddings),
g AS (
  SELECT vec_id, label, e FROM v
  WHERE label IS NOT NULL AND e IS NOT NULL AND len(e) > 0 AND len(list_filter(e, lambda x: x IS NULL OR NOT isfinite(x))) = 0
    AND len(list_filter(e, lambda x: x <> 0)) > 0),
n AS (SELECT vec_id, label, list_transform(e, lambda x: x / sqrt(list_sum(list_transform(e, lambda y: y * y)))) AS e FROM g),
k AS (
  SELECT a.vec_id AS a, b.vec_id AS b FROM n a JOIN n b ON a.label = b.label AND a.vec_id <> b.vec_id AND len(a.e) = len(b.e)
  WHERE list_dot_product(a.e, b.e) >= 0.98),
r AS (SELECT a, b FROM k UNION SELECT r.a, k.b FROM r JOIN k ON r.b = k.a),
c AS (SELECT a, min(b) AS m FROM r GROUP BY a),
d AS (SELECT a, count(*) AS n FROM k GROUP BY a)
SELECT v.vec_id, coalesce(d.n, 0) AS n_links, least(v.vec_id, coalesce(c.m, v.vec_id)) AS component_id,
       v.vec_id = least(v.vec_id, coalesce(c.m, v.vec_id)) AS kept
FROM v LEFT JOIN c ON c.a = v.vec_id LEFT JOIN d ON d.a = v.vec_id
"""

_OP9 = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS ws FROM documents),
s AS (
  SELECT doc_id, CASE WHEN len(ws) = 0 THEN [] WHEN len(ws) < 5 THEN [array_to_string(ws, ' ')]
    ELSE list_distinct(list_transform(range(1, len(ws) - 3), lambda i: array_to_string(ws[i:i + 4], ' '))) END AS sh FROM w),
t AS (SELECT doc_id, len(sh) AS n, md5(CAST(list_sort(sh) AS VARCHAR)) AS k, sh FROM s),
q AS (SELECT k, min(doc_id) AS d, any_value(n) AS n, any_value(sh) AS sh FROM t WHERE n > 0 GROUP BY k),
e AS (SELECT d, n, unnest(sh) AS x FROM q),
j AS (SELECT a.d AS a, b.d AS b, any_value(a.n) AS na, any_value(b.n) AS nb, count(*) AS both_ FROM e a JOIN e b ON a.x = b.x AND a.d <> b.d AND a.n * 100 >= b.n * 75 AND b.n * 100 >= a.n * 75 GROUP BY a.d, b.d),
l AS (SELECT a, b FROM j WHERE 100 * both_ >= 75 * (na + nb - both_)),
r AS (SELECT a, b FROM l UNION SELECT r.a, l.b FROM r JOIN l ON r.b = l.a),
c AS (SELECT a, min(b) AS m FROM r GROUP BY a)
SELECT t.doc_id, CAST(t.n AS BIGINT) AS n_shingles, CASE WHEN t.n = 0 THEN t.doc_id ELSE least(q.d, coalesce(c.m, q.d)) END AS component_id
FROM t LEFT JOIN q ON q.k = t.k LEFT JOIN c ON c.a = q.d
"""



def oracle_sql() -> dict[str, str]:
    return {"op1_embedding_near_dedup": _OP1, "op4_source_mix": _OP4, "op9_ngram_join": _OP9}
