"""The queries of the training-data operators, and SQL for those that SQL can express."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

import corpus_pipeline
from spark_perturb.llm import embed_dedup, exact_dedup, mixing, packing, quality, sharding, simhash, token_counts, toxicity, warc
from spark_perturb.llm.common import read


def op1_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, held_out, score, predicted of every document. Nulls, empty and repeated rows: as the operator says."""
    return quality.quality_report(read(spark, sf_dir, "documents"), read(spark, sf_dir, "labels"))


def op2_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, size, source_size, target, taken of every document. Nulls, empty and repeated rows: as the operator says."""
    return mixing.mix_report(read(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", "taken")


def op3_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document's place in 24 shards, of the written shards read back. Nulls, empty and repeated rows: as the operator says."""
    return sharding.shard_report(read(spark, sf_dir, "documents"))


def op4_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, fingerprint, component_id of every document. Nulls, empty and repeated rows: as the operator says."""
    return simhash.simhash_report(read(spark, sf_dir, "documents"))


def op5_embeddings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """vec_id, n_links, component_id, kept of every vector. Nulls, empty and repeated rows: as the operator says."""
    return embed_dedup.embedding_report(read(spark, sf_dir, "embeddings"))


def op6_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every piece of every document and its place in a sequence. Nulls, empty and repeated rows: as the operator says."""
    return packing.pack(read(spark, sf_dir, "documents"))


def op7_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, held_out, score, predicted of every document. Nulls, empty and repeated rows: as the operator says."""
    return toxicity.toxicity_report(read(spark, sf_dir, "documents"), read(spark, sf_dir, "labels"))


def op8_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, keep_id, group_size, kept, text_sha256 of every document. Nulls, empty and repeated rows: as the operator says."""
    return exact_dedup.dedup_report(read(spark, sf_dir, "documents"))


def op9_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every page's capture, written to archives and read back. Nulls, empty and repeated rows: as the operator says."""
    return warc.warc_report(read(spark, sf_dir, "pages"))


def op10_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Token counts of every document before and after the script's edits. Nulls, empty and repeated rows: as the operator says."""
    return token_counts.counts(read(spark, sf_dir, "documents"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f
    for f in (op1_quality, op2_mixing, op3_sharding, op4_simhash, op5_embeddings, op6_packing, op7_toxicity, op8_exact_dedup, op9_warc, op10_token_counts)
} | {"pipeline": corpus_pipeline.run}

_SPACE = r"[\x20\x09-\x0D]"

_MIX = rf"""
WITH docs AS (
  SELECT doc_id, source, coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0)::BIGINT AS size,
         ('0x' || substr(md5(coalesce(doc_id::VARCHAR, '')), 1, 8))::BIGINT AS place
  FROM documents),
sums AS (
  SELECT source, sum(size)::BIGINT AS s, row_number() OVER (ORDER BY source NULLS LAST) AS no FROM docs GROUP BY source),
weighted AS (
  SELECT *, CASE (no - 1) % 3 WHEN 0 THEN 5 WHEN 1 THEN 2 ELSE 1 END AS w, (sum(s) OVER ())::BIGINT AS total FROM sums),
levels AS (
  SELECT *, coalesce(sum(s) OVER (ORDER BY s / w, no ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT * 2 AS full_before,
         (sum(w) OVER (ORDER BY s / w, no ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING))::BIGINT AS weight_from
  FROM weighted),
capped AS (
  SELECT *, s * 2 * weight_from <= w * (total::DOUBLE * 1.5 - full_before) AS is_full FROM levels),
targets AS (
  SELECT no, source, s, total,
         CASE WHEN is_full THEN (s * 2)::DOUBLE
              ELSE w * (total::DOUBLE * 1.5 - coalesce(sum(CASE WHEN is_full THEN s * 2 END) OVER (), 0)::DOUBLE) / sum(CASE WHEN NOT is_full THEN w END) OVER () END AS target
  FROM capped),
bounds AS (
  SELECT *, CASE WHEN total > 0 THEN round(sum(target) OVER (ORDER BY no ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) / (total::DOUBLE * 1.5) * 4294967296.0::DOUBLE)::BIGINT ELSE 0 END AS hi,
         greatest(1, least(2048, total // 262144)) AS block
  FROM targets),
parts AS (SELECT *, coalesce(lag(hi) OVER (ORDER BY no), 0) AS lo, (s + block - 1) // block AS n_blocks FROM bounds),
slots AS (
  SELECT i AS slot, (i * 2654435769) % 4294967296 AS point
  FROM (SELECT unnest(range(0, (SELECT CASE WHEN max(total) > 0 THEN (floor(max(total)::DOUBLE * 1.5)::BIGINT + max(block) - 1) // max(block) ELSE 0 END FROM parts)::BIGINT)) AS i)),
ranked AS (
  SELECT no, n_blocks, row_number() OVER (PARTITION BY no ORDER BY slot) - 1 AS rank
  FROM slots JOIN parts ON point >= lo AND point < hi),
times AS (SELECT no, rank % n_blocks AS b, count(*) AS times FROM ranked WHERE rank < 2 * n_blocks GROUP BY 1, 2),
placed AS (
  SELECT d.*, p.no, p.s, p.target, p.block,
         (coalesce(sum(size) OVER (PARTITION BY p.no ORDER BY place, doc_id, size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))::BIGINT AS start
  FROM docs d JOIN parts p ON d.source IS NOT DISTINCT FROM p.source),
spread AS (SELECT doc_id, no, start, size, block, unnest(range(start // block, (start + size - 1) // block + 1)) AS b FROM placed WHERE size > 0),
taken AS (
  SELECT doc_id, sp.start, sum((least(sp.start + size, (sp.b + 1) * block) - greatest(sp.start, sp.b * block)) * times)::BIGINT AS taken
  FROM spread sp JOIN times t ON sp.no = t.no AND sp.b = t.b GROUP BY 1, 2)
SELECT p.doc_id, p.size, p.s AS source_size, p.target, CASE WHEN p.size > 0 THEN coalesce(t.taken, 0) ELSE 0 END AS taken
FROM placed p LEFT JOIN taken t ON p.doc_id = t.doc_id AND p.start = t.start
"""

_DEDUP = rf"""
WITH k AS (
  SELECT doc_id, length(coalesce(text, '')) AS n, sha256(regexp_replace(coalesce(text, ''), '{_SPACE}+', '', 'g')) AS sha FROM documents)
SELECT doc_id, keep_id, group_size, doc_id = keep_id AS kept, sha AS text_sha256
FROM (SELECT *, first_value(doc_id) OVER (PARTITION BY sha ORDER BY n DESC, doc_id) AS keep_id, count(*) OVER (PARTITION BY sha) AS group_size FROM k)
"""

_LETTERS = " || ".join(
    f"substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', (((('0x' || substr(sha1(body), {1 + 10 * g}, 10))::BIGINT >> {35 - 5 * k}) & 31) + 1)::BIGINT, 1)" for g in range(4) for k in range(8)
)
_WARC = f"""
WITH p AS (SELECT page_id, coalesce(html, '') AS body FROM pages),
d AS (SELECT page_id, strlen(body)::BIGINT AS payload_bytes, {_LETTERS} AS payload_digest FROM p),
m AS (SELECT *, max(page_id) OVER (PARTITION BY payload_digest, payload_bytes) AS main FROM d)
SELECT page_id, payload_bytes, payload_digest, CASE WHEN page_id = main THEN 'response' ELSE 'revisit' END AS record_type,
       CASE WHEN page_id <> main THEN main END AS refers_to
FROM m
"""

_EMBED = """
WITH RECURSIVE v AS (
  SELECT vec_id, list_transform(embedding, lambda x: x::DOUBLE) AS e FROM embeddings),
u AS (
  SELECT vec_id, list_transform(e, lambda x: x / sqrt(list_dot_product(e, e))) AS e
  FROM v WHERE e IS NOT NULL AND len(e) > 0 AND len(list_filter(e, lambda x: x IS NULL OR NOT isfinite(x))) = 0 AND list_dot_product(e, e) > 0),
links AS (
  SELECT a.vec_id AS a, b.vec_id AS b FROM u a JOIN u b ON a.vec_id <> b.vec_id AND len(a.e) = len(b.e) AND list_dot_product(a.e, b.e) >= 0.95),
reach AS (
  SELECT vec_id AS a, vec_id AS b FROM v UNION SELECT r.a, l.b FROM reach r JOIN links l ON r.b = l.a),
comp AS (SELECT a AS vec_id, min(b) AS component_id FROM reach GROUP BY a),
n AS (SELECT a AS vec_id, count(*) AS n_links FROM links GROUP BY a)
SELECT v.vec_id, coalesce(n_links, 0)::BIGINT AS n_links, component_id, v.vec_id = component_id AS kept
FROM v JOIN comp USING (vec_id) LEFT JOIN n USING (vec_id)
"""

ORACLE_SQL: dict[str, str] = {"op2_mixing": _MIX, "op5_embeddings": _EMBED, "op8_exact_dedup": _DEDUP, "op9_warc": _WARC}
