"""The operators' queries over the whole tables, and their SQL where SQL can express them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from orbitguard.llm import fingerprints, line_dedup, media, mixing, near_dedup, packing, suffix_dedup, token_counts, token_ids, tokens, toxicity
from orbitguard.llm.common import held_out, shared_folder, table, whole


def vocabulary(name: str) -> str:
    from orbitguard import _tokenizer_assets

    return str(_tokenizer_assets.path(name))


def op1_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix_sources(table(spark, sf_dir), weights=mixing.quality_weights(table(spark, sf_dir, "labels"))).select("doc_id", "size", "source_size", "target", "taken")


def op2_pack_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack_documents(table(spark, sf_dir), vocabulary("word_bpe_49k.json"))


def op3_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir).select("doc_id", "text", "lang")
    scored = toxicity.score_documents(docs, toxicity.fit(docs, table(spark, sf_dir, "labels")))
    return scored.select("doc_id", F.coalesce(held_out(F.col("doc_id")), F.lit(False)).alias("held_out"), "score", "predicted", "threshold", "rejected")


def op4_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprints.fingerprint_documents(table(spark, sf_dir))


def op5_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir).select("doc_id", "text")
    return token_counts.count_tokens(docs, vocabulary("piece_bpe_32k.model")).drop("text")


def op6_training_order(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every sequence of at most 1024 ids, as read back from the written shards."""
    sequences = tokens.token_pieces(table(spark, sf_dir), vocabulary("word_bpe_49k.json"), limit=1024, with_ids=True, id_bytes=2)
    path = shared_folder(spark, "shards")
    token_ids.materialise(sequences, path, width=1024, id_bytes=2)
    return token_ids.read_slots(spark, path, width=1024, id_bytes=2, with_ids=False)


def op7_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dedup.near_duplicates(table(spark, sf_dir).select("doc_id", "text"))


def op8_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir).select("doc_id", "text")
    return line_dedup.dedup_lines(docs).select("doc_id", "n_lines", "n_dropped", F.sha2("kept_text", 256).alias("kept_sha256"))


def op9_media_columns(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir).select("doc_id", "text")
    read = media.read_media(media.store_media(docs))
    info = [F.col("media_info")[c].alias(c) for c in ("payload_bytes", "payload_sha256", "tail_crc32")]
    return read.select("doc_id", F.octet_length(whole()).cast("long").alias("n_bytes"), *info, F.octet_length("media").cast("long").alias("media_bytes"), F.sha2("media", 256).alias("media_sha256"), F.col("media_info")["feature"].alias("feature"))


def op10_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = suffix_dedup.remove_repeats(table(spark, sf_dir).select("doc_id", "text"))
    return found.select("doc_id", "n_bytes", "n_removed", "n_spans", F.sha2("kept", 256).alias("kept_sha256"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_mix_sources, op2_pack_documents, op3_toxicity, op4_fingerprints, op5_token_counts, op6_training_order, op7_near_dedup, op8_line_dedup, op9_media_columns, op10_suffix_dedup)}


def oracle_sql() -> dict[str, str]:
    return {"op1_mix_sources": OP1, "op8_line_dedup": OP8}


OP1 = r"""
WITH d AS (
  SELECT doc_id, source, CAST(len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS BIGINT) AS size FROM documents
), k AS (
  SELECT d.*, -ln((CAST('0x' || substr(md5('mix:' || coalesce(CAST(d.doc_id AS VARCHAR), '')), 1, 13) AS BIGINT) + 0.5::DOUBLE) / 4503599627370496.0::DOUBLE)
    / coalesce(q.weight, 1.5::DOUBLE) AS key FROM d LEFT JOIN (SELECT doc_id, 1.0::DOUBLE + max(quality) AS weight FROM labels WHERE quality IN (0, 1) AND doc_id IS NOT NULL GROUP BY doc_id) q ON d.doc_id = q.doc_id
), s AS (
  SELECT source, CAST(sum(size) AS BIGINT) AS source_size, row_number() OVER (ORDER BY source NULLS LAST) AS rank FROM d GROUP BY source
), c AS (
  SELECT *, CAST((rank - 1) % 3 + 1 AS DOUBLE) AS weight, source_size * 3.0::DOUBLE AS cap FROM s
), o AS (
  SELECT *, cap / weight AS at_cap, row_number() OVER (ORDER BY cap / weight, rank) AS place FROM c
), l AS (
  SELECT *, (CAST(sum(source_size) OVER () AS DOUBLE) - coalesce(sum(cap) OVER (ORDER BY place ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))
    / (sum(weight) OVER () - coalesce(sum(weight) OVER (ORDER BY place ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)) AS level FROM o
), t AS (
  SELECT *, least(cap, (SELECT level FROM l WHERE level <= at_cap ORDER BY place LIMIT 1) * weight) AS target FROM l
), p AS (
  SELECT k.doc_id, k.size, t.source_size, t.target, sum(k.size) OVER (PARTITION BY t.rank ORDER BY k.key, k.doc_id, k.size ROWS UNBOUNDED PRECEDING) AS upto,
    CASE WHEN t.source_size > 0 THEN floor(t.target / t.source_size) ELSE 0 END AS epochs
  FROM k JOIN t ON k.source IS NOT DISTINCT FROM t.source
)
SELECT doc_id, size, source_size, target, CAST(size * least(epochs + CASE WHEN 2 * (target - epochs * source_size) >= 2 * upto - size THEN 1 ELSE 0 END, 3) AS BIGINT) AS taken FROM p
"""

OP8 = r"""
WITH d AS (
  SELECT row_number() OVER () AS rid, doc_id, string_split(coalesce(text, ''), chr(10)) AS lines FROM documents
), l AS (
  SELECT rid, doc_id, unnest(lines) AS line, generate_subscripts(lines, 1) AS pos FROM d
), k AS (
  SELECT *, translate(trim(line, ' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS key FROM l
), r AS (
  SELECT key, max(doc_id) AS last_id FROM k WHERE length(key) >= 20 GROUP BY key HAVING count(DISTINCT doc_id) >= 3
), j AS (
  SELECT k.rid, k.doc_id, k.line, k.pos, r.last_id IS NOT NULL AND k.doc_id < r.last_id AS gone FROM k LEFT JOIN r ON k.key = r.key
)
SELECT doc_id, count(*) AS n_lines, CAST(sum(CASE WHEN gone THEN 1 ELSE 0 END) AS BIGINT) AS n_dropped,
  sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (NOT gone), '')) AS kept_sha256
FROM j GROUP BY rid, doc_id
"""
