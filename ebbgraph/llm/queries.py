"""Registered queries of the training-data operators."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import decontaminate, html_extract, language_id, mixing, near_dedup, substring_dedup, tokens, vector_dedup, warc
from .scratch import Scratch


def _read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def op1_warc_transaction_assembly(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pages to archives and back; revisits take the length and digest of the record they refer to."""
    scratch = Scratch(spark, "warc")
    pages = _read(spark, sf_dir, "pages")
    with scratch.releasing():
        warc.write_archives(warc.capture_records(pages), scratch.path("archives"), warc.records_per_file(pages))
    records = warc.read_archives(spark, scratch.path("archives"))
    measured = records.withColumn("payload_bytes", F.octet_length("payload").cast("bigint")).withColumn("payload_digest", F.sha2("payload", 256)).drop("payload")
    told = scratch.save(measured, "records")
    scratch.drop("archives")
    captures = warc.assemble(told, keep=["record_id", "record_type", "target_uri", "refers_to", "headers", "payload_bytes", "payload_digest"])
    own = captures.select(F.col("response.record_type").alias("record_type"), F.regexp_extract("capture_id", r"(-?\d+)$", 1).cast("bigint").alias("page_id"), F.col("response.refers_to").alias("refers"), F.col("response.payload_bytes").alias("bytes"), F.col("response.payload_digest").alias("digest"), F.size("requests").alias("n_requests"), F.size("metadata").alias("n_metadata"))
    origin = told.where("record_type = 'response'").select(F.col("record_id").alias("refers"), F.col("payload_bytes").alias("first_bytes"), F.col("payload_digest").alias("first_digest")).dropDuplicates(["refers"])
    again = F.col("record_type") == "revisit"
    out = own.join(origin, "refers", "left").select(
        "page_id",
        F.when(again, F.col("first_bytes")).otherwise(F.col("bytes")).alias("payload_bytes"),
        F.when(again, F.col("first_digest")).otherwise(F.col("digest")).alias("payload_digest"),
        "record_type",
        F.when(again, F.regexp_extract("refers", r"(-?\d+)$", 1).cast("bigint")).alias("refers_to"),
        F.col("n_requests").cast("bigint").alias("n_requests"),
        F.col("n_metadata").cast("bigint").alias("n_metadata"),
    )
    out = scratch.save(out, "out")
    scratch.drop("records")
    return out


_OP1_SQL = """
WITH p AS (
  SELECT page_id, octet_length(encode(coalesce(html, ''))) AS payload_bytes, sha256(coalesce(html, '')) AS payload_digest FROM pages WHERE page_id IS NOT NULL
), f AS (
  SELECT *, CASE WHEN payload_bytes >= 100 THEN min(page_id) OVER (PARTITION BY payload_digest) ELSE page_id END AS first FROM p
)
SELECT page_id, CAST(payload_bytes AS BIGINT) AS payload_bytes, payload_digest,
       CASE WHEN first = page_id THEN 'response' ELSE 'revisit' END AS record_type,
       CASE WHEN first <> page_id THEN first END AS refers_to,
       CAST(1 AS BIGINT) AS n_requests, CAST(1 AS BIGINT) AS n_metadata
FROM f
"""


def op2_minhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dedup.near_duplicates(_read(spark, sf_dir, "documents"), shingle=3, percent=85, bands=32, rows=6)


def op3_context_mixing_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tokens.token_files(_read(spark, sf_dir, "documents"))


def op4_nn_descent_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return vector_dedup.near_vectors(_read(spark, sf_dir, "embeddings"), threshold=0.95)


def op5_tree_score_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_extract.main_text(_read(spark, sf_dir, "pages"))


def op6_backoff_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _read(spark, sf_dir, "documents")
    said = language_id.predict(docs, language_id.fit_documents(docs))
    return said.select("doc_id", language_id.held_out().alias("held_out"), "lang_pred", "score")


def op7_exact_length_histogram(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tokens.length_histogram(tokens.token_counts(_read(spark, sf_dir, "documents")))


def op8_qgram_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.leaks(_read(spark, sf_dir, "documents"), _read(spark, sf_dir, "benchmark"))


def op9_soft_membership_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    mixed = mixing.mix(_read(spark, sf_dir, "documents"), _read(spark, sf_dir, "labels"), weights={"high": 0.70, "low": 0.28, "toxic": 0.02}, keep_text=False)
    return mixed.select("doc_id", "mix_tokens", *[F.coalesce(F.col("mix_posterior")[k], F.lit(0.0)).alias(f"p_{k}") for k in ("high", "low", "toxic")], "mix_rate")


def op10_fixed_block_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    kept = substring_dedup.remove_repeats(_read(spark, sf_dir, "documents"), window=13, keep_text=False)
    return kept.select("doc_id", "n_words", "n_removed", "kept_sha256")


_WORDS_SQL = r"regexp_extract_all(coalesce({0}, ''), '[^\x20\x09-\x0D]+')"

_CLASSES_SQL = """, both_ways AS (SELECT a AS x, b AS y FROM links UNION SELECT b, a FROM links),
labels(id, component) USING KEY (id) AS (
  SELECT x, least(x, min(y)) FROM both_ways GROUP BY x
  UNION
  SELECT l.y, min(c.component) FROM labels c JOIN both_ways l ON l.x = c.id JOIN recurring.labels r ON r.id = l.y WHERE c.component < r.component GROUP BY l.y
)"""

_OP2_SQL = f"""
WITH RECURSIVE w AS (
  SELECT doc_id, {_WORDS_SQL.format("translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')")} AS ws FROM documents WHERE doc_id IS NOT NULL
), s AS MATERIALIZED (
  SELECT DISTINCT doc_id, array_to_string(ws[i:i + 2], ' ') AS g FROM (SELECT doc_id, ws, unnest(range(1, greatest(len(ws) - 1, 2))) AS i FROM w WHERE len(ws) > 0)
), n AS MATERIALIZED (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
links AS MATERIALIZED (
  SELECT a, b FROM (SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS c FROM s x JOIN s y ON x.g = y.g AND x.doc_id < y.doc_id GROUP BY 1, 2) JOIN n p ON p.doc_id = a JOIN n q ON q.doc_id = b WHERE 100 * c >= 85 * (p.n + q.n - c)
){_CLASSES_SQL}
SELECT w.doc_id, coalesce(n.n, 0) AS n_shingles, coalesce(labels.component, w.doc_id) AS component_id, coalesce(labels.component, w.doc_id) = w.doc_id AS kept
FROM w LEFT JOIN n ON n.doc_id = w.doc_id LEFT JOIN labels ON labels.id = w.doc_id
"""

_OP4_SQL = f"""
WITH RECURSIVE v AS MATERIALIZED (
  SELECT vec_id, CAST(embedding AS DOUBLE[]) AS e FROM embeddings
  WHERE vec_id IS NOT NULL AND len(embedding) > 0 AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0 AND len(list_filter(embedding, lambda x: x <> 0)) > 0
), links AS MATERIALIZED (SELECT a.vec_id AS a, b.vec_id AS b FROM v a JOIN v b ON a.vec_id < b.vec_id AND list_cosine_similarity(a.e, b.e) >= 0.95){_CLASSES_SQL},
d AS (SELECT x, count(*) AS n FROM both_ways GROUP BY x)
SELECT vec_id, coalesce(d.n, 0) AS n_links, coalesce(component, vec_id) AS component_id, coalesce(component, vec_id) = vec_id AS kept
FROM embeddings LEFT JOIN d ON d.x = vec_id LEFT JOIN labels ON labels.id = vec_id WHERE vec_id IS NOT NULL
"""

_OP10_SQL = f"""
WITH w AS MATERIALIZED (SELECT doc_id, {_WORDS_SQL.format("text")} AS ws FROM documents WHERE doc_id IS NOT NULL),
win AS MATERIALIZED (SELECT doc_id, i, array_to_string(ws[i:i + 12], ' ') AS g FROM (SELECT doc_id, ws, unnest(range(1, len(ws) - 11)) AS i FROM w WHERE len(ws) >= 13)),
first AS (SELECT g, min(doc_id) AS least FROM win GROUP BY g),
gone AS MATERIALIZED (SELECT DISTINCT doc_id, i + k AS i FROM win JOIN first USING (g), range(13) r(k) WHERE least < doc_id),
word AS (SELECT doc_id, unnest(ws) AS word, unnest(range(1, len(ws) + 1)) AS i FROM w),
kept AS (SELECT doc_id, string_agg(word, ' ' ORDER BY i) AS t, count(*) AS n FROM word ANTI JOIN gone USING (doc_id, i) GROUP BY doc_id)
SELECT w.doc_id, CAST(len(ws) AS BIGINT) AS n_words, CAST(len(ws) - coalesce(kept.n, 0) AS BIGINT) AS n_removed, sha256(coalesce(t, '')) AS kept_sha256 FROM w LEFT JOIN kept USING (doc_id)
"""


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_warc_transaction_assembly, op2_minhash_near_dedup, op3_context_mixing_token_files, op4_nn_descent_near_dedup, op5_tree_score_extraction, op6_backoff_language_id, op7_exact_length_histogram, op8_qgram_decontamination, op9_soft_membership_mixing, op10_fixed_block_substring_dedup)}


def oracle_sql() -> dict[str, str]:
    return {
        "op1_warc_transaction_assembly": _OP1_SQL,
        "op2_minhash_near_dedup": _OP2_SQL,
        "op4_nn_descent_near_dedup": _OP4_SQL,
        "op10_fixed_block_substring_dedup": _OP10_SQL,
    }
