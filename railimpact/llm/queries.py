"""Queries and oracle SQL of this subpackage: each applies one operator to its whole table."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bpe, decontaminate, exact_dedup, line_dedup, ngram_join, pseudonyms, quality, revisits, sharding, toxicity

PSEUDONYM_KEY = b"published demonstration key"


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_ngram_jaccard_join(spark, sf_dir):
    return ngram_join.ngram_groups(_table(spark, sf_dir, "documents"), words=4, percent=85)


def op2_exact_dedup(spark, sf_dir):
    return exact_dedup.exact_groups(_table(spark, sf_dir, "documents"))


def op3_toxicity(spark, sf_dir):
    docs = _table(spark, sf_dir, "documents")
    return toxicity.score_toxicity(docs, toxicity.train_toxicity(docs, _table(spark, sf_dir, "labels")))


def op4_benchmark_decontamination(spark, sf_dir):
    out = decontaminate.contaminated(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "benchmark"))
    return out.select("doc_id", "items", "similarity", (F.size("items") > 0).alias("contaminated"))


def op5_pii_pseudonyms(spark, sf_dir):
    out = pseudonyms.pseudonymised(_table(spark, sf_dir, "documents"), PSEUDONYM_KEY)
    kinds = [F.coalesce(F.try_element_at("kinds", F.lit(k)), F.lit(0)).alias(f"n_{k}") for k in pseudonyms.KINDS]
    return out.select("doc_id", "text", "n_values", *kinds)


def op6_warc_revisits(spark, sf_dir):
    out = revisits.resolve_revisits(revisits.page_records(_table(spark, sf_dir, "pages")))
    heads = [F.try_element_at("headers", F.lit(k)).alias(k.replace("-", "_")) for k in ("content-length", "etag", "date")]
    return out.select("record_id", "canonical_url", "resolved_id", "status", *heads)


def op7_fuzzy_line_dedup(spark, sf_dir):
    return line_dedup.dedup_lines(_table(spark, sf_dir, "documents")).select("doc_id", "text", "n_lines", "n_removed")


def op8_stratified_sharding(spark, sf_dir):
    return sharding.interleaved_shards(_table(spark, sf_dir, "documents"))


def op9_quality_classifier(spark, sf_dir):
    docs = _table(spark, sf_dir, "documents")
    return quality.score_quality(docs, quality.train_quality(docs, _table(spark, sf_dir, "labels")))


def op10_byte_bpe(spark, sf_dir):
    from railimpact import _tokenizer_assets

    return bpe.encode_documents(_table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)


def pipeline(spark, sf_dir):
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


QUERIES = {f.__name__: f for f in (op1_ngram_jaccard_join, op2_exact_dedup, op3_toxicity, op4_benchmark_decontamination, op5_pii_pseudonyms, op6_warc_revisits, op7_fuzzy_line_dedup, op8_stratified_sharding, op9_quality_classifier, op10_byte_bpe, pipeline)}

ORACLES = {
    "op2_exact_dedup": r"""
        WITH t AS (SELECT doc_id, sha256(regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]+', ' ', 'g')) AS text_sha256 FROM documents)
        SELECT doc_id, min(doc_id) OVER w AS keep_id, count(*) OVER w AS group_size, doc_id = min(doc_id) OVER w AS kept, text_sha256
        FROM t WINDOW w AS (PARTITION BY text_sha256)""",
    "op6_warc_revisits": r"""
        WITH p AS (
          SELECT page_id AS p, md5(coalesce(html, '')) AS tag, strlen(coalesce(html, '')) AS bytes,
            regexp_replace(regexp_replace(trim(url), '#.*$', ''), '^[A-Za-z][A-Za-z0-9+.-]*://', '') AS u
          FROM pages WHERE page_id IS NOT NULL),
        c AS (
          SELECT p, tag, bytes, CASE WHEN length(u) > 0 THEN
            regexp_replace(regexp_replace(lower(regexp_extract(u, '^([^/?]*)', 1)), '^(www|m)\.', ''), ':(80|443)$', '')
            || regexp_replace(regexp_replace(regexp_replace(regexp_replace(u, '^[^/?]*', ''), '([?&])(utm_[a-z]+|ref|fbclid|gclid|sessionid)=[^&]*(&|$)', '\1', 'g'), '[?&]+$', ''), '/+$', '') END AS url
          FROM p),
        ask AS (
          SELECT 2 * p + 1 AS record_id, url, CASE WHEN p % 7 = 3 THEN 4 * p - 1 ELSE 4 * p + 2 END AS ts,
            CASE WHEN p % 5 = 4 THEN 'w-' || tag ELSE tag END AS etag FROM c),
        got AS (
          SELECT a.*, b.p AS bp, b.tag AS btag, b.bytes AS bbytes
          FROM ask a ASOF LEFT JOIN (SELECT *, 4 * p AS at FROM c) b ON a.url = b.url AND a.ts > b.at)
        SELECT record_id, url AS canonical_url, 2 * bp AS resolved_id,
          CASE WHEN bp IS NULL THEN 'orphan' WHEN etag = btag THEN 'resolved' ELSE 'validator_mismatch' END AS status,
          CASE WHEN etag = btag THEN CAST(bbytes AS VARCHAR) END AS content_length,
          CASE WHEN etag = btag THEN etag END AS etag,
          CASE WHEN etag = btag THEN CAST(ts AS VARCHAR) END AS date
        FROM got""",
}
