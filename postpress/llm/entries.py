"""Queries of the training-data operators, over whole tables with production parameters, and their SQL."""

from __future__ import annotations

import corpus_pipeline
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import ann, bpe, license, mixing, ordermin, pii, quality, suffix, tokenfile, warc
from .common import table, vocabulary


def op1_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Exact licence phrases and notices within their edits, for every document."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return license.scan_documents(docs).drop("spans")


def op2_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents mixed to targets by source; words that the mix takes of each."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "source")
    made = mixing.mix(docs, ["doc_id", "source"])
    rows = [([s], made.sizes[s], float(t)) for s, t in made.targets.items()]
    sources = spark.createDataFrame(rows, "member array<string>, source_size long, target double")
    sources = F.broadcast(sources) if len(rows) <= mixing.SMALL_PLAN else sources
    out = made.documents.join(sources, F.col("_pattern").eqNullSafe(F.col("member")), "left")
    return out.select("d.doc_id", F.col("_size").alias("size"), "source_size", "target", (F.col("_size") * F.col("_copies")).alias("taken"))


def op3_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Counts, base verdict and verdict of the quality rules for every document."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return quality.judge(docs).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


def op4_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Personal data of every document, by the base patterns and the field."""
    return pii.find(table(spark, sf_dir, "documents").select("doc_id", "text"))


def op5_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents' ids written as bit-plane files in doc_id order and read back."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return tokenfile.round_trip(docs, vocabulary("word_bpe_49k.json")).select("doc_id", "start", "n_tokens", "ids_crc32")


def op6_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents encoded by backtracking and decoded by the offset table."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return bpe.encode_digests(docs, vocabulary("byte_bpe_50k.json"))


def op7_prefix_forest(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The 20 nearest rows found for each row whose id is divisible by 20."""
    return ann.search(table(spark, sf_dir, "embeddings").select("vec_id", "embedding"))


def op8_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bytes of every document less all 200-byte strings that occur elsewhere."""
    return suffix.remove_repeats(table(spark, sf_dir, "documents").select("doc_id", "text"))


def op9_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every page written to WARC archives and read back."""
    pages = table(spark, sf_dir, "pages").select("page_id", "url", "html")
    return warc.round_trip(pages).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


def op10_order_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The near-duplicate class of every document."""
    return ordermin.classes(table(spark, sf_dir, "documents").select("doc_id", "text"))


def _quality_sql() -> str:
    stops = ", ".join("'" + w + "'" for w in sorted({w for ws in quality.STOP_WORDS.values() for w in ws}))
    chars = "' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)"
    return rf"""
WITH d AS (SELECT doc_id, coalesce(text, '') AS t FROM documents),
w AS (SELECT doc_id, t, regexp_extract_all(t, '[^\x20\x09-\x0D]+') AS ws FROM d),
pos AS (SELECT doc_id, unnest(range(1, len(ws) - 1)) AS p, ws FROM w WHERE len(ws) >= 3),
win AS (SELECT doc_id, p, ws[p] || ' ' || ws[p + 1] || ' ' || ws[p + 2] AS x FROM pos),
rep AS (SELECT doc_id, p, count(*) OVER (PARTITION BY doc_id, x) AS c FROM win),
cov AS (SELECT doc_id, count(DISTINCT p + k) AS n FROM rep, (VALUES (0), (1), (2)) AS o(k) WHERE c > 1 GROUP BY doc_id),
ln AS (SELECT doc_id, unnest(string_split(t, chr(10))) AS l FROM d),
ll AS (SELECT doc_id, count(*) AS n_lines, count(*) - count(DISTINCT l) AS dup FROM ln WHERE translate(l, {chars}, '') <> '' GROUP BY doc_id),
m AS (
  SELECT w.doc_id, len(ws)::BIGINT AS n_words, length(translate(t, {chars}, ''))::BIGINT AS word_chars,
    (length(t) - length(translate(t, '{quality.SYMBOLS}', '')))::BIGINT AS n_symbols,
    coalesce(ll.dup, 0)::BIGINT AS n_dup_lines, coalesce(cov.n, 0)::BIGINT AS n_repeat_words, coalesce(ll.n_lines, 0)::BIGINT AS n_lines,
    len(list_filter(ws, lambda v: lower(translate(v, '.,;:!?"''()', '')) IN ({stops})))::BIGINT AS n_stop
  FROM w LEFT JOIN cov USING (doc_id) LEFT JOIN ll USING (doc_id)),
v AS (SELECT *, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed FROM m)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
  NOT (base_failed OR 100 * n_symbols > 50 * n_words OR 100 * word_chars < 200 * n_words OR 100 * word_chars > 1500 * n_words
    OR 100 * n_dup_lines > 50 * n_lines OR (100 * n_stop < 2 * n_words AND n_words >= 50)) AS kept
FROM v"""


_WARC_SQL = """
WITH p AS (SELECT page_id, strlen(coalesce(html, ''))::BIGINT AS n, sha1(coalesce(html, '')) AS h FROM pages),
g AS (SELECT *, max(page_id) OVER (PARTITION BY h, n) AS keep FROM p)
SELECT page_id, n AS payload_bytes, h AS payload_digest,
  CASE WHEN n >= 1000 AND keep <> page_id THEN 'revisit' ELSE 'response' END AS record_type,
  CASE WHEN n >= 1000 AND keep <> page_id THEN keep END AS refers_to
FROM g"""


OPERATORS = (op1_license_scan, op2_mixing, op3_quality_rules, op4_pii, op5_token_files, op6_bpe, op7_prefix_forest, op8_suffix_dedup, op9_warc, op10_order_minhash)


def queries() -> dict:
    return {f.__name__: f for f in OPERATORS} | {"pipeline": corpus_pipeline.run}


def oracle_sql() -> dict[str, str]:
    return {"op3_quality_rules": _quality_sql(), "op9_warc": _WARC_SQL}
