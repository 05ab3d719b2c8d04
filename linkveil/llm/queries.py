"""The queries of the operators of this subpackage, and SQL for those that SQL can express."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from linkveil.llm import htmltext, langid, lines, orcstore, packing, pieces, quality, secrets, simhash, vectors


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Language of every document, with its confidence and whether it is kept."""
    found = langid.identify_documents(_table(spark, sf_dir, "documents"))
    return found.select(F.col("key").alias("doc_id"), "lang", F.round("confidence", 6).alias("confidence"), "kept")


def pages_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Language of every page by text, markup, address and host; the text model comes from the documents."""
    labelled = langid.document_rows(_table(spark, sf_dir, "documents")).withColumnRenamed("declared", "label")
    found = langid.identify(langid.page_rows(_table(spark, sf_dir, "pages")), langid.fit(labelled))
    return found.select(F.col("key").alias("page_id"), "lang", F.round("confidence", 6).alias("confidence"), "kept")


def op2_near_vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Embeddings of one label linked at a cosine of 0.98 or more."""
    return vectors.near_vectors(_table(spark, sf_dir, "embeddings"), 0.98)


def op3_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document without the lines that a smaller doc_id holds."""
    found = lines.dedup_lines(_table(spark, sf_dir, "documents"), 10)
    return found.select("doc_id", "n_lines", "n_dropped", F.sha2("text", 256).alias("kept_sha256"))


def op4_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Secrets of every document: base kinds and spans of high entropy."""
    found = secrets.scan_secrets(_table(spark, sf_dir, "documents"))
    return found.select("doc_id", "n_assign", "n_access", "n_hex", F.sha2("base_spans", 256).alias("base_sha256"), "spans")


def op5_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Fingerprint of every document and the component of its links."""
    found = simhash.near_duplicates(_table(spark, sf_dir, "documents"), radius=2, words=3)
    return found.select("doc_id", simhash.hex_digits(F.col("fp")).alias("fingerprint"), "component_id")


def op6_piece_encoding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Piece ids of every document, decoded again."""
    decoded = pieces.decode_pieces(pieces.encode_pieces(_table(spark, sf_dir, "documents")))
    same = F.crc32(F.encode("text", "utf-8")) == F.col("text_crc32")
    return decoded.select("doc_id", "n_tokens", F.crc32("ids").alias("ids_crc32"), F.sha2("text", 256).alias("text_sha256"), same.alias("round_trip"))


def op7_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every piece of every document in windows of 1024 ids."""
    found = packing.pack(_table(spark, sf_dir, "documents"), end_id=0, window=1024)
    return found.select("doc_id", "start", "length", F.crc32("ids").alias("ids_crc32"), "doc_tokens", "sequence_id", "offset")


def op8_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Token ids written to ORC files and read back."""
    return orcstore.with_crc(orcstore.store(_table(spark, sf_dir, "documents"), end_id=2))


def op9_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Counts, fixed rules and the outlier verdict of every document."""
    found = quality.judge(_table(spark, sf_dir, "documents"))
    return found.select("doc_id", *quality.COUNTS, "base_failed", "kept", F.round("distance", 6).alias("distance"))


def op10_main_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Main text of every page."""
    return htmltext.extract(_table(spark, sf_dir, "pages")).withColumn("n_chars", F.length("text").cast("long"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f
    for f in (op1_language_id, op2_near_vectors, op3_line_dedup, op4_secret_scan, op5_simhash, op6_piece_encoding, op7_packing, op8_token_files, op9_quality_rules, op10_main_text, pages_language_id)
}

ORACLE_SQL: dict[str, str] = {
    "op2_near_vectors": """
WITH RECURSIVE v AS (
  SELECT vec_id, label, list_transform(embedding, lambda x: CAST(x AS DOUBLE)) AS e FROM embeddings WHERE label IS NOT NULL AND embedding IS NOT NULL
), ok AS (
  SELECT vec_id, label, e, sqrt(list_sum(list_transform(e, lambda x: x * x))) AS norm FROM v
  WHERE len(list_filter(e, lambda x: x IS NULL OR isnan(x) OR isinf(x))) = 0 AND len(list_filter(e, lambda x: x <> 0)) > 0
), links AS (
  SELECT a.vec_id AS a, b.vec_id AS b FROM ok a JOIN ok b ON a.label = b.label AND a.vec_id <> b.vec_id AND len(a.e) = len(b.e)
  WHERE list_dot_product(a.e, b.e) / (a.norm * b.norm) >= 0.98
), reach(a, b) AS (
  SELECT a, b FROM links UNION SELECT reach.a, links.b FROM reach JOIN links ON reach.b = links.a
)
SELECT vec_id, (SELECT count(*) FROM links WHERE links.a = vec_id) AS n_links,
  least(vec_id, coalesce((SELECT min(b) FROM reach WHERE reach.a = vec_id), vec_id)) AS component_id,
  vec_id = least(vec_id, coalesce((SELECT min(b) FROM reach WHERE reach.a = vec_id), vec_id)) AS kept
FROM embeddings
""",
    "op3_line_dedup": r"""
WITH raw AS (
  SELECT doc_id, unnest(string_split(coalesce(text, ''), chr(10))) AS line, generate_subscripts(string_split(coalesce(text, ''), chr(10)), 1) AS i FROM documents
), keyed AS (
  SELECT doc_id, i, line, translate(regexp_replace(line, '^[\x20\x09-\x0D]+|[\x20\x09-\x0D]+$', '', 'g'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS k FROM raw
), owner AS (
  SELECT k, min(doc_id) AS o FROM keyed WHERE length(k) >= 10 GROUP BY k HAVING count(DISTINCT doc_id) >= 2
), judged AS (
  SELECT doc_id, i, line, o IS NOT NULL AND o <> doc_id AS gone FROM keyed LEFT JOIN owner USING (k)
)
SELECT doc_id, count(*) AS n_lines, count(*) FILTER (gone) AS n_dropped,
  sha256(coalesce(string_agg(line, chr(10) ORDER BY i) FILTER (NOT gone), '')) AS kept_sha256
FROM judged GROUP BY doc_id
""",
}
