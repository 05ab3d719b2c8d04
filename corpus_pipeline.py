"""Five stages over a corpus, each written as Parquet and read again as the next one's documents.

The session reads few texts at a time from the first stage on, as each stage's result is read when it is written.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from linkveil.llm import langid, lines, packing, secrets, simhash
from linkveil.runtime import bounded_broadcast, keep_batches_small, stage

Stage = Callable[[SparkSession, DataFrame, str], DataFrame]


def _without(docs: DataFrame, gone: DataFrame, broadcast_ids: int = 200_000) -> DataFrame:
    """Rows of ``docs`` whose doc_id isn't in ``gone``; rows without a doc_id can't be named there and stay.

    Few ids, as counted, go to every task, so that no text is shuffled; more are joined by a shuffle.
    """
    ids = stage(gone.select("doc_id").distinct(), "gone")
    return docs.join(bounded_broadcast(ids, ids.count(), broadcast_ids), "doc_id", "left_anti").select(docs.columns)


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents go if no row of their doc_id has a language that can be told."""
    keep_batches_small(spark)
    found = langid.identify_documents(docs).groupBy(F.col("key").alias("doc_id")).agg(F.bool_or("kept").alias("kept"))
    return _without(docs, found.where("not kept"))


def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every document stays, without the lines that a smaller doc_id holds."""
    keep_batches_small(spark)
    return lines.dedup_table(docs)


def simhash_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies stays, the one of the smallest doc_id; five-word shingles, similarity 0.8."""
    keep_batches_small(spark)
    return _without(docs, simhash.similar_documents(docs, words=5, similarity=0.8).where("doc_id != component_id"))


def secret_scan(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every secret found is replaced in the text."""
    keep_batches_small(spark)
    return secrets.redact_table(docs)


def pack_windows(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The pieces of the documents in windows of 1024 ids."""
    keep_batches_small(spark)
    found = packing.pack(docs, end_id=0, window=1024)
    return found.select("doc_id", "start", "length", F.crc32("ids").alias("ids_crc32"), "doc_tokens", "sequence_id", "offset")


STAGES: list[tuple[str, Stage]] = [
    ("language_id", language_id),
    ("line_dedup", line_dedup),
    ("simhash_dedup", simhash_dedup),
    ("secret_scan", secret_scan),
    ("pack_windows", pack_windows),
]

#: Language models, similarity components and token ids can't be expressed in SQL; tests/llm compares run() with a plain version.
ORACLE_SQL: str | None = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the documents of ``sf_dir``."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, step in STAGES[:-1]:
        docs = stage(step(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
