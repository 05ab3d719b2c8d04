"""Token-id output: ORC files in ascending doc_id order.

Integer columns are run-length encoded by the format; stripes, row indexes and a Bloom filter on doc_id let readers split a
file by stripe and skip stripes and row groups by metadata. Texts are range-partitioned by doc_id, and by a hash of the text too where
one doc_id, or none, has more than a hundredth of the rows, and sorted within each partition before they are encoded; a partition's files hold
a range of doc_ids and encoding happens once.
The ids before a document follow from the totals of the partitions, which are read from a narrow column of the files.

Defined results: null doc_ids come first; rows of equal doc_id stand side by side in the order of a hash of their texts. A null
or empty text holds the end id alone. An empty table writes an empty file. Other columns are ignored.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from itertools import accumulate

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from linkveil.llm.arrow import narrow, slices
from linkveil.llm.tokens import default_path, encoder
from linkveil.runtime import new_path, ship

SCHEMA = "doc_id long, n_tokens long, part int, offset long, ids array<int>"


def _encode(path: str, mode: str, end_id: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own, part, offset = encoder(path, mode), TaskContext.get().partitionId(), 0
        for batch in slices(batches, limit=2 << 20):
            flat, n = own.encode_array(batch.column("text"), end_id)
            upto = np.concatenate([[0], np.cumsum(n)])
            lists = pa.ListArray.from_arrays(pa.array(upto.astype(np.int32)), pa.array(flat.astype(np.int32)))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(n), pa.array(np.full(len(n), part, np.int32)), pa.array(offset + upto[:-1]), lists], ["doc_id", "n_tokens", "part", "offset", "ids"])
            offset += int(upto[-1])

    return run


def write_tokens(docs: DataFrame, path: str, tokenizer: str | None = None, mode: str = "word", end_id: int = 2, stripe_bytes: int = 32 << 20, index_stride: int = 1000, compression: str = "zstd") -> None:
    """Encode every text and write (doc_id, n_tokens, part, offset, ids) to ORC files under ``path``."""
    ship(docs.sparkSession)
    rows, order = narrow(docs, doc_id="doc_id", text="text"), [F.col("doc_id"), F.xxhash64("text")]
    total, most = rows.groupBy("doc_id").count().agg(F.sum("count"), F.max("count")).first()
    # ranges are found by a sample; it reads the texts only where one doc_id would fill ranges of its own
    spread = (most or 0) * 100 > (total or 0)
    ordered = rows.repartitionByRange(*order[: 2 if spread else 1]).sortWithinPartitions(*order, "text")
    encoded = ordered.mapInArrow(_encode(tokenizer or default_path("word_bpe_49k.json"), mode, end_id), SCHEMA)
    options = {"compression": compression, "orc.stripe.size": stripe_bytes, "orc.row.index.stride": index_stride, "orc.bloom.filter.columns": "doc_id", "orc.bloom.filter.fpp": 0.01}
    encoded.write.options(**options).orc(path)


def read_tokens(spark: SparkSession, path: str, doc_ids: list[int] | None = None) -> DataFrame:
    """Columns doc_id, start, n_tokens, ids; ``doc_ids`` is pushed down to stripe statistics and Bloom filters."""
    files = spark.read.schema(SCHEMA).orc(path)
    totals = sorted((r[0], r[1]) for r in files.groupBy("part").agg(F.sum("n_tokens")).collect())  # one row a partition
    base = list(zip([p for p, _ in totals], accumulate([n for _, n in totals], initial=0), strict=False))
    bases = spark.createDataFrame(base, "part int, base long")
    if doc_ids is not None:
        files = files.where(F.col("doc_id").isin(doc_ids))
    return files.join(F.broadcast(bases), "part").select("doc_id", (F.col("base") + F.col("offset")).alias("start"), "n_tokens", "ids")


def with_crc(tokens: DataFrame) -> DataFrame:
    """Columns doc_id, start, n_tokens, ids_crc32: the checksum of the ids as little-endian 32-bit integers."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            lists = batch.column("ids")
            flat, bounds = memoryview(lists.values.to_numpy().astype("<i4", copy=False)).cast("B"), lists.offsets.to_pylist()
            crc = [zlib.crc32(flat[4 * a : 4 * b]) for a, b in zip(bounds, bounds[1:], strict=False)]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("start"), batch.column("n_tokens"), pa.array(crc, pa.int64())], ["doc_id", "start", "n_tokens", "ids_crc32"])

    return tokens.mapInArrow(run, "doc_id long, start long, n_tokens long, ids_crc32 long")


def store(docs: DataFrame, path: str | None = None, **options) -> DataFrame:
    """Write the ids and read them back from the files."""
    path = path or new_path(docs.sparkSession, "token_files")
    write_tokens(docs, path, **options)
    return read_tokens(docs.sparkSession, path)
