"""Packing: concatenate the token ids of all documents and cut them into windows of fixed length.

Pass 1 encodes each document once, appends the end id and stages the ids with each task's running offset. The totals
of the tasks (one number for each partition, however many documents there are) are summed up to a base offset.
Pass 2 reads the staged ids and cuts each document at multiples of the window; no row is shuffled or sorted.
Windows that lie inside one staged file are complete where they are read; those that span files leave as boundary
records, which one small aggregation joins. Only the last sequence of all may be shorter than the window.

Defined results: a null text is empty, and an empty text holds the end id alone. Repeated rows and null doc_ids are
documents of their own. An empty table has no pieces. Other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import accumulate

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linkveil.llm.arrow import narrow, slices
from linkveil.llm.tokens import default_path, encoder
from linkveil.runtime import ship, stage

STAGED = "part int, offset long, doc_id long, n long, ids binary, width int"
PIECES = "doc_id long, start long, length long, ids binary, doc_tokens long, sequence_id long, offset long"


def _encode(path: str, mode: str, end_id: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own, part, offset = encoder(path, mode), TaskContext.get().partitionId(), 0
        width = own.dtype.itemsize
        for batch in slices(batches, limit=2 << 20):
            flat, n = own.encode_array(batch.column("text"), end_id)
            upto = np.concatenate([[0], np.cumsum(n)])
            ids = pa.Array.from_buffers(pa.binary(), len(n), [None, pa.py_buffer((upto * width).astype(np.int32)), pa.py_buffer(flat)])
            same = [pa.array(np.full(len(n), x, np.int32)) for x in (part, width)]
            yield pa.RecordBatch.from_arrays([same[0], pa.array(offset + upto[:-1]), batch.column("doc_id"), pa.array(n), ids, same[1]], ["part", "offset", "doc_id", "n", "ids", "width"])
            offset += int(upto[-1])

    return run


def encode_documents(docs: DataFrame, tokenizer: str | None = None, mode: str = "byte", end_id: int = 0) -> DataFrame:
    """Pass 1: staged ids of each document, with the offset inside its partition."""
    ship(docs.sparkSession)
    path = tokenizer or default_path("byte_bpe_50k.json")
    return stage(narrow(docs, doc_id="doc_id", text="text").mapInArrow(_encode(path, mode, end_id), STAGED), "token_ids")


def base_offsets(staged: DataFrame) -> dict[int, int]:
    """Ids before each partition; one entry for each task that encoded, which doesn't depend on the documents."""
    totals = sorted((r[0], r[1]) for r in staged.groupBy("part").agg(F.sum("n")).collect())
    return dict(zip([p for p, _ in totals], accumulate([n for _, n in totals], initial=0), strict=False))


def _wide(ids: bytes, width: int) -> np.ndarray:
    return np.frombuffer(ids, f"<u{width}").astype("<u4", copy=False)


def cut(staged: DataFrame, window: int = 1024) -> DataFrame:
    """Pass 2: a row for each piece of a document, ids as little-endian unsigned 32-bit integers."""
    base = staged.sparkSession.sparkContext.broadcast(base_offsets(staged))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, "ids"):
            rows = []
            for part, offset, doc, n, ids, width in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                at, wide = base.value[part] + offset, _wide(ids, width)
                edges = [0, *range(window - at % window, n, window), n]
                for a, b in zip(edges, edges[1:], strict=False):
                    rows.append((doc, a, b - a, wide[a:b].tobytes(), n, (at + a) // window, (at + a) % window))
            if rows:
                kinds = (pa.int64(), pa.int64(), pa.int64(), pa.binary(), pa.int64(), pa.int64(), pa.int64())
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], ["doc_id", "start", "length", "ids", "doc_tokens", "sequence_id", "offset"])

    return staged.mapInArrow(run, PIECES)


def pack(docs: DataFrame, tokenizer: str | None = None, mode: str = "byte", end_id: int = 0, window: int = 1024) -> DataFrame:
    """Pieces of all documents in the windows they were cut into."""
    return cut(encode_documents(docs, tokenizer, mode, end_id), window)


def sequences(staged: DataFrame, window: int = 1024, pad_id: int | None = None) -> DataFrame:
    """Columns sequence_id, ids (binary, 32-bit), n_tokens: whole windows, the last one padded if ``pad_id`` is given.

    Runs of consecutive offsets become whole windows in the task that reads them; what is left at either end of a run
    is a boundary record, at most two for each run, and those of one window are joined by an aggregation.
    """
    base = staged.sparkSession.sparkContext.broadcast(base_offsets(staged))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def out(rows):
            return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), (pa.int64(), pa.int64(), pa.binary()), strict=True)], ["sequence_id", "offset", "ids"])

        first, held = 0, b""
        for batch in slices(batches, "ids"):
            rows = []
            for part, offset, _, _, ids, width in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                at = base.value[part] + offset
                if held and at != first + len(held) // 4:
                    rows.append((first // window, first % window, held))
                    held = b""
                if not held:
                    first = at
                held += _wide(ids, width).tobytes()
                while len(held) // 4 >= window - first % window:
                    k = window - first % window
                    rows.append((first // window, first % window, held[: 4 * k]))
                    held, first = held[4 * k :], first + k
            if rows:
                yield out(rows)
        if held:
            yield out([(first // window, first % window, held)])

    found = staged.mapInArrow(run, "sequence_id long, offset long, ids binary")
    whole = found.where(F.length("ids") == 4 * window).select("sequence_id", "ids")
    parts = found.where(F.length("ids") < 4 * window).groupBy("sequence_id").agg(F.sort_array(F.collect_list(F.struct("offset", "ids"))).alias("x"))
    joined = parts.select("sequence_id", F.aggregate("x", F.lit(b""), lambda a, x: F.concat(a, x["ids"])).alias("ids"))
    result = whole.unionByName(joined).withColumn("n_tokens", (F.length("ids") / 4).cast("long"))
    if pad_id is None:
        return result
    pad = pad_id.to_bytes(4, "little")
    return result.withColumn("ids", F.concat("ids", F.expr(f"unhex(repeat('{pad.hex()}', cast({window} - n_tokens as int)))")))
