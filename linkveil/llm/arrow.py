"""Small helpers for functions that run on Arrow batches in Python workers."""

from __future__ import annotations

import ctypes
from collections.abc import Iterable, Iterator

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: ASCII white space as the operators define it: space and 0x09 to 0x0D.
WHITE = " \t\n\x0b\x0c\r"
WHITE_BYTES = WHITE.encode()


def tidy() -> None:
    """Give freed memory back to the system: idle workers stay, their buffers needn't."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # of the GNU library only
    if trim:
        trim(0)


def slices(batches: Iterable[pa.RecordBatch], column: str = "text", limit: int = 2 << 20) -> Iterator[pa.RecordBatch]:
    """Cut batches into slices of about ``limit`` bytes of ``column``; a single longer row stays whole."""
    for batch in batches:
        if not batch.num_rows:
            continue
        sizes = pc.fill_null(pc.binary_length(batch.column(column)), 0).to_pylist()
        first = held = 0
        for i, size in enumerate(sizes):
            if held and held + size > limit:
                yield batch.slice(first, i - first)
                first, held = i, 0
            held += size
        yield batch.slice(first)
    tidy()


def carried(docs: DataFrame) -> DataFrame:
    """doc_id and text, and all other columns in one struct ``rest`` that a function on batches hands on unread."""
    others = [F.col(f"`{c}`") for c in docs.columns if c not in ("doc_id", "text")]
    return docs.select("doc_id", "text", F.struct(F.lit(0).alias("_"), *others).alias("rest"))


def restored(found: DataFrame, docs: DataFrame, text: str = "text") -> DataFrame:
    """The columns of ``docs`` again, in order, with the new text and, if there is one, its n_chars."""
    new = {"text": F.col(text), "n_chars": F.char_length(text).cast("long"), "doc_id": F.col("doc_id")}
    return found.select(*[new[c].alias(c) if c in new else F.col(f"rest.`{c}`").alias(c) for c in docs.columns])


def narrow(df: DataFrame, **columns: str) -> DataFrame:
    """Only the columns an operator needs, under its own names, whatever others the table has."""
    return df.select(*[F.col(f"`{old}`").alias(new) for new, old in columns.items()])
