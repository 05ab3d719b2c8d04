"""Line dedup: a sharded minimal perfect hash over all distinct line hashes, probed by the documents.

A line's key is the line without ASCII white space at its ends and with A-Z lower-cased. Every key of at least
``min_chars`` code points that stands in two documents or more keeps its lines only in the smallest doc_id.

1. Each document gives the 128-bit hash of each of its distinct keys; one aggregation with map-side combine
   gives, for each hash, the smallest doc_id and the number of documents.
2. Hashes are dealt to shards of bounded size. Each shard becomes one minimal perfect hash (levels of bit arrays) that
   indexes two compact arrays: a fingerprint of 16 bits and a count of 8 bits, which stops at 255. A third array holds the
   owner's doc_id for the places whose count is two or more. That is about 4 bytes a line and 8 more for a repeated one.
3. Documents probe the arrays: a line goes if its count is two or more and it belongs to another document. While all shards together
   stay within ``broadcast_bytes`` every task gets them; beyond that the hashes, never the lines, travel to the shards, shards
   with many probes being copied to several tasks. Every hash that is probed is indexed, so the fingerprint is a check only.

Defined results: a null or empty text is one empty line. A null doc_id sorts after all others; rows of equal
doc_id are one document, so a repeated row loses no line to its twin. An empty table gives an empty table.
Other columns, whatever their names, are ignored.
"""

from __future__ import annotations

import io
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from linkveil.llm.arrow import WHITE_BYTES, carried, narrow, restored, slices
from linkveil.runtime import bounded_broadcast, ship, stage

NO_ID = 2**63 - 1
MASK = np.uint64(0xFFFFFFFFFFFFFFFF)


def line_keys(text: str, min_chars: int) -> list[bytes | None]:
    """A key for every line, None where it is too short to count."""
    keys = [line.strip(WHITE_BYTES).lower() for line in text.encode().split(b"\n")]
    return [k if len(k) >= 4 * min_chars or (len(k) >= min_chars and len(k.decode()) >= min_chars) else None for k in keys]


def hashes(keys: list[bytes]) -> np.ndarray:
    """Two 64-bit halves of each key's hash, as signed integers; shape (n, 2)."""
    return np.frombuffer(b"".join(map(xxhash.xxh3_128_digest, keys)), "<i8").reshape(-1, 2)


def _mix(x: np.ndarray, salt: int) -> np.ndarray:
    x = x + np.uint64((salt * 0x9E3779B97F4A7C15 + 0x632BE59BD9B4E019) & 0xFFFFFFFFFFFFFFFF)
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


class LineIndex:
    """Minimal perfect hash over distinct (h1, h2) with fingerprint and count arrays in its order, and the owners of repeated ones."""

    def __init__(self, sizes: np.ndarray, words: np.ndarray, fingerprint: np.ndarray, owner: np.ndarray, count: np.ndarray):
        self.sizes, self.words, self.fingerprint, self.owner, self.count = sizes, words, fingerprint, owner, count
        self.repeats = np.cumsum(count > 1, dtype=np.int32)
        self.first = np.concatenate([[0], np.cumsum((sizes + 63) // 64)])
        self.before = np.concatenate([[0], np.cumsum(np.bitwise_count(words), dtype=np.int64)])

    @staticmethod
    def build(h: np.ndarray, owner: np.ndarray, count: np.ndarray, gamma: float = 2.0) -> LineIndex:
        u = np.ascontiguousarray(h).view(np.uint64)
        left, sizes, words, order = np.arange(len(u)), [], [], []
        for level in range(200):
            if not len(left):
                break
            size = max(64, int(gamma * len(left)))
            at = LineIndex._slot(u[left], level, size)
            alone = np.bincount(at, minlength=size)[at] == 1
            bits = np.zeros((size + 63) // 64 * 64, bool)
            bits[at[alone]] = True
            words.append(np.packbits(bits, bitorder="little").view(np.uint64))
            sizes.append(size)
            order.append(left[alone][np.argsort(at[alone])])
            left = left[~alone]
        else:
            raise ValueError("line hashes of a shard aren't distinct")
        order = np.concatenate(order) if order else np.zeros(0, np.int64)
        flat = np.concatenate(words) if words else np.zeros(0, np.uint64)
        short = np.minimum(count[order], 255).astype(np.uint8)
        return LineIndex(np.array(sizes, np.int64), flat, u[order, 1].astype(np.uint16), owner[order][short > 1], short)

    @staticmethod
    def _slot(u: np.ndarray, level: int, size: int) -> np.ndarray:
        return ((_mix(u[:, 0], 2 * level) ^ _mix(u[:, 1], 2 * level + 1)) % np.uint64(size)).astype(np.int64)

    def find(self, h: np.ndarray) -> np.ndarray:
        """Place of each hash in the arrays, -1 where it isn't indexed."""
        u = np.ascontiguousarray(h).view(np.uint64)
        place, open_ = np.full(len(u), -1, np.int64), np.arange(len(u))
        for level, size in enumerate(self.sizes):
            if not len(open_):
                break
            at = self._slot(u[open_], level, int(size))
            word, bit = self.first[level] + at // 64, (at % 64).astype(np.uint64)
            hit = (self.words[word] >> bit) & np.uint64(1) == 1
            below = np.bitwise_count(self.words[word[hit]] & ((np.uint64(1) << bit[hit]) - np.uint64(1)))
            place[open_[hit]] = self.before[word[hit]] + below
            open_ = open_[~hit]
        found = place >= 0
        place[found] = np.where(self.fingerprint[place[found]] == u[found, 1].astype(np.uint16), place[found], -1)
        return place

    def foreign(self, h: np.ndarray, doc: np.ndarray) -> np.ndarray:
        """Whether each hash stands in two documents or more, of which another one is the smallest."""
        place = self.find(h)
        gone = np.zeros(len(place), bool)
        if len(self.owner):
            again = np.flatnonzero((place >= 0) & (self.count[place] > 1))
            gone[again] = self.owner[self.repeats[place[again]] - 1] != doc[again]
        return gone

    def to_bytes(self) -> bytes:
        out = io.BytesIO()
        np.savez(out, sizes=self.sizes, words=self.words, fingerprint=self.fingerprint, owner=self.owner, count=self.count)
        return out.getvalue()

    @staticmethod
    def from_bytes(blob: bytes) -> LineIndex:
        with np.load(io.BytesIO(blob)) as x:
            return LineIndex(*(x[k] for k in ("sizes", "words", "fingerprint", "owner", "count")))


def _key_hashes(min_chars: int):
    """Hashes of the distinct keys of every row, with its doc_id and, if rows have one, their text_key."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            keys, n = [], []
            for text in batch.column("text").to_pylist():
                own = {k for k in line_keys(text or "", min_chars) if k is not None}
                keys += own
                n.append(len(own))
            h = hashes(keys)
            docs = [NO_ID if x is None else x for x in batch.column("doc_id").to_pylist()]
            of = {"h1": np.ascontiguousarray(h[:, 0]), "h2": np.ascontiguousarray(h[:, 1]), "doc_id": np.repeat(np.array(docs, np.int64), n)}
            if "text_key" in batch.schema.names:
                of["text_key"] = np.repeat(batch.column("text_key").to_numpy(), n)
            yield pa.RecordBatch.from_pydict({k: pa.array(v, pa.int64()) for k, v in of.items()})

    return run


def distinct_hashes(docs: DataFrame, min_chars: int = 10) -> DataFrame:
    """Columns h1, h2, owner (smallest doc_id), docs: all distinct keys. Rows of one doc_id are one document."""
    ship(docs.sparkSession)
    own = narrow(docs, doc_id="doc_id", text="text").mapInArrow(_key_hashes(min_chars), "h1 long, h2 long, doc_id long")
    seen = own.groupBy("h1", "h2").agg(F.min("doc_id").alias("owner"), F.max("doc_id").alias("last"), F.count("*").alias("rows"))
    return seen.select("h1", "h2", "owner", F.when(F.col("owner") < F.col("last"), F.col("rows")).otherwise(1).alias("docs"))


def build_shards(distinct: DataFrame, shards: int) -> DataFrame:
    """Columns shard, probes (at least: how many documents will find something here), index (binary)."""

    def build(table: pa.Table) -> pa.Table:
        h = np.column_stack([table["h1"].to_numpy(), table["h2"].to_numpy()])
        count = table["docs"].to_numpy()
        index = LineIndex.build(h, table["owner"].to_numpy(), count).to_bytes()
        return pa.table({"shard": pa.array([table["shard"][0].as_py()], pa.int64()), "probes": pa.array([int(count.sum())], pa.int64()), "index": pa.array([index], pa.binary())})

    dealt = distinct.withColumn("shard", F.expr(f"pmod(h1, {shards}L)"))
    return dealt.groupBy("shard").applyInArrow(build, "shard long, probes long, index binary")


def _strip(text: str, keys: list[bytes | None], gone: set[bytes]) -> tuple[str, int, int]:
    lines = text.split("\n")
    kept = [line for line, key in zip(lines, keys, strict=True) if key is None or key not in gone]
    return "\n".join(kept), len(lines), len(lines) - len(kept)


def _result(batch: pa.RecordBatch, found: list[tuple[str, int, int]]) -> pa.RecordBatch:
    text, lines, dropped = zip(*found, strict=True)
    columns = {"doc_id": batch.column("doc_id"), "text": pa.array(text, pa.string()), "n_lines": pa.array(lines, pa.int64()), "n_dropped": pa.array(dropped, pa.int64())}
    if "rest" in batch.schema.names:
        columns["rest"] = batch.column("rest")
    return pa.RecordBatch.from_arrays(list(columns.values()), list(columns))


def _schema(rows: DataFrame) -> T.StructType:
    fields = [T.StructField("doc_id", T.LongType()), T.StructField("text", T.StringType()), T.StructField("n_lines", T.LongType()), T.StructField("n_dropped", T.LongType())]
    return T.StructType(fields + [f for f in rows.schema.fields if f.name == "rest"])


def dedup_lines(docs: DataFrame, min_chars: int = 10, **options) -> DataFrame:
    """Columns doc_id, text (the lines that stay), n_lines (before), n_dropped; a row for every row of ``docs``."""
    return _dedup(narrow(docs, doc_id="doc_id", text="text"), min_chars, **options)


def dedup_table(docs: DataFrame, min_chars: int = 10, **options) -> DataFrame:
    """All rows and columns of ``docs``, its texts being the lines that stay and n_chars, if there is one, their length."""
    return restored(_dedup(carried(docs), min_chars, **options), docs)


def _dedup(rows: DataFrame, min_chars: int, shard_keys: int = 200_000, broadcast_bytes: int = 48 << 20, probes_per_task: int = 200_000) -> DataFrame:
    spark = rows.sparkSession
    distinct = stage(distinct_hashes(rows, min_chars), "distinct_lines")
    total = distinct.count()
    shards = max(1, -(-total // shard_keys))
    index = stage(build_shards(distinct, shards), "line_index")
    size = index.agg(F.coalesce(F.sum(F.length("index")), F.lit(0))).first()[0]
    if size <= broadcast_bytes:
        blobs = spark.sparkContext.broadcast({r["shard"]: bytes(r["index"]) for r in index.select("shard", "index").collect()})
        return rows.mapInArrow(_probe_all(blobs, shards, min_chars), _schema(rows))
    return _probe_shards(rows, index, shards, min_chars, probes_per_task)


def _probe_all(blobs, shards: int, min_chars: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        index = {k: LineIndex.from_bytes(x) for k, x in blobs.value.items()}
        for batch in slices(batches):
            docs = [NO_ID if x is None else x for x in batch.column("doc_id").to_pylist()]
            texts = [x or "" for x in batch.column("text").to_pylist()]
            keys = [line_keys(text, min_chars) for text in texts]
            own = [list({k for k in ks if k is not None}) for ks in keys]
            flat = [k for ks in own for k in ks]
            row = np.repeat(np.array(docs, np.int64), [len(ks) for ks in own])
            gone = _not_owned(index, hashes(flat), row, shards)
            at, found = 0, []
            for text, ks, mine in zip(texts, keys, own, strict=True):
                lost = {mine[i] for i in np.flatnonzero(gone[at : at + len(mine)])}
                at += len(mine)
                found.append(_strip(text, ks, lost))
            yield _result(batch, found)

    return run


def _not_owned(index: dict[int, LineIndex], h: np.ndarray, doc: np.ndarray, shards: int) -> np.ndarray:
    """Whether each probe's line is indexed and belongs to another document."""
    gone, shard = np.zeros(len(h), bool), np.mod(h[:, 0], shards)
    order = np.argsort(shard, kind="stable")
    for part in np.split(order, np.flatnonzero(np.diff(shard[order])) + 1):
        if len(part) and (own := index.get(int(shard[part[0]]))) is not None:
            gone[part] = own.foreign(h[part], doc[part])
    return gone


def _probe_shards(rows: DataFrame, index: DataFrame, shards: int, min_chars: int, probes_per_task: int) -> DataFrame:
    """Hashes travel to the shards; what each document loses travels back to it.

    What a text loses depends on its doc_id and its lines, so it travels under doc_id and a hash of the text: many rows of one doc_id,
    or of none, don't meet in one list.
    """
    hot = index.where(F.col("probes") > probes_per_task).select("shard", F.ceil(F.col("probes") / probes_per_task).alias("copies"))
    copied = index.withColumn("copies", F.greatest(F.lit(1), F.ceil(F.col("probes") / probes_per_task)))
    copied = copied.select("shard", F.explode(F.sequence(F.lit(0), (F.col("copies") - 1).cast("int"))).alias("copy"), "index")
    named = rows.withColumns({"text_key": F.xxhash64("text"), "key": F.coalesce("doc_id", F.lit(NO_ID))})
    probes = named.select("doc_id", "text", "text_key").mapInArrow(_key_hashes(min_chars), "h1 long, h2 long, doc_id long, text_key long")
    probes = probes.distinct().withColumn("shard", F.expr(f"pmod(h1, {shards}L)")).join(bounded_broadcast(hot, shards, 100_000), "shard", "left")
    probes = probes.withColumn("copy", F.pmod(F.xxhash64("doc_id", "text_key"), F.coalesce("copies", F.lit(1))).cast("int")).drop("copies")

    def probe(own: pa.Table, blob: pa.Table) -> pa.Table:
        h = np.column_stack([own["h1"].to_numpy(), own["h2"].to_numpy()]) if own.num_rows else np.zeros((0, 2), np.int64)
        doc = own["doc_id"].to_numpy()
        found = {blob["shard"][0].as_py(): LineIndex.from_bytes(blob["index"][0].as_py())} if blob.num_rows else {}
        keep = pa.array(_not_owned(found, h, doc, shards))
        return own.select(["doc_id", "text_key", "h1", "h2"]).filter(keep)

    lost = probes.groupBy("shard", "copy").cogroup(copied.groupBy("shard", "copy")).applyInArrow(probe, "doc_id long, text_key long, h1 long, h2 long")
    lost = lost.groupBy(F.col("doc_id").alias("key"), "text_key").agg(F.collect_list("h1").alias("h1"), F.collect_list("h2").alias("h2"))

    def apply(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            found = []
            for text, h1, h2 in zip(*(batch.column(c).to_pylist() for c in ("text", "h1", "h2")), strict=True):
                keys = line_keys(text or "", min_chars)
                own = list({k for k in keys if k is not None}) if h1 else []
                pairs = set(zip(h1 or [], h2 or [], strict=True))
                found.append(_strip(text or "", keys, {k for k, h in zip(own, hashes(own).tolist(), strict=True) if tuple(h) in pairs}))
            yield _result(batch, found)

    return named.join(lost, ["key", "text_key"], "left").select(*rows.columns, "h1", "h2").mapInArrow(apply, _schema(rows))
