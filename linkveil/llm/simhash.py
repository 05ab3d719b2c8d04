"""SimHash near-dedup: 64-bit fingerprints of word shingles, linked within a Hamming radius by vantage-point trees.

1. Each text gives one fingerprint: A-Z lower-cased, words between ASCII white space, shingles of ``words`` words
   joined by one blank, hashed with XXH64 (seed 42); a bit is set if more than half the hashes set it.
2. Only distinct fingerprints go on, so copies cost nothing. A vantage-point tree over a bounded sample of them
   (262144 at most, in the order of a hash) deals all of them to shards: a fingerprint lives in the leaf that its
   distances lead to, and also visits every leaf that the triangle inequality can't rule out within the radius.
3. In each shard a local tree over the residents answers all visitors exactly. Shards are cut to blocks of bounded size,
   residents by visitors, so no task holds an unbounded group. Each block emits a forest, not its pairs.
4. Components over these edges; the smallest doc_id of a component stays.

The pipeline's stage (``similar_documents``) links texts by a Jaccard similarity of 0.8, which is a dozen bits and more, a radius at which a
tree over 64 bits rules out next to nothing. So each set of shingles gets ten fingerprints, whose 16-bit codes are matched within one bit by
vantage-point trees of their own; pairs found so are compared by fingerprints, then by the sets themselves.

Defined results: a null or empty text has fingerprint zero, linked like any other. Rows of equal doc_id are all kept
or all dropped together; a null doc_id gets a component only if another document of the group has an id. An empty
table gives an empty table. Other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import repeat

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linkveil.llm.arrow import narrow, slices, tidy
from linkveil.llm.graph import connected_components, local_labels
from linkveil.runtime import bounded_broadcast, ship, stage

LANES = np.uint64(0x0101010101010101)


def majority(h: np.ndarray) -> int:
    """Bits that more than half of the 64-bit hashes set."""
    counts = np.zeros((8, 8), np.int64)  # [byte, bit]
    for first in range(0, len(h), 255 * 4096):
        part = h[first : first + 255 * 4096]
        rows = np.zeros(-(-len(part) // 255) * 255, np.uint64)
        rows[: len(part)] = part
        rows = rows.reshape(-1, 255)
        for bit in range(8):  # eight byte lanes are summed at once; 255 ones fit into a lane
            lanes = ((rows >> np.uint64(bit)) & LANES).sum(axis=1, dtype=np.uint64)
            counts[:, bit] += lanes.view(np.uint8).reshape(-1, 8).sum(axis=0, dtype=np.int64)
    return int(np.packbits((2 * counts > len(h)).ravel(), bitorder="little").view("<u8")[0])


def shingle_hashes(text: str | None, words: int) -> np.ndarray:
    """Hashes of all shingles of a text, in order; of the whole text if it has fewer words."""
    plain = b" ".join((text or "").encode().lower().split())
    if not plain:
        return np.zeros(0, np.uint64)
    blanks = np.flatnonzero(np.frombuffer(plain, np.uint8) == 32).tolist()
    starts, ends = [0, *(x + 1 for x in blanks)], [*blanks, len(plain)]
    shingles = [plain[a:b] for a, b in zip(starts, ends[words - 1 :], strict=False)] or [plain]
    return np.array(list(map(xxhash.xxh64_intdigest, shingles, repeat(42))), np.uint64)


def fingerprint(text: str | None, words: int = 3) -> int:
    """The unsigned fingerprint of one text."""
    h = shingle_hashes(text, words)
    return majority(h) if len(h) else 0


def fingerprints(docs: DataFrame, words: int = 3) -> DataFrame:
    """Columns doc_id, fp (the fingerprint's bits as a signed long), for every row."""
    ship(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            fp = np.array([fingerprint(x, words) for x in batch.column("text").to_pylist()], np.uint64)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(fp.view(np.int64))], ["doc_id", "fp"])

    return narrow(docs, doc_id="doc_id", text="text").mapInArrow(run, "doc_id long, fp long")


class VantageTree:
    """Splits points by their Hamming distance to a vantage point, the median being the border; leaves are numbered."""

    def __init__(self, points: np.ndarray, leaf: int, depth: int = 64):
        self.nodes: list[tuple] = []
        self.leaves: list[np.ndarray] = []
        self._grow(points, np.arange(len(points)), leaf, depth)

    def _grow(self, points: np.ndarray, own: np.ndarray, leaf: int, depth: int) -> int:
        at = len(self.nodes)
        if len(own) > leaf and depth:
            tried = points[own[np.linspace(0, len(own) - 1, 8).astype(int)]]
            d = np.bitwise_count(tried[:, None] ^ points[own][None, :])
            best = int(d.std(axis=1).argmax())
            border = int(np.median(d[best]))
            inside = d[best] <= border
            if inside.all():
                border, inside = border - 1, d[best] < border
            if inside.any() and not inside.all():
                self.nodes.append((tried[best], border, 0, 0))
                low = self._grow(points, own[inside], leaf, depth - 1)
                high = self._grow(points, own[~inside], leaf, depth - 1)
                self.nodes[at] = (tried[best], border, low, high)
                return at
        self.nodes.append((None, len(self.leaves), 0, 0))
        self.leaves.append(own)
        return at

    def visit(self, queries: np.ndarray, radius: int) -> Iterator[tuple[int, np.ndarray]]:
        """For every leaf: the indexes of the queries for which it may hold a point within ``radius``."""
        open_ = [(0, np.arange(len(queries)))]
        while open_:
            at, own = open_.pop()
            vantage, border, low, high = self.nodes[at]
            if vantage is None:
                yield border, own
                continue
            d = np.bitwise_count(queries[own] ^ vantage).astype(np.int64)
            for to, ours in ((low, own[d - radius <= border]), (high, own[d + radius > border])):
                if len(ours):
                    open_.append((to, ours))


def _route(shared, radius: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tree = shared.value
        for batch in batches:
            fp = batch.column("fp").to_numpy().view(np.uint64)
            home = np.zeros(len(fp), np.int64)
            for shard, own in tree.visit(fp, 0):
                home[own] = shard
            seen = list(tree.visit(fp, radius))
            shard = np.repeat(np.array([s for s, _ in seen], np.int64), [len(own) for _, own in seen])
            own = np.concatenate([own for _, own in seen]) if seen else np.zeros(0, np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(shard.astype(np.int32)), pa.array(fp[own].view(np.int64)), pa.array(home[own] == shard)], ["shard", "fp", "home"])

    return run


def _match(radius: int):
    def run(table: pa.Table) -> pa.Table:
        side, fp = table["home"].to_numpy(), table["fp"].to_numpy().view(np.uint64)
        points, queries = fp[side], fp[~side]
        nodes, index = np.unique(np.concatenate([points, queries]), return_inverse=True)
        p, q, label = index[: len(points)], index[len(points) :], None
        tree = VantageTree(points, 128)
        for leaf, own in tree.visit(queries, radius):
            residents = tree.leaves[leaf]
            for first in range(0, len(own), 8192):
                part = own[first : first + 8192]
                a, b = np.nonzero(np.bitwise_count(queries[part][:, None] ^ points[residents][None, :]) <= radius)
                label = local_labels(q[part[a]], p[residents[b]], len(nodes), label)
        label = np.arange(len(nodes)) if label is None else label
        moved = label != np.arange(len(nodes))
        return pa.table({"u": nodes[moved].view(np.int64), "v": nodes[label[moved]].view(np.int64)})

    return run


def near_edges(fps: DataFrame, radius: int = 2, sample: int | None = None, shard_size: int = 4000, block: int = 20_000) -> DataFrame:
    """Edges (u, v) whose components are those of all pairs of distinct ``fp`` within ``radius`` bits.

    ``sample``: fingerprints that the tree over shards is grown on; by default 32 a shard, 8192 at least and 262144 (2 MB) at most.
    The tree only steers: all fingerprints are matched.
    """
    spark = fps.sparkSession
    total = fps.count()
    sample = sample or min(262_144, max(8192, 32 * -(-total // shard_size)))
    points = fps.orderBy(F.xxhash64("fp"), "fp").limit(sample)
    points = np.array([r[0] for r in points.collect()], np.int64).view(np.uint64)
    shards = min(max(1, len(points) // 4), max(1, -(-total // shard_size)))
    tree = VantageTree(points, max(1, -(-len(points) // shards)))
    routed = stage(fps.select("fp").mapInArrow(_route(spark.sparkContext.broadcast(tree), radius), "shard int, fp long, home boolean"), "routed")
    sizes = routed.groupBy("shard").agg(F.count("*").alias("visitors"), F.count_if("home").alias("residents"))  # a row a leaf, bounded by the sample
    parts = F.broadcast(sizes.select("shard", F.ceil(F.col("residents") / block).cast("int").alias("a"), F.ceil(F.col("visitors") / block).cast("int").alias("b")))
    dealt = routed.join(parts, "shard").where("a > 0")
    own = F.pmod(F.xxhash64("fp"), F.lit(1 << 30)).cast("int")
    every = lambda n: F.explode(F.sequence(F.lit(0), F.col(n) - 1))
    left = dealt.where("home").select("shard", (own % F.col("a")).alias("i"), every("b").alias("j"), "fp", F.lit(True).alias("home"))
    right = dealt.select("shard", every("a").alias("i"), (own % F.col("b")).alias("j"), "fp", F.lit(False).alias("home"))
    return left.unionByName(right).groupBy("shard", "i", "j").applyInArrow(_match(radius), "u long, v long")


def near_duplicates(docs: DataFrame, radius: int = 2, words: int = 3, **options) -> DataFrame:
    """Columns doc_id, fp, component_id (the smallest doc_id reachable by links), for every row of ``docs``."""
    prints = stage(fingerprints(docs, words), "fingerprints")
    distinct = stage(prints.groupBy("fp").agg(F.min("doc_id").alias("first")), "distinct_fingerprints")
    members = connected_components(near_edges(distinct.select("fp"), radius, **options)).withColumnRenamed("node", "fp")
    found = distinct.join(members, "fp", "left").withColumn("component", F.coalesce("component", "fp"))
    smallest = found.groupBy("component").agg(F.min("first").alias("component_id"))
    by_print = found.join(smallest, "component").select("fp", "component_id")
    return prints.join(by_print, "fp").select("doc_id", "fp", "component_id")


# The pipeline's stage: several independent fingerprints of one set, so that a radius can cover a similarity.
PRINTS, CODE_BITS = 10, 16
CODES = PRINTS * 64 // CODE_BITS
SEEN = 3  # fingerprints that are compared in full
_DRAWN = np.random.default_rng(64).integers(0, 2**64, PRINTS, np.uint64)


def _mixed(h: np.ndarray) -> np.ndarray:
    """A column of hashes for each fingerprint; the first are the hashes themselves."""
    x = h[:, None] + _DRAWN
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    x[:, 0] = h
    return x


def wide_print(grams: np.ndarray) -> np.ndarray:
    """The fingerprints of a set of shingles: ``majority`` of each column of its mixed hashes."""
    counts = np.zeros((PRINTS, 8, 8), np.int64)  # [fingerprint, byte, bit]
    for first in range(0, len(grams), 255 * 256):
        rows = _mixed(grams[first : first + 255 * 256])
        if len(rows) > 255:
            rows = np.concatenate([rows, np.zeros((-len(rows) % 255, PRINTS), np.uint64)]).reshape(-1, 255, PRINTS)
        else:
            rows = rows[None]
        for bit in range(8):
            lanes = ((rows >> np.uint64(bit)) & LANES).sum(axis=1, dtype=np.uint64)
            counts[:, :, bit] += lanes.view(np.uint8).reshape(-1, PRINTS, 8).sum(axis=0, dtype=np.int64)
    return np.packbits((2 * counts > len(grams)).reshape(PRINTS, 64), axis=1, bitorder="little").view("<u8").ravel()


def shingle_sets(docs: DataFrame, words: int) -> DataFrame:
    """Columns doc_id, set (an id of the set of shingles), size, grams (its sorted hashes), print (its fingerprints), for every row."""
    ship(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            sets = [np.unique(shingle_hashes(x, words)) for x in batch.column("text").to_pylist()]
            raw = [x.tobytes() for x in sets]
            ids = np.array([xxhash.xxh64_intdigest(x, 42) for x in raw], np.uint64)
            prints = [wide_print(x).tobytes() for x in sets]
            columns = [pa.array(ids.view(np.int64)), pa.array([len(x) for x in sets], pa.int64()), pa.array(raw, pa.binary()), pa.array(prints, pa.binary())]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), *columns], ["doc_id", "set", "size", "grams", "print"])

    return narrow(docs, doc_id="doc_id", text="text").mapInArrow(run, "doc_id long, set long, size long, grams binary, print binary")


#: A set dealt to a block by one of its codes; role is 1 as a resident, 2 as a visitor, 3 as both.
DEALT = np.dtype([("set", "<i8"), *((f"p{i}", "<u8") for i in range(SEEN)), ("code", "<u2"), ("role", "u1")])


def _visits(batch: pa.RecordBatch, tree: VantageTree) -> Iterator[tuple[int, int, np.ndarray]]:
    """For rows of (set, print): the rows (DEALT) of each table of codes and leaf that a code's radius of one bit can reach."""
    for first in range(0, batch.num_rows, 2000):
        part = batch.slice(first, 2000)
        prints = np.frombuffer(b"".join(part.column("print").to_pylist()), np.uint64).reshape(-1, PRINTS)
        codes = prints.view(np.uint16).ravel().astype(np.uint64)  # a row has its CODES codes in a row
        home = np.zeros(len(codes), np.int64)
        for shard, own in tree.visit(codes, 0):
            home[own] = shard
        for shard, own in tree.visit(codes, 1):
            order, starts, counts = _groups(own % CODES)
            own = own[order]
            rows, row = np.empty(len(own), DEALT), own // CODES
            rows["set"], rows["code"], rows["role"] = part.column("set").to_numpy()[row], codes[own], np.where(home[own] == shard, 3, 2)
            for i in range(SEEN):
                rows[f"p{i}"] = prints[row, i]
            for start, n in zip(starts, counts, strict=True):
                yield int(own[start] % CODES), shard, rows[start : start + n]


def _sizes(shared):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = np.array([(table, shard, len(rows), (rows["role"] == 3).sum()) for table, shard, rows in _visits(batch, shared.value)], np.int64).reshape(-1, 4)
            columns = [found[:, k].astype(np.int32 if k < 2 else np.int64) for k in range(4)]
            yield pa.RecordBatch.from_arrays([pa.array(c) for c in columns], ["table", "shard", "visitors", "residents"])

    return run


def _blocks(table: int, shard: int, rows: np.ndarray, parts: np.ndarray | None) -> Iterator[tuple[int, int, int, int, bytes]]:
    """Rows of one table and leaf by block; ``parts`` has into how many its residents and its visitors are cut, none being one block."""
    a, b = (1, 1) if parts is None else parts[table, shard].tolist()
    if a == b == 1:
        yield table, shard, 0, 0, rows.tobytes()
        return
    own = (rows["set"].view(np.uint64) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(33)).astype(np.int64)
    left, right = rows.copy(), rows.copy()
    left["role"], right["role"] = 1, 2
    for i in range(a):
        residents = left[(rows["role"] == 3) & (own % a == i)]
        for j in range(b):
            held = np.concatenate([residents, right[own % b == j]])
            if len(held):
                yield table, shard, i, j, held.tobytes()


def _deal(shared, cut):
    """Rows of (set, print) as rows of a block each, which hold its sets in bytes (DEALT): the JVM moves these without their numbers."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts = cut and cut.value
        for batch in batches:
            held, size = [], 0
            for table, shard, rows in _visits(batch, shared.value):
                for block in _blocks(table, shard, rows, parts):
                    held.append(block)
                    size += len(block[-1])
                    if size > 1 << 20:
                        yield dealt(held)
                        held, size = [], 0
            if held:
                yield dealt(held)

    def dealt(held: list[tuple]) -> pa.RecordBatch:
        kinds = [*[pa.int32()] * 4, pa.binary()]
        return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*held, strict=True), kinds, strict=True)], ["table", "shard", "i", "j", "sets"])

    return run


def _groups(values: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The order that sorts values, where each distinct one begins in it, and how many it has."""
    order = np.argsort(values, kind="stable")
    starts = np.flatnonzero(np.r_[True, values[order][1:] != values[order][:-1]]) if len(values) else np.zeros(0, np.int64)
    return order, starts, np.diff(np.r_[starts, len(values)])


def _near_sets(radius: int, piece: int = 1024, at_once: int = 1 << 18):
    """Of one block: a forest over the pairs of sets whose codes differ in one bit at most and whose prints in ``radius`` at most."""

    def run(table: pa.Table) -> pa.Table:
        role, code = table["role"].to_numpy(), table["code"].to_numpy().astype(np.uint64)
        nodes, index = np.unique(table["set"].to_numpy(), return_inverse=True)
        prints = [table[f"p{i}"].to_numpy().view(np.uint64) for i in range(SEEN)]
        near = lambda u, v: sum(np.bitwise_count(p[u] ^ p[v]).astype(np.int64) for p in prints) <= radius
        here, there = np.flatnonzero(role & 1), np.flatnonzero(role & 2)
        r_order, r_start, r_n = _groups(code[here])
        q_order, q_start, q_n = _groups(code[there])
        here, there = here[r_order], there[q_order]
        points, queries = code[here[r_start]], code[there[q_start]]
        # neighbours of one code first, so that most pairs of a large group are linked already when their turn comes
        u, v = here[:-1], here[1:]
        close = (code[u] == code[v]) & near(u, v)
        label = local_labels(index[u[close]], index[v[close]], len(nodes))

        def link(q: np.ndarray, r: np.ndarray, label: np.ndarray) -> np.ndarray:
            """Labels after all sets of the near codes (queries[q], points[r]) are compared."""
            # codes of many sets are cut to pieces, so that no product of two pieces is large
            many = (-(-q_n[q] // piece)) * (-(-r_n[r] // piece))
            nth = np.arange(many.sum()) - np.repeat(np.cumsum(many) - many, many)
            q, r = np.repeat(q, many), np.repeat(r, many)
            across = -(-r_n[r] // piece)
            q_from, r_from = nth // across * piece, nth % across * piece
            q_len, r_len = np.minimum(q_n[q] - q_from, piece), np.minimum(r_n[r] - r_from, piece)
            q_from, r_from, products = q_start[q] + q_from, r_start[r] + r_from, q_len * r_len
            ends = np.cumsum(products)
            first = 0
            while first < len(products):
                done = ends[first - 1] if first else 0
                last = max(first + 1, int(np.searchsorted(ends, done + at_once, side="right")))
                n, own = products[first:last], slice(first, last)
                k = np.arange(n.sum()) - np.repeat(ends[own] - n - done, n)
                width = np.repeat(r_len[own], n)
                u, v = there[np.repeat(q_from[own], n) + k // width], here[np.repeat(r_from[own], n) + k % width]
                open_ = (index[u] < index[v]) & (label[index[u]] != label[index[v]])  # the other order is met as well, where v visits u
                u, v = u[open_], v[open_]
                close = near(u, v)
                if close.any():
                    label = local_labels(index[u[close]], index[v[close]], len(nodes), label)
                first = last
            return label

        tree, held, q_held, r_held = VantageTree(points, 32), 0, [], []
        for leaf, own in tree.visit(queries, 1):
            residents = tree.leaves[leaf]
            a, b = np.nonzero(np.bitwise_count(queries[own][:, None] ^ points[residents][None, :]) <= 1)
            q_held.append(own[a])
            r_held.append(residents[b])
            held += len(a)
            if held >= 1 << 16:
                label, held, q_held, r_held = link(np.concatenate(q_held), np.concatenate(r_held), label), 0, [], []
        if held:
            label = link(np.concatenate(q_held), np.concatenate(r_held), label)
        moved = label != np.arange(len(nodes))
        tidy()
        return pa.table({"u": nodes[moved], "v": nodes[label[moved]]})

    return run


def near_sets(nodes: DataFrame, total: int, radius: int = 58, shard_size: int = 500_000, block: int = 500_000) -> DataFrame:
    """Edges (u, v) whose components are those of all pairs of the ``total`` sets (set, print) that share a code but for one bit at most,
    and whose first SEEN fingerprints differ in ``radius`` bits at most together.

    A vantage-point tree over a bounded sample of codes deals them to shards, as in ``near_edges``; a local tree matches each shard.
    """
    spark = nodes.sparkSession
    ship(spark)
    shards = max(1, -(-total // shard_size))
    some = nodes.orderBy("set").limit(min(8192, 32 * shards)).select("print").collect() if shards > 1 else []
    points = np.unique(np.frombuffer(b"".join(bytes(r[0]) for r in some), np.uint16)).astype(np.uint64)
    tree = VantageTree(points, max(1, -(-len(points) // shards)))
    shared, nodes, cut = spark.sparkContext.broadcast(tree), nodes.select("set", "print"), None
    if total > block:
        counted = nodes.mapInArrow(_sizes(shared), "table int, shard int, visitors long, residents long")
        counted = counted.groupBy("table", "shard").agg(F.sum("residents").alias("residents"), F.sum("visitors").alias("visitors")).toArrow()  # bounded by the sample
        parts = np.zeros((CODES, len(tree.leaves), 2), np.int32)
        for k, c in enumerate(("residents", "visitors")):
            parts[counted["table"].to_numpy(), counted["shard"].to_numpy(), k] = -(-counted[c].to_numpy() // block)
        cut = spark.sparkContext.broadcast(parts)
    blocks = nodes.mapInArrow(_deal(shared, cut), "table int, shard int, i int, j int, sets binary")
    return blocks.groupBy("table", "shard", "i", "j").applyInArrow(_unpacked(_near_sets(radius)), "u long, v long")


def _unpacked(run):
    """``run`` on the columns of DEALT, of a block whose rows hold them in bytes."""

    def on_bytes(table: pa.Table) -> pa.Table:
        rows = np.frombuffer(b"".join(table["sets"].to_pylist()), DEALT)
        return run(pa.table({c: np.ascontiguousarray(rows[c]) for c in DEALT.names}))

    return on_bytes


def _alike(grams: list[np.ndarray], one: int, others: np.ndarray, similarity: float) -> np.ndarray:
    """Which of the other sets have at least this Jaccard similarity with one."""
    own, flat = grams[one], [grams[i] for i in others]
    n = np.array([len(x) for x in flat])
    flat = np.concatenate(flat)
    both = np.add.reduceat((own[np.minimum(np.searchsorted(own, flat), len(own) - 1)] == flat).astype(np.int64), np.cumsum(n) - n)
    return both >= similarity * (len(own) + n - both) - 1e-9


def _link(similarity: float, radius: int):
    """Of one block of groups: a forest over the pairs of sets of one group that have this similarity."""

    def run(table: pa.Table) -> pa.Table:
        group, part, ids = (table[c].to_numpy() for c in ("group", "part", "set"))
        i, j = (table[c][0].as_py() for c in ("i", "j"))
        grams = [np.frombuffer(x, np.uint64) for x in table["grams"].to_pylist()]
        prints = np.frombuffer(b"".join(table["print"].to_pylist()), np.uint64).reshape(-1, PRINTS)
        size, label = np.array([len(x) for x in grams]), np.arange(len(ids))
        order, starts, counts = _groups(group)
        for start, n in zip(starts, counts, strict=True):
            own = order[start : start + n]
            left, right = own[part[own] == i], own[part[own] == j]
            step = max(1, (1 << 18) // max(1, len(right)))
            for first in range(0, len(left), step):
                some = left[first : first + step]
                d = sum(np.bitwise_count(prints[some, k][:, None] ^ prints[right, k][None]).astype(np.int32) for k in range(PRINTS))
                low, high = np.minimum(size[some][:, None], size[right][None]), np.maximum(size[some][:, None], size[right][None])
                open_ = (d <= radius) & (low >= similarity * high - 1e-9) & (label[some][:, None] != label[right][None])
                if i == j:
                    open_ &= some[:, None] < right[None]
                for row in np.flatnonzero(open_.any(axis=1)):
                    others = right[open_[row]]
                    others = others[label[others] != label[some[row]]]
                    if len(others):
                        near = others[_alike(grams, some[row], others, similarity)]
                        if len(near):  # of the group only: labels are never shared between groups
                            at = np.concatenate([label[near], label[some[row : row + 1]]])
                            label[own[np.isin(label[own], at)]] = at.min()
        moved = label != np.arange(len(ids))
        tidy()
        return pa.table({"u": ids[moved], "v": ids[label[moved]]})

    return run


def similar_pairs(held: DataFrame, similarity: float, radius: int = 160, block_bytes: int = 16 << 20) -> DataFrame:
    """Edges (u, v) whose components are those of all pairs of one group, of the staged (set, group, grams, print), that have this Jaccard
    similarity; pairs are compared by their fingerprints first, which may differ in ``radius`` bits.

    Small groups share a task; large ones are cut to parts, and each two parts are a block.
    """
    weight = F.octet_length("grams") + 8 * PRINTS
    sizes = stage(held.groupBy("group").agg(F.ceil(F.sum(weight) / block_bytes).cast("int").alias("parts"), F.sum(weight).alias("bytes")), "group_sizes")
    bytes_, many = sizes.agg(F.sum("bytes"), F.count_if(F.col("parts") > 1)).first()
    large = bounded_broadcast(sizes.where("parts > 1").select("group", "parts"), many, 100_000)
    bucket = F.pmod(F.xxhash64("group"), F.lit(max(1, -(-(bytes_ or 0) // block_bytes))))
    cut = held.join(large, "group", "left").withColumns({"bucket": F.when(F.col("parts").isNull(), bucket).otherwise(F.col("group")), "parts": F.coalesce("parts", F.lit(1))})
    cut = cut.withColumn("part", F.pmod(F.xxhash64("set"), F.col("parts")).cast("int"))
    met = cut.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)))
    blocks = met.select("bucket", F.least("part", "other").alias("i"), F.greatest("part", "other").alias("j"), "group", "part", "set", "grams", "print")
    return blocks.groupBy("bucket", "i", "j").applyInArrow(_link(similarity, radius), "u long, v long")


def similar_documents(docs: DataFrame, words: int = 5, similarity: float = 0.8, block_bytes: int = 16 << 20, **options) -> DataFrame:
    """Columns doc_id, component_id (the smallest doc_id reachable by links), for every row of ``docs``.

    Linked are texts whose sets of shingles have at least this Jaccard similarity. Equal sets are one node, and sets of fewer than
    four shingles are similar to equal ones only. The others have PRINTS independent fingerprints, cut to CODES codes:

    1. ``near_sets`` links sets near by fingerprints, with vantage-point trees; its components are groups that no link leaves.
    2. ``similar_pairs`` checks all pairs of a group, by all bits and then by the sets themselves.

    At a similarity of 0.8 fingerprints differ in up to 16 % of their bits, so a pair has one of its 40 codes within a bit but for a chance of
    2e-5, and all of its first 192 bits within 58 but for 1e-6; 6e-4 and 3e-5 for sets of four and five shingles.
    """
    sets = stage(shingle_sets(docs, words), "shingle_sets")
    distinct = stage(sets.groupBy("set", "size", "print").agg(F.min("doc_id").alias("first")), "distinct_sets")
    nodes = distinct.where("size >= 4").select("set", "print")
    near = stage(near_sets(nodes, nodes.count(), **options), "near_sets")  # so that no task has two Python workers
    groups = stage(connected_components(near).select(F.col("node").alias("set"), F.col("component").alias("group")), "groups")
    held = sets.select("set", "grams", "print").join(bounded_broadcast(groups, groups.count(), 1_000_000), "set").dropDuplicates(["set"])
    similar = stage(similar_pairs(stage(held, "group_sets"), similarity, block_bytes=block_bytes), "similar_pairs")
    members = connected_components(similar).withColumnRenamed("node", "set")
    found = distinct.join(members, "set", "left").withColumn("component", F.coalesce("component", "set"))
    smallest = found.groupBy("component").agg(F.min("first").alias("component_id"))
    return sets.select("doc_id", "set").join(found.join(smallest, "component").select("set", "component_id"), "set").select("doc_id", "component_id")


def hex_digits(fp):
    return F.lpad(F.lower(F.hex(fp)), 16, "0")
