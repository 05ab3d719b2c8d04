"""Embedding near-dedup: an exact range join in the metric of unit vectors.

Vectors of one label are linked when their cosine is at least ``cosine``, that is when their unit vectors lie within
r = sqrt(2 - 2 * cosine). Equal vectors are joined to one row first. At the start all vectors of one label and length are one
cell. Level by level, every cell of more than ``cell_size`` residents draws pivots of its own among them, ``fan`` at most; each
resident moves to the cell of its nearest pivot, and all rows are copied to the other cells that the triangle inequality leaves
open: those whose border hyperplane lies within r and whose residents' radius reaches it. So pivots are a tree, whose nodes meet
their vectors in a co-group cut to batches: what a task holds is one batch and the pivots of one cell, however many labels,
pivots and vectors there are, and nothing is collected. Where a split would not halve the pairs to be compared, or would copy rows
more than ``growth`` times, as in a cell whose vectors are all within r, the cell stays whole.

Cells join on their own, cut to blocks of bounded size (residents by all), so no task holds an unbounded cell. Each block gives
link counts and a forest of edges, not its pairs. Components over these edges; the smallest vec_id of a component stays.

Defined results: a vector that is null, empty, zero or holds a null or non-finite number links with nothing, neither do
rows with a null label or vectors of different length. Repeated rows count as vectors of their own, a null vec_id is never
the smallest id of a group unless alone. An empty table gives an empty table. Other columns are ignored.
"""

from __future__ import annotations

from math import sqrt

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linkveil.llm.arrow import narrow
from linkveil.llm.graph import connected_components, local_labels
from linkveil.runtime import bounded_broadcast, ship, stage

SLACK = 1e-9


def _unit(column: pa.Array) -> np.ndarray:
    x = column.flatten().to_numpy(zero_copy_only=False).astype(float).reshape(len(column), -1)
    return x / np.sqrt(np.einsum("ij,ij->i", x, x))[:, None]


ROW = "cell string, home boolean, rep long, copies long, embedding array<double>"


def _split(r: float):
    """Rows of a cell in its children: a resident in the one of its nearest pivot, and every row in each that the border with its
    nearest pivot leaves open. ``distance`` is that to the child's pivot."""

    def run(rows: pa.Table, pivots: pa.Table) -> pa.Table:
        if not rows.num_rows or not pivots.num_rows:
            return pa.table({"cell": pa.array([], pa.string()), "parent": pa.array([], pa.string()), "distance": pa.array([], pa.float64()), "home": pa.array([], pa.bool_()), "rep": pa.array([], pa.int64()), "copies": pa.array([], pa.int64()), "embedding": pa.array([], pa.list_(pa.float64()))})
        rows = rows.combine_chunks()
        p = np.array(sorted(set(map(tuple, pivots["pivots"][0].as_py()))))
        p = p / np.sqrt(np.einsum("ij,ij->i", p, p))[:, None]
        x = _unit(rows["embedding"].combine_chunks())
        d = np.sqrt(np.maximum(0.0, 2 - 2 * (x @ p.T)))
        nearest = d.argmin(axis=1)
        near = d[np.arange(len(x)), nearest][:, None]
        gap = np.sqrt(np.maximum(0.0, 2 - 2 * (p @ p.T)))[nearest]
        open_ = d * d - near * near <= 2 * (r + SLACK) * np.maximum(gap, 1e-12)  # within r of the border
        open_[np.arange(len(x)), nearest] = True
        row, child = np.nonzero(open_)
        parent = rows["cell"][0].as_py()
        taken = rows.select(["home", "rep", "copies", "embedding"]).take(pa.array(row))
        names = pa.array([f"{parent}/{i}" for i in range(len(p))])
        home = taken["home"].to_numpy(zero_copy_only=False) & (nearest[row] == child)
        return pa.table({"cell": names.take(pa.array(child)), "parent": pa.array([parent] * len(row), pa.string()), "distance": d[row, child], "home": home, "rep": taken["rep"], "copies": taken["copies"], "embedding": taken["embedding"]})

    return run


def _sizes(rows: DataFrame) -> DataFrame:
    return rows.groupBy("cell").agg(F.count("*").alias("n"), F.count_if("home").alias("m"))


def split_cells(rows: DataFrame, r: float, cell_size: int, fan: int, growth: float, batch: int, levels: int = 30, broadcast_rows: int = 100_000) -> DataFrame:
    """Rows (``ROW``) in cells of ``cell_size`` residents or so, where splits pay; see above. Ends when no cell is split any more."""
    done: DataFrame | None = None
    for level in range(levels):
        sizes = stage(_sizes(rows), "cells")
        drawn = F.least(F.lit(fan), F.greatest(F.lit(8), F.ceil(2 * F.col("m") / cell_size))).cast("int")
        large = sizes.where(F.col("m") > cell_size).withColumn("wanted", drawn)
        many = large.count()
        if not many:
            return rows if done is None else done.unionByName(rows)
        draw = F.pmod(F.xxhash64("rep", F.lit(level)), F.lit(1 << 30))
        share = (F.col("wanted") + 8 * F.sqrt("wanted") + 10) / F.col("m")  # holds the wanted smallest draws, and few more
        large = bounded_broadcast(large, many, broadcast_rows)
        sample = rows.where("home").join(large, "cell").where(draw / float(1 << 30) < share)
        pivots = sample.groupBy("cell", "wanted").agg(F.sort_array(F.collect_list(F.struct(draw.alias("draw"), "embedding"))).alias("drawn"))
        pivots = pivots.select("cell", F.slice("drawn.embedding", F.lit(1), F.col("wanted")).alias("pivots"))
        pivots = stage(pivots.join(sizes, "cell").withColumn("batches", F.ceil(F.col("n") / batch).cast("int")), "pivots")
        salt = F.pmod(F.xxhash64("rep"), F.col("batches")).cast("int").alias("salt")
        mine = rows.join(bounded_broadcast(pivots.select("cell", "batches"), many, broadcast_rows), "cell").select(*rows.columns, salt)
        each = pivots.select("cell", F.explode(F.sequence(F.lit(0), F.col("batches") - 1)).alias("salt"), "pivots")
        made = mine.groupBy("cell", "salt").cogroup(each.groupBy("cell", "salt")).applyInArrow(_split(r), f"{ROW}, parent string, distance double")
        made = stage(made.select("parent", "distance", *rows.columns), "children")
        radius = made.where("home").groupBy("cell").agg(F.max("distance").alias("radius"))
        made = made.join(bounded_broadcast(radius, many * fan, broadcast_rows), "cell").where(F.col("home") | (F.col("distance") <= F.col("radius") + r + SLACK))
        child = made.groupBy("parent", "cell").agg(F.count("*").alias("n"), F.count_if("home").alias("m"))
        work = lambda c: F.col(c).cast("double")
        after = child.groupBy(F.col("parent").alias("cell")).agg(F.sum("n").alias("rows_after"), F.sum(work("n") * work("m")).alias("pairs_after"))
        pays = (F.col("pairs_after") <= 0.5 * work("n") * work("m")) & (F.col("rows_after") <= growth * F.col("n"))
        cut = stage(after.join(sizes, "cell").where(pays).select("cell"), "cut")
        small = bounded_broadcast(cut, many, broadcast_rows)
        whole = rows.join(small, "cell", "left_anti")
        done = whole if done is None else done.unionByName(whole)
        rows = made.join(small.select(F.col("cell").alias("parent")), "parent").select(*rows.columns)
    return done.unionByName(rows)


def _block(cosine: float, chunk: int = 2048):
    def run(table: pa.Table) -> pa.Table:
        table = table.combine_chunks()
        left, right = table.filter(pa.array(table["side"].to_numpy(zero_copy_only=False))), table.filter(pa.array(~table["side"].to_numpy(zero_copy_only=False)))
        empty = pa.table({"u": pa.array([], pa.int64()), "v": pa.array([], pa.int64()), "links": pa.array([], pa.int64())})
        if not left.num_rows or not right.num_rows:
            return empty
        a, b = (_unit(t["embedding"].combine_chunks()) for t in (left, right))
        ids, index = np.unique(np.concatenate([left["rep"].to_numpy(), right["rep"].to_numpy()]), return_inverse=True)
        p, q, copies = index[: len(a)], index[len(a) :], right["copies"].to_numpy()
        label, links = np.arange(len(ids)), np.zeros(len(a), np.int64)
        for first in range(0, len(a), chunk):
            near = a[first : first + chunk] @ b.T >= cosine
            near &= p[first : first + chunk][:, None] != q[None]
            links[first : first + chunk] = near @ copies
            i, j = np.nonzero(near)
            label = local_labels(p[first + i], q[j], len(ids), label)
        return pa.table({"u": left["rep"].to_numpy(), "v": ids[label[p]], "links": links})

    return run


def near_vectors(vectors: DataFrame, cosine: float = 0.98, cell_size: int = 4000, fan: int = 64, growth: float = 8.0, block: int = 4000) -> DataFrame:
    """Columns vec_id, n_links, component_id, kept for every row of ``vectors`` (vec_id, embedding, label)."""
    spark = vectors.sparkSession
    ship(spark)
    r = sqrt(2 - 2 * cosine)
    rows = narrow(vectors, vec_id="vec_id", embedding="embedding", label="label").withColumn("embedding", F.col("embedding").cast("array<double>"))
    finite = ~F.exists("embedding", lambda v: v.isNull() | F.isnan(v) | (F.abs(v) == float("inf")))
    usable = F.coalesce(F.col("label").isNotNull() & finite & F.exists("embedding", lambda v: v != 0), F.lit(False))
    valid = rows.where(usable).withColumn("size", F.size("embedding"))
    equal = valid.groupBy("label", "size", "embedding").agg(F.min(F.coalesce("vec_id", F.lit(2**63 - 1))).alias("first"), F.count("*").alias("copies"))
    equal = stage(equal.withColumn("rep", F.monotonically_increasing_id()), "distinct_vectors")  # unique, and fixed by the table
    start = F.concat_ws(":", F.col("label").cast("string"), F.col("size").cast("string"))
    placed = split_cells(equal.select(start.alias("cell"), F.lit(True).alias("home"), "rep", "copies", "embedding"), r, cell_size, fan, growth, block)
    placed = stage(placed, "placed")
    counted = stage(_sizes(placed).select("cell", "m", F.ceil(F.col("m") / block).cast("int").alias("a"), F.ceil(F.col("n") / block).cast("int").alias("b")).where("m > 0"), "cells")
    dealt, salt = placed.join(bounded_broadcast(counted, counted.count(), 100_000), "cell"), F.pmod(F.xxhash64("rep"), F.lit(1 << 30)).cast("int")
    every = lambda n: F.explode(F.sequence(F.lit(0), F.col(n) - 1))
    rest = ["rep", "copies", "embedding"]
    left = dealt.where("home").select("cell", (salt % F.col("a")).alias("i"), every("b").alias("j"), F.lit(True).alias("side"), *rest)
    right = dealt.select("cell", every("a").alias("i"), (salt % F.col("b")).alias("j"), F.lit(False).alias("side"), *rest)
    found = stage(left.unionByName(right).groupBy("cell", "i", "j").applyInArrow(_block(cosine), "u long, v long, links long"), "links")
    links = found.groupBy(F.col("u").alias("rep")).agg(F.sum("links").alias("links"))
    members = connected_components(found.select("u", "v")).withColumnRenamed("node", "rep")
    known = equal.join(links, "rep", "left").join(members, "rep", "left").withColumn("component", F.coalesce("component", "rep"))
    known = stage(known.select("label", "embedding", "component", "first", (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("n_links")), "known")
    smallest = known.groupBy("component").agg(F.min("first").alias("component_id"))
    by_vector = known.join(smallest, "component").select("label", "embedding", "n_links", F.nullif("component_id", F.lit(2**63 - 1)).alias("component_id"))
    alone = rows.where(~usable).select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"))
    joined = rows.where(usable).join(by_vector, ["label", "embedding"]).select("vec_id", "n_links", "component_id")
    return joined.unionByName(alone).withColumn("kept", F.col("vec_id").eqNullSafe(F.col("component_id")))
