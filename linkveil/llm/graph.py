"""Connected components of an edge table, without collecting it."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linkveil.runtime import stage


def local_labels(u: np.ndarray, v: np.ndarray, n: int, label: np.ndarray | None = None) -> np.ndarray:
    """Smallest index reachable from each of ``n`` indexes over the pairs (u, v), from ``label`` on."""
    label = np.arange(n) if label is None else label
    while len(u):
        low = np.minimum(label[u], label[v])
        np.minimum.at(label, label[u], low)
        np.minimum.at(label, label[v], low)
        while True:
            jumped = label[label]
            if (jumped == label).all():
                break
            label = jumped
        open_ = label[u] != label[v]
        u, v = u[open_], v[open_]
    return label


def _forest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Replace the edges of each batch by stars around the smallest node of each local component."""
    for batch in batches:
        u, v = (batch.column(i).to_numpy() for i in (0, 1))
        nodes, index = np.unique(np.concatenate([u, v]), return_inverse=True)
        label = local_labels(index[: len(u)], index[len(u) :], len(nodes))
        moved = label != np.arange(len(nodes))
        yield pa.RecordBatch.from_arrays([pa.array(nodes[moved]), pa.array(nodes[label[moved]])], ["u", "v"])


def connected_components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """Columns (node, component): for every node of ``edges`` (u, v: long) the smallest node it reaches.

    Alternates the two star contractions of the large-star / small-star algorithm. Each round is an
    aggregation with map-side combine and an equi-join, which adaptive execution splits when one node has
    very many edges, and ends in a staged table. Nodes without edges, nulls and loops give no row.
    """
    pairs = edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).where("u > v")
    now = stage(pairs.mapInArrow(_forest, "u long, v long").distinct(), "edges")
    seen = None
    for _ in range(max_rounds):
        print_ = now.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if print_[0] == 0 or print_ == seen:
            break
        seen = print_
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.join(low, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u != v").distinct()
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u").where("v != m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        now = stage(small.unionByName(least.select("u", F.col("m").alias("v"))).distinct(), "edges")
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    roots = now.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct()
    return now.select(F.col("u").alias("node"), F.col("v").alias("component")).unionByName(roots)
