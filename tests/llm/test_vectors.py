"""Near vectors against all pairs."""

from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from linkveil.llm.vectors import near_vectors, split_cells


def plain(rows, cosine=0.98):
    rows = [(i, None if e is None else tuple(e), label) for i, e, label in rows]

    def usable(e, label):
        return label is not None and e is not None and all(x is not None and np.isfinite(x) for x in e) and any(e)

    ok = [usable(e, label) for _, e, label in rows]
    n = len(rows)
    links = [[] for _ in rows]
    for a in range(n):
        for b in range(a):
            if ok[a] and ok[b] and rows[a][2] == rows[b][2] and len(rows[a][1]) == len(rows[b][1]):
                x, y = np.array(rows[a][1], float), np.array(rows[b][1], float)
                if x @ y / np.sqrt((x @ x) * (y @ y)) >= cosine:
                    links[a].append(b)
                    links[b].append(a)
    group = list(range(n))
    for a in range(n):
        todo, seen = [a], {a}
        while todo:
            for b in links[todo.pop()]:
                if b not in seen:
                    seen.add(b)
                    todo.append(b)
        group[a] = min((rows[b][0] for b in seen if rows[b][0] is not None), default=None)
    return Counter((r[0], len(k), g, r[0] == g) for r, k, g in zip(rows, links, group, strict=True))


def result(df, **options):
    return Counter(map(tuple, near_vectors(df, **options).select("vec_id", "n_links", "component_id", "kept").collect()))


@pytest.mark.parametrize("options", [{}, {"cell_size": 20}, {"cell_size": 20, "block": 7}, {"cell_size": 5, "fan": 3, "growth": 100.0}, {"cell_size": 5, "fan": 2, "growth": 1.1, "block": 16}])
def test_against_all_pairs(spark, options):
    rng = np.random.default_rng(4)
    base = rng.normal(size=(40, 8))
    near = np.concatenate([base + rng.normal(size=base.shape) * s for s in (0.02, 0.05, 0.09)])
    x = np.concatenate([base, near, np.repeat(base[:2], 15, axis=0), 3 * base[:3]]).astype(np.float32)
    rows = [(int(i), v.tolist(), int(i) % 2) for i, v in zip(rng.permutation(len(x)), x, strict=True)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int")
    assert result(df, **options) == plain(rows)


def test_odd_vectors(spark):
    nan, inf = float("nan"), float("inf")
    rows = [(1, [1.0, 0.0], 1), (2, [1.0, 0.0], 1), (3, [2.0, 0.0], 1), (4, None, 1), (5, [], 1), (6, [0.0, 0.0], 1), (7, [nan, 1.0], 1), (8, [inf, 1.0], 1), (9, [None, 1.0], 1), (10, [1.0, 0.0], None), (11, [1.0, 0.0, 0.0], 1), (12, [1.0, 0.0], 2), (1, [1.0, 0.0], 1)]
    df = spark.createDataFrame([(*r, "x") for r in rows], "vec_id long, embedding array<float>, label int, rep string")
    assert result(df) == plain(rows)
    assert near_vectors(df.limit(0)).count() == 0


def test_hot_group_of_copies(spark):
    rows = [(i, [1.0, 0.5, 0.25], 1) for i in range(400)] + [(1000 + i, [1.0, 0.5 + i / 4000, 0.25], 1) for i in range(200)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int")
    got = near_vectors(df, block=50).collect()
    assert {r["component_id"] for r in got} == {0} and {r["n_links"] for r in got} == {599}


def test_levels_of_pivots(spark):
    """Many vectors in a plane: cells are split over several levels, nothing is lost, and no cell is large."""
    angle = np.random.default_rng(5).uniform(0, 2 * np.pi, 3000)
    rows = [(i, [float(np.cos(a)), float(np.sin(a))], 1) for i, a in enumerate(angle)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int")
    cosine = 0.999999
    got = {r["vec_id"]: r["n_links"] for r in near_vectors(df, cosine, cell_size=40, fan=8).collect()}
    x = np.column_stack([np.cos(angle), np.sin(angle)])
    assert got == dict(enumerate(((x @ x.T >= cosine).sum(1) - 1).tolist()))
    start = df.selectExpr("'1:2' as cell", "true as home", "vec_id as rep", "1L as copies", "embedding")
    cells = split_cells(start, np.sqrt(2 - 2 * cosine), 40, 8, 8.0, 500).groupBy("cell").agg(F.count_if("home").alias("m"), F.count("*").alias("n")).collect()
    assert sum(c["m"] for c in cells) == 3000 and max(c["m"] for c in cells) <= 40 and sum(c["n"] for c in cells) < 2 * 3000
    assert max(c["cell"].count("/") for c in cells) >= 2


def test_dense_cells_stay_whole(spark):
    """Where all vectors are within r of each other a split only copies them."""
    rng = np.random.default_rng(6)
    start = spark.createDataFrame([("1:4", True, i, 1, (np.ones(4) + rng.normal(size=4) * 0.01).tolist()) for i in range(500)], "cell string, home boolean, rep long, copies long, embedding array<double>")
    assert {tuple(r) for r in split_cells(start, 0.2, 50, 8, 8.0, 100).groupBy("cell").count().collect()} == {("1:4", 500)}


def test_many_labels(spark):
    """Labels are cells of a table: their number is bounded by nothing on the driver."""
    rows = [(i, [1.0, float(i % 3), float(i // 2 % 2)], i // 4) for i in range(4000)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>, label long")
    assert result(df) == plain_by_label(rows)


def plain_by_label(rows):
    out = Counter()
    for label in {r[2] for r in rows}:
        out += plain([r for r in rows if r[2] == label])
    return out
