"""Data-independent and adaptive partition trees over cells of codes.

A tree is a heap of nodes (root 1, children 2n and 2n + 1) with an axis and a split code for each; a record goes left if its
code on the axis is at most the split. Trees are public and bounded by 2^h nodes, so they live on the driver and go into
plans as constants; a record finds its leaf by a native expression, without a join or a shuffle.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from math import prod

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from linkveil.functions.noise import laplace_value
from linkveil.functions.rules import MatchRule, with_codes

Box = tuple[tuple[int, int], ...]
MAX_HEIGHT = 18  # nodes on the driver: 2^19


@dataclass(frozen=True)
class Tree:
    rule: MatchRule
    height: int
    axis: tuple[int, ...]  # by node; -1: no split, everything goes left
    split: tuple[int, ...]
    answers: tuple[tuple[str, str, float, float], ...] = ()  # published: query, kind, noisy answer, scale

    def boxes(self) -> dict[int, Box]:
        """The code box of every leaf, by leaf id (the path of bits, padded to the height)."""
        found: dict[int, Box] = {}
        todo: list[tuple[int, Box]] = [(1, tuple((0, a.size - 1) for a in self.rule))]
        first = 1 << self.height
        while todo:
            node, box = todo.pop()
            if node >= first:
                found[node - first] = box
                continue
            axis, at = self.axis[node], self.split[node]
            if axis < 0:
                todo.append((2 * node, box))
                continue
            lo, hi = box[axis]
            todo.append((2 * node, (*box[:axis], (lo, at), *box[axis + 1 :])))
            todo.append((2 * node + 1, (*box[:axis], (at + 1, hi), *box[axis + 1 :])))
        return dict(sorted(found.items()))

    def node_at(self, depth: int) -> Column:
        """Heap number of the node of ``depth`` that holds the codes c1, c2, ... of a row."""
        if depth == 0 or not any(a >= 0 for a in self.axis):
            return F.lit(1 << depth).cast("long")
        constant = lambda xs: F.from_json(F.lit(str(list(xs))), "array<int>")  # noqa: E731  folded to one literal
        axis, split = constant(self.axis), constant(self.split)
        codes = F.array(*[F.col(c).cast("int") for c in self.rule.codes])
        right = lambda n: (F.get(axis, n) >= 0) & (F.get(codes, F.get(axis, n)) > F.get(split, n))
        return F.aggregate(F.sequence(F.lit(1), F.lit(depth)), F.lit(1), lambda n, _: 2 * n + F.when(right(n), 1).otherwise(0)).cast("long")

    def leaf(self, lookup_cells: int = 50_000) -> Column:
        """part_id of the leaf that holds a row's codes.

        Where the domain has few cells a constant array gives it by the number of the cell, which is one indexed read in
        generated code; else the tree is walked.
        """
        sizes = [a.size for a in self.rule]
        if prod(sizes) > lookup_cells:
            return self.node_at(self.height) - (1 << self.height)
        part = np.zeros(sizes, np.int64)
        for leaf, box in self.boxes().items():
            part[tuple(slice(lo, hi + 1) for lo, hi in box)] = leaf
        cell = F.lit(0)
        for c, n in zip(self.rule.codes, sizes, strict=True):
            cell = cell * n + F.col(c).cast("int")
        return F.get(F.from_json(F.lit(str(part.ravel().tolist())), "array<int>"), cell).cast("long")


def _axis(rule: MatchRule, depth: int, box: Box, exhausted: str, cheaper: bool) -> int:
    """The axis to split at a depth: the scheduled one, or the next that still can be split, or -1.

    ``cheaper``: take another axis only if it needs no more queries than the scheduled one.
    """
    own = depth % len(rule)
    for k in range(len(rule)):
        i = (own + k) % len(rule)
        if box[i][0] < box[i][1] and not (k and cheaper and rule[i].numeric and not rule[own].numeric):
            return i
        if exhausted == "stop":
            return -1
    return -1


def _grow(rule: MatchRule, h: int, exhausted: str, cheaper: bool, choose: Callable[[int, dict[int, tuple[int, Box]]], dict[int, int]]) -> tuple[list[int], list[int]]:
    """Level by level: ``choose`` gets (axis, box) of the nodes to split at a depth and gives their split codes."""
    if not 0 <= h <= MAX_HEIGHT:
        raise ValueError(f"height {h} isn't in 0..{MAX_HEIGHT}")
    axis, split = [-1] * (1 << h), [0] * (1 << h)
    level: dict[int, Box] = {1: tuple((0, a.size - 1) for a in rule)}
    final: set[int] = set()  # with 'stop', a node whose turn was exhausted stays a leaf
    for depth in range(h):
        plan = {node: (-1 if node in final else _axis(rule, depth, box, exhausted, cheaper), box) for node, box in level.items()}
        final = {2 * node for node, (a, _) in plan.items() if a < 0 and exhausted == "stop"}
        cuts = choose(depth, {n: (a, b) for n, (a, b) in plan.items() if a >= 0})
        below: dict[int, Box] = {}
        for node, (a, box) in plan.items():
            if a < 0:
                below[2 * node] = box
                continue
            lo, hi = box[a]
            at = min(max(cuts[node], lo), hi - 1)  # inside the box, so both halves hold a code
            axis[node], split[node] = a, at
            below[2 * node] = (*box[:a], (lo, at), *box[a + 1 :])
            below[2 * node + 1] = (*box[:a], (at + 1, hi), *box[a + 1 :])
        level = below
    return axis, split


def bsp_tree(rule: MatchRule, h: int, exhausted_axis: str = "next") -> Tree:
    """Halve the domain on one axis after the other; needs no data."""
    axis, split = _grow(rule, h, exhausted_axis, False, lambda _, nodes: {n: (b[a][0] + b[a][1]) // 2 for n, (a, b) in nodes.items()})
    return Tree(rule, h, tuple(axis), tuple(split))


Histograms = Callable[[Tree, int, dict[int, int]], dict[tuple[int, int], int]]


def spark_histograms(cells: DataFrame, rule: MatchRule) -> Histograms:
    """Counts by (node, code on the node's axis) of a level: one aggregation, whose result is bounded by nodes times domain."""

    def counts(tree: Tree, depth: int, axes: dict[int, int]) -> dict[tuple[int, int], int]:
        node = tree.node_at(depth)
        of = F.create_map(*[F.lit(x) for n, a in axes.items() for x in (n, a)])
        keyed = cells.select(node.cast("int").alias("node"), *rule.codes, "cnt").withColumn("axis", F.try_element_at(of, F.col("node"))).where("axis is not null")
        code = F.get(F.array(*[F.col(c).cast("int") for c in rule.codes]), F.col("axis"))
        return {(r[0], r[1]): r[2] for r in keyed.groupBy("node", code.alias("code")).agg(F.sum("cnt")).collect()}

    return counts


def local_histograms(cells: list[tuple]) -> Histograms:
    """The same from cells on the driver (codes..., count), for domains whose cells are few."""
    at: dict[tuple, int] = {}

    def counts(tree: Tree, depth: int, axes: dict[int, int]) -> dict[tuple[int, int], int]:
        nonlocal at
        if depth == 0:
            at = {row[:-1]: 1 for row in cells}
        out: dict[tuple[int, int], int] = {}
        for *codes, cnt in cells:
            node = at[tuple(codes)]
            if depth:
                up = node
                node = 2 * up + (tree.axis[up] >= 0 and codes[tree.axis[up]] > tree.split[up])
                at[tuple(codes)] = node
            if node in axes:
                key = (node, codes[axes[node]])
                out[key] = out.get(key, 0) + cnt
        return out

    return counts


def kd_tree(rule: MatchRule, h: int, histograms: Histograms, scale: float | None, seed: str = "42", party: str = "A", exhausted_axis: str = "next", numeric_split: str = "mean", keyed: bool = False) -> Tree:
    """Split where the data suggest: numeric axes at the noisy mean, categorical ones at the noisy median.

    All nodes of a level are answered by one aggregation. ``scale`` is that of the Laplace noise of every answer (None:
    no noise). Splits are clamped into their box afterwards, which costs no privacy. numeric_split: 'mean', 'median', 'midpoint'.
    """
    answers: list[tuple[str, str, float, float]] = []
    axis, split = [-1] * (1 << h), [0] * (1 << h)

    def noisy(value: float, kind: str, query: str) -> float:
        value = value + (laplace_value(seed, party, query, scale, keyed) if scale else 0.0)
        answers.append((query, kind, value, scale or 0.0))
        return value

    def choose(depth: int, nodes: dict[int, tuple[int, Box]]) -> dict[int, int]:
        tree = Tree(rule, depth, tuple(axis[: 1 << depth]), tuple(split[: 1 << depth]))
        counts = histograms(tree, depth, {n: a for n, (a, _) in nodes.items()}) if nodes else {}
        cuts: dict[int, int] = {}
        for node, (a, box) in nodes.items():
            spec, (lo, hi) = rule[a], box[a]
            path = format(node, "b")[1:]
            own = {c: counts.get((node, c), 0) for c in range(lo, hi + 1)}
            if spec.numeric and numeric_split == "midpoint":
                cuts[node] = (lo + hi) // 2
            elif spec.numeric and numeric_split == "mean":
                centre = lambda c: (spec.low(c) + spec.high(c)) / 2  # noqa: B023, E731
                total = noisy(sum(n * centre(c) for c, n in own.items()), "sum", f"sum:{path}")
                n = noisy(sum(own.values()), "count", f"cnt:{path}")
                mean = total / n if n > 0 else (spec.low(lo) + spec.high(hi)) / 2
                cuts[node] = int(mean * (spec.size - 1) // 1) if spec.grid else int(mean * spec.size // 1)
            else:
                got = [max(0.0, noisy(n, "category", f"cat:{path}:{c}")) for c, n in own.items()]
                half, run, cut = sum(got) / 2, 0.0, lo
                for c, n in zip(own, got, strict=True):
                    run += n
                    if run >= half:
                        cut = c
                        break
                cuts[node] = cut
            cuts[node] = min(max(cuts[node], lo), hi - 1)
            axis[node], split[node] = a, cuts[node]
        return cuts

    axis_, split_ = _grow(rule, h, exhausted_axis, True, choose)
    return Tree(rule, h, tuple(axis_), tuple(split_), tuple(answers))


def adaptive_kd_tree(cells: DataFrame, rule: MatchRule, h: int, scale: float | None, seed: str = "42", party: str = "A", numeric_split: str = "mean", local_cells: int = 50_000, keyed: bool = False) -> Tree:
    """The kd-tree of a table of cells (c1, ..., cnt). Few cells (at most ``local_cells``, a bound of the public domain,
    counted here) come to the driver once; more are aggregated at each level."""
    few = cells.select(*rule.codes, "cnt").limit(local_cells + 1).collect()
    own = local_histograms([tuple(r) for r in few]) if len(few) <= local_cells else spark_histograms(cells, rule)
    return kd_tree(rule, h, own, scale, seed, party, numeric_split=numeric_split, keyed=keyed)


def region_schema(rule: MatchRule) -> str:
    return "part_id long, " + ", ".join(f"lo{i} int, hi{i} int" for i in range(1, len(rule) + 1))


def leaf_table(spark: SparkSession, tree: Tree) -> DataFrame:
    """Columns part_id, lo1, hi1, ...: the code boxes of all leaves, 2^h at most."""
    rows = [(part, *[x for side in box for x in side]) for part, box in tree.boxes().items()]
    return spark.createDataFrame(rows, region_schema(tree.rule))


def assign_leaf(df: DataFrame, tree: Tree) -> DataFrame:
    """Adds codes (if missing) and part_id to records or cells."""
    coded = df if set(tree.rule.codes) <= set(df.columns) else with_codes(df, tree.rule)
    return coded.withColumn("part_id", tree.leaf())


def cells(df: DataFrame, rule: MatchRule) -> DataFrame:
    """Columns c1, ..., cnt: records counted by cell, with map-side combine; bounded by the public domain."""
    return with_codes(df, rule).groupBy(*rule.codes).agg(F.count("*").alias("cnt"))


def bounding_boxes(df: DataFrame, rule: MatchRule, h: int) -> DataFrame:
    """Records with part_id by sort-tile packing of cells on one axis after the other, as a bounding-box index packs its leaves.

    Its boxes follow the data so closely that it needs much more noise than the trees; it is here to be compared with them.
    """
    counted = cells(df, rule)
    packed = counted.withColumn("part_id", F.lit(0).cast("long"))
    from pyspark.sql import Window

    for depth in range(h):
        axis = rule.codes[depth % len(rule)]
        order = Window.partitionBy("part_id").orderBy(axis, *rule.codes)  # over cells, which the domain bounds
        run, whole = F.sum("cnt").over(order), F.sum("cnt").over(Window.partitionBy("part_id"))
        packed = packed.withColumn("_right", (run * 2 > whole).cast("int")).withColumn("part_id", F.col("part_id") * 2 + F.col("_right")).drop("_right")
    return with_codes(df, rule).join(packed.drop("cnt"), rule.codes)
