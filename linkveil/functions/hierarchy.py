"""Generalisation hierarchies of equal width, and the penalty of a lattice entry."""

from __future__ import annotations

from itertools import product
from math import ceil

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from linkveil.functions.rules import AttributeSpec, MatchRule


def fanout(spec: AttributeSpec) -> int:
    """Children of a node, so that ``depth`` node levels reach from single codes to the root."""
    if spec.depth == 1 or spec.size == 1:
        return spec.size
    k = ceil(spec.size ** (1 / (spec.depth - 1)) - 1e-9)
    while k ** (spec.depth - 1) < spec.size:
        k += 1
    return max(2, k)


def width(spec: AttributeSpec, level: int) -> int:
    """Codes that one node of a level covers: 1 at level 0, all at the root."""
    return spec.size if level >= spec.depth - 1 else min(spec.size, fanout(spec) ** level)


def generalise(spec: AttributeSpec, code: Column, level: int) -> Column:
    """First code of the node that holds ``code``."""
    w = width(spec, level)
    return code if w == 1 else (code - code % w).cast("int")


def node_end(spec: AttributeSpec, first: Column, level: int) -> Column:
    return F.least(first + width(spec, level) - 1, F.lit(spec.size - 1)).cast("int")


def lattice(rule: MatchRule) -> list[tuple[int, ...]]:
    """All vectors of levels, one level for each attribute."""
    return list(product(*[range(a.depth) for a in rule]))


def penalty_weights(rule: MatchRule) -> tuple[int, ...]:
    """2, 4, 8, ... in descending order of thresholds (ties in the order of attributes)."""
    order = sorted(range(len(rule)), key=lambda i: -rule[i].threshold)
    weights = [0] * len(rule)
    for place, i in enumerate(order, 1):
        weights[i] = 2**place
    return tuple(weights)


def generalisation_penalty(levels: tuple[int, ...], rule: MatchRule) -> int:
    return sum(w * x for w, x in zip(penalty_weights(rule), levels, strict=True))


def hierarchy_table(spark: SparkSession, rule: MatchRule) -> DataFrame:
    """Columns attr, level, node, lo, hi: every node of every hierarchy (public, bounded by the domains)."""
    rows = []
    for a in rule:
        for level in range(a.depth):
            w = width(a, level)
            rows += [(a.name, level, i, lo, min(lo + w, a.size) - 1) for i, lo in enumerate(range(0, a.size, w))]
    return spark.createDataFrame(rows, "attr string, level int, node int, lo int, hi int")
