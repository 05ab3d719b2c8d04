"""Which unknown pairs of regions are evaluated first, and how far a budget reaches."""

from __future__ import annotations

from math import floor

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from linkveil.functions.rules import MatchRule
from linkveil.operators.blocking import WIDE, evals
from linkveil.runtime import stage

HEURISTICS = ("H0", "H1", "H2", "H3")


def _width(rule: MatchRule, i: int, lo: Column, hi: Column) -> Column:
    """Extent on an axis as a share of the domain, by codes; null for the suppressed set, which has no box."""
    return F.when(lo.isNotNull() & hi.isNotNull(), F.greatest(F.lit(0), hi - lo + 1) / float(rule[i].size))


def volume(rule: MatchRule, side: str) -> Column:
    out = F.lit(1.0)
    for i in range(len(rule)):
        out = out * _width(rule, i, F.col(f"lo{i + 1}_{side}"), F.col(f"hi{i + 1}_{side}"))
    return out


def overlap(rule: MatchRule, normalise: str = "union") -> Column:
    """Shared volume of the two boxes, by the volume of their union, the lesser box, the product, or nothing."""
    shared = F.lit(1.0)
    for i in range(1, len(rule) + 1):
        ends = [F.col(f"{e}{i}_{s}") for e in ("lo", "hi") for s in "tv"]
        both = ends[0].isNotNull() & ends[1].isNotNull()
        shared = shared * F.when(both, _width(rule, i - 1, F.greatest(*ends[:2]), F.least(*ends[2:])))
    t, v = volume(rule, "t"), volume(rule, "v")
    by = {"union": t + v - shared, "min": F.least(t, v), "product": t * v, "none": F.lit(1.0)}[normalise]
    return shared / by


def rank(pairs: DataFrame, heuristic: str, rule: MatchRule, by: list[str] | None = None, seed: str = "42", weight: Column | None = None, normalise: str = "union", side: str = "t") -> DataFrame:
    """Adds key1, key2: the order of evaluation, ascending; ties go by (part_t, part_v).

    H0: at random (a hash). H1: regions of ``side`` by the evaluations that all their pairs need, divided by ``weight`` if
    given. H2: by volume. H3: pairs by overlap, greatest first. 'density': by true matches, an upper bound for comparison.
    Keys are rounded, as sums of doubles may differ in their last bits.
    """
    by = by or []
    zero = F.lit(0.0)
    part = f"part_{side}"
    if heuristic == "H0":
        k = F.conv(F.substring(F.md5(F.concat_ws("|", F.lit(seed), "part_t", "part_v")), 1, 13), 16, 10).cast("double")
        return pairs.withColumns({"key1": k, "key2": zero})
    if heuristic == "H1":
        cost = F.sum(evals()).over(Window.partitionBy(*by, part)).cast("double")
        return pairs.withColumns({"key1": F.round(cost if weight is None else cost / weight, 6), "key2": F.col(part).cast("double")})
    if heuristic == "H2":
        return pairs.withColumns({"key1": F.round(F.coalesce(volume(rule, side), F.lit(1.0)), 9), "key2": F.col(part).cast("double")})
    if heuristic == "H3":
        return pairs.withColumns({"key1": F.round(-F.coalesce(overlap(rule, normalise), zero), 9), "key2": zero})
    if heuristic == "density":
        return pairs.withColumns({"key1": -(F.col("hits").cast("double") / evals().cast("double")), "key2": zero})
    raise ValueError(heuristic)


ORDER = ["key1", "key2", "part_t", "part_v"]


def budget_pairs(fraction: float, n: int, m: int) -> int:
    """Secure evaluations that a fraction of all record pairs allows."""
    return floor(fraction * n * m + 1e-6)


def running_sums(ranked: DataFrame, values: dict[str, Column], by: list[str] = ()) -> DataFrame:
    """Adds sums over all rows (of one value of ``by``) up to each one in the order of evaluation, without one window over all rows.

    Two passes: rows are dealt by ranges of the order and summed up within each range; totals of the ranges before are added.
    """
    by = list(by)
    dealt = stage(ranked.withColumns({f"_{k}": v for k, v in values.items()}).repartitionByRange(*by, *ORDER).withColumn("_part", F.spark_partition_id()), "ranked")
    totals = dealt.groupBy("_part", *by).agg(*[F.sum(f"_{k}").alias(f"_b_{k}") for k in values])  # few rows a partition
    before = Window.partitionBy(*by).orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)
    bases = totals.select("_part", *by, *[F.coalesce(F.sum(f"_b_{k}").over(before), F.lit(0)).alias(f"_b_{k}") for k in values])
    within = Window.partitionBy("_part", *by).orderBy(*ORDER).rowsBetween(Window.unboundedPreceding, 0)
    joined = dealt.join(F.broadcast(bases), ["_part", *by])
    summed = joined.withColumns({k: (F.sum(f"_{k}").over(within) + F.col(f"_b_{k}")).cast(WIDE) for k in values})
    return summed.drop("_part", *[f"_{k}" for k in values], *[f"_b_{k}" for k in values])


def allocate(ranked: DataFrame, budget: int, boundary: str = "prefix") -> DataFrame:
    """Adds granted: evaluations of each pair within ``budget``. The pair at the boundary gets what is left ('prefix') or
    nothing ('skip'); later ones get nothing and count as non-matches."""
    summed = running_sums(ranked, {"upto": evals()})
    left = F.greatest(F.lit(0), F.lit(budget).cast(WIDE) - (F.col("upto") - evals()))
    part = F.least(evals(), left) if boundary == "prefix" else F.when(F.col("upto") <= budget, evals()).otherwise(0)
    return summed.withColumn("granted", part.cast("long"))
