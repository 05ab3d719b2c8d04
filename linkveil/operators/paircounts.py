"""How many record pairs agree on keys and lie near each other on one or two numeric values, without forming a pair.

Equal records are one row with a count. Of sorted values those near a given one are a range, as the difference is monotonic also
when it is rounded; two such ranges are a rectangle, and the counts inside come from a wavelet matrix. So a cell of n records costs n log n.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linkveil.functions.rules import MatchRule
from linkveil.operators.blocking import WIDE
from linkveil.runtime import ship

LANE_ROWS = 1 << 17


def near_range(values: np.ndarray, first: np.ndarray, last: np.ndarray, x: np.ndarray, theta: float) -> tuple[np.ndarray, np.ndarray]:
    """For each x the range [i, j) of ``values``, ascending between ``first`` and ``last``, with abs(x - value) <= theta."""

    def search(inside) -> np.ndarray:
        lo, hi = first.copy(), last.copy()
        while (open_ := lo < hi).any():
            mid = (lo + hi) >> 1
            up = open_ & inside(values[np.minimum(mid, len(values) - 1)])
            lo, hi = np.where(up, mid + 1, lo), np.where(open_ & ~up, mid, hi)
        return lo

    return search(lambda y: x - y > theta), search(lambda y: ~(y - x > theta))


def rectangle_sums(codes: np.ndarray, weights: np.ndarray, i: np.ndarray, j: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
    """For each query the weights at places [i, j) whose code is in [lo, hi)."""
    bits = int(codes.max()).bit_length()
    ranges = [[i, j, x, np.zeros(len(i), weights.dtype)] for x in (lo, hi)]  # weights of codes below x
    whole = np.concatenate([[0], np.cumsum(weights)])
    every = [x >= 1 << bits for x in (lo, hi)]
    for bit in reversed(range(bits)):
        zero = (codes >> bit & 1) == 0
        before = np.concatenate([[0], np.cumsum(zero)])
        sums = np.concatenate([[0], np.cumsum(np.where(zero, weights, 0))])
        for r in ranges:
            a, b, x, total = r
            one = (x >> bit & 1) == 1
            r[3] = total + np.where(one, sums[b] - sums[a], 0)
            r[0], r[1] = (np.where(one, before[-1] + c - before[c], before[c]) for c in (a, b))
        order = np.concatenate([np.flatnonzero(zero), np.flatnonzero(~zero)])
        codes, weights = codes[order], weights[order]
    low, high = (np.where(e, whole[j] - whole[i], r[3]) for e, r in zip(every, ranges, strict=True))
    return high - low


def _session(t: pd.DataFrame, v: pd.DataFrame, keys: list[str], near: list[tuple[str, float]]) -> np.ndarray:
    """Pairs that each row of ``t`` stands for."""
    if not len(t) or not len(v):
        return np.zeros(len(t), np.int64)
    groups = pd.concat([t[keys], v[keys]]).groupby(keys, sort=False, dropna=False).ngroup().to_numpy()
    wide = object if float(t["_n"].sum()) * float(v["_n"].sum()) >= 2.0**62 else np.int64
    own, n = groups[len(t) :], len(t)
    first, theta = near[0]
    x = t[first].to_numpy()
    order = np.lexsort((v[first].to_numpy(), own))
    own, y, weights = own[order], v[first].to_numpy()[order], v["_n"].to_numpy()[order].astype(wide)
    i, j = near_range(y, np.searchsorted(own, groups[:n], "left"), np.searchsorted(own, groups[:n], "right"), x, theta)
    if len(near) == 1:
        sums = np.concatenate([[0], np.cumsum(weights)])
        got = sums[j] - sums[i]
    else:
        second, theta = near[1]
        values, codes = np.unique(v[second].to_numpy()[order], return_inverse=True)
        ends = np.zeros(n, np.int64), np.full(n, len(values))
        got = rectangle_sums(codes, weights, i, j, *near_range(values, *ends, t[second].to_numpy(), theta))
    return got * t["_n"].to_numpy().astype(wide)


def near_pairs(t: DataFrame, v: DataFrame, equal: list[str], near: list[tuple[str, float]], by: tuple[str, ...] = (), lane_rows: int = LANE_ROWS) -> DataFrame:
    """One row, n: pairs of a row of ``t`` and one of ``v`` with equal ``equal`` columns and abs(t.c - v.c) <= theta for every (c, theta) of
    ``near``, one or two. With ``by``, whole numbers among ``equal``: a row for each of their values that has pairs.

    Cells are the keys and bands of the first value, of which T is in three and V in one. Cells are dealt to lanes of about ``lane_rows``
    rows, several in one; where a cell alone has more, the rows of either side are dealt to pieces, and each piece of T meets each of V.
    """
    if len(near) not in (1, 2):
        raise ValueError("one or two numeric values")
    spark = t.sparkSession
    ship(spark)
    columns = [*equal, *(c for c, _ in near)]
    counted = lambda df: df.groupBy(*columns).agg(F.count("*").alias("_n"))
    first, theta = near[0]
    band = F.floor(F.col(first) / (theta * (1 + 1e-6) if theta > 0 else 1.0))  # wider than theta by more than rounding
    left = counted(t).withColumn("_b", F.explode(F.array(band - 1, band, band + 1)))
    right = counted(v).withColumn("_b", band)
    cell = [*equal, "_b"]
    sizes = [df.groupBy(*cell).agg(F.count("*").alias("_k")).agg(F.coalesce(F.max("_k"), F.lit(0)), F.coalesce(F.sum("_k"), F.lit(0))).first() for df in (left, right)]
    pieces = [max(1, -(-most // lane_rows)) for most, _ in sizes]
    lanes = max(1, -(-sum(rows * p for (_, rows), p in zip(sizes, reversed(pieces), strict=True)) // lane_rows))

    def dealt(df: DataFrame, own: str, n: int, other: str, m: int) -> DataFrame:
        piece = F.pmod(F.xxhash64(*columns, F.lit(7)), F.lit(n))
        cut = df.withColumns({own: piece, other: F.explode(F.sequence(F.lit(0).cast("long"), F.lit(m - 1).cast("long")))})
        return cut.withColumn("_lane", F.pmod(F.xxhash64(*cell, "_pt", "_pv"), F.lit(lanes)))

    keys = [*cell, "_pt", "_pv"]

    def run(a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        n = pd.Series(_session(a, b, keys, near), a.index)
        if not by:
            return pd.DataFrame({"n": [str(n.sum())]})
        sums = n.groupby([a[c] for c in by]).sum().reset_index(name="n")
        return sums[sums["n"] > 0].astype({"n": str})

    sides = [dealt(left, "_pt", pieces[0], "_pv", pieces[1]).groupBy("_lane"), dealt(right, "_pv", pieces[1], "_pt", pieces[0]).groupBy("_lane")]
    sums = sides[0].cogroup(sides[1]).applyInPandas(run, ", ".join([*(f"{c} long" for c in by), "n string"]))
    total = F.sum(F.col("n").cast(WIDE)).cast(WIDE)
    return sums.groupBy(*by).agg(total.alias("n")) if by else sums.agg(F.coalesce(total, F.lit(0)).cast(WIDE).alias("n"))


def rule_pairs(t: DataFrame, v: DataFrame, rule: MatchRule, *prefixes: str, by: tuple[str, ...] = ()) -> DataFrame:
    """``near_pairs`` by the rule on the columns of each prefix at once ('' are the columns themselves), of equal ``by`` and by them."""
    if any(not a.numeric and a.threshold for a in rule):
        raise ValueError("categorical attributes have to be equal")
    keys = [f"{p}{a.name}" for p in prefixes for a in rule if not a.numeric]
    return near_pairs(t, v, [*by, *keys], [(f"{p}{a.name}", a.threshold) for p in prefixes for a in rule if a.numeric], by)


def region_hits(pairs: DataFrame, pt: DataFrame, pv: DataFrame, rule: MatchRule) -> DataFrame:
    """part_t, part_v, hits: real record pairs of the pairs of regions that satisfy the rule; pairs of regions without any are left out."""
    ids = pairs.select("part_t", "part_v")
    side = lambda p, s: p.where("kind = 'real'").select(F.col("part_id").alias(f"part_{s}"), *rule.names).join(ids, f"part_{s}")
    return rule_pairs(side(pt, "t"), side(pv, "v"), rule, "", by=("part_t", "part_v")).withColumnRenamed("n", "hits")
