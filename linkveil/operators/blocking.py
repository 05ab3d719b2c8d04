"""Blocking: three-valued labels of pairs of regions, and the pairs that are left."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from linkveil.functions.rules import MatchRule, blocking_label
from linkveil.operators.perturb import SUPPRESSED
from linkveil.runtime import bounded_broadcast

WIDE = "decimal(38,0)"


def _sides(rt: DataFrame, rv: DataFrame) -> tuple[DataFrame, DataFrame]:
    return rt.alias("t"), rv.alias("v")


def _pair_columns(rule: MatchRule, by: list[str]) -> list[Column]:
    boxes = [F.col(f"{s}.{e}{i}").alias(f"{e}{i}_{s}") for i in range(1, len(rule) + 1) for s in "tv" for e in ("lo", "hi")]
    return [*[F.col(f"t.{c}").alias(c) for c in by], F.col("t.part_id").alias("part_t"), F.col("v.part_id").alias("part_v"), F.col("t.size").alias("size_t"), F.col("v.size").alias("size_v"), *boxes]


def bucketed(regions: DataFrame, rule: MatchRule, side: str, width: float) -> DataFrame:
    """Regions once for every bucket of the first numeric axis (T reaching out by its threshold) and every code of the first
    categorical axis, so that pairs which may match meet in an equi-join."""
    num = next((i for i, a in enumerate(rule) if a.numeric), None)
    cat = next((i for i, a in enumerate(rule) if not a.numeric), None)
    out = regions
    if num is not None:
        a, reach = rule[num], rule[num].threshold if side == "t" else 0.0
        first = F.floor((a.low(F.col(f"lo{num + 1}")) - reach - 1e-9) / width)
        last = F.floor((a.high(F.col(f"hi{num + 1}")) + reach + 1e-9) / width)
        out = out.withColumn("_n0", first).withColumn("_n", F.explode(F.sequence(first, last)))
    else:
        out = out.withColumns({"_n0": F.lit(0), "_n": F.lit(0)})
    if cat is not None and rule[cat].threshold < 1:
        lo, hi = F.col(f"lo{cat + 1}"), F.col(f"hi{cat + 1}")
        return out.withColumn("_c0", lo).withColumn("_c", F.explode(F.sequence(lo, hi)))
    return out.withColumns({"_c0": F.lit(0), "_c": F.lit(0)})


def block_pairs(rt: DataFrame, rv: DataFrame, rule: MatchRule, strategy: str = "bucketed", by: list[str] | None = None) -> DataFrame:
    """Pairs of regions with label N, M or U, sizes and boxes.

    'nested': every pair, for small tables of regions. 'bucketed': only pairs that meet in a bucket and aren't N, in an
    equi-join; each pair comes out in the first bucket that its two regions share. 'grid': for two equal data-independent
    trees whose splits are even, regions are equal or apart on each categorical axis, which gives the join keys.
    ``by``: further columns (such as a configuration) within which pairs are formed.
    """
    by = by or []
    if strategy == "nested":
        t, v = _sides(rt, rv)
        on = [F.col(f"t.{c}") == F.col(f"v.{c}") for c in by]
        joined = t.join(F.broadcast(v), on) if by else t.crossJoin(F.broadcast(v))
        return joined.select(*_pair_columns(rule, by), blocking_label(rule).alias("label"))
    if strategy == "grid":
        t, v = _sides(rt, rv)
        keys = [F.col(f"t.{e}{i}") == F.col(f"v.{e}{i}") for i, a in enumerate(rule, 1) if not a.numeric for e in ("lo", "hi")]
        joined = t.join(v, [*[F.col(f"t.{c}") == F.col(f"v.{c}") for c in by], *keys])
        return joined.select(*_pair_columns(rule, by), blocking_label(rule).alias("label")).where("label != 'N'")
    if strategy != "bucketed":
        raise ValueError(strategy)
    width = max([a.threshold for a in rule if a.numeric] + [1 / 32])
    t, v = _sides(bucketed(rt, rule, "t", width), bucketed(rv, rule, "v", width))
    keys = [F.col(f"t.{c}") == F.col(f"v.{c}") for c in [*by, "_n", "_c"]]
    once = (F.col("t._n") == F.greatest("t._n0", "v._n0")) & (F.col("t._c") == F.greatest("t._c0", "v._c0"))
    return t.join(v, keys).where(once).select(*_pair_columns(rule, by), blocking_label(rule).alias("label")).where("label != 'N'")


def evals() -> Column:
    """Secure evaluations that a pair of regions stands for."""
    return F.col("size_t").cast(WIDE) * F.col("size_v").cast(WIDE)


def with_suppressed(pairs: DataFrame, st: DataFrame, sv: DataFrame) -> DataFrame:
    """Adds the pairs of the suppressed sets: each is unknown against every region of the other side and the other set.

    ``st``, ``sv``: sizes of all regions of a side (part_id, size) with the suppressed set among them.
    """
    t, v = st.select(F.col("part_id").alias("part_t"), F.col("size").alias("size_t")), sv.select(F.col("part_id").alias("part_v"), F.col("size").alias("size_v"))
    one = F.col("part_t") == SUPPRESSED
    two = F.col("part_v") == SUPPRESSED
    extra = t.where(one).crossJoin(F.broadcast(v)).unionByName(t.where(~one).crossJoin(F.broadcast(v.where(two))))
    extra = extra.where("size_t > 0 and size_v > 0").withColumn("label", F.lit("U"))
    return pairs.select("part_t", "part_v", "size_t", "size_v", "label").unionByName(extra)


def blocking_summary(pairs: DataFrame) -> DataFrame:
    """Pairs of regions and of records by label."""
    return pairs.groupBy("label").agg(F.count("*").alias("region_pairs"), F.sum(evals()).cast("long").alias("record_pairs"))


BLOCK_KEYS = ["part_t", "block_t", "part_v", "block_v"]


def block_sides(pairs: DataFrame, pt: DataFrame, pv: DataFrame, columns: list[str], block: int = 4096, broadcast_rows: int = 100_000) -> tuple[DataFrame, DataFrame]:
    """The records of pairs of regions (part_t, part_v, size_t, size_v), once for every pair of blocks that they are part of.

    Large regions are cut to blocks of about ``block`` records by a hash of their id. Both sides (BLOCK_KEYS, rid_t, t_q1, ... and
    rid_v, v_q1, ...) carry the regions and the blocks, which are the key of all that follows: one key stands for
    ``block`` squared record pairs or so, however large a region is. A record is copied once for every block of a partner, which is
    little next to the record pairs.
    """
    number = lambda size: F.greatest(F.lit(1), F.ceil(F.col(size) / block)).cast("int")
    cut = pairs.select("part_t", "part_v", number("size_t").alias("n_t"), number("size_v").alias("n_v"))
    every = lambda n: F.explode(F.sequence(F.lit(0), F.col(n) - 1))
    blocks = cut.withColumn("block_t", every("n_t")).withColumn("block_v", every("n_v")).select(*BLOCK_KEYS)
    regions, many = pairs.agg(F.count_distinct("part_t") + F.count_distinct("part_v"), F.coalesce(F.sum(number("size_t").cast("long") * number("size_v")), F.lit(0))).first()

    def side(points: DataFrame, s: str) -> DataFrame:
        own = points.select(F.col("part_id").alias(f"part_{s}"), F.col("rid").alias(f"rid_{s}"), *[F.col(c).alias(f"{s}_{c}") for c in columns])
        of = cut.select(f"part_{s}", f"n_{s}").distinct()
        placed = own.join(bounded_broadcast(of, regions, broadcast_rows), f"part_{s}")
        placed = placed.withColumn(f"block_{s}", F.pmod(F.xxhash64(f"rid_{s}"), F.col(f"n_{s}")).cast("int")).drop(f"n_{s}")
        return placed.join(bounded_broadcast(blocks, many, broadcast_rows), [f"part_{s}", f"block_{s}"])

    return side(pt, "t"), side(pv, "v")


def expand_matches(pairs: DataFrame, pt: DataFrame, pv: DataFrame) -> DataFrame:
    """Record pairs of the surely matching regions, without the fakes, which their holders strip."""
    real = lambda p: p.where("kind = 'real'")
    t, v = block_sides(pairs.where("label = 'M'"), real(pt), real(pv), [])
    return t.join(v, BLOCK_KEYS).select("rid_t", "rid_v")


def cell_matches(ct: DataFrame, cv: DataFrame, rule: MatchRule, by: list[str] | None = None) -> DataFrame:
    """Matching record pairs of every pair of regions, from counted cells (part_id, c1, ..., n); no record pair is formed.

    Exact for rules whose codes determine the values. Cells meet on their categorical codes and the first numeric axis
    bucketed by its reach.
    """
    if not rule.exact:
        raise ValueError("codes of this rule don't determine the values")
    by = by or []
    num = next((i for i, a in enumerate(rule) if a.numeric), None)
    c = [f"c{i + 1}" for i in range(len(rule))]
    t, v = ct, cv
    if num is not None:
        w = rule[num].reach + 1
        t = t.withColumn("_b", F.explode(F.array(*[(F.col(c[num]) / w).cast("int") + k for k in (-1, 0, 1)])))
        v = v.withColumn("_b", (F.col(c[num]) / w).cast("int"))
    t, v = t.alias("t"), v.alias("v")
    keys = [F.col(f"t.{x}") == F.col(f"v.{x}") for x in [*by, *(["_b"] if num is not None else []), *[c[i] for i, a in enumerate(rule) if not a.numeric and a.threshold < 1]]]
    near = [F.abs(F.col(f"t.{c[i]}") - F.col(f"v.{c[i]}")) <= a.reach for i, a in enumerate(rule) if a.numeric]
    joined = t.join(v, [*keys, *near])
    return joined.groupBy(*[F.col(f"t.{x}").alias(x) for x in by], F.col("t.part_id").alias("part_t"), F.col("v.part_id").alias("part_v")).agg(F.sum(F.col("t.n").cast(WIDE) * F.col("v.n").cast(WIDE)).alias("hits"))
