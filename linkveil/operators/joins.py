"""Joins that Spark has no operator for, as equi-joins on buckets."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from linkveil.functions.rules import MatchRule, decision_rule
from linkveil.operators.blocking import WIDE


def band_join(t: DataFrame, v: DataFrame, value: str, theta: float, equal: list[str] = (), how: str = "inner") -> DataFrame:
    """Rows of ``t`` and ``v`` (aliases t and v) with equal keys and abs(t.value - v.value) <= theta.

    Values are bucketed by theta; T goes to three buckets, V to one, so a pair meets once. A threshold of 0 is an equi-join.
    """
    if theta <= 0:
        return t.alias("t").join(v.alias("v"), [F.col(f"t.{c}") == F.col(f"v.{c}") for c in [*equal, value]], how)
    bucket = F.floor(F.col(value) / theta)
    left = t.withColumn("_b", F.explode(F.array(bucket - 1, bucket, bucket + 1))).alias("t")
    right = v.withColumn("_b", bucket).alias("v")
    on = [F.col(f"t.{c}") == F.col(f"v.{c}") for c in ["_b", *equal]]
    return left.join(right, [*on, F.abs(F.col(f"t.{value}") - F.col(f"v.{value}")) <= theta], how)


def _matching(t: DataFrame, v: DataFrame, rule: MatchRule) -> DataFrame:
    """Matching rows of ``t`` and ``v`` (aliases t and v): categorical attributes are join keys, the first numeric one a band."""
    num = next((a for a in rule if a.numeric), None)
    equal = [a.name for a in rule if not a.numeric and a.threshold < 1]
    if num is None:
        joined = t.alias("t").join(v.alias("v"), [F.col(f"t.{c}") == F.col(f"v.{c}") for c in equal])
    else:
        joined = band_join(t, v, num.name, num.threshold, equal)
    return joined.where(decision_rule(rule))


def match_join(t: DataFrame, v: DataFrame, rule: MatchRule, extra: list[Column] = ()) -> DataFrame:
    """All matching record pairs (rid_t, rid_v)."""
    return _matching(t, v, rule).select(F.col("t.rid").alias("rid_t"), F.col("v.rid").alias("rid_v"), *extra)


def match_counts(t: DataFrame, v: DataFrame, rule: MatchRule, by: list[str]) -> DataFrame:
    """Columns ``by`` of T and n: how many pairs ``match_join`` has, exactly. Records of equal values are counted first, so pairs are
    formed of distinct values only, however many records share them."""
    n = lambda df, columns: df.groupBy(*columns).agg(F.count("*").alias("n"))
    joined = _matching(n(t, [*rule.names, *(c for c in by if c not in rule.names)]), n(v, rule.names), rule)
    return joined.groupBy(*[F.col(f"t.{c}").alias(c) for c in by]).agg(F.sum(F.col("t.n").cast(WIDE) * F.col("v.n").cast(WIDE)).alias("n"))


def interval_join(a: DataFrame, b: DataFrame, lo: str, hi: str, width: float) -> DataFrame:
    """Rows of ``a`` and ``b`` (aliases a and b) whose intervals [lo, hi] meet, each pair in the first bucket they share."""
    def spread(df: DataFrame) -> DataFrame:
        first, last = F.floor(F.col(lo) / width), F.floor(F.col(hi) / width)
        return df.withColumn("_0", first).withColumn("_b", F.explode(F.sequence(first, last)))

    x, y = spread(a).alias("a"), spread(b).alias("b")
    meet = (F.col(f"a.{lo}") <= F.col(f"b.{hi}")) & (F.col(f"b.{lo}") <= F.col(f"a.{hi}"))
    return x.join(y, (F.col("a._b") == F.col("b._b")) & (F.col("a._b") == F.greatest("a._0", "b._0")) & meet)


def asof_join(events: DataFrame, versions: DataFrame, at: str, key: list[str], value: str) -> DataFrame:
    """Each event with the ``value`` of the latest version at or before it: one union, one window by key."""
    one = events.withColumns({"_kind": F.lit(1), value: F.lit(None).cast(versions.schema[value].dataType)})
    two = versions.select(*key, at, value).withColumn("_kind", F.lit(0))
    order = Window.partitionBy(*key).orderBy(at, "_kind").rowsBetween(Window.unboundedPreceding, 0)
    both = one.unionByName(two, allowMissingColumns=True)
    return both.withColumn(value, F.last(value, ignorenulls=True).over(order)).where("_kind = 1").drop("_kind")


def salted_join(left: DataFrame, right: DataFrame, key: str, salts: int, spread: str) -> DataFrame:
    """Equi-join with ``left`` rows of one key dealt to ``salts`` tasks and ``right`` rows copied to each."""
    a = left.withColumn("_s", F.pmod(F.xxhash64(spread), F.lit(salts)))
    b = right.withColumn("_s", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(salts - 1).cast("long"))))
    return a.join(b, [key, "_s"]).drop("_s")


def salted_counts(left: DataFrame, right: DataFrame, key: str, salts: int, spread: str, by: list[str]) -> DataFrame:
    """Columns ``by`` of ``left`` and n: how many rows ``salted_join`` has, exactly. Rows of one key and salt are counted before they meet,
    so a key costs its salts and not the product of its rows."""
    a = left.withColumn("_s", F.pmod(F.xxhash64(spread), F.lit(salts))).groupBy(key, "_s", *by).agg(F.count("*").alias("_n"))
    b = right.groupBy(key).agg(F.count("*").alias("_m"))
    joined = salted_join(a.withColumnRenamed("_s", "_dealt"), b, key, salts, "_dealt")
    return joined.groupBy(*by).agg(F.sum(F.col("_n").cast(WIDE) * F.col("_m").cast(WIDE)).alias("n"))
