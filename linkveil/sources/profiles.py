"""The given tables as record profiles with one common schema: rid, q1, q2, ... and bucket, and their public rules.

Categories and ranges are public constants; nothing is derived from the data, which would leak. Profiles are staged once
for each table and session, as many operators start from the same one.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from linkveil.functions.rules import AttributeSpec, MatchRule, drop_incomplete, encode, normalise
from linkveil.runtime import stage, staged_once

SEED = "42"

# Public categories.
SEGMENTS = ["AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY"]
RETURN_FLAGS = ["A", "N", "R"]
LINE_STATUS = ["F", "O"]
ORDER_STATUS = ["F", "O", "P"]
PART_TYPES = ["ECONOMY", "LARGE", "MEDIUM", "PROMO", "SMALL", "STANDARD"]
LANGUAGES = ["de", "en", "es", "fr"]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def bucket(rid: Column, parts: int = 3, seed: str = SEED) -> Column:
    """A reproducible third (or other part) of the records: a hash, not a sample."""
    return (F.conv(F.substring(F.md5(F.concat(F.lit(f"{seed}:"), rid.cast("string"))), 1, 8), 16, 10).cast("long") % parts).cast("int")


def ordered_ids(df: DataFrame, order: list[str], drop: tuple[str, ...] = ()) -> DataFrame:
    """Adds ``rid``: 0, 1, ... in the given order, without a window over all rows, and leaves out the columns ``drop`` after that.

    Rows are range-partitioned and sorted; each takes its place in its partition plus the rows of those before it. Staged in
    between, as sampled range bounds may differ between two runs of a plan. Collected: one count a partition.
    """
    local = F.monotonically_increasing_id()
    placed = df.repartitionByRange(*order).sortWithinPartitions(*order)
    placed = stage(placed.withColumns({"_part": F.shiftright(local, 33), "_row": local.bitwiseAND(F.lit((1 << 33) - 1))}).drop(*drop), "ordered")
    counts = sorted(tuple(r) for r in placed.groupBy("_part").count().collect())
    bases, total = [], 0
    for part, n in counts:
        bases.append((part, total))
        total += n
    base = df.sparkSession.createDataFrame(bases, "_part long, _base long")
    return placed.join(F.broadcast(base), "_part").withColumn("rid", F.col("_base") + F.col("_row")).drop("_part", "_row", "_base")


def hashed_ids(df: DataFrame, columns: list[str]) -> DataFrame:
    """Adds ``rid`` as a 64-bit hash of ``columns`` for tables without a key: no sort, no shuffle."""
    return df.withColumn("rid", F.xxhash64(*columns))


def _lineitem(spark: SparkSession, sf_dir: str) -> DataFrame:
    keys = ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_shipdate"]
    rows = table(spark, sf_dir, "lineitem").select(*keys, "l_quantity", "l_discount", "l_returnflag", "l_linestatus")
    return ordered_ids(rows, keys).select(
        "rid",
        normalise(F.col("l_quantity"), 1, 50).alias("q1"),
        F.round(F.col("l_discount") * 100).cast("int").alias("q2"),
        (F.col("l_linenumber") - 1).alias("q3"),
        encode(F.col("l_returnflag"), RETURN_FLAGS).alias("q4"),
        encode(F.col("l_linestatus"), LINE_STATUS).alias("q5"),
    )


def _orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    customers = table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey", "c_mktsegment")
    nations = table(spark, sf_dir, "nation").select("n_nationkey", "n_regionkey")
    joined = table(spark, sf_dir, "orders").join(customers, F.col("o_custkey") == F.col("c_custkey")).join(F.broadcast(nations), F.col("c_nationkey") == F.col("n_nationkey"))
    return joined.select(
        F.col("o_orderkey").alias("rid"),
        normalise(F.col("o_totalprice"), 0, 500_000).alias("q1"),
        (F.substring("o_orderpriority", 1, 1).cast("int") - 1).alias("q2"),
        encode(F.col("c_mktsegment"), SEGMENTS).alias("q3"),
        F.col("n_regionkey").alias("q4"),
        encode(F.col("o_orderstatus"), ORDER_STATUS).alias("q5"),
    )


def _customer(spark: SparkSession, sf_dir: str) -> DataFrame:
    nations = table(spark, sf_dir, "nation").select("n_nationkey", "n_regionkey")
    joined = table(spark, sf_dir, "customer").join(F.broadcast(nations), F.col("c_nationkey") == F.col("n_nationkey"))
    return joined.select(F.col("c_custkey").alias("rid"), normalise(F.col("c_acctbal"), -1000, 10_000).alias("q1"), F.col("n_regionkey").alias("q2"), encode(F.col("c_mktsegment"), SEGMENTS).alias("q3"))


def _part(spark: SparkSession, sf_dir: str) -> DataFrame:
    kinds = table(spark, sf_dir, "part")
    return kinds.select(
        F.col("p_partkey").alias("rid"),
        normalise(F.col("p_retailprice"), 900, 1000).alias("q1"),
        normalise(F.col("p_size"), 1, 50).alias("q2"),
        encode(F.col("p_type"), PART_TYPES).alias("q3"),
        (F.regexp_extract("p_brand", r"(\d+)$", 1).try_cast("int") - 1).alias("q4"),
    )


def _documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "lang", "source", "n_chars")
    labels = table(spark, sf_dir, "labels").select(F.col("doc_id"), "quality", "toxic")
    return docs.join(labels, "doc_id", "left").select(
        F.col("doc_id").alias("rid"),
        normalise(F.log2(F.greatest(F.lit(1), F.col("n_chars"))), 0, 18).alias("q1"),
        encode(F.col("lang"), LANGUAGES).alias("q2"),
        F.regexp_extract("source", r"(\d+)$", 1).cast("int").alias("q3"),
        F.col("quality").cast("int").alias("q4"),
        F.col("toxic").cast("int").alias("q5"),
    )


def _embeddings(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "embeddings")
    parts = [normalise(F.col("embedding")[i], -1, 1).alias(f"q{i + 1}") for i in range(3)]
    return rows.select(F.col("vec_id").alias("rid"), *parts, F.col("label").alias("q4"))


@dataclass(frozen=True)
class Profile:
    name: str
    rule: MatchRule
    build: Callable[[SparkSession, str], DataFrame]
    default: int  # attributes of the default rule


def _num(name: str, size: int, grid: bool, depth: int = 5, theta: float = 0.05) -> AttributeSpec:
    return AttributeSpec(name, "num", size, theta, grid, depth)


def _cat(name: str, size: int, depth: int) -> AttributeSpec:
    return AttributeSpec(name, "cat", size, 0.0, True, depth)


PROFILES = {
    "L": Profile("L", MatchRule((_num("q1", 50, True), _cat("q2", 11, 4), _cat("q3", 7, 3), _cat("q4", 3, 2), _cat("q5", 2, 2))), _lineitem, 3),
    "O": Profile("O", MatchRule((_num("q1", 1024, False), _cat("q2", 5, 4), _cat("q3", 5, 3), _cat("q4", 5, 2), _cat("q5", 3, 2))), _orders, 3),
    "C": Profile("C", MatchRule((_num("q1", 1024, False), _cat("q2", 5, 4), _cat("q3", 5, 3))), _customer, 3),
    "P": Profile("P", MatchRule((_num("q1", 256, False), _num("q2", 50, True), _cat("q3", 6, 3), _cat("q4", 25, 3))), _part, 4),
    "D": Profile("D", MatchRule((_num("q1", 256, False), _cat("q2", 4, 3), _cat("q3", 20, 3), _cat("q4", 2, 2), _cat("q5", 2, 2))), _documents, 3),
    "V": Profile("V", MatchRule((_num("q1", 256, False), _num("q2", 256, False), _num("q3", 256, False), _cat("q4", 10, 3))), _embeddings, 4),
}


def profile(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """Complete records of a profile with their bucket, staged once a session."""
    own = PROFILES[name]
    return staged_once(spark, f"profile_{name}", (sf_dir,), lambda: drop_incomplete(own.build(spark, sf_dir), own.rule).withColumn("bucket", bucket(F.col("rid"))))


def to_profile(df: DataFrame, mapping: dict[str, Column]) -> DataFrame:
    """A holder's own schema as the common one: {'rid': ..., 'q1': ..., ...}."""
    return df.select(*[c.alias(name) for name, c in mapping.items()])


def cross_schema(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame, MatchRule]:
    """Two holders with different schemas and no common record: customers and suppliers."""
    rule = MatchRule((_num("q1", 1024, False), _cat("q2", 25, 4)))
    t = to_profile(table(spark, sf_dir, "customer"), {"rid": F.col("c_custkey"), "q1": normalise(F.col("c_acctbal"), -1000, 10_000), "q2": F.col("c_nationkey")})
    v = to_profile(table(spark, sf_dir, "supplier"), {"rid": F.col("s_suppkey"), "q1": normalise(F.col("s_acctbal"), -1000, 10_000), "q2": F.col("s_nationkey")})
    return drop_incomplete(t, rule), drop_incomplete(v, rule), rule


def overlapping_parties(df: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Two thirds each, one third in common, by bucket."""
    return df.where(F.col("bucket").isin(0, 1)), df.where(F.col("bucket").isin(1, 2))


def fraction(df: DataFrame, tenths: int, seed: str = SEED) -> DataFrame:
    """A reproducible i/10 of the records: each step holds the one before it."""
    return df if tenths >= 10 else df.where(bucket(F.col("rid"), 10, f"{seed}:size") < tenths)


def parties(spark: SparkSession, sf_dir: str, name: str, d: int | None = None) -> tuple[DataFrame, DataFrame, MatchRule]:
    """T, V and the default rule of a profile (or that of its first ``d`` attributes)."""
    t, v = overlapping_parties(profile(spark, sf_dir, name))
    own = PROFILES[name]
    return t, v, own.rule.first(d or own.default)


#: The schema of profile L, for readers that need it fixed.
PROFILE_SCHEMA = T.StructType([T.StructField("rid", T.LongType()), T.StructField("q1", T.DoubleType()), *[T.StructField(f"q{i}", T.IntegerType()) for i in range(2, 6)], T.StructField("bucket", T.IntegerType())])
