"""What a holder hands out: encrypted records by region, all of one length, and their layout on disk."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from linkveil.functions.rules import MatchRule

RECORD_BYTES = 128  # plain length that every record is padded to
ENCRYPTED_BYTES = RECORD_BYTES + 12 + 16  # with initial vector and tag


def payload(rule: MatchRule) -> Column:
    """The record as text of fixed length, so that the length tells nothing."""
    return F.rpad(F.to_json(F.struct("rid", *rule.names)), RECORD_BYTES, " ")


def release(points: DataFrame, rule: MatchRule, key: str) -> DataFrame:
    """Columns part_id, record (binary): real, fake and suppressed records look alike. Each encryption is randomised."""
    return points.select("part_id", F.aes_encrypt(payload(rule), F.lit(key), F.lit("GCM")).alias("record"))


def open_release(released: DataFrame, rule: MatchRule, key: str) -> DataFrame:
    """The holder's own records again; fakes have negative ids and are stripped."""
    kinds = ", ".join(["rid long", *[f"{a.name} {'double' if a.numeric else 'int'}" for a in rule]])
    plain = F.rtrim(F.aes_decrypt("record", F.lit(key), F.lit("GCM")).cast("string"))
    return released.select("part_id", F.from_json(plain, kinds).alias("r")).select("part_id", "r.*").where("rid >= 0")


def write_release(released: DataFrame, path: str, files: int | None = None) -> None:
    """Parquet clustered by part_id: row-group statistics then skip the regions that no unknown pair needs."""
    dealt = released.repartitionByRange(files, "part_id") if files else released.repartitionByRange("part_id")
    dealt.sortWithinPartitions("part_id").write.parquet(path)


def read_release(spark: SparkSession, path: str, parts: DataFrame) -> DataFrame:
    """Only the records of the regions in ``parts`` (part_id); their range is pushed down to the scan."""
    low, high = parts.agg(F.min("part_id"), F.max("part_id")).first()
    rows = spark.read.parquet(path)
    if low is None:
        return rows.limit(0)
    return rows.where(F.col("part_id").between(low, high)).join(parts.select("part_id").distinct(), "part_id", "left_semi")


def save_bucketed(points: DataFrame, name: str, buckets: int) -> None:
    """A catalog table bucketed and sorted by part_id: joins on part_id then need no shuffle of it."""
    points.write.mode("overwrite").bucketBy(buckets, "part_id").sortBy("part_id").saveAsTable(name)
