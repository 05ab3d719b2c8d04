"""Sources and sinks: scans with a fixed schema, round trips through file formats, catalog tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from linkveil.runtime import new_path

FORMATS = ("parquet", "orc", "json", "csv", "text")


def scan(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None) -> DataFrame:
    """A table, of which only the named columns are read."""
    rows = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return rows.select(*columns) if columns else rows


def write(df: DataFrame, path: str, kind: str) -> None:
    """Write in one of FORMATS; text holds one JSON object a line."""
    if kind not in FORMATS:
        raise ValueError(kind)
    if kind == "text":
        df.select(F.to_json(F.struct(*df.columns)).alias("value")).write.text(path)
    else:
        df.write.format(kind).options(**({"header": True} if kind == "csv" else {})).save(path)


def read(spark: SparkSession, path: str, kind: str, schema) -> DataFrame:
    """Read with a fixed schema: no pass over the files to infer one."""
    if kind == "text":
        return spark.read.text(path).select(F.from_json("value", schema).alias("r")).select("r.*")
    return spark.read.schema(schema).format(kind).options(**({"header": True} if kind == "csv" else {})).load(path)


def round_trip(df: DataFrame, kind: str) -> DataFrame:
    path = new_path(df.sparkSession, f"trip_{kind}")
    write(df, path, kind)
    return read(df.sparkSession, path, kind, df.schema)


def jdbc_options(url: str, name: str, partition_column: str, low: int, high: int, parts: int) -> dict[str, str]:
    """Options of a partitioned JDBC read, for ``spark.read.format('jdbc').options(**...)``."""
    return {"url": url, "dbtable": name, "partitionColumn": partition_column, "lowerBound": str(low), "upperBound": str(high), "numPartitions": str(parts), "pushDownPredicate": "true"}


def kafka_options(servers: str, topic: str, most: int) -> dict[str, str]:
    """Options of a Kafka stream of records with a bound on each trigger."""
    return {"kafka.bootstrap.servers": servers, "subscribe": topic, "startingOffsets": "earliest", "maxOffsetsPerTrigger": str(most), "failOnDataLoss": "true"}
