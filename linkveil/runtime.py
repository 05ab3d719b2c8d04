"""Session helpers: the shared work folder, staged tables and the path of the Python workers."""

from __future__ import annotations

import os
import tempfile
import uuid
from collections.abc import Callable, Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


_made: list[str] = []


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: ``spark.checkpoint.dir``.

    Only where a session names none (tests, a laptop) a folder of this machine is set and used.
    """
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not named:
        named = tempfile.mkdtemp(prefix="linkveil-")
        spark.sparkContext.setCheckpointDir(named)
    return named.rstrip("/")


def new_path(spark: SparkSession, name: str) -> str:
    top = f"{shared_dir(spark)}/linkveil-{uuid.uuid4().hex}"
    _made.append(top)
    return f"{top}/{name}"


def stage(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` to the shared folder and read it back.

    Cuts the lineage at a table that outlives executors, so what follows can be recomputed from it.
    """
    spark = df.sparkSession
    path = new_path(spark, name)
    df.write.option("compression", "zstd").parquet(path)
    return spark.read.schema(df.schema).parquet(path)


_once: dict[tuple, DataFrame] = {}


def staged_once(spark: SparkSession, name: str, about: tuple, build: Callable[[], DataFrame]) -> DataFrame:
    """The table ``name`` for the inputs ``about``, built and staged on its first use in a session. Inputs are taken not to change
    while the session lasts."""
    key = (spark.sparkContext.applicationId, name, *about)
    if key not in _once:
        _once[key] = stage(build(), name)
    return _once[key]


def drop_staged(spark: SparkSession) -> None:
    """Delete the tables that this process has staged; results that still read them are lost. For the end of a job."""
    jvm = spark.sparkContext._jvm
    _once.clear()
    while _made:
        path = jvm.org.apache.hadoop.fs.Path(_made.pop())
        path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


BATCH = "spark.sql.execution.arrow.maxBytesPerBatch"
BATCH_BYTES = 8 << 20


def ship(spark: SparkSession) -> None:
    """Let Python workers import this package from where the driver found it, and bound the bytes of a batch sent to them.

    Long texts make the default number of rows a batch large on both sides; the bound of this session is only ever lowered.
    """
    now = spark.conf.get(BATCH).rstrip("b")  # a number of bytes, or one with another unit
    if not now.isdigit() or int(now) > BATCH_BYTES:
        spark.conf.set(BATCH, str(BATCH_BYTES))
    root = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    env = spark.sparkContext.environment
    known = [p for p in env.get("PYTHONPATH", "").split(os.pathsep) if p]
    if root not in known:
        env["PYTHONPATH"] = os.pathsep.join([root, *known])


READ = "spark.sql.parquet.columnarReaderBatchSize"
SMALL = {READ: 256, BATCH: 1 << 20}


def keep_batches_small(spark: SparkSession) -> None:
    """``ship``, and the bounds of ``small_batches`` for as long as the session lasts: for frames of texts that run in their caller's action."""
    ship(spark)
    for k, most in SMALL.items():
        if int(spark.conf.get(k).rstrip("b")) > most:
            spark.conf.set(k, str(most))


@contextmanager
def small_batches(spark: SparkSession) -> Iterator[None]:
    """``ship``, and for the actions on texts inside: Parquet readers hold 256 rows at a time and a worker gets 1 MB; less where the session has less.

    A reader keeps a batch of texts in one array that doubles as it fills, so the default of 4096 rows is large on long texts.
    The session's own numbers hold again after.
    """
    ship(spark)
    before = {k: spark.conf.get(k, None) for k in SMALL}
    keep_batches_small(spark)
    try:
        yield
    finally:
        for k, v in before.items():
            if v is None:
                spark.conf.unset(k)
            else:
                spark.conf.set(k, v)


def bounded_broadcast(df: DataFrame, rows: int, limit: int) -> DataFrame:
    """Hint a broadcast only when the counted ``rows`` stay within ``limit``."""
    return F.broadcast(df) if rows <= limit else df
