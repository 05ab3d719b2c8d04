"""Noisy counts and matches over streams.

Only regions that don't depend on the data suit an unbounded input: their extents are public and never change. Noise is added
once, when a window is closed by the watermark; a count that went out twice with different noise would leak.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from linkveil.functions.noise import laplace
from linkveil.functions.rules import AttributeSpec, MatchRule, every, with_codes
from linkveil.operators.trees import Tree, bsp_tree, leaf_table
from linkveil.runtime import new_path
from linkveil.sources.profiles import encode, normalise

EVENT_TYPES = ["click", "error", "purchase", "signup", "view"]  # public categories
EVENT_SCHEMA = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"
EVENT_RULE = MatchRule((AttributeSpec("q1", "num", 256, 0.05, False, 5), AttributeSpec("q2", "cat", 24, 0.0, True, 4), AttributeSpec("q3", "cat", 10, 0.0, True, 3)))


def event_profile(events: DataFrame) -> DataFrame:
    """Events as records: value, hour of day, a digit of the user."""
    mapped = events.select(F.col("event_id").alias("rid"), F.col("ts").cast("timestamp").alias("ts"), "user_id", normalise(F.col("value"), 0, 1000).alias("q1"), F.hour("ts").alias("q2"), F.pmod("user_id", F.lit(10)).cast("int").alias("q3"), encode(F.col("event_type"), EVENT_TYPES).alias("kind"))
    return mapped.where("q1 is not null and q2 is not null and q3 is not null")


def read_events(spark: SparkSession, path: str, files_per_trigger: int = 1) -> DataFrame:
    """A file stream of events with a fixed schema. ``path`` is a folder or a glob of Parquet files."""
    return spark.readStream.schema(EVENT_SCHEMA).option("maxFilesPerTrigger", files_per_trigger).option("pathGlobFilter", "*.parquet").parquet(path)


def split_for_streaming(spark: SparkSession, sf_dir: str, files: int = 4, newest_first: bool = False) -> str:
    """The events table in several files by time, as a stream would bring them, or the newest first, which makes the others late."""
    path = new_path(spark, "events_in")
    rows = spark.read.parquet(f"{sf_dir}/events.parquet")
    rows = rows.select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type", "value", "props")
    first, last = rows.agg(F.min(F.unix_micros("ts")), F.max(F.unix_micros("ts"))).first()
    step = ((last or 0) - (first or 0)) // files + 1
    for i in sorted(range(files), reverse=newest_first):  # one after the other, as a stream reads files in the order of their times
        part = rows.where(F.floor((F.unix_micros("ts") - F.lit(first or 0)) / step) == i)
        part.coalesce(1).write.mode("append").parquet(path)
    return path


def once_each(records: DataFrame, late: str = "2 days") -> DataFrame:
    """A record that is delivered twice counts once, as long as the second copy isn't later than the watermark."""
    if not records.isStreaming:
        return records.dropDuplicates(["rid"])
    return records.withWatermark("ts", late).dropDuplicatesWithinWatermark(["rid"])


def window_counts(records: DataFrame, tree: Tree, length: str = "1 day", slide: str | None = None, late: str = "2 days") -> DataFrame:
    """Columns window_start, part_id, cnt of tumbling or sliding windows; a record is in length / slide of them."""
    marked = with_codes(records, tree.rule).withColumn("part_id", tree.leaf()).withWatermark("ts", late)
    window = F.window("ts", length, slide) if slide else F.window("ts", length)
    return marked.groupBy(window.alias("w"), "part_id").agg(F.count("*").alias("cnt")).select(F.col("w.start").alias("window_start"), "part_id", "cnt")


def publish(counts: DataFrame, tree: Tree, eps: float, overlap: int = 1, seed: str = "42", party: str = "A") -> DataFrame:
    """Closed windows with noisy counts of all leaves, empty ones too. Windows that overlap share their records, so the noise
    grows with ``overlap``."""
    spark = counts.sparkSession
    full = counts.select("window_start").distinct().crossJoin(F.broadcast(leaf_table(spark, tree).select("part_id")))
    joined = full.join(counts, ["window_start", "part_id"], "left").withColumn("cnt", F.coalesce("cnt", F.lit(0)))
    query = F.concat_ws(":", F.lit("leaf"), F.date_format("window_start", "yyyyMMddHHmmss"), "part_id")
    noise = F.round(laplace(seed, party, query, 2 * overlap / eps)).cast("long")
    return joined.select("window_start", "part_id", (F.col("cnt") + noise).alias("noisy"))


def run_to_table(stream: DataFrame, name: str, spark: SparkSession, each=None, mode: str = "append") -> DataFrame:
    """Run a stream over all that is there and give what it wrote."""
    out, state = new_path(spark, f"{name}_out"), new_path(spark, f"{name}_state")
    writer = stream.writeStream.outputMode(mode).option("checkpointLocation", state).trigger(availableNow=True)
    if each is not None:
        writer.foreachBatch(lambda batch, i: each(batch, i).write.mode("overwrite").parquet(f"{out}/batch={i}")).start().awaitTermination()
    else:
        writer.format("parquet").option("path", out).start().awaitTermination()
    return spark.read.parquet(out)


def late_records(records: DataFrame, spark: SparkSession, late: str = "2 days") -> DataFrame:
    """One row: records delivered, kept and late, that is, behind the watermark when they came.

    The stateful operator that takes each record once sees single records, so what its progress reports as dropped are records.
    """
    out, state = new_path(spark, "late_out"), new_path(spark, "late_state")
    writer = once_each(records, late).writeStream.outputMode("append").option("checkpointLocation", state).trigger(availableNow=True)
    query = writer.format("parquet").option("path", out).start()
    query.awaitTermination()
    progress = query.recentProgress
    dropped = sum(o["numRowsDroppedByWatermark"] for p in progress for o in p["stateOperators"])
    kept = spark.read.schema(records.schema).parquet(out).count()
    return spark.createDataFrame([(kept + dropped, kept, dropped)], "delivered long, kept long, late long")


def stream_noisy_counts(spark: SparkSession, sf_dir: str, eps: float = 1.0, h: int = 5) -> DataFrame:
    """Noisy daily counts of a stream; each window goes out once, when the watermark closes it."""
    tree = bsp_tree(EVENT_RULE, h)
    records = event_profile(read_events(spark, split_for_streaming(spark, sf_dir)))
    counts = window_counts(records, tree)
    got = run_to_table(counts, "noisy", spark, lambda batch, _: publish(batch, tree, eps))
    return got.select("window_start", "part_id", "noisy")


def batch_counts(spark: SparkSession, sf_dir: str, length: str = "1 day", slide: str | None = None, h: int = 5) -> DataFrame:
    """The batch twin of the windowed counts."""
    tree = bsp_tree(EVENT_RULE, h)
    rows = event_profile(spark.read.parquet(f"{sf_dir}/events.parquet"))
    return window_counts(rows, tree, length, slide)


def stream_counts(spark: SparkSession, sf_dir: str, length: str = "1 day", slide: str | None = None, h: int = 5) -> DataFrame:
    """Counts of closed windows of a stream; late records within the watermark are in them."""
    tree = bsp_tree(EVENT_RULE, h)
    records = event_profile(read_events(spark, split_for_streaming(spark, sf_dir)))
    return run_to_table(window_counts(records, tree, length, slide), "counts", spark)


def session_activity(records: DataFrame, gap: str = "1 day", late: str = "2 days") -> DataFrame:
    """Sessions of a user as records: start, events."""
    marked = records.withWatermark("ts", late)
    return marked.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("events")).select(F.col("w.start").alias("session_start"), "user_id", "events")


def stream_matches(t: DataFrame, v: DataFrame, rule: MatchRule, within: str = "1 hour", late: str = "2 hours") -> DataFrame:
    """Record pairs of two streams that satisfy the rule and lie within a time of each other.

    Spans of twice that time are a join key, so a record meets what is held of one or two spans and not all that has its categories: V is
    in one span, T in those that its partners can be in.
    """
    side = lambda df, s: df.select(F.col("rid").alias(f"rid_{s}"), F.col("ts").alias(f"ts_{s}"), *[F.col(n).alias(f"{n}_{s}") for n in rule.names]).withWatermark(f"ts_{s}", late)
    near = every((F.abs(F.col(f"{a.name}_t") - F.col(f"{a.name}_v")) <= a.threshold) if a.numeric else (F.col(f"{a.name}_t") == F.col(f"{a.name}_v")) for a in rule)
    span = F.expr(f"ts_v between ts_t - interval {within} and ts_t + interval {within}")
    width = F.expr(f"greatest(1L, 2 * unix_micros(timestamp'1970-01-01 00:00:00Z' + interval {within}))")
    at = lambda c: F.floor(F.unix_micros(c) / width)
    left = side(t, "t").withColumn("_span_t", F.explode(F.sequence(at(F.expr(f"ts_t - interval {within}")), at(F.expr(f"ts_t + interval {within}")))))
    right = side(v, "v").withColumn("_span_v", at(F.col("ts_v")))
    return left.join(right, (F.col("_span_t") == F.col("_span_v")) & near & span).select("rid_t", "rid_v")


def remaining_budget(events: DataFrame, budget: float, cost: float) -> DataFrame:
    """State for each user: what is left of their budget after each batch that holds one of their events; at most one charge
    a batch, and none when too little is left. Columns user_id, charged, remaining."""

    def update(key, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        left = state.get[0] if state.exists else budget
        n = sum(len(x) for x in frames)
        charged = n > 0 and left >= cost
        left = left - cost if charged else left
        state.update((left,))
        yield pd.DataFrame({"user_id": [key[0]], "charged": [charged], "remaining": [left]})

    return events.groupBy("user_id").applyInPandasWithState(update, "user_id long, charged boolean, remaining double", "remaining double", "update", "NoTimeout")
