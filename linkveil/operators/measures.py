"""Costs and accuracies. Sizes are published ones, fakes included; counts that may pass 2^63 are decimals."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from linkveil.functions.rules import MatchRule
from linkveil.operators.blocking import WIDE, evals
from linkveil.operators.release import ENCRYPTED_BYTES

NODE_BYTES = 16


def secure_evaluations(pairs: DataFrame) -> DataFrame:
    """One row, smc: evaluations that the unknown pairs stand for."""
    return pairs.where("label = 'U'").agg(F.coalesce(F.sum(evals()), F.lit(0)).cast(WIDE).alias("smc"))


def suppressed_evaluations(st: Column, sv: Column, sum_t: Column, sum_v: Column) -> Column:
    """Pairs that released suppressed sets add: each with everything of the other side once, and with each other once."""
    wide = lambda c: c.cast(WIDE)
    return wide(st) * wide(sum_v) + wide(sv) * wide(sum_t) + wide(st) * wide(sv)


def reduction_ratio(smc: Column, n: Column, m: Column) -> Column:
    """1 - evaluations / all record pairs. Fakes can make it negative; it isn't clamped."""
    return 1 - smc.cast("double") / (n.cast("double") * m.cast("double"))


def recall(found: Column, truth: Column) -> Column:
    return F.when(truth == 0, 1.0).otherwise(found.cast("double") / truth.cast("double"))


def precision(found: DataFrame, truth: DataFrame) -> DataFrame:
    """One row: found, correct, precision, recall of record pairs (rid_t, rid_v)."""
    both = found.distinct().join(truth.distinct(), ["rid_t", "rid_v"], "left_semi").agg(F.count("*").alias("correct"))
    counts = found.distinct().agg(F.count("*").alias("found")).crossJoin(both).crossJoin(truth.distinct().agg(F.count("*").alias("truth")))
    return counts.select("found", "correct", recall(F.col("correct"), F.col("found")).alias("precision"), recall(F.col("correct"), F.col("truth")).alias("recall"))


def scores(found: Column, correct: Column, truth: Column) -> list[Column]:
    """found, correct, precision, recall from numbers of record pairs."""
    whole = [found.cast("long").alias("found"), correct.cast("long").alias("correct")]
    return [*whole, recall(correct, found).alias("precision"), recall(correct, truth).alias("recall")]


def curve(prefix: DataFrame, grid: DataFrame, by: list[str], start: Column, truth: Column) -> DataFrame:
    """Recall at each budget of ``grid`` (by..., budget, cap) from running sums (by..., evals, hits, upto, hits_upto).

    A budget is reached within one pair of regions, so a budget meets one row of the running sums; pairs before it count in full, it
    counts pro rata. ``start``: matches known without evaluation. ``grid`` is small and goes to every task.
    """
    below = F.col("p.upto") - F.col("p.evals")
    hit = (F.col("g.cap") > below) & (F.col("g.cap") <= F.col("p.upto")) & (F.col("p.evals") > 0)
    at = prefix.alias("p").join(F.broadcast(grid.select(*by, "budget", "cap")).alias("g"), [*[F.col(f"g.{c}") == F.col(f"p.{c}") for c in by], hit])
    share = (F.col("g.cap") - below).cast("double") / F.col("p.evals").cast("double")
    got = F.col("p.hits_upto").cast("double") - F.col("p.hits").cast("double") * (1 - share)
    reached = at.select(*[F.col(f"g.{c}").alias(c) for c in by], "budget", got.alias("_hit"))
    ends = prefix.groupBy(*by).agg(F.max("upto").alias("_end"), F.sum("hits").cast("double").alias("_all"))
    joined = grid.join(reached, [*by, "budget"], "left").join(ends, by, "left").alias("g")
    value = F.when(F.col("cap") <= 0, 0.0).when(F.col("cap") > F.coalesce("_end", F.lit(0)), F.coalesce("_all", F.lit(0.0))).otherwise(F.coalesce("_hit", F.lit(0.0)))
    return joined.select(*by, "budget", recall(value, truth).alias("recall_smc"), recall(value + start, truth).alias("recall_total"))


def auc(points: DataFrame, by: list[str], x: str = "budget", y: str = "recall_total") -> DataFrame:
    """Area under a curve by trapezoids, as a share of the range of ``x``."""
    order = Window.partitionBy(*by).orderBy(x)
    step = (F.col(x) - F.lag(x).over(order)) * (F.col(y) + F.lag(y).over(order)) / 2
    return points.withColumn("_a", F.coalesce(step, F.lit(0.0))).groupBy(*by).agg((F.sum("_a") / (F.max(x) - F.min(x))).alias("auc"))


def storage(records: Column, nodes: Column) -> Column:
    """Bytes of one party's index: encrypted records held, and nodes."""
    return records * ENCRYPTED_BYTES + nodes * NODE_BYTES


def noise_ratio(sizes: DataFrame) -> DataFrame:
    """Fakes and suppressed records by real ones, for each region."""
    noise = F.greatest(F.lit(0), F.col("noise")) + F.col("moved") + F.col("deficit")
    return sizes.select("part_id", (noise / F.greatest(F.lit(1), F.col("cnt"))).alias("noise_ratio"))


def run_summary(sizes: DataFrame) -> DataFrame:
    """Regions, real, fake and suppressed records of one party."""
    return sizes.agg(
        F.count("*").alias("regions"),
        F.sum("cnt").cast("long").alias("real"),
        F.sum(F.greatest(F.lit(0), F.col("noise"))).cast("long").alias("fake"),
        F.sum("moved").cast("long").alias("suppressed_real"),
        F.sum("deficit").cast("long").alias("suppressed_fake"),
        F.sum("size").cast("long").alias("released"),
    )


def budget_sufficient(smc: Column, n: Column, m: Column, budget: float) -> Column:
    """Whether a budget reaches all unknown pairs: it is at least one minus the reduction ratio."""
    return F.lit(budget) >= 1 - reduction_ratio(smc, n, m)


def crypto_cost(smc: Column, rule: MatchRule, evaluator) -> dict[str, Column]:
    """Operations of an evaluator for so many evaluations."""
    return {k: (smc.cast(WIDE) * v).cast(WIDE).alias(k) for k, v in evaluator.cost(rule).items()}
