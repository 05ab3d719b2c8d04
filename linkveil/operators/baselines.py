"""What the three phases are compared with: secure evaluation alone, sanitised data alone, hashes, no noise."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from linkveil.functions.noise import laplace, uniform
from linkveil.functions.rules import MatchRule, decision_rule, distance
from linkveil.operators.blocking import WIDE
from linkveil.operators.joins import match_join
from linkveil.operators.measures import scores
from linkveil.operators.paircounts import rule_pairs
from linkveil.runtime import stage


def pure_smc(t: DataFrame, v: DataFrame, rule: MatchRule) -> tuple[DataFrame, DataFrame]:
    """Secure evaluation of every record pair: its answer, and its cost in closed form; the product is never formed."""
    sizes = t.agg(F.count("*").alias("n")).crossJoin(v.agg(F.count("*").alias("m")))
    return match_join(t, v, rule), sizes.withColumn("smc", F.col("n").cast(WIDE) * F.col("m").cast(WIDE))


def centre_matches(rule: MatchRule) -> Column:
    """Whether the centres of two boxes (lo1_t, ...) satisfy the rule: midpoints; the middle code of a categorical range."""
    out = F.lit(True)
    for i, a in enumerate(rule, 1):
        mid = lambda s: (a.low(F.col(f"lo{i}_{s}")) + a.high(F.col(f"hi{i}_{s}"))) / 2 if a.numeric else F.floor((F.col(f"lo{i}_{s}") + F.col(f"hi{i}_{s}")) / 2)  # noqa: B023, E731
        out = out & (distance(a, mid("t"), mid("v")) <= a.threshold)
    return out


def sanitised_match(pairs: DataFrame, rule: MatchRule, decide: str = "centre") -> DataFrame:
    """Adds claimed: pairs of regions that would be called matches from sanitised data alone."""
    unknown = {"centre": centre_matches(rule), "optimistic": F.lit(True), "pessimistic": F.lit(False)}[decide]
    return pairs.withColumn("claimed", F.when(F.col("label") == "M", True).when(F.col("label") == "N", False).otherwise(unknown))


def sanitised_scores(pairs: DataFrame, hits: DataFrame, rule: MatchRule, truth: int) -> DataFrame:
    """claimed, correct, precision, recall over record pairs, for each way to decide."""
    joined = pairs.join(hits, ["part_t", "part_v"], "left").withColumn("hits", F.coalesce("hits", F.lit(0).cast(WIDE)))
    out = None
    for decide in ("centre", "optimistic", "pessimistic"):
        rows = sanitised_match(joined, rule, decide).where("claimed")
        one = rows.agg(F.coalesce(F.sum(F.col("size_t").cast(WIDE) * F.col("size_v")), F.lit(0)).cast("long").alias("claimed"), F.coalesce(F.sum("hits"), F.lit(0)).cast("long").alias("correct")).withColumn("decide", F.lit(decide))
        out = one if out is None else out.unionByName(one)
    p = F.when(F.col("claimed") == 0, 1.0).otherwise(F.col("correct") / F.col("claimed"))
    return out.select("decide", "claimed", "correct", F.round(p, 6).alias("precision"), F.round(F.col("correct") / F.lit(float(truth)), 6).alias("recall"))


def noisy_values(df: DataFrame, rule: MatchRule, eps: float, seed: str, party: str) -> DataFrame:
    """Every record's own values with noise: Laplace on numeric ones, clamped; randomised response on codes."""
    out = {}
    rid = F.col("rid").cast("string")
    for a in rule:
        query = F.concat(F.lit(f"val:{a.name}:"), rid)
        if a.numeric:
            out[a.name] = F.greatest(F.lit(0.0), F.least(F.lit(1.0), F.col(a.name) + laplace(seed, party, query, 1 / eps)))
        else:
            from math import exp

            stay = exp(eps) / (exp(eps) + a.size - 1)
            u, w = uniform(seed, party, query) + 0.5, uniform(seed, party, F.concat(F.lit("alt:"), query)) + 0.5
            other = F.floor(w * (a.size - 1)).cast("int") if a.size > 1 else F.lit(0)
            out[a.name] = F.when(u < stay, F.col(a.name)).otherwise(other + (other >= F.col(a.name)).cast("int")).cast("int")
    return df.withColumns(out)


def noisy_value_match(t: DataFrame, v: DataFrame, rule: MatchRule, eps: float, seed: str = "42") -> DataFrame:
    """Matches of the noisy values: neither all right nor complete."""
    return match_join(noisy_values(t, rule, eps, seed, "A"), noisy_values(v, rule, eps, seed, "B"), rule)


def noisy_value_scores(t: DataFrame, v: DataFrame, rule: MatchRule, eps: float, seed: str = "42") -> DataFrame:
    """One row: found, correct, precision, recall of ``noisy_value_match`` against the rule's matches, for ids that are unique. All pairs
    are counted, none is formed."""

    def both(df: DataFrame, party: str) -> DataFrame:
        own = df.withColumns({f"own_{a.name}": F.col(a.name) for a in rule})
        return stage(noisy_values(own, rule, eps, seed, party).select(*rule.names, *[f"own_{a.name}" for a in rule]), "noisy")

    a, b = both(t, "A"), both(v, "B")
    one = None
    for name, prefixes in (("found", [""]), ("correct", ["own_", ""]), ("truth", ["own_"])):
        n = rule_pairs(a, b, rule, *prefixes).withColumnRenamed("n", name)
        one = n if one is None else one.crossJoin(n)
    return one.select(*scores(*map(F.col, ("found", "correct", "truth"))))


def hashed_equijoin(t: DataFrame, v: DataFrame, rule: MatchRule) -> DataFrame:
    """Pairs whose values are all equal, by keyed hashes: finds exact copies and nothing near."""
    key = F.sha2(F.concat_ws("|", F.lit("pepper"), *[F.col(a.name).cast("string") for a in rule]), 256)
    return t.select(F.col("rid").alias("rid_t"), key.alias("h")).join(v.select(F.col("rid").alias("rid_v"), key.alias("h")), "h").select("rid_t", "rid_v")


def hashed_counts(t: DataFrame, v: DataFrame, rule: MatchRule) -> tuple[int, int]:
    """How many pairs ``hashed_equijoin`` finds, and how many of them satisfy the rule; records of equal values are counted first."""
    key = F.sha2(F.concat_ws("|", F.lit("pepper"), *[F.col(a.name).cast("string") for a in rule]), 256)
    side = lambda df, s: df.groupBy(*rule.names).agg(F.count("*").cast(WIDE).alias("n")).withColumn("h", key).alias(s)
    joined = side(t, "t").join(side(v, "v"), F.col("t.h") == F.col("v.h")).withColumn("_n", F.col("t.n") * F.col("v.n"))
    sums = joined.agg(F.sum("_n"), F.sum(F.when(decision_rule(rule), F.col("_n")))).first()
    return int(sums[0] or 0), int(sums[1] or 0)
