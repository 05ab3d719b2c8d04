"""Noisy counts of regions, and the records that make the released sizes agree with them.

A positive noise adds fake records to its region; a negative one moves records, chosen by a hash of their id, to the
suppressed set (part_id -1, a region that covers the whole domain), and what a region lacks for that is made up there by
fakes. Fakes lie outside the domain, below it for one party and above it for the other, so none ever matches.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from linkveil.functions.noise import geometric, laplace
from linkveil.functions.rules import MatchRule

SUPPRESSED = -1
REMOTE = {"A": -10.0, "B": 11.0}  # fixed values outside every domain, different for the parties


def leaf_query(h: int) -> Column:
    """Name of the count query of a leaf: its path of bits."""
    return F.concat(F.lit("leaf:"), F.lpad(F.bin("part_id"), h, "0") if h else F.lit(""))


def noisy_counts(regions: DataFrame, points: DataFrame, h: int, scale: float | None, seed: str = "42", party: str = "A", discrete: bool = False, keyed: bool = False) -> DataFrame:
    """Adds to every region, empty ones too: cnt, noise (an integer), size (what is released, never negative), suppressed.

    ``keyed``: draw by a keyed hash, with a ``seed`` that only the holder knows.
    """
    counts = points.groupBy("part_id").agg(F.count("*").alias("cnt"))
    draw = geometric if discrete else laplace
    noise = F.round(draw(F.lit(seed), F.lit(party), leaf_query(h), scale, keyed)).cast("long") if scale else F.lit(0).cast("long")
    joined = regions.join(counts, "part_id", "left").withColumn("cnt", F.coalesce("cnt", F.lit(0))).withColumn("noise", noise)
    return with_sizes(joined)


def with_sizes(df: DataFrame) -> DataFrame:
    down = F.greatest(F.lit(0), -F.col("noise"))
    return df.withColumns({"size": F.greatest(F.lit(0), F.col("cnt") + F.col("noise")).cast("long"), "moved": F.least(down, F.col("cnt")).cast("long"), "deficit": F.greatest(F.lit(0), down - F.col("cnt")).cast("long")})


def suppression_key(seed: str, rid: Column) -> Column:
    return F.md5(F.concat_ws("|", F.lit(seed), F.lit("sup"), rid.cast("string")))


def hash_share(seed: str, rid: Column) -> Column:
    """Where the hash of a record lies between 0 and 1."""
    return F.conv(F.substring(suppression_key(seed, rid), 1, 13), 16, 10).cast("double") / float(1 << 52)


def hash_bound() -> Column:
    """The share of hashes that holds the ``moved`` least of ``cnt``: eight standard deviations above what is expected."""
    return (F.col("moved") + 8 * F.sqrt(F.col("moved")) + 40) / F.col("cnt")


def choose_suppressed(candidates: DataFrame, keys: list[str], seed: str = "42") -> DataFrame:
    """Of rows (keys..., rid, cnt, moved): for each value of ``keys`` the ``moved`` rows of smallest hash.

    Only rows whose hash lies below a bound are ranked, so the window sees about ``moved`` rows of a region and not all of
    them. The query fails should a region still come up short.
    """
    order = Window.partitionBy(*keys).orderBy("_h", "rid")
    near = candidates.where(hash_share(seed, F.col("rid")) < hash_bound()).withColumn("_h", suppression_key(seed, F.col("rid")))
    ranked = near.withColumns({"_n": F.row_number().over(order), "_m": F.count("*").over(Window.partitionBy(*keys))})
    enough = F.when(F.col("_m") < F.col("moved"), F.raise_error(F.lit("too few candidates to suppress"))).otherwise(F.col("_n") <= F.col("moved"))
    return ranked.where(enough).drop("_h", "_n", "_m")


def fake_rows(sizes: DataFrame, rule: MatchRule, party: str) -> DataFrame:
    """Fakes of all regions: ``noise`` of them where it is positive, and the deficits in the suppressed set."""
    remote = REMOTE[party]
    added = sizes.where("noise > 0").select("part_id", F.col("noise").alias("n"))
    lacking = sizes.where("deficit > 0").select(F.lit(SUPPRESSED).cast("long").alias("part_id"), F.col("deficit").alias("n"), F.col("part_id").alias("of"))
    every = added.withColumn("of", F.col("part_id")).unionByName(lacking).withColumn("i", F.explode(F.sequence(F.lit(1).cast("long"), F.col("n"))))
    rid = -1 - F.pmod(F.xxhash64(F.lit(party), "part_id", "of", "i"), F.lit(1 << 62))
    values = [F.lit(remote if a.numeric else int(remote)).cast("double" if a.numeric else "int").alias(a.name) for a in rule]
    return every.select("part_id", rid.alias("rid"), *values, F.lit("fake").alias("kind"))


def suppression_cuts(points: DataFrame, sizes: DataFrame, seed: str = "42") -> DataFrame:
    """Columns part_id, cut: the greatest (hash, rid) that is suppressed in each region that suppresses any."""
    down = F.broadcast(sizes.where("moved > 0").select("part_id", "cnt", "moved"))  # 2^h rows at most
    gone = choose_suppressed(points.join(down, "part_id").select("part_id", "rid", "cnt", "moved"), ["part_id"], seed)
    return gone.groupBy("part_id").agg(F.max(F.struct(suppression_key(seed, F.col("rid")).alias("h"), "rid")).alias("cut"))


def perturb(points: DataFrame, sizes: DataFrame, rule: MatchRule, seed: str = "42", party: str = "A") -> DataFrame:
    """Columns part_id, rid, q1, ..., kind: real records in their region or the suppressed set, and fakes.

    What a region suppresses are its records up to a cut in the order of hashes; the cuts go to every task, and no record is shuffled.
    """
    cut = points.join(F.broadcast(suppression_cuts(points, sizes, seed)), "part_id", "left")  # 2^h rows at most
    own = F.struct(suppression_key(seed, F.col("rid")).alias("h"), "rid")
    part = F.when(F.col("cut").isNotNull() & (own <= F.col("cut")), SUPPRESSED).otherwise(F.col("part_id")).cast("long")
    real = cut.select(part.alias("part_id"), "rid", *rule.names, F.lit("real").alias("kind"))
    return real.unionByName(fake_rows(sizes, rule, party))


def released(points: DataFrame, policy: str) -> DataFrame:
    """'release': the suppressed set goes out too; 'withhold': it stays with its holder."""
    if policy not in ("release", "withhold"):
        raise ValueError(policy)
    return points if policy == "release" else points.where(F.col("part_id") != SUPPRESSED)


def transcript(sizes: DataFrame, rule: MatchRule, h: int, scale: float, party: str, answers=()) -> DataFrame:
    """The public view of a party: party, query_id, kind, answer, scale; split queries first, if any."""
    leaves = sizes.select(F.lit(party).alias("party"), leaf_query(h).alias("query_id"), F.lit("count").alias("kind"), (F.col("cnt") + F.col("noise")).cast("double").alias("answer"), F.lit(float(scale)).alias("scale"))
    if not answers:
        return leaves
    rows = [(party, q, kind, float(value), float(s)) for q, kind, value, s in answers]
    return sizes.sparkSession.createDataFrame(rows, "party string, query_id string, kind string, answer double, scale double").unionByName(leaves)
