"""What each party sees, a simulator of it, and checks that nothing else shows."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from linkveil.functions.rules import MatchRule
from linkveil.operators.perturb import SUPPRESSED
from linkveil.operators.trees import Tree, assign_leaf, leaf_table


def party_view(result, party: str) -> dict[str, DataFrame]:
    """Tables that a party sees of a linkage run: holders their own input and the public parameters; the querying party the
    regions with their boxes and released sizes, the noisy answers and the matches, but no true count, noise or number of suppressed
    records. Holders get no output."""
    if party == "QP":
        public = lambda r: r.select("part_id", *[c for c in r.columns if c[:2] in ("lo", "hi")], "size")
        return {"regions_t": public(result.regions_t), "regions_v": public(result.regions_v), "transcript": result.transcript, "matches": result.matches}
    if party not in ("A", "B"):
        raise ValueError(party)
    return {"input": result.t if party == "A" else result.v}


def region_sizes(points: DataFrame, policy: str) -> DataFrame:
    """Columns part_id, size of a release."""
    rows = points if policy == "release" else points.where(F.col("part_id") != SUPPRESSED)
    return rows.groupBy("part_id").agg(F.count("*").alias("size"))


def simulate_view(spark: SparkSession, tree: Tree, published: DataFrame, matched: DataFrame, suppressed_size: int | None) -> DataFrame:
    """Released sizes as someone would make them up who knows the matches and the public view only.

    Matched records (rid, q1, ...) go to the leaves that hold them; each leaf (``published``: part_id, noisy) is filled with fakes
    up to its published count or, if it holds more, its surplus moves to the suppressed set, which is filled up to its public
    size or withheld. Columns part_id, size.
    """
    placed = assign_leaf(matched.dropDuplicates(["rid"]), tree)
    rank = F.row_number().over(Window.partitionBy("part_id").orderBy("rid"))
    room = leaf_table(spark, tree).join(published, "part_id", "left").select("part_id", F.greatest(F.lit(0), F.coalesce("noisy", F.lit(0))).alias("room"))
    kept = placed.join(F.broadcast(room), "part_id").withColumn("_n", rank)
    inside = kept.where("_n <= room").groupBy("part_id").agg(F.count("*").alias("real"))
    surplus = kept.where("_n > room").agg(F.count("*").alias("surplus"))
    filled = room.join(inside, "part_id", "left").where("room > 0").select("part_id", F.greatest(F.coalesce("real", F.lit(0)), F.col("room")).alias("size"))
    if suppressed_size is None:
        return filled
    own = surplus.select(F.lit(SUPPRESSED).cast("long").alias("part_id"), F.greatest("surplus", F.lit(suppressed_size).cast("long")).alias("size")).where("size > 0")
    return filled.unionByName(own)


def views_agree(real: DataFrame, simulated: DataFrame) -> DataFrame:
    """Rows of one view that the other lacks, both ways; empty if they agree."""
    x, y = real.select("part_id", "size"), simulated.select("part_id", "size")
    return x.exceptAll(y).unionByName(y.exceptAll(x))


def suppressed_size_attack(spark: SparkSession, t1: int, t2: int) -> DataFrame:
    """Two neighbouring tables and one published view: (t1 - 2, t2 + 3). The suppressed size tells them apart.

    Columns world, count1, count2, noise1, noise2, suppressed.
    """
    worlds = spark.createDataFrame([("own", t1, t2), ("neighbour", t1 - 1, t2 + 1)], "world string, count1 long, count2 long")
    noisy = worlds.withColumns({"noise1": F.lit(t1 - 2) - F.col("count1"), "noise2": F.lit(t2 + 3) - F.col("count2")})
    return noisy.withColumn("suppressed", F.greatest(F.lit(0), -F.col("noise1")) + F.greatest(F.lit(0), -F.col("noise2")))


def lost_matches(matches: DataFrame, nonmatching: DataFrame, pt: DataFrame, pv: DataFrame) -> DataFrame:
    """Matches that a surely-non-matching pair of regions hides; must be empty."""
    t, v = pt.select(F.col("rid").alias("rid_t"), F.col("part_id").alias("part_t")), pv.select(F.col("rid").alias("rid_v"), F.col("part_id").alias("part_v"))
    return matches.join(t, "rid_t").join(v, "rid_v").join(nonmatching.select("part_t", "part_v"), ["part_t", "part_v"], "left_semi")


def check_domain(points: DataFrame, rule: MatchRule) -> DataFrame:
    """Fakes inside the domain; must be empty."""
    inside = F.lit(True)
    for a in rule:
        inside = inside & F.col(a.name).between(0, 1 if a.numeric else a.size - 1)
    return points.where((F.col("kind") == "fake") & inside)
