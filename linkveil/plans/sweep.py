"""Many configurations in one plan.

Every step of a run works on tables that are small or grow only with the cells of the public domain: counts by cell, regions,
pairs of regions. A sweep carries the configuration as a column through all of them, so 30 configurations are one job and
not 30. Only the choice of suppressed records looks at records.
"""

from __future__ import annotations

from dataclasses import dataclass
from math import prod

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from linkveil.functions.hierarchy import width
from linkveil.functions.noise import kd_sensitivity, laplace
from linkveil.functions.rules import MatchRule, with_codes
from linkveil.operators import anonymity as kanon
from linkveil.operators import blocking, perturb, trees
from linkveil.operators.blocking import WIDE
from linkveil.runtime import stage
from linkveil.sources.profiles import SEED, bucket, parties

SIDES = {"A": "t", "B": "v"}
LOCAL_CELLS = 50_000  # of a public domain whose cells come to the driver; larger ones stay in Spark
TREES = ("bsp", "kd")


@dataclass(frozen=True)
class Config:
    key: int
    method: str  # bsp, kd, greedy, lattice, lattice_penalty, median_cut
    eps: float | None = None
    h: int = 8
    k: int = 0
    tenths: int = 10

    def scale(self, rule: MatchRule) -> float | None:
        if self.eps is None or self.method not in TREES:
            return None
        return (kd_sensitivity(rule, self.h) if self.method == "kd" else 2) / self.eps


@dataclass
class Sweep:
    rule: MatchRule
    configs: list[Config]
    sizes: DataFrame  # key, party, part_id, boxes, cnt, noise, size, moved, deficit
    kept: DataFrame  # key, party, part_id, c1, ..., n: real records that are released, by cell
    gone: DataFrame  # the same of those that are suppressed, with part_id -1
    pairs: DataFrame  # key, part_t, part_v, size_t, size_v, boxes, label (N left out)
    hits: DataFrame  # key, part_t, part_v, hits among released records
    totals: DataFrame  # key, n, m, truth
    notes: dict[tuple[int, str], str]  # chosen levels, by key and party


def records(spark: SparkSession, sf_dir: str, name: str, d: int | None) -> tuple[DataFrame, MatchRule]:
    """Records of both parties with codes and tenth: party, rid, tenth, c1, ..."""
    t, v, rule = parties(spark, sf_dir, name, d)
    both = t.withColumn("party", F.lit("A")).unionByName(v.withColumn("party", F.lit("B")))
    coded = with_codes(both, rule).withColumn("tenth", bucket(F.col("rid"), 10, f"{SEED}:size"))
    return coded.select("party", "rid", "tenth", *rule.codes), rule


def _partition(c: Config, rule: MatchRule, cells: list[tuple] | DataFrame, known: dict, party: str):
    """The part_id of cells under a configuration: a tree, or levels of a full-domain generalisation. Cells are on the driver if the
    public domain is small, else every level or round is an aggregation of them."""
    local = isinstance(cells, list)
    if c.method == "bsp":
        return trees.bsp_tree(rule, c.h), ""
    if c.method == "kd":
        counts = trees.local_histograms(cells) if local else trees.spark_histograms(cells, rule)
        return trees.kd_tree(rule, c.h, counts, c.scale(rule), party=party), ""
    if c.method == "median_cut":
        return kanon.median_cut(cells, rule, c.k, 0), ""
    choice = "penalty" if c.method == "lattice_penalty" else "height"
    if local:
        if "lattice" not in known:
            known["lattice"] = kanon.LocalLattice(cells, rule)
        own = known["lattice"]
        levels = own.greedy(c.k) if c.method == "greedy" else own.choose(c.k, choice)
    else:
        levels = kanon.greedy_full_domain(cells, rule, c.k)[0] if c.method == "greedy" else kanon.lattice_full_domain(cells, rule, c.k, choice)
    return levels, ",".join(map(str, levels))


def _class_boxes(small: pd.DataFrame, rule: MatchRule, levels: tuple[int, ...]) -> list:
    """part_id, lo1, hi1, ... of the classes of cells on the driver."""
    ends, at = [], 0
    for a, code, level in zip(rule, rule.codes, levels, strict=True):
        w = width(a, level)
        lo = small[code] - small[code] % w
        ends += [lo, (lo + w - 1).clip(upper=a.size - 1)]
        at = at * a.size + lo
    return [at, *ends]


def sweep(spark: SparkSession, sf_dir: str, configs: list[Config], name: str = "L", d: int | None = None, local_cells: int = LOCAL_CELLS) -> Sweep:
    """Run all ``configs`` on one profile; results are staged tables keyed by the configuration.

    Partitions are found on the driver where the public domain has at most ``local_cells`` cells, else by the Spark operators.
    """
    rows, rule = records(spark, sf_dir, name, d)
    codes = rule.codes
    names = ["key", "party", "part_id", "h", "scale", *[f"{e}{i}" for i in range(1, len(rule) + 1) for e in ("lo", "hi")]]
    counted = stage(rows.groupBy("party", "tenth", *codes).agg(F.count("*").alias("cnt")), "cells")
    frame = counted.toPandas() if prod(a.size for a in rule) <= local_cells else None  # twenty rows a cell at most
    assigned, regions, more, notes = [], [], [], {}
    for tenths in sorted({c.tenths for c in configs}):
        for party in SIDES:
            if frame is None:
                own = counted.where((F.col("party") == party) & (F.col("tenth") < tenths)).groupBy(*codes).agg(F.sum("cnt").alias("cnt"))
                found = own
            else:
                small = frame[(frame.party == party) & (frame.tenth < tenths)].groupby(codes, as_index=False)["cnt"].sum()
                found = [tuple(int(x) for x in r) for r in small[[*codes, "cnt"]].itertuples(index=False)]
                own = spark.createDataFrame(small.astype({c: "int32" for c in codes})) if len(small) else counted.limit(0).select(*codes, "cnt")
            known: dict = {}
            for c in (x for x in configs if x.tenths == tenths):
                part, note = _partition(c, rule, found, known, party)
                notes[c.key, party] = note
                tagged = own.withColumns({"key": F.lit(c.key), "party": F.lit(party)})
                if isinstance(part, trees.Tree):
                    assigned.append(tagged.withColumn("part_id", part.leaf()))
                    regions.append(pd.DataFrame([(c.key, party, i, c.h if c.method in TREES else 0, c.scale(rule) or 0.0, *[x for side in box for x in side]) for i, box in part.boxes().items()]).set_axis(names, axis=1))
                    continue
                assigned.append(tagged.withColumn("part_id", kanon.class_id(rule, part)))
                if frame is None:
                    more.append(kanon.full_domain(tagged, rule, part).withColumns({"h": F.lit(0), "scale": F.lit(0.0)}).select(*names).distinct())
                else:
                    part_id, *ends = _class_boxes(small, rule, part)
                    fixed = [pd.Series(x, small.index) for x in (0, 0.0)]
                    regions.append(pd.concat([pd.Series(c.key, small.index), pd.Series(party, small.index), part_id, *fixed, *ends], axis=1).drop_duplicates().set_axis(names, axis=1))
    placed = assigned[0]
    for x in assigned[1:]:
        placed = placed.unionByName(x)
    placed = stage(placed.select("key", "party", "part_id", *codes, "cnt"), "placed")
    ends = [f"{e}{i}" for i in range(1, len(rule) + 1) for e in ("lo", "hi")]
    schema = "key int, party string, part_id long, h int, scale double, " + ", ".join(f"{e} int" for e in ends)
    table = pd.concat(regions, ignore_index=True).astype({"key": "int32", "part_id": "int64", "h": "int32", **{e: "int32" for e in ends}}) if regions else []
    boxes = spark.createDataFrame(table, schema)
    for x in more:
        boxes = boxes.unionByName(x)
    counts = placed.groupBy("key", "party", "part_id").agg(F.sum("cnt").alias("cnt"))
    query = F.concat(F.lit("leaf:"), F.when(F.col("h") > 0, F.lpad(F.bin("part_id"), F.col("h"), F.lit("0"))).otherwise(""))
    noise = F.when(F.col("scale") > 0, F.round(laplace(F.lit(SEED), F.col("party"), query, F.col("scale")))).otherwise(0.0).cast("long")
    joined = boxes.join(counts, ["key", "party", "part_id"], "left").withColumn("cnt", F.coalesce("cnt", F.lit(0))).withColumn("noise", noise)
    sizes = stage(perturb.with_sizes(joined).drop("h", "scale"), "sizes")
    gone = stage(_gone(rows, placed, sizes, configs, codes), "gone")
    left = placed.join(gone, ["key", "party", "part_id", *codes], "left")
    kept = stage(left.select("key", "party", "part_id", *codes, (F.col("cnt") - F.coalesce("gone", F.lit(0))).alias("n")).where("n > 0"), "kept")
    gone = gone.groupBy("key", "party", *codes).agg(F.sum("gone").alias("n")).withColumn("part_id", F.lit(perturb.SUPPRESSED).cast("long"))
    side = lambda s: sizes.where(F.col("party") == s).select("key", "part_id", *ends, "size").where("size > 0")
    pairs = stage(blocking.block_pairs(side("A"), side("B"), rule, by=["key"]), "pairs")
    cell = lambda df, s, n: df.where(F.col("party") == s).select("key", "part_id", *codes, F.col(n).alias("n"))
    hits = stage(blocking.cell_matches(cell(kept, "A", "n"), cell(kept, "B", "n"), rule, ["key"]), "hits")
    original = blocking.cell_matches(cell(placed, "A", "cnt"), cell(placed, "B", "cnt"), rule, ["key"]).groupBy("key").agg(F.sum("hits").alias("truth"))
    by_party = placed.groupBy("key").agg(F.sum(F.when(F.col("party") == "A", F.col("cnt")).otherwise(0)).alias("n"), F.sum(F.when(F.col("party") == "B", F.col("cnt")).otherwise(0)).alias("m"))
    totals = stage(by_party.join(original, "key", "left").withColumn("truth", F.coalesce("truth", F.lit(0).cast(WIDE))), "totals")
    return Sweep(rule, configs, sizes, kept, gone, pairs, hits, totals, notes)


def _gone(rows: DataFrame, placed: DataFrame, sizes: DataFrame, configs: list[Config], codes: list[str]) -> DataFrame:
    """Real records that are suppressed, counted by region and cell: key, party, part_id, c1, ..., gone.

    A record's hash doesn't depend on the configuration, so a record is first held against the widest bound that any configuration
    sets in its cell; only what passes, about what the greediest configuration moves, meets the configurations one by one.
    """
    spark = rows.sparkSession
    down = sizes.where("moved > 0").select("key", "party", "part_id", F.col("cnt").alias("all"), "moved")
    where = placed.join(down, ["key", "party", "part_id"]).select("key", "party", "part_id", *codes, F.col("all").alias("cnt"), "moved")
    tenths = spark.createDataFrame([(c.key, c.tenths) for c in configs], "key int, tenths int")
    asked = where.join(F.broadcast(tenths), "key")
    widest = asked.groupBy("party", *codes).agg(F.max(perturb.hash_bound()).alias("_widest"))  # a row a cell of the domain
    near = rows.join(widest, ["party", *codes]).where(perturb.hash_share(SEED, F.col("rid")) < F.col("_widest")).drop("_widest")
    candidates = near.join(asked, ["party", *codes]).where(F.col("tenth") < F.col("tenths"))
    return perturb.choose_suppressed(candidates, ["key", "party", "part_id"], SEED).groupBy("key", "party", "part_id", *codes).agg(F.count("*").alias("gone"))


def measures(s: Sweep) -> DataFrame:
    """For each configuration: n, m, truth, regions, pairs left, secure evaluations and reduction ratio with the suppressed
    sets withheld (_no) and released (_with), recall that the released records allow, and sizes of the index."""
    spark = s.pairs.sparkSession
    by_label = lambda x: F.sum(F.when(F.col("label") == x, blocking.evals()).otherwise(0)).cast(WIDE)
    work = s.pairs.groupBy("key").agg(by_label("U").alias("smc_no"), F.count_if(F.col("label") == "U").alias("u_pairs"), F.count_if(F.col("label") == "M").alias("m_pairs"))
    side = lambda p, x: F.sum(F.when(F.col("party") == p, F.col(x)).otherwise(0))
    index = s.sizes.groupBy("key").agg(
        *[side(p, "size").alias(f"size_{q}") for p, q in SIDES.items()],
        *[F.sum(F.when(F.col("party") == p, F.col("moved") + F.col("deficit")).otherwise(0)).alias(f"supp_{q}") for p, q in SIDES.items()],
        *[side(p, "cnt").alias(f"cnt_{q}") for p, q in SIDES.items()],
        *[F.count_if(F.col("party") == p).alias(f"regions_{q}") for p, q in SIDES.items()],
    )
    found = s.hits.join(s.pairs.select("key", "part_t", "part_v", "label"), ["key", "part_t", "part_v"], "left")
    reach = found.groupBy("key").agg(F.sum("hits").alias("kept_hits"), F.sum(F.when(F.col("label") == "M", F.col("hits")).otherwise(0)).alias("sure_hits"), F.count_if(F.col("label").isNull()).alias("lost_pairs"))
    rows = [(c.key, c.method, c.eps, c.h if c.method in TREES else None, c.k or None, c.tenths, s.notes.get((c.key, "A"), ""), s.notes.get((c.key, "B"), "")) for c in s.configs]
    names = spark.createDataFrame(rows, "key int, method string, eps double, h int, k int, tenths int, levels_t string, levels_v string")
    joined = names.join(s.totals, "key").join(work, "key", "left").join(index, "key").join(reach, "key", "left")
    joined = joined.fillna(0, ["u_pairs", "m_pairs", "lost_pairs"])
    wide = lambda c: F.coalesce(F.col(c), F.lit(0)).cast(WIDE)
    withs = wide("smc_no") + wide("supp_t") * wide("size_v") + wide("supp_v") * wide("size_t") + wide("supp_t") * wide("supp_v")
    joined = joined.withColumns({"smc_no": wide("smc_no"), "smc_with": withs, "kept_hits": wide("kept_hits"), "sure_hits": wide("sure_hits")})
    total = F.col("n").cast("double") * F.col("m").cast("double")
    return joined.withColumns({"rr_no": 1 - F.col("smc_no").cast("double") / total, "rr_with": 1 - F.col("smc_with").cast("double") / total, "max_recall_no": F.when(F.col("truth") == 0, 1.0).otherwise(F.col("kept_hits").cast("double") / F.col("truth").cast("double"))})


__all__ = ["Config", "Sweep", "measures", "records", "sweep"]
