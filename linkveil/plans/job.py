"""One linkage run: partition, block, evaluate."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linkveil.functions.noise import Accountant, bsp_sensitivity, kd_sensitivity
from linkveil.functions.rules import MatchRule, with_codes
from linkveil.operators import anonymity as kanon
from linkveil.operators import blocking, perturb, ranking, secure, trees
from linkveil.runtime import bounded_broadcast, stage

PUBLIC_SEED = "42"
METHODS = ("none", "bsp", "kd", "greedy", "lattice", "lattice_penalty", "median_cut")


@dataclass
class LinkageResult:
    t: DataFrame
    v: DataFrame
    matches: DataFrame
    pairs: DataFrame
    regions_t: DataFrame
    regions_v: DataFrame
    points_t: DataFrame
    points_v: DataFrame
    transcript: DataFrame | None
    accountant: Accountant | None
    metrics: dict = field(default_factory=dict)


@dataclass(frozen=True)
class LinkageJob:
    """Parameters that both parties and the querying party know.

    eps: privacy budget of each party (None: no noise); k: least class size; suppressed: 'release' or 'withhold';
    heuristic and budget (a fraction of all record pairs; None: no limit); on_match: 'strip' (holders strip fakes from surely
    matching regions) or 'verify' (those pairs are evaluated too). One whole-domain region ('none') is pure secure evaluation.
    keyed: draw noise by a keyed hash, whose key is ``seed`` and must then be a secret; without it, noise is reproducible by anyone
    and for tests. discrete: geometric noise on the counts.
    """

    rule: MatchRule
    method: str = "bsp"
    eps: float | None = None
    k: int | None = None
    h: int = 8
    suppressed: str = "release"
    heuristic: str = "H1"
    budget: float | None = None
    evaluator: object = secure.IdealEvaluator()
    seed: str = PUBLIC_SEED
    on_match: str = "strip"
    strategy: str = "bucketed"
    keyed: bool = False
    discrete: bool = False

    def __post_init__(self):
        if self.method not in METHODS:
            raise ValueError(self.method)
        if self.keyed and self.seed == PUBLIC_SEED:
            raise ValueError("keyed noise needs a secret seed")

    def scale(self) -> float | None:
        if self.eps is None:
            return None
        sensitivity = kd_sensitivity(self.rule, self.h) if self.method == "kd" else bsp_sensitivity()
        return sensitivity / self.eps

    def partition(self, df: DataFrame, party: str) -> tuple[DataFrame, DataFrame, trees.Tree | None]:
        """Regions (part_id, boxes, cnt, noise, size, moved, deficit) and points (part_id, rid, q1, ..., kind)."""
        spark, rule = df.sparkSession, self.rule
        rows = with_codes(df.select("rid", *rule.names), rule)
        if self.method in ("none", "bsp", "kd"):
            if self.method == "kd":
                tree = trees.adaptive_kd_tree(trees.cells(df, rule), rule, self.h, self.scale(), self.seed, party, keyed=self.keyed)
            else:
                tree = trees.bsp_tree(rule, self.h if self.method == "bsp" else 0)
            leaves = trees.leaf_table(spark, tree)
            placed = rows.withColumn("part_id", tree.leaf())
            scale = self.scale() if self.method != "none" else None
            sizes = stage(perturb.noisy_counts(leaves, placed, tree.height, scale, self.seed, party, self.discrete, self.keyed), "sizes")
            points = perturb.perturb(placed, sizes, rule, self.seed, party) if scale else placed.select("part_id", "rid", *rule.names, F.lit("real").alias("kind"))
            return sizes, stage(points, "points"), tree
        counted = trees.cells(df, rule)
        if self.method == "median_cut":
            tree = kanon.median_cut(counted, rule, self.k)
            leaves = tree.boxes()
            placed = rows.withColumn("part_id", tree.leaf()).join(bounded_broadcast(trees.leaf_table(spark, tree), len(leaves), 100_000), "part_id")
        else:
            if self.method == "greedy":
                levels, _ = kanon.greedy_full_domain(counted, rule, self.k)
            else:
                levels = kanon.lattice_full_domain(counted, rule, self.k, "penalty" if self.method == "lattice_penalty" else "height")
            placed, tree = kanon.full_domain(rows, rule, levels), None
        sizes = stage(perturb.with_sizes(kanon.classes_to_regions(placed, rule).withColumn("noise", F.lit(0).cast("long"))), "sizes")
        return sizes, stage(placed.select("part_id", "rid", *rule.names, F.lit("real").alias("kind")), "points"), tree

    def account(self) -> Accountant | None:
        if self.eps is None or self.method not in ("bsp", "kd"):
            return None
        own = Accountant(self.eps)
        for party in "AB":
            if self.method == "kd":
                own.spend(party, "splits", kd_sensitivity(self.rule, self.h, False), self.scale())
            own.spend(party, "leaves", 2, self.scale())
        return own

    def run(self, t: DataFrame, v: DataFrame) -> LinkageResult:
        accountant = self.account()
        rt, pt, tree_t = self.partition(t, "A")
        rv, pv, tree_v = self.partition(v, "B")
        pairs = blocking.block_pairs(rt, rv, self.rule, self.strategy)
        if self.on_match == "verify":
            pairs = pairs.withColumn("label", F.when(F.col("label") == "M", "U").otherwise(F.col("label")))
        pairs = stage(pairs, "pairs")
        sets = [s.select("part_id", "size").unionByName(s.agg(F.lit(perturb.SUPPRESSED).cast("long").alias("part_id"), F.coalesce(F.sum(F.col("moved") + F.col("deficit")), F.lit(0)).alias("size"))) for s in (rt, rv)]
        released = self.eps is not None and self.suppressed == "release"
        boxes = [c for c in pairs.columns if c[:2] in ("lo", "hi")]
        unknown = pairs.where("label = 'U'")
        if released:
            extra = blocking.with_suppressed(unknown.limit(0), *sets)
            unknown = unknown.unionByName(extra, allowMissingColumns=True)
        unknown = stage(unknown.select("part_t", "part_v", "size_t", "size_v", *boxes, "label"), "unknown")
        if self.budget is None:
            found = secure.secure_match(unknown, pt, pv, self.rule, self.evaluator)
        else:
            n, m = t.count(), v.count()
            ranked = ranking.rank(unknown, self.heuristic, self.rule, seed=self.seed)
            granted = stage(ranking.allocate(ranked, ranking.budget_pairs(self.budget, n, m)).where("granted > 0"), "granted")
            found = secure.granted_match(granted, pt, pv, self.rule, self.evaluator)
        matches = blocking.expand_matches(pairs, pt, pv).unionByName(found)
        views = None
        if self.eps is not None:
            views = perturb.transcript(rt, self.rule, self.h, self.scale(), "A", tree_t.answers).unionByName(perturb.transcript(rv, self.rule, self.h, self.scale(), "B", tree_v.answers))
        return LinkageResult(t, v, matches, pairs.unionByName(unknown.where(F.least("part_t", "part_v") < 0), allowMissingColumns=True) if released else pairs, rt, rv, pt, pv, views, accountant)
