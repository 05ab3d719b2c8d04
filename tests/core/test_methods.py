"""Worked examples, closed forms, invariants and edge cases of the linkage methods."""

import re
from math import isclose

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from linkveil.functions import hierarchy
from linkveil.functions.noise import Accountant, geometric, kd_overlap, kd_sensitivity, laplace, laplace_value
from linkveil.functions.rules import AttributeSpec, MatchRule, array_label, blocking_label, decision_rule, with_codes
from linkveil.operators import anonymity as kanon
from linkveil.operators import audit, blocking, joins, measures, perturb, ranking, release, secure, trees
from linkveil.plans.job import LinkageJob
from linkveil.sources import profiles

NUM = AttributeSpec("q1", "num", 50, 0.05, True, 5)
L3 = profiles.PROFILES["L"].rule.first(3)


def table(spark, rows, rule):
    kinds = ", ".join(f"{a.name} {'double' if a.numeric else 'int'}" for a in rule)
    return spark.createDataFrame(rows, f"rid long, {kinds}")


# ---- closed forms


def test_query_overlap_of_the_adaptive_tree():
    assert [kd_overlap(L3, h) for h in range(1, 9)] == [2, 3, 4, 6, 7, 8, 10, 11]
    assert [kd_sensitivity(L3, h) for h in range(1, 9)] == [6, 8, 10, 14, 16, 18, 22, 24]
    two = profiles.PROFILES["P"].rule
    assert kd_overlap(two, 4) == 6


def test_accountant_refuses_to_overrun():
    a = Accountant(0.1)
    a.spend("A", "splits", 22, 240)
    a.spend("A", "leaves", 2, 240)
    assert isclose(a.spent["A"], 0.1)
    with pytest.raises(ValueError):
        a.spend("A", "more", 1, 1000)


def test_penalty():
    assert hierarchy.penalty_weights(L3) == (2, 4, 8)
    assert hierarchy.generalisation_penalty((1, 2, 0), L3) == 10


def test_budget_pairs():
    assert ranking.budget_pairs(0.01, 1000, 1000) == 10_000


def test_hierarchies_reach_the_root():
    for a in profiles.PROFILES["L"].rule:
        assert hierarchy.width(a, 0) == 1 and hierarchy.width(a, a.depth - 1) == a.size
    assert len(hierarchy.lattice(L3)) == 60


# ---- noise


def test_noise_is_the_same_everywhere(spark):
    rows = spark.range(500).select(F.col("id"), laplace(F.lit("42"), F.lit("A"), F.concat(F.lit("leaf:"), F.col("id").cast("string")), 20.0).alias("x"))
    one = {r["id"]: r["x"] for r in rows.repartition(1).collect()}
    two = {r["id"]: r["x"] for r in rows.repartition(7).collect()}
    assert one == two
    assert all(isclose(one[i], laplace_value("42", "A", f"leaf:{i}", 20.0), rel_tol=1e-12) for i in one)


@pytest.mark.parametrize("draw", [laplace, geometric])
def test_noise_has_its_scale(spark, draw):
    x = spark.range(20000).select(draw(F.lit("7"), F.lit("B"), F.col("id").cast("string"), 5.0).alias("x"))
    mean, size = x.agg(F.avg("x"), F.avg(F.abs("x"))).first()
    assert abs(mean) < 0.2 and abs(size - 5) < 0.25


# ---- trees


def test_three_splits_of_two_axes():
    rule = MatchRule((AttributeSpec("q1", "num", 4, 0.0, False), AttributeSpec("q2", "num", 2, 0.0, False)))
    boxes = trees.bsp_tree(rule, 3).boxes()
    assert len(boxes) == 8
    widths = {(rule[0].high(b[0][1]) - rule[0].low(b[0][0]), rule[1].high(b[1][1]) - rule[1].low(b[1][0])) for b in boxes.values()}
    assert widths == {(0.25, 0.5)}


def test_leaf_counts_and_saturation():
    assert [len(trees.bsp_tree(L3, h).boxes()) for h in (3, 8, 12, 13, 15)] == [8, 256, 3202, 3850, 3850]
    assert len(trees.bsp_tree(L3, 15, "stop").boxes()) == 1120


@given(st.integers(0, 9), st.sampled_from(["next", "stop"]))
@settings(max_examples=20, deadline=None)
def test_leaves_partition_the_domain(h, exhausted):
    boxes = trees.bsp_tree(L3, h, exhausted).boxes().values()
    assert sum(np.prod([hi - lo + 1 for lo, hi in b]) for b in boxes) == 50 * 11 * 7


def test_native_leaf_is_in_its_box(spark):
    t, _, rule = profiles.parties(spark, "/root/testdata/sf0.001", "L")
    for tree in (trees.bsp_tree(rule, 7), trees.adaptive_kd_tree(trees.cells(t, rule), rule, 6, 5.0), trees.bsp_tree(rule, 0)):
        placed = trees.assign_leaf(t, tree).join(trees.leaf_table(spark, tree), "part_id", "left")
        inside = [F.col(c).between(F.col(f"lo{i}"), F.col(f"hi{i}")) for i, c in enumerate(rule.codes, 1)]
        assert placed.where(~(inside[0] & inside[1] & inside[2]) | F.col("lo1").isNull()).count() == 0
        assert placed.count() == t.count()
        walked = with_codes(t, rule).select(tree.leaf().alias("a"), tree.leaf(lookup_cells=0).alias("b"))
        assert walked.where("a != b or a is null").count() == 0


def test_adaptive_tree_is_the_same_from_cells_and_from_spark(spark):
    t, _, rule = profiles.parties(spark, "/root/testdata/sf0.001", "L")
    cells = trees.cells(t, rule)
    for scale in (None, 30.0):
        assert trees.adaptive_kd_tree(cells, rule, 5, scale) == trees.adaptive_kd_tree(cells, rule, 5, scale, local_cells=0)
    assert trees.adaptive_kd_tree(cells.limit(0), rule, 3, None).boxes()


def test_changed_record_moves_counts_by_two(spark):
    """Sensitivity by brute force: one changed record, all cell counts."""
    rule = L3
    rows = [(i, (i % 50) / 49, i % 11, i % 7) for i in range(100)]
    tree = trees.bsp_tree(rule, 6)
    count = lambda rs: {r["part_id"]: r["n"] for r in trees.assign_leaf(table(spark, rs, rule), tree).groupBy("part_id").agg(F.count("*").alias("n")).collect()}
    a, b = count(rows), count([(0, 1.0, 10, 6), *rows[1:]])
    assert sum(abs(a.get(k, 0) - b.get(k, 0)) for k in set(a) | set(b)) <= 2


# ---- perturbation


def test_worked_example_of_perturbation(spark):
    """Six regions; noises: second -2 (one record), third, fourth and sixth +1, fifth -1 (two records)."""
    rule = MatchRule((AttributeSpec("q1", "num", 50, 0.05),))
    points = spark.createDataFrame([(1, 1, 0.1), (2, 5, 0.2), (3, 6, 0.3), (4, 4, 0.4), (5, 7, 0.5), (5, 8, 0.6), (6, 9, 0.7)], "part_id long, rid long, q1 double")
    noise = {1: 0, 2: -2, 3: 1, 4: 1, 5: -1, 6: 1}
    counts = {1: 1, 2: 1, 3: 1, 4: 1, 5: 2, 6: 1}
    sizes = perturb.with_sizes(spark.createDataFrame([(p, counts[p], n) for p, n in noise.items()], "part_id long, cnt long, noise long"))
    got = perturb.perturb(points, sizes, rule)
    by = {(r["part_id"], r["kind"]): r["n"] for r in got.groupBy("part_id", "kind").agg(F.count("*").alias("n")).collect()}
    assert by == {(1, "real"): 1, (3, "real"): 1, (3, "fake"): 1, (4, "real"): 1, (4, "fake"): 1, (5, "real"): 1, (6, "real"): 1, (6, "fake"): 1, (-1, "real"): 2, (-1, "fake"): 1}
    assert audit.check_domain(got, rule).count() == 0
    assert {r["size"] for r in sizes.where("part_id = 2").collect()} == {0}


@pytest.mark.parametrize("party", ["A", "B"])
def test_conservation(spark, party):
    t, _, rule = profiles.parties(spark, "/root/testdata/sf0.001", "L")
    tree = trees.bsp_tree(rule, 6)
    placed = with_codes(t, rule).withColumn("part_id", tree.leaf())
    sizes = perturb.noisy_counts(trees.leaf_table(spark, tree), placed, 6, 20.0, party=party)
    points = perturb.perturb(placed, sizes, rule, party=party)
    real = points.where("kind = 'real'")
    assert real.count() == real.select("rid").distinct().count() == t.count()
    assert points.select("rid").distinct().count() == points.count()
    released = {r["part_id"]: r["n"] for r in points.groupBy("part_id").agg(F.count("*").alias("n")).collect()}
    rows = sizes.collect()
    assert all(released.get(r["part_id"], 0) == max(0, r["cnt"] + r["noise"]) == r["size"] for r in rows)
    assert released.get(-1, 0) == sum(max(0, -r["noise"]) for r in rows)


def test_fakes_of_the_parties_never_match(spark):
    rule = profiles.PROFILES["C"].rule
    sizes = perturb.with_sizes(spark.createDataFrame([(0, 0, 5)], "part_id long, cnt long, noise long"))
    a, b = (perturb.fake_rows(sizes, rule, p) for p in "AB")
    assert a.count() == 5 and joins.match_join(a, b, rule).count() == 0


# ---- bounds and labels

ends = st.tuples(st.integers(0, 9), st.integers(0, 9)).map(sorted)


@given(ends, ends, ends, ends, st.sampled_from([0.0, 0.05, 0.3, 1.0]))
@settings(max_examples=300, deadline=None)
def test_bounds_hold_for_all_points(a, b, c, d, theta):
    """The label from bounds agrees with all pairs of points (in plain Python, the formulas once more)."""
    num, cat = AttributeSpec("q1", "num", 10, theta), AttributeSpec("q2", "cat", 10)
    xs, ys = [num.low(i) for i in range(a[0], a[1] + 1)], [num.low(i) for i in range(b[0], b[1] + 1)]
    dist = [abs(x - y) for x in xs for y in ys]
    far, near = max(0.0, num.low(b[0]) - num.high(a[1]), num.low(a[0]) - num.high(b[1])), max(abs(num.high(b[1]) - num.low(a[0])), abs(num.high(a[1]) - num.low(b[0])))
    assert far <= min(dist) + 1e-12 and near >= max(dist) - 1e-12
    same = [int(x != y) for x in range(c[0], c[1] + 1) for y in range(d[0], d[1] + 1)]
    assert (0 if c[0] <= d[1] and d[0] <= c[1] else 1) == min(same)
    assert (0 if c[0] == c[1] == d[0] == d[1] else 1) == max(same)
    assert cat.high(c[1]) == c[1]


def test_label_examples(spark):
    rule = MatchRule((AttributeSpec("q1", "num", 101, 0.05), AttributeSpec("q2", "cat", 5)))
    rows = [(1, 0, 10, 1, 1, 20, 30, 1, 1, "N"), (2, 0, 2, 1, 1, 1, 4, 1, 1, "M"), (3, 0, 50, 1, 1, 50, 100, 1, 1, "U"), (4, 0, 2, 1, 2, 1, 4, 2, 3, "U"), (5, 0, 2, 1, 1, 1, 4, 2, 2, "N")]
    df = spark.createDataFrame(rows, "i int, a int, b int, c int, d int, e int, f int, g int, h int, want string")
    pair = df.select("i", "want", F.struct(F.col("a").alias("lo1"), F.col("b").alias("hi1"), F.col("c").alias("lo2"), F.col("d").alias("hi2")).alias("t"), F.struct(F.col("e").alias("lo1"), F.col("f").alias("hi1"), F.col("g").alias("lo2"), F.col("h").alias("hi2")).alias("v"))
    box = lambda s: F.array(*[F.struct(a.low(F.col(f"{s}.lo{i}")).alias("lo"), a.high(F.col(f"{s}.hi{i}")).alias("hi")) for i, a in enumerate(rule, 1)])
    got = pair.select("i", "want", blocking_label(rule).alias("flat"), array_label(rule, box("t"), box("v")).alias("array"))
    assert all(r["want"] == r["flat"] == r["array"] for r in got.collect())


@pytest.mark.parametrize("h", [0, 3, 6])
def test_blocking_is_sound_and_strategies_agree(spark, h):
    t, v, rule = profiles.parties(spark, "/root/testdata/sf0.001", "C")
    run = LinkageJob(rule, "bsp", h=h).run(t, v)
    nested = blocking.block_pairs(run.regions_t, run.regions_v, rule, "nested")
    key = lambda df: sorted((r["part_t"], r["part_v"], r["label"]) for r in df.where("label != 'N'").collect())
    assert key(nested) == key(blocking.block_pairs(run.regions_t, run.regions_v, rule, "bucketed"))
    assert key(nested) == key(blocking.block_pairs(run.regions_t, run.regions_v, rule, "grid"))
    truth = joins.match_join(t, v, rule)
    assert audit.lost_matches(truth, nested.where("label = 'N'"), run.points_t, run.points_v).count() == 0
    sure = blocking.expand_matches(nested, run.points_t, run.points_v)
    assert sure.join(truth, ["rid_t", "rid_v"], "left_anti").count() == 0
    assert sorted(map(tuple, run.matches.collect())) == sorted(map(tuple, truth.collect()))


def test_match_join_is_the_rule(spark):
    t, v, rule = profiles.parties(spark, "/root/testdata/sf0.001", "C")
    brute = t.alias("t").crossJoin(v.alias("v")).where(decision_rule(rule)).select("t.rid", "v.rid")
    assert sorted(map(tuple, brute.collect())) == sorted(map(tuple, joins.match_join(t, v, rule).collect()))


# ---- k-anonymity


@pytest.mark.parametrize("k", [1, 5, 60])
def test_classes_are_large_enough(spark, k):
    t, _, rule = profiles.parties(spark, "/root/testdata/sf0.001", "L")
    cells, rows = trees.cells(t, rule), with_codes(t, rule)
    n = t.count()
    for levels in (kanon.greedy_full_domain(cells, rule, k)[0], kanon.lattice_full_domain(cells, rule, k), kanon.lattice_full_domain(cells, rule, k, "penalty")):
        got = kanon.check_k(kanon.full_domain(rows, rule, levels)).first()
        assert got["smallest"] >= k and got["records"] == n
    tree = kanon.median_cut(cells, rule, k)
    got = kanon.check_k(rows.withColumn("part_id", tree.leaf())).first()
    assert got["smallest"] >= k and got["records"] == n
    assert kanon.median_cut(cells, rule, k, local_cells=0) == tree


def test_lattice_variants_agree(spark):
    t, _, rule = profiles.parties(spark, "/root/testdata/sf0.001", "L")
    cells = trees.cells(t, rule)
    local = kanon.LocalLattice([tuple(r) for r in cells.collect()], rule)
    for k in (20, 200):
        nodes = {tuple(r)[:3] for r in kanon.anonymous_nodes(cells, rule, k).collect()}
        assert nodes == kanon.anonymous_nodes_pruned(cells, rule, k)
        assert local.greedy(k) == kanon.greedy_full_domain(cells, rule, k)[0]
        for choose in ("height", "penalty"):
            assert local.choose(k, choose) == kanon.lattice_full_domain(cells, rule, k, choose)
        best = min((hierarchy.generalisation_penalty(x, rule), x) for x in nodes)[1]
        assert kanon.lattice_full_domain(cells, rule, k, "penalty") == best
        assert kanon.choose_node([(x, 1) for x in nodes], rule, "height", "max_height") == (4, 3, 2)


def test_too_large_k(spark):
    t, _, rule = profiles.parties(spark, "/root/testdata/sf0.001", "C")
    with pytest.raises(ValueError):
        kanon.greedy_full_domain(trees.cells(t, rule), rule, t.count() + 1)
    with pytest.raises(ValueError):
        kanon.median_cut(trees.cells(t, rule), rule, t.count() + 1)
    with pytest.raises(ValueError):
        kanon.lattice_full_domain(trees.cells(t, rule), rule, t.count() + 1)


# ---- runs


@pytest.mark.parametrize("options", [{"method": "bsp", "h": 4, "eps": 0.5}, {"method": "kd", "h": 3, "eps": 1.0}, {"method": "bsp", "h": 6, "eps": 1.0, "on_match": "verify"}, {"method": "median_cut", "k": 3}, {"method": "none"}])
def test_full_recall_and_precision(spark, options):
    t, v, rule = profiles.parties(spark, "/root/testdata/sf0.001", "C")
    run, truth = LinkageJob(rule, **options).run(t, v), joins.match_join(t, v, rule)
    got = measures.precision(run.matches, truth).first()
    assert got["precision"] == 1.0 and got["recall"] == 1.0 and run.matches.count() == truth.count()


def test_withheld_sets_cap_recall(spark):
    t, v, rule = profiles.parties(spark, "/root/testdata/sf0.001", "C")
    truth = joins.match_join(t, v, rule)
    run = LinkageJob(rule, "bsp", h=4, eps=0.3, suppressed="withhold").run(t, v)
    got = measures.precision(run.matches, truth).first()
    kept = [p.where("kind = 'real' and part_id >= 0").select(F.col("rid").alias(f"rid_{s}")) for p, s in ((run.points_t, "t"), (run.points_v, "v"))]
    possible = truth.join(kept[0], "rid_t").join(kept[1], "rid_v").count() / truth.count()
    assert got["precision"] == 1.0 and isclose(got["recall"], possible) and possible < 1


@pytest.mark.parametrize("heuristic", ["H0", "H1", "H2", "H3"])
def test_budgets(spark, heuristic):
    t, v, rule = profiles.parties(spark, "/root/testdata/sf0.001", "C")
    truth, last = joins.match_join(t, v, rule).count(), -1
    free = LinkageJob(rule, "bsp", h=4).run(t, v)
    need = int(measures.secure_evaluations(free.pairs).first()[0]) / (t.count() * v.count())
    sure = blocking.expand_matches(free.pairs, free.points_t, free.points_v).count()
    for budget in (0.0, 0.05, need, 1.5):
        got = LinkageJob(rule, "bsp", h=4, heuristic=heuristic, budget=budget).run(t, v).matches
        n = got.count()
        assert n >= last and got.distinct().count() == n
        last = n
        if budget == 0.0:
            assert n == sure
    assert last == truth


def test_budget_is_sufficient_from_one_minus_the_ratio(spark):
    t, v, rule = profiles.parties(spark, "/root/testdata/sf0.001", "C")
    truth = joins.match_join(t, v, rule).count()
    free = LinkageJob(rule, "bsp", h=4).run(t, v)
    smc = measures.secure_evaluations(free.pairs)
    sizes = smc.withColumns({"n": F.lit(t.count()), "m": F.lit(v.count())})
    left = 1 - sizes.select(measures.reduction_ratio(F.col("smc"), F.col("n"), F.col("m"))).first()[0]
    for budget, enough in ((left - 0.01, False), (left, True), (left + 0.01, True)):
        assert sizes.select(measures.budget_sufficient(F.col("smc"), F.col("n"), F.col("m"), budget)).first()[0] == enough
        found = LinkageJob(rule, "bsp", h=4, heuristic="H0", budget=budget).run(t, v).matches.count()
        assert (found == truth) == enough or not enough


class Refuses:
    name = "refuses"

    def matches(self, candidates, rule):
        raise RuntimeError("asked")


def test_a_budget_keeps_the_evaluator(spark):
    t, v, rule = profiles.parties(spark, "/root/testdata/sf0.001", "C")
    want = None
    for evaluator in (secure.IdealEvaluator(), secure.CommutativeEvaluator(), secure.HomomorphicEvaluator()):
        got = sorted(map(tuple, LinkageJob(rule, "bsp", h=4, heuristic="H3", budget=0.03, evaluator=evaluator).run(t, v).matches.collect()))
        want = want or got
        assert got == want and got
    with pytest.raises(RuntimeError, match="asked"):
        LinkageJob(rule, "bsp", h=4, budget=0.03, evaluator=Refuses()).run(t, v)


@pytest.mark.parametrize("granted", [1, 7, 40, 41, 63, 80, 399])
def test_boundary_pair_is_cut_to_its_grant(spark, granted):
    """Exactly the granted record pairs are formed, whole records of T first."""
    from hashlib import md5

    rule = MatchRule((AttributeSpec("q1", "num", 50, 1.0),))
    side = lambda n: spark.createDataFrame([(0, i, 0.5) for i in range(n)], "part_id long, rid long, q1 double")
    pair = spark.createDataFrame([(0, 0, 20, 20, granted)], "part_t long, part_v long, size_t long, size_v long, granted long")
    got = {tuple(r) for r in secure.granted_match(pair, side(20), side(20), rule, block=3).collect()}
    order = sorted(range(20), key=lambda i: md5(str(i).encode()).hexdigest())
    assert got == {(a, b) for a in order for b in order if order.index(a) * 20 + order.index(b) < granted}


def test_blocks_are_join_keys(spark):
    t, v, rule = profiles.parties(spark, "/root/testdata/sf0.001", "C")
    run = LinkageJob(rule, "none").run(t, v)
    pairs = secure.candidate_pairs(run.pairs, run.points_t, run.points_v, rule, block=10)
    a, b = blocking.block_sides(run.pairs, run.points_t, run.points_v, rule.names, 10)
    assert max(r[0] for r in a.groupBy(*blocking.BLOCK_KEYS).count().select("count").collect()) < 40  # one region, many keys
    plan = pairs._jdf.queryExecution().optimizedPlan().toString()
    last = next(x for x in plan.splitlines() if "Join Inner" in x)
    assert "block_t" in last and "block_v" in last
    assert pairs.select("rid_t", "rid_v").distinct().count() == pairs.count() == t.count() * v.count()


def test_fresh_randomness(spark):
    keys = secure.Paillier(secure.random_prime(96), secure.random_prime(97))
    assert keys.encrypt(5) != keys.encrypt(5) and keys.decrypt(keys.encrypt(-5)) == -5
    assert keys.decrypt(keys.add_plain(keys.encrypt(7), -9)) == -2
    assert secure.CommutativeEvaluator().key_a != secure.CommutativeEvaluator().key_a


def test_keyed_noise_needs_the_key(spark):
    t, v, rule = profiles.parties(spark, "/root/testdata/sf0.001", "C")
    noise = lambda **o: [r["noise"] for r in LinkageJob(rule, "bsp", h=4, eps=0.5, **o).partition(t, "A")[0].orderBy("part_id").collect()]
    assert noise(keyed=True, seed="a secret") == noise(keyed=True, seed="a secret")
    assert noise(keyed=True, seed="a secret") != noise(seed="a secret") != noise(keyed=True, seed="another")
    with pytest.raises(ValueError, match="secret"):
        LinkageJob(rule, "bsp", eps=0.5, keyed=True)
    splits = lambda **o: trees.adaptive_kd_tree(trees.cells(t, rule), rule, 4, 20.0, "a secret", **o).answers
    assert splits(keyed=True) != splits() and len(noise(discrete=True)) == 16


def test_views_hold_no_private_columns(spark):
    t, v, rule = profiles.parties(spark, "/root/testdata/sf0.001", "C")
    view = audit.party_view(LinkageJob(rule, "bsp", h=3, eps=0.5).run(t, v), "QP")
    boxes = [f"{e}{i}" for i in range(1, len(rule) + 1) for e in ("lo", "hi")]
    assert set(view["regions_t"].columns) == set(view["regions_v"].columns) == {"part_id", "size", *boxes}
    assert set(view["matches"].columns) == {"rid_t", "rid_v"} and set(view["transcript"].columns) == {"party", "query_id", "kind", "answer", "scale"}


def test_perturbation_shuffles_no_record(spark):
    t, _, rule = profiles.parties(spark, "/root/testdata/sf0.001", "L")
    tree = trees.bsp_tree(rule, 4)
    placed = with_codes(t, rule).withColumn("part_id", tree.leaf())
    sizes = perturb.noisy_counts(trees.leaf_table(spark, tree), placed, 4, 20.0)
    got = perturb.perturb(placed, sizes, rule).where("kind = 'real'")
    plan = got._jdf.queryExecution().optimizedPlan().toString()
    assert not any(re.search(r"rid#\d+L = ", x) for x in plan.splitlines())  # records meet the cuts by region, not by id
    moved = {r["part_id"]: r["moved"] for r in sizes.collect()}
    assert got.count() == t.count() and got.where("part_id = -1").count() == sum(moved.values())


def test_density_is_a_bound(spark):
    """Ranked by true matches first, no heuristic finds more within a budget of the same evaluations, pair by pair."""
    rows = [(1, 1, 10, 10, 5), (2, 2, 10, 10, 50), (3, 3, 10, 10, 20)]
    df = spark.createDataFrame(rows, "part_t long, part_v long, size_t long, size_v long, hits long")
    assert [r["part_t"] for r in ranking.rank(df, "density", L3).orderBy(*ranking.ORDER).collect()] == [2, 3, 1]


def test_sweep_in_spark_equals_the_local_one(spark):
    from linkveil.plans.sweep import Config, measures as measured, sweep

    configs = [Config(0, "bsp", 0.5, 4), Config(1, "kd", 0.5, 4), *(Config(i, m, None, 8, 40) for i, m in enumerate(("greedy", "lattice", "lattice_penalty", "median_cut"), 2))]
    got = [sorted(map(str, measured(sweep(spark, "/root/testdata/sf0.001", configs, local_cells=n)).collect())) for n in (50_000, 0)]
    assert got[0] == got[1]


def test_released_series_reach_full_recall(spark):
    """Matches of suppressed records are found among their own pairs: recall is one at a budget of one minus the ratio, never above."""
    from linkveil.plans import experiments

    got = experiments.heuristics(spark, "/root/testdata/sf0.001").where("suppressed != 'withhold' and method in ('bsp', 'kd')").toPandas()
    assert got["recall_total"].max() <= 1
    ratio = {r["method"]: r["rr"] for r in experiments.rr_vs_eps(spark, "/root/testdata/sf0.001").where("eps = 0.1 and suppressed = 'release'").collect()}
    for (method, _), one in got.groupby(["method", "heuristic"]):
        full = one[one["budget"] >= 1 - ratio[method]]
        assert (full["recall_total"] == 1).all()


def test_allocation_prefix_and_skip(spark):
    rows = [(1, 1, 10, 10, 1.0, 0.0), (2, 2, 10, 5, 2.0, 0.0), (3, 3, 7, 10, 3.0, 0.0)]
    df = spark.createDataFrame(rows, "part_t long, part_v long, size_t long, size_v long, key1 double, key2 double")
    get = lambda b, how: [r["granted"] for r in ranking.allocate(df, b, how).orderBy("part_t").collect()]
    assert get(120, "prefix") == [100, 20, 0] and get(120, "skip") == [100, 0, 0] and get(0, "prefix") == [0, 0, 0] and get(10**6, "prefix") == [100, 50, 70]


def test_h1_prefers_weighted_groups(spark):
    rows = [(1, 1, 10, 10), (1, 2, 10, 10), (2, 1, 3, 50)]
    df = spark.createDataFrame(rows, "part_t long, part_v long, size_t long, size_v long")
    first = lambda **o: ranking.rank(df, "H1", L3, **o).orderBy(*ranking.ORDER).first()["part_t"]
    assert first() == 2
    assert first(weight=F.when(F.col("part_t") == 1, 10.0).otherwise(1.0)) == 1


def test_equal_boxes_make_volume_constant(spark):
    """Two equal data-independent trees over power-of-two domains: one volume, overlaps 0 or 1."""
    rule = MatchRule((AttributeSpec("q1", "num", 64, 0.05, False), AttributeSpec("q2", "num", 64, 0.05, False)))
    leaves = trees.leaf_table(spark, trees.bsp_tree(rule, 4)).withColumn("size", F.lit(1))
    pairs = blocking.block_pairs(leaves, leaves, rule)
    assert ranking.rank(pairs, "H2", rule).select("key1").distinct().count() == 1
    assert {r[0] for r in ranking.rank(pairs, "H3", rule).select("key1").distinct().collect()} <= {0.0, -1.0}


def test_edge_inputs(spark):
    rule = MatchRule((AttributeSpec("q1", "num", 50, 0.05), AttributeSpec("q2", "cat", 1)))
    one, none = table(spark, [(1, 0.5, 0)], rule), table(spark, [], rule)
    assert LinkageJob(rule, "bsp", h=3).run(one, one).matches.count() == 1
    assert LinkageJob(rule, "bsp", h=3, eps=1.0).run(none, one).matches.count() == 0
    assert LinkageJob(rule, "kd", h=2, eps=0.001).run(one, none).matches.count() == 0
    wide = MatchRule((AttributeSpec("q1", "num", 50, 1.0),))
    rows = table(spark, [(i, i / 49, ) for i in range(50)], wide)
    assert LinkageJob(wide, "bsp", h=2).run(rows, rows).matches.count() == 2500
    exact = MatchRule((AttributeSpec("q1", "num", 50, 0.0),))
    assert LinkageJob(exact, "bsp", h=2).run(rows, rows).matches.count() == 50
    assert LinkageJob(exact, "bsp", h=2, evaluator=secure.CommutativeEvaluator()).run(rows, rows).matches.count() == 50


def test_incomplete_records_go(spark):
    from linkveil.functions.rules import drop_incomplete, normalise

    df = spark.createDataFrame([(1, 5.0, 1), (2, None, 1), (3, 70.0, None), (4, 70.0, 2)], "rid long, x double, q2 int").withColumn("q1", normalise(F.col("x"), 0, 50))
    rule = MatchRule((AttributeSpec("q1", "num", 50), AttributeSpec("q2", "cat", 3)))
    assert {r["rid"]: r["q1"] for r in drop_incomplete(df, rule).collect()} == {1: 0.1, 4: 1.0}


def test_paillier_arithmetic():
    keys = secure.Paillier(1000000000000000003, 1000000000000000009)
    a, b = keys.encrypt(1234, 77), keys.encrypt(-34, 91)
    assert keys.decrypt(keys.add(a, b)) == 1200 and keys.decrypt(keys.scale(a, -3)) == -3702


def test_released_records_look_alike(spark):
    t, _, rule = profiles.parties(spark, "/root/testdata/sf0.001", "C")
    _, points, _ = LinkageJob(rule, "bsp", h=4, eps=0.5).partition(t, "A")
    out = release.release(points, rule, "0123456789abcdef")
    assert {r[0] for r in out.select(F.length("record")).distinct().collect()} == {release.ENCRYPTED_BYTES}
    assert out.select("record").distinct().count() == points.count()
    assert release.open_release(out, rule, "0123456789abcdef").count() == t.count()


def test_suppressed_size_tells_two_worlds_apart(spark):
    got = {r["world"]: (r["noise1"], r["noise2"], r["suppressed"]) for r in audit.suppressed_size_attack(spark, 40, 25).collect()}
    assert got == {"own": (-2, 3, 2), "neighbour": (-1, 2, 1)}


def test_views(spark):
    t, v, rule = profiles.parties(spark, "/root/testdata/sf0.001", "C")
    run = LinkageJob(rule, "bsp", h=3, eps=0.5).run(t, v)
    assert set(audit.party_view(run, "A")) == {"input"} and "matches" in audit.party_view(run, "QP")
    published = run.regions_t.select("part_id", (F.col("cnt") + F.col("noise")).alias("noisy"))
    matched = t.join(run.matches.select(F.col("rid_t").alias("rid")).distinct(), "rid").select("rid", *rule.names)
    for policy in ("release", "withhold"):
        real = audit.region_sizes(run.points_t, policy)
        size = sum(r["size"] for r in real.where("part_id = -1").collect()) if policy == "release" else None
        assert audit.views_agree(real, audit.simulate_view(spark, trees.bsp_tree(rule, 3), published, matched, size)).count() == 0


def test_cell_matches_equal_records(spark):
    t, v, rule = profiles.parties(spark, "/root/testdata/sf0.001", "L")
    side = lambda df: trees.cells(df, rule).select(*rule.codes, F.col("cnt").alias("n"), F.lit(0).alias("part_id"))
    assert int(blocking.cell_matches(side(t), side(v), rule).first()["hits"]) == joins.match_join(t, v, rule).count() == 22924


def test_ordered_ids_are_row_numbers(spark):
    df = spark.range(1000).select((F.lit(7) * F.col("id") % 1000).alias("k")).repartition(5)
    assert all(r["k"] == r["rid"] for r in profiles.ordered_ids(df, ["k"]).collect())
    assert profiles.ordered_ids(df.limit(0), ["k"]).count() == 0


def test_bucketed_tables_join_without_a_shuffle(spark):
    t, v, rule = profiles.parties(spark, "/root/testdata/sf0.001", "C")
    tree = trees.bsp_tree(rule, 4)
    try:
        for name, df in (("lv_points_t", t), ("lv_points_v", v)):
            release.save_bucketed(trees.assign_leaf(df, tree).select("part_id", "rid"), name, 4)
        a, b = spark.table("lv_points_t"), spark.table("lv_points_v")
        joined = a.hint("merge").join(b, "part_id")
        assert "Exchange hashpartitioning" not in joined._jdf.queryExecution().executedPlan().toString()
        assert joined.count() > 0
    finally:
        for name in ("lv_points_t", "lv_points_v"):
            spark.sql(f"DROP TABLE IF EXISTS {name}")


def test_plans_hold_no_random_draws_and_no_whole_windows(spark):
    t, v, rule = profiles.parties(spark, "/root/testdata/sf0.001", "L")
    tree = trees.bsp_tree(rule, 8)
    placed = with_codes(t, rule).withColumn("part_id", tree.leaf())
    sizes = perturb.noisy_counts(trees.leaf_table(spark, tree), placed, 8, 20.0)
    for df in (placed, sizes, perturb.perturb(placed, sizes, rule)):
        plan = df._jdf.queryExecution().executedPlan().toString()
        assert "rand(" not in plan and "BroadcastNestedLoopJoin" not in plan and "CartesianProduct" not in plan
    assert "SinglePartition" not in perturb.perturb(placed, sizes, rule)._jdf.queryExecution().executedPlan().toString()


def test_partitioning_does_not_change_results(spark):
    t, v, rule = profiles.parties(spark, "/root/testdata/sf0.001", "C")
    seen = set()
    for parts in ("1", "8", "50"):
        spark.conf.set("spark.sql.shuffle.partitions", parts)
        run = LinkageJob(rule, "bsp", h=4, eps=0.5, suppressed="withhold", heuristic="H3", budget=0.1).run(t.repartition(int(parts)), v)
        seen.add(tuple(sorted(map(tuple, run.matches.collect()))))
    spark.conf.set("spark.sql.shuffle.partitions", "4")
    assert len(seen) == 1
