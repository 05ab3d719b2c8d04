"""Operators on groups that are large for one task, one key or one worker."""

from hashlib import md5

import numpy as np
import pandas as pd
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from linkveil.functions.rules import AttributeSpec, MatchRule
from linkveil.operators import anonymity as kanon
from linkveil.operators import baselines, joins, measures, paircounts, perturb, secure
from linkveil.plans import experiments, surface  # noqa: F401  registers its queries
from linkveil.plans.job import LinkageJob
from linkveil.plans.queries import QUERIES
from linkveil.sources import profiles
from linkveil.streaming import counts as streams


def test_a_large_class_is_permuted_as_a_whole(spark):
    """9000 records of one class, more than two of the blocks that classes were once cut to, and a class of one."""
    rule = MatchRule((AttributeSpec("q1", "num", 50, 0.05), AttributeSpec("q2", "cat", 9000)))
    rows = spark.range(9001).select(F.col("id").alias("rid"), F.when(F.col("id") < 9000, 7).otherwise(3).cast("long").alias("part_id"), (F.col("id") / 9001).alias("q1"), F.col("id").cast("int").alias("q2"))
    got = {(r["part_id"], r["place"]): (r["q1"], r["q2"]) for r in kanon.permuted(rows.repartition(5), rule).collect()}
    order = lambda a: sorted(range(9000), key=lambda i: (md5(f"42|{a}|{i}".encode()).hexdigest(), i))
    want = {(7, n): (i / 9001, j) for n, (i, j) in enumerate(zip(order("q1"), order("q2"), strict=True), 1)}
    assert got == want | {(3, 1): (9000 / 9001, 9000)}


def joined_rows(df):
    """What the joins of a plan read, as the names of the operators right above their inputs."""
    lines = df._jdf.queryExecution().optimizedPlan().toString().splitlines()
    return [x for x in lines if "Aggregate" in x], [x for x in lines if "Join " in x]


def test_matches_of_equal_records_are_counted_without_their_pairs(spark):
    """A hundred thousand equal records a side are 1e10 pairs; counts by value agree with the pairs where these are few."""
    rule = MatchRule((AttributeSpec("q1", "num", 50, 0.05), AttributeSpec("q2", "cat", 3)))
    many = spark.range(100_000).select(F.col("id").alias("rid"), F.lit(0.5).alias("q1"), F.lit(1).alias("q2"), F.lit("x").alias("of"))
    assert [tuple(r) for r in joins.match_counts(many, many, rule, ["of", "q2"]).collect()] == [("x", 1, 10**10)]
    few = spark.range(300).select(F.col("id").alias("rid"), (F.col("id") % 37 / 37).alias("q1"), (F.col("id") % 3).cast("int").alias("q2"))
    want = joins.match_join(few, few.where("rid < 200"), rule, [F.col("t.q2").alias("q2")]).groupBy("q2").count()
    assert sorted(map(tuple, joins.match_counts(few, few.where("rid < 200"), rule, ["q2"]).collect())) == sorted(map(tuple, want.collect()))


def test_band_join_of_all_records_reads_counted_values(spark, sf):
    aggregates, joined = joined_rows(QUERIES["band_join_l"](spark, sf))
    assert len(joined) == 1 and len(aggregates) == 3  # both inputs of the join, and what is made of it


def test_rows_of_a_skewed_key_are_counted_without_their_product(spark, sf):
    """A key of a hundred thousand rows a side has 1e10 rows in the join; counts agree with the rows where these are few."""
    many = spark.range(100_000).select(F.lit("x").alias("k"), "id", (F.col("id") % 2).alias("g"))
    assert sorted(map(tuple, joins.salted_counts(many, many.select("k"), "k", 8, "id", ["g"]).collect())) == [(0, 5 * 10**9), (1, 5 * 10**9)]
    few = spark.range(90).select((F.col("id") % 7).cast("string").alias("k"), "id", (F.col("id") % 2).alias("g"))
    other = few.where("id < 50 and k != '3'").select("k")
    want = joins.salted_join(few, other, "k", 4, "id").groupBy("g").count()
    assert sorted(map(tuple, joins.salted_counts(few, other, "k", 4, "id", ["g"]).collect())) == sorted(map(tuple, want.collect()))
    aggregates, joined = joined_rows(QUERIES["salted_join"](spark, sf))
    assert len(joined) == 1 and len(aggregates) == 3


@given(st.integers(0, 10**6), st.integers(1, 3), st.booleans())
@settings(max_examples=60, deadline=None)
def test_sums_of_rectangles(seed, keys, heavy):
    """The sums of a session equal those of all pairs, with ties, values at exactly the threshold and counts beyond 64 bits."""
    rng = np.random.default_rng(seed)

    def side(n):
        at = lambda: np.clip(rng.choice([rng.integers(0, 21, n) * 0.05, rng.normal(0.5, 0.6, n)]), 0, 1)
        return pd.DataFrame({"k": rng.integers(0, keys, n), "a": at(), "b": at(), "_n": rng.integers(1, 5, n) * (10**10 if heavy else 1)})

    t, v = side(int(rng.integers(0, 40))), side(int(rng.integers(0, 40)))
    for near in ([("a", 0.05)], [("a", 0.05), ("b", 0.1)], [("a", 0.0)]):
        both = t.merge(v, "inner", "k", suffixes=("", "_v"))
        ok = np.ones(len(both), bool)
        for c, theta in near:
            ok &= (both[c] - both[f"{c}_v"]).abs() <= theta
        assert paircounts._session(t, v, ["k"], near).sum() == sum(int(x) * int(y) for x, y in zip(both["_n"][ok], both["_n_v"][ok], strict=True))


def test_near_pairs_are_counted_whatever_the_lanes(spark):
    """A cell of more rows than a lane is cut to pieces that all meet; a million records of one key are 1e12 pairs."""
    t = spark.range(600).select((F.col("id") % 2).alias("k"), (F.col("id") % 101 / 101).alias("a"), (F.col("id") % 97 / 97).alias("b"))
    v = t.where("k = 0 or a < 0.4")
    want = t.alias("t").join(v.alias("v"), F.expr("t.k = v.k and abs(t.a - v.a) <= 0.05 and abs(t.b - v.b) <= 0.1")).count()
    for rows in (10, 1 << 17):
        assert paircounts.near_pairs(t, v, ["k"], [("a", 0.05), ("b", 0.1)], lane_rows=rows).first()[0] == want
    many = spark.range(1_000_000).select(F.lit(1).alias("k"), F.lit(0.3).alias("a"))
    assert paircounts.near_pairs(many, many, ["k"], [("a", 0.05)]).first()[0] == 10**12
    assert paircounts.near_pairs(many.limit(0), many, ["k"], [("a", 0.05)]).first()[0] == 0


def test_scores_of_noisy_values_come_from_counts(spark, sf):
    """The same as from the pairs, which the query's plan doesn't hold."""
    t, v, rule = profiles.parties(spark, sf, "C")
    got = baselines.noisy_value_scores(t, v, rule, 1.0).first()
    assert got == measures.precision(baselines.noisy_value_match(t, v, rule, 1.0), joins.match_join(t, v, rule)).first() and got["correct"]
    plan = QUERIES["noisy_value_match_scores"](spark, sf)._jdf.queryExecution().optimizedPlan().toString()
    assert "rid" not in plan


def test_baselines_count_what_the_runs_find(spark, sf):
    """The counts of the experiment are those of the pairs of each run, fakes, suppressed records and policies included."""
    t, v, rule = profiles.parties(spark, sf, "C")
    truth = joins.match_join(t, v, rule)
    for options in ({}, {"eps": 0.1}, {"eps": 0.1, "suppressed": "withhold"}):
        run = LinkageJob(rule, "bsp", h=4, **options).run(t, v)
        want = measures.precision(run.matches, truth).first()
        assert experiments.counted_run(run, rule) == (want["found"], want["correct"])
    want = baselines.hashed_equijoin(t, v, rule)
    assert baselines.hashed_counts(t, v, rule) == (want.count(), want.join(truth, ["rid_t", "rid_v"], "left_semi").count())


def test_streams_meet_on_spans_of_time(spark):
    """Pairs at and beyond the time on both sides of spans, each once; the join reads a span and not a category."""
    rows = spark.range(0, 240).select(F.col("id").alias("rid"), F.timestamp_seconds(F.col("id") * 600 - 7200).alias("ts"), F.lit(0.5).alias("q1"), F.lit(1).alias("q2"), F.lit(2).alias("q3"))
    found = streams.stream_matches(rows, rows, streams.EVENT_RULE)
    assert sorted(map(tuple, found.collect())) == [(a, b) for a in range(240) for b in range(240) if abs(a - b) <= 6]
    plan = found._jdf.queryExecution().optimizedPlan().toString()
    assert "_span_t" in next(x for x in plan.splitlines() if "Join Inner" in x)


@given(st.integers(0, 10**6))
@settings(max_examples=25, deadline=None)
def test_opened_signs_give_all_pairs(seed):
    """Both encrypting evaluators find the pairs of the rule, with ties, negative and far values (fakes), by few openings."""
    rng = np.random.default_rng(seed)
    rule = MatchRule((AttributeSpec("q1", "num", 64, 0.0625, False), AttributeSpec("q2", "cat", 3), AttributeSpec("q3", "num", 8, 0.25)))

    def side(s, n):
        return pd.DataFrame({f"{s}_q1": rng.integers(-3, 64, n) / 64, f"{s}_q2": rng.integers(0, 3, n), f"{s}_q3": rng.choice([0.0, 0.25, 0.5, 1.0, 4.0], n)})

    t, v = side("t", int(rng.integers(0, 40))), side("v", int(rng.integers(0, 12)))
    ok = [(i, j) for i, x in enumerate(t.itertuples()) for j, y in enumerate(v.itertuples()) if abs(x.t_q1 - y.v_q1) <= 0.0625 and x.t_q2 == y.v_q2 and abs(x.t_q3 - y.v_q3) <= 0.25]
    exact = secure.HomomorphicEvaluator(scale=1 << 10)
    for evaluator in (exact, secure.CommutativeEvaluator(distances=exact)):
        assert sorted(zip(*map(np.ndarray.tolist, evaluator.session(t, v, rule)), strict=True)) == ok


def test_a_block_opens_few_of_its_pairs(monkeypatch):
    """400 x 20 pairs: at most 30 ciphertexts are opened for a record, and plaintexts of any size come back."""
    opened = []
    decrypt = secure.Paillier.decrypt
    monkeypatch.setattr(secure.Paillier, "decrypt", lambda self, *a: opened.append(1) or decrypt(self, *a))
    t, v = pd.DataFrame({"t_q1": np.linspace(0, 1, 400)}), pd.DataFrame({"v_q1": np.linspace(0.01, 0.99, 20)})
    i, j = secure.HomomorphicEvaluator().session(t, v, MatchRule((AttributeSpec("q1", "num", 64, 0.05),)))
    assert len(i) == sum(abs(a - b) <= 0.05 for a in t["t_q1"] for b in v["v_q1"])
    assert 0 < len(opened) <= 20 * 30
    keys = secure.Paillier(secure.random_prime(96), secure.random_prime(97))
    for m in (0, 1, -1, 2**90, -(2**94) + 5, 2**180, -(2**180)):
        assert keys.decrypt(keys.encrypt(m)) == m and (abs(m) > 2**90 or keys.decrypt(keys.encrypt(m), 91) == m)


def test_distances_of_just_the_threshold_are_decided_as_by_the_rule():
    """Values of whole cents 550 apart: 0.05 in decimals, and above or not as doubles; rounding to 1e-7 took all of them."""
    cents = np.arange(-99_900, 900_000, 9973)
    t, v = pd.DataFrame({"t_q1": (cents / 100 + 1000) / 11000}), pd.DataFrame({"v_q1": ((cents + 55_000) / 100 + 1000) / 11000})
    i, j = secure.HomomorphicEvaluator().session(t, v, MatchRule((AttributeSpec("q1", "num", 1024, 0.05, False),)))
    want = {(a, b) for a, x in enumerate(t["t_q1"]) for b, y in enumerate(v["v_q1"]) if abs(x - y) <= 0.05}
    assert set(zip(i.tolist(), j.tolist(), strict=True)) == want and 0 < sum(a == b for a, b in want) < len(cents)


def test_fakes_match_nothing_under_encryption():
    """The parties' fakes, far outside the domain, against the domain's ends and each other, for both evaluators and a wide threshold."""
    t, v = pd.DataFrame({"t_q1": [perturb.REMOTE["A"], 0.0, 1.0]}), pd.DataFrame({"v_q1": [perturb.REMOTE["B"], 1.0, 0.0]})
    for theta, want in ((0.05, {(1, 2), (2, 1)}), (1.0, {(1, 1), (1, 2), (2, 1), (2, 2)})):
        for evaluator in (secure.HomomorphicEvaluator(), secure.CommutativeEvaluator()):
            i, j = evaluator.session(t, v, MatchRule((AttributeSpec("q1", "num", 64, theta, False),)))
            assert set(zip(i.tolist(), j.tolist(), strict=True)) == want
