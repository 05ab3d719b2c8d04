"""The behaviour of the measures on the given tables, and streams against their batch twins."""

import pytest
from pyspark.sql import functions as F

from linkveil.plans import experiments
from linkveil.plans.sweep import Config, measures, sweep
from linkveil.streaming import counts as streams

SF = "/root/testdata/sf0.01"


@pytest.fixture(scope="module")
def by_eps(spark):
    return [r.asDict() for r in measures(sweep(spark, SF, [Config(i, m, e, 6) for i, (m, e) in enumerate((m, e) for m in ("bsp", "kd") for e in (0.05, 0.5, None))])).collect()]


def test_noise_costs(by_eps):
    of = {(r["method"], r["eps"]): r for r in by_eps}
    for r in by_eps:
        assert r["rr_with"] <= r["rr_no"] <= 1 and 0 <= r["max_recall_no"] <= 1 and r["lost_pairs"] == 0
    for m in ("bsp", "kd"):
        assert of[m, 0.05]["rr_with"] < of[m, 0.5]["rr_with"] < of[m, None]["rr_with"]
        assert of[m, 0.05]["max_recall_no"] < of[m, 0.5]["max_recall_no"] < of[m, None]["max_recall_no"] == 1
    for e in (0.05, 0.5):  # the adaptive tree needs more noise
        assert of["kd", e]["max_recall_no"] < of["bsp", e]["max_recall_no"]
    assert of["bsp", None]["truth"] == 2151858


def test_default_point(spark):
    """At the default budget and height the data-independent tree leaves about 15 % of all pairs."""
    got = measures(sweep(spark, SF, [Config(0, "bsp", 0.1, 8)])).first()
    assert 0.8 < got["rr_with"] < 0.9


def test_class_size_costs(spark):
    got = [(r["method"], r["k"], r["rr_no"]) for r in measures(sweep(spark, SF, [Config(i, m, None, 8, k) for i, (m, k) in enumerate((m, k) for m in ("greedy", "lattice", "median_cut") for k in (32, 512))])).collect()]
    of = {(m, k): r for m, k, r in got}
    for m in ("greedy", "lattice", "median_cut"):
        assert of[m, 512] < of[m, 32]
    for k in (32, 512):
        assert of["median_cut", k] > of["lattice", k] > of["greedy", k]


def test_curves(spark):
    got = experiments.heuristics(spark, SF).where("method in ('bsp', 'median_cut')").toPandas()
    for (method, policy, _), one in got.groupby(["method", "suppressed", "heuristic"]):
        one = one.sort_values("budget")
        assert one["recall_total"].is_monotonic_increasing and one["recall_total"].iloc[0] < 0.01
        if policy != "withhold":
            assert one["recall_total"].iloc[-1] > 0.99


def test_streams_equal_their_batch_twins(spark):
    for length, slide in (("1 day", None), ("2 days", "1 day")):
        batch = {(r["window_start"], r["part_id"]): r["cnt"] for r in streams.batch_counts(spark, SF, length, slide).collect()}
        live = {(r["window_start"], r["part_id"]): r["cnt"] for r in streams.stream_counts(spark, SF, length, slide).collect()}
        assert live and all(batch[k] == n for k, n in live.items())  # what the watermark has closed
        assert len({k[0] for k in live}) >= len({k[0] for k in batch}) - 4


def test_repeated_delivery_counts_once(spark):
    path = streams.split_for_streaming(spark, "/root/testdata/sf0.001")
    rows = streams.event_profile(streams.read_events(spark, path))
    got = streams.run_to_table(streams.once_each(rows.unionByName(rows)).select("rid"), "twice", spark)
    assert got.count() == got.distinct().count() == 1000


def test_noisy_windows_hold_every_leaf(spark):
    got = streams.stream_noisy_counts(spark, "/root/testdata/sf0.001", 1.0, 5)
    assert {r["n"] for r in got.groupBy("window_start").agg(F.count("*").alias("n")).collect()} == {32}
    assert got.groupBy("window_start", "part_id").count().where("count > 1").count() == 0


def test_budget_state(spark):
    path = streams.split_for_streaming(spark, "/root/testdata/sf0.001")
    rows = streams.event_profile(streams.read_events(spark, path))
    got = streams.run_to_table(streams.remaining_budget(rows, 1.0, 0.4), "left", spark, lambda b, _: b, "update")
    assert {round(r[0], 6) for r in got.groupBy("user_id").agg(F.min("remaining")).select("min(remaining)").collect()} <= {0.2, 0.6}
