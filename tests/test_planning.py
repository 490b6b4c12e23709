"""Profiles, the advisor's rules, locality, phases and workloads."""

from __future__ import annotations

import time

import oracle
import pytest
from pyspark.sql import functions as F

from skewjoin.plans import advisor, cost, locality, metrics, profile, workloads
from skewjoin.sources import datagen as G

COLUMNS = "n long, u long, max_f long, sum_f2 long, low long, high long, ups long, downs long"
#: rule: profile row that it decides
CASES = {
    "A9": (10**9, 10**9, 1, 10**9, 0, 10**9, 9, 1),
    "A1": (1000, 1000, 1, 1000, 1, 1000, 999, 0),
    "A2": (1000, 1000, 1, 1000, 1, 10**6, 999, 0),
    "A3": (3000, 1000, 5, 10**4, 1, 1000, 500, 500),
    "A4": (10**5, 10**4, 60, 10**6, 1, 10**4, 7, 3),
    "A5": (1000, 1000, 1, 1000, 1, 1000, 500, 500),
    "A8": (1000, 10, 900, 810000, 1, 10, 70, 30),
}


@pytest.mark.parametrize("rule", CASES)
def test_rules(spark, rule):
    a = advisor.choose(spark.createDataFrame([CASES[rule]], COLUMNS))
    want = next((p, s) for n, _, p, s in advisor.RULES if n == rule)
    assert (a.rule, a.partitioning, a.store) == (rule, *want)


def test_vetoes(spark):
    row = advisor.advice(spark.createDataFrame([CASES["A8"]], COLUMNS)).first()
    assert row.veto_latched and not row.veto_private
    assert advisor.advice(spark.createDataFrame([CASES["A3"]], COLUMNS)).first().veto_private
    assert advisor.choose(spark.createDataFrame([CASES["A9"]], COLUMNS)).max_len == 4096


def test_advice_follows_the_order_of_arrival(spark, sf):
    pick = {o: advisor.choose(profile.profile(G.make(spark, sf, "sequential_1n", o)[0], "k")) for o in G.ORDERS}
    assert (pick["ordered"].store, pick["shuffled"].store) == ("chain", "duo")


def test_profile(spark):
    d = spark.createDataFrame([(1, 0), (1, 1), (3, 2), (2, 3), (None, 4)], "k long, ord long")
    p = profile.profile(d, "k").first()
    assert (p.n, p.u, p.max_f, p.sum_f2, p.low, p.high, p.ups, p.downs) == (4, 3, 2, 6, 1, 3, 1, 1)
    assert profile.sketch(d, "k").first().n == 4


def test_order_share_across_blocks(spark):
    d = spark.range(3 * profile.BLOCK).select(F.col("id").alias("k"), F.col("id").alias("ord"))
    assert profile.order_share(d, "k").first()[:] == (3 * profile.BLOCK - 1, 0)
    assert locality.far_jumps(d, F.col("k"), 1).first()[:] == (3 * profile.BLOCK - 1, 3 * profile.BLOCK - 1)


def test_shuffling_costs_locality(spark, sf):
    far = {(o, a): locality.far_jumps(G.make(spark, sf, "zipf_1n", o)[1], x, page).first().far for o in G.ORDERS for a, x, page in (("modulo", locality.modulo_address("k", 16384), 256), ("duo", locality.duo_address("k", 4096), 64))}
    assert far["ordered", "modulo"] == 0 < far["ordered", "duo"]
    assert far["shuffled", "modulo"] > 20 * (far["ordered", "modulo"] + 1) and far["shuffled", "duo"] < 4 * far["ordered", "duo"]
    misses = {o: locality.lru_misses(G.make(spark, sf, "zipf_1n", o)[1], locality.modulo_address("k", 16384), 64, 4).agg(F.sum("misses")).first()[0] for o in G.ORDERS}
    assert misses["shuffled"] > 5 * misses["ordered"]


def test_narrow_ranges_collapse_shared_partitions(spark, sf):
    share = {s: cost.latch_share(G.make(spark, sf, s)[0], "k", 16).first() for s in ("sequential_1n", "zipf_mn")}
    assert share["zipf_mn"].largest > 0.9 * share["zipf_mn"].rows and share["sequential_1n"].largest < 0.1 * share["sequential_1n"].rows


def test_shuffling_makes_more_fragments(spark, sf):
    n = {o: cost.fragments(G.make(spark, sf, "sequential_1n", o)[0].withColumn("k", F.floor(F.col("k") / 64)), "k", 256, 8).first().fragments for o in G.ORDERS}
    assert n["shuffled"] > 4 * n["ordered"]


def test_phases_and_ratios(spark, sf):
    b, p = G.make(spark, sf, "gauss_1n")
    rows = metrics.phases(spark, b, p, "radix_vec")
    assert [r["phase"] for r in rows] == ["partition", "build", "total"] and all(r["wall_ms"] > 0 and r["cpu_ns"] > 0 for r in rows)
    assert metrics.speedup(10, 2) == 5 and metrics.averaged([1, 3])["mean"] == 2


def test_times_do_not_depend_on_what_the_status_store_holds(spark):
    """The session keeps 60 stages; sums over all stages would shrink once older ones are evicted."""
    for _ in range(70):
        spark.range(10).count()
    for _ in range(3):
        got = metrics.timed(spark, spark.range(10_000).repartition(3))
        assert got["wall_ms"] > 0 and got["cpu_ns"] > 0 and got["shuffle_bytes"] > 0
    assert metrics.repeated(spark, lambda: spark.range(10), 2)["mean"] > 0


def test_measures_by_configuration(spark, sf):
    v = {(r.dataset, r.arrival, r.config, r.measure): r.value for r in workloads.measures("W2", spark, sf).collect()}
    assert v["zipf_mn", "ordered", "shared_chain", "lookups"] > 100 * v["zipf_mn", "ordered", "shared_vec", "lookups"]
    assert v["gauss_mn", "ordered", "shared_chain", "pairs"] == v["gauss_mn", "ordered", "shared_vec", "pairs"]


def test_measures_count_the_probe_once(spark, sf, monkeypatch):
    """Each configuration's join is asked with the probe's frequencies, not with all of its rows again."""
    seen, real = [], workloads.hash_join
    monkeypatch.setattr(workloads, "hash_join", lambda b, p, on, **more: (seen.append((p.columns, more.get("times"))), real(b, p, on, **more))[1])
    con, sql = oracle.connect(sf), workloads.measures_sql("W10")
    assert oracle.compare(con, workloads.measures("W10", spark, sf), sql) is None
    assert len(seen) == 20 and all(x == (["k", "fp"], "fp") for x in seen)


def test_sets_side_by_side_keep_their_properties(spark):
    """Each call has a job group of its own, and rows come in the order of sets."""
    def rows(name, order):
        spark.sparkContext.setLocalProperty("spark.test.name", name + order)
        time.sleep(0.05)
        return [(name, order, metrics.timed(spark, spark.range(1000).repartition(2))["cpu_ns"] > 0, spark.sparkContext.getLocalProperty("spark.test.name"))]

    got = workloads.side_by_side(spark, rows, ("a", "b", "c"), ("x", "y"))
    assert got == [(s, o, True, s + o) for s in "abc" for o in "xy"]


def test_timed_workload(spark, sf):
    v = {(r.arrival, r.config, r.measure): r.value for r in workloads.run("W11", spark, sf, repeats=1).collect()}
    assert v["shuffled", "shared_vec", "shuffle_penalty"] > 0 and v["shuffled", "shared_duo", "wall_ms_mean"] > 0
    assert v["shuffled", "shared_vec", "page_misses_modern"] >= v["ordered", "shared_vec", "page_misses_modern"]
    assert metrics.shuffle_penalty({"wall_ms": 2.0}, {"wall_ms": 3.0}) == 1.5


def test_sketch_sees_one_hot_key(spark):
    d = spark.range(3000).selectExpr("CASE WHEN id % 3 = 0 THEN 7 WHEN id % 100 = 1 THEN null ELSE id + 10000 END AS k")
    got = profile.sketch(d, "k").collect()[0]
    assert got.sample_max_f == 1000 and got.n == 2980
    assert profile.sketch(d.where("false"), "k").collect()[0].sample_max_f == 0
