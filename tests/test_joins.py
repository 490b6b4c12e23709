"""Every configuration, kind and key type against plain joins; plans; settings that must not matter."""

from __future__ import annotations

import itertools
import re

import pytest
from pyspark.sql import functions as F

from skewjoin.operators.joins import ALL_CONFIGS, BROADCAST_ROWS, HOWS, PARTITIONINGS, STORES, broadcast_if_small, factorized, hash_join, null_safe_join, range_join
from skewjoin.operators import sizes
from skewjoin.operators.partitioning import radix_bits
from skewjoin.operators.skew import split_hot
from skewjoin.plans import advisor, cost, profile
from skewjoin.sources import datagen as G
from skewjoin.sources import tables

BUILD = [(1, "a"), (1, "b"), (2, "c"), (None, "n"), (5, "e"), (0, "z"), (-3, "m")]
PROBE = [(1, 10), (2, 20), (2, 21), (None, 30), (7, 70), (0, 0), (-3, 5), (1, 10)]


def sides(spark):
    return spark.createDataFrame(BUILD, "k long, b string"), spark.createDataFrame(PROBE, "k long, p long")


def plain(df):
    return sorted(map(str, (tuple(r) for r in df.select("k", "p", "b").collect())))


@pytest.mark.parametrize("how", ["inner", "left", "right", "full"])
@pytest.mark.parametrize("store, partitioning", list(itertools.product(STORES, PARTITIONINGS)))
def test_every_combination(spark, how, store, partitioning):
    b, p = sides(spark)
    got = hash_join(b, p, "k", how=how, store=store, partitioning=partitioning, parts=3)
    assert plain(got) == plain(p.join(b, "k", how))


@pytest.mark.parametrize("how", ["semi", "anti"])
@pytest.mark.parametrize("store", STORES)
def test_membership(spark, how, store):
    b, p = sides(spark)
    assert sorted(map(str, hash_join(b, p, "k", how=how, store=store).collect())) == sorted(map(str, p.join(b, "k", f"left_{how}").collect()))


@pytest.mark.parametrize("how", HOWS)
@pytest.mark.parametrize("config", ALL_CONFIGS)
def test_counts_never_expand(spark, config, how):
    partitioning, store = ALL_CONFIGS[config]
    b, p = sides(spark)
    plain_join = p.join(b, "k", {"semi": "left_semi", "anti": "left_anti"}.get(how, how))
    assert hash_join(b, p, "k", how=how, store=store, partitioning=partitioning, output="count").first().pairs == plain_join.count()
    by = {r.k: r.pairs for r in hash_join(b, p, "k", how=how, store=store, partitioning=partitioning, output="by_key").collect()}
    assert by == {r.k: r["count"] for r in plain_join.groupBy("k").count().collect()}


@pytest.mark.parametrize("how", HOWS)
@pytest.mark.parametrize("config", ALL_CONFIGS)
def test_factorized_rows_expand_to_the_pairs(spark, config, how):
    partitioning, store = ALL_CONFIGS[config]
    b, p = sides(spark)
    got = hash_join(b, p, "k", how=how, store=store, partitioning=partitioning, output="factorized")
    if how in ("semi", "anti"):
        assert sorted(map(str, got.collect())) == sorted(map(str, p.join(b, "k", f"left_{how}").collect()))
        return
    assert got.where("(f is null) <> (vv is null) or f <> size(vv)").count() == 0
    assert plain(got.selectExpr("*", "inline_outer(vv)")) == plain(p.join(b, "k", how))


@pytest.mark.parametrize("config", ALL_CONFIGS)
def test_own_names_are_left_alone(spark, config):
    """Columns of the sides may have the names of what partitionings and stores are made of."""
    partitioning, store = ALL_CONFIGS[config]
    b = spark.createDataFrame([(1, 5, "x"), (1, 6, "y"), (2, 7, "z")], "k long, part int, vv string")
    p = spark.createDataFrame([(1, 9, 8, 7, 6), (3, 1, 1, 1, 1)], "k long, r1 int, bucket int, chunk int, tbl int")
    got = hash_join(b, p, "k", store=store, partitioning=partitioning)
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, p.join(b, "k").collect()))
    with pytest.raises(ValueError, match="both sides"):
        hash_join(b, p.withColumnRenamed("r1", "part"), "k", store=store, partitioning=partitioning)
    with pytest.raises(ValueError, match="reserved"):
        hash_join(b, p.withColumnRenamed("r1", "_sj_part"), "k", store=store, partitioning=partitioning)


@pytest.mark.parametrize("config", [c for c in ALL_CONFIGS if not c.endswith("chain")])
@pytest.mark.parametrize("how", ["inner", "left", "full", "semi"])
def test_chunks_in_every_store(spark, config, how):
    partitioning, store = ALL_CONFIGS[config]
    b = spark.createDataFrame([(i % 3, f"b{i}") for i in range(60)], "k long, b string")
    p = spark.createDataFrame([(i % 4, i) for i in range(9)], "k long, p long")
    got = hash_join(b, p, "k", how=how, store=store, partitioning=partitioning, max_len=8)
    want = p.join(b, "k", {"semi": "left_semi"}.get(how, how))
    assert sorted(map(str, got.select(*want.columns).collect())) == sorted(map(str, want.collect()))
    if how == "inner":
        f = hash_join(b, p, "k", store=store, partitioning=partitioning, max_len=8, output="factorized")
        assert f.agg(F.max("f")).first()[0] <= 12 < 20


@pytest.mark.parametrize("kind", ["string", "date", "timestamp", "decimal(12,2)", "double"])
@pytest.mark.parametrize("config", ["shared_duo", "latched_vec", "latched_duo", "radix_duo", "shared_chain"])
def test_keys_of_any_type(spark, config, kind):
    partitioning, store = ALL_CONFIGS[config]
    text = {"date": "date_add(date'2020-01-01', cast(id as int))", "timestamp": "timestamp_seconds(id * 1000)"}.get(kind, f"cast(id as {kind})")
    b, p = spark.range(40).selectExpr(f"{text} AS k", "id AS b"), spark.range(20, 60).selectExpr(f"{text} AS k", "id AS p")
    got = hash_join(b, p, "k", store=store, partitioning=partitioning, parts=4)
    assert sorted((r.p, r.b) for r in got.collect()) == [(i, i) for i in range(20, 40)]


def test_the_whole_range_of_long_keys(spark):
    ends = [-(2**63), -1, 0, 2**63 - 1]
    b, p = spark.createDataFrame([(k, i) for i, k in enumerate(ends)], "k long, b long"), spark.createDataFrame([(k, i) for i, k in enumerate(ends)], "k long, p long")
    assert hash_join(b, p, "k", partitioning="latched").count() == 4


def test_cuckoo_variants_have_plans_of_their_own(spark):
    b, p = spark.range(500).selectExpr("id AS k", "id AS b"), spark.range(900).selectExpr("id % 600 AS k", "id AS p")
    texts = {c: plan(hash_join(b, p, "k", store=ALL_CONFIGS[c][1], partitioning=ALL_CONFIGS[c][0])) for c in ("shared_duo", "latched_duo", "private_duo", "radix_duo")}
    stripped = {re.sub(r"#\d+L?|plan_id=\d+", "", t) for t in texts.values()}
    assert len(stripped) == 4 and all("MapInArrow" in t for t in texts.values())
    assert texts["shared_duo"].count("BroadcastHashJoin") == 2 and texts["radix_duo"].count("ShuffledHashJoin") == 2


def test_nested_payloads_count_in_full(spark):
    wide = spark.range(100).select(F.col("id").alias("k"), F.repeat(F.lit("x"), 3_000_000).alias("text"))
    assert sizes.size_of(wide).bytes > 100 * 3_000_000 > sizes.BROADCAST_BYTES and not sizes.size_of(wide).small()
    arrays = spark.range(10).select(F.array_repeat(F.lit(1.0), 1000).alias("a"), F.struct(F.lit("abc")).alias("s"), F.create_map(F.lit(1), F.lit("x")).alias("m"))
    assert sizes.size_of(arrays).bytes > 10 * 8000
    assert not sizes.size_of(spark.range(10**12)).small()


@pytest.mark.parametrize("name, order", [("sequential_1n", "ordered"), ("sequential_1n", "shuffled"), ("near_repeat_1n", "shuffled"), ("gauss_mn", "ordered")])
def test_the_planner_plans(spark, sf, name, order):
    b, p = G.make(spark, sf, name, order)
    pick = advisor.choose(profile.profile(b, "k"))
    auto = hash_join(b.select("k", "b_val", "ord"), p.select("k", "p_val"), "k", store="auto", partitioning="auto", order="ord")
    same = hash_join(b.select("k", "b_val", "ord"), p.select("k", "p_val"), "k", store=pick.store, partitioning=pick.partitioning, max_len=pick.max_len)
    nodes = lambda df: re.findall(r"\b(BroadcastHashJoin|ShuffledHashJoin|SortMergeJoin|MapInArrow)\b", plan(df))
    assert nodes(auto) == nodes(same) and auto.count() == same.count()


@pytest.mark.parametrize("which", ["build", "probe", "both"])
@pytest.mark.parametrize("config", ALL_CONFIGS)
def test_empty_sides(spark, which, config):
    partitioning, store = ALL_CONFIGS[config]
    b, p = sides(spark)
    b, p = b.where("false") if which != "probe" else b, p.where("false") if which != "build" else p
    assert hash_join(b, p, "k", store=store, partitioning=partitioning).count() == 0
    assert hash_join(b, p, "k", store=store, partitioning=partitioning, output="count").first().pairs == 0


def test_null_safe(spark):
    b, p = sides(spark)
    assert null_safe_join(b, p, "k").count() == p.join(b.withColumnRenamed("k", "k2"), F.col("k").eqNullSafe(F.col("k2"))).count()


def test_range_join_is_the_nested_loop(spark):
    points, spans = spark.range(-20, 60).withColumnRenamed("id", "x"), spark.createDataFrame([(i, 3 * i - 10, 3 * i - 10 + i % 7) for i in range(20)], "s long, low long, high long")
    want = points.crossJoin(spans).where("x >= low and x < high").select("x", "s")
    got = range_join(points, spans, "x", "low", "high", 4).select("x", "s")
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))


@pytest.mark.parametrize("salts", [1, 4])
def test_hot_keys_split(spark, salts):
    b = spark.createDataFrame([(i % 5, f"b{i}") for i in range(30)], "k long, b string")
    p = spark.createDataFrame([(0 if i % 3 else i % 7, i) for i in range(200)], "k long, p long")
    assert plain(split_hot(b, p, "k", 8, salts)) == plain(p.join(b, "k"))


def test_factorised_is_expanded(spark):
    b, p = spark.createDataFrame([(i % 4, i) for i in range(9)], "k long, b_val long"), spark.createDataFrame([(i % 6, i) for i in range(20)], "k long, p_val long")
    product = F.col("b_val") * F.col("p_val")
    x = p.join(b, "k").agg(F.count(F.lit(1)), F.sum(product), F.min(F.col("b_val") + F.col("p_val")), F.max(F.col("b_val") + F.col("p_val")), F.avg(product)).first()
    assert tuple(map(float, factorized(b, p, "k", "b_val", "p_val").first())) == tuple(map(float, x))


@pytest.mark.parametrize("setting, values", [("spark.sql.adaptive.enabled", ["true", "false"]), ("spark.sql.shuffle.partitions", ["1", "3", "64"])])
def test_settings_change_nothing(spark, setting, values):
    b, p = sides(spark)
    before, got = spark.conf.get(setting), []
    try:
        for v in values:
            spark.conf.set(setting, v)
            got.append([plain(hash_join(b, p, "k", partitioning=x)) for x in PARTITIONINGS])
    finally:
        spark.conf.set(setting, before)
    assert all(g == got[0] for g in got)


def plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_plans(spark, sf):
    o = tables.load(spark, sf, "orders", ["o_orderkey", "o_custkey"]).withColumnRenamed("o_orderkey", "k")
    li = tables.load(spark, sf, "lineitem", ["l_orderkey", "l_linenumber"]).withColumnRenamed("l_orderkey", "k")
    shared = plan(hash_join(o, li, "k"))
    assert "BroadcastHashJoin" in shared and "ObjectHashAggregate" in shared and "Generate inline" in shared
    assert "ReadSchema: struct<l_orderkey:bigint,l_linenumber:int>" in shared and "IsNotNull(l_orderkey)" in shared
    for partitioning in ("latched", "private", "radix"):
        text = plan(hash_join(o, li, "k", partitioning=partitioning))
        assert "ShuffledHashJoin" in text or "SortMergeJoin" in text or "BroadcastHashJoin" in text
        assert "Python" not in text and "CartesianProduct" not in text
    assert "inline" not in plan(hash_join(o, li, "k", output="count"))


def test_split_sides_are_not_broadcast(spark, sf):
    """Estimates leave generators out, so both sides of the split look small."""
    b, p = G.make(spark, sf, "gauss_mn")
    text = plan(split_hot(b.select("k", "b_val"), p.select("k", "p_val"), "k", 64))
    assert re.search(r"SortMergeJoin \[k#\d+L?, _salt#\d+\]", text) and not re.search(r"BroadcastHashJoin \[k#\d+L?, _salt#\d+\]", text)


def test_a_large_build_is_not_broadcast(spark):
    big = spark.range(100).withColumnRenamed("id", "k")
    assert "broadcast" not in broadcast_if_small(big, big, rows=50)._jdf.queryExecution().logical().toString().lower()
    assert "broadcast" in broadcast_if_small(big, big, rows=BROADCAST_ROWS)._jdf.queryExecution().logical().toString().lower()


@pytest.mark.parametrize("how", HOWS)
@pytest.mark.parametrize("output", ["pairs", "count"])
def test_shared_partitions_of_a_large_build_get_whole_vectors(spark, monkeypatch, how, output):
    """All tasks gather a large build's vectors; the few tasks that a narrow range falls into only place them."""
    monkeypatch.setattr(sizes.Size, "small", lambda self, *limits: False)
    b, p = sides(spark)
    got = hash_join(b, p, "k", how=how, partitioning="latched", parts=2, output=output)
    want = p.join(b, "k", {"semi": "left_semi", "anti": "left_anti"}.get(how, how))
    if output == "count":
        assert got.first().pairs == want.count()
    else:
        assert sorted(map(str, got.select(*want.columns).collect())) == sorted(map(str, want.collect()))
    dealt = re.findall(r"RepartitionByExpression [^\n]*\n(?:[^\n]*(?:Project|Filter)[^\n]*\n)*[^\n]*Aggregate \[_sj_part", got._jdf.queryExecution().optimizedPlan().toString())
    assert dealt


def test_radix_bits():
    assert radix_bits(1 << 10) == (0, 0) and radix_bits(1 << 37)[0] == 10 and radix_bits(1 << 37)[1] == 7


@pytest.mark.parametrize("fmt", tables.FORMATS)
def test_round_trips(spark, sf, fmt, tmp_path):
    n = tables.load(spark, sf, "nation")
    tables.save(n, str(tmp_path / fmt), fmt)
    back = tables.read(spark, str(tmp_path / fmt), fmt, "n_nationkey int, n_name string, n_regionkey int")
    assert sorted(map(tuple, back.select(*n.columns).collect())) == sorted(map(tuple, n.collect()))


def test_bucketed_build_needs_no_exchange(spark, sf):
    o = tables.save_bucketed(tables.load(spark, sf, "orders", ["o_orderkey", "o_custkey"]), "bucketed_orders", "o_orderkey", 4)
    li = tables.save_bucketed(tables.load(spark, sf, "lineitem", ["l_orderkey", "l_linenumber"]), "bucketed_lineitem", "l_orderkey", 4)
    joined = li.hint("merge").join(o, li.l_orderkey == o.o_orderkey)
    assert "Exchange" not in plan(joined) and joined.count() == li.count()


def test_cardinality_guard(spark):
    b, p = sides(spark)
    assert cost.join_cardinality(b, p, "k").first().pairs == p.join(b, "k").count()


def test_the_planner_takes_any_key(spark):
    b = spark.createDataFrame([(f"k{i % 7}", i) for i in range(50)] + [(None, 99)], "k string, b long")
    p = spark.createDataFrame([(f"k{i % 9}", i) for i in range(20)], "k string, p long")
    assert plain(hash_join(b, p, "k", store="auto", partitioning="auto")) == plain(p.join(b, "k"))


@pytest.mark.parametrize("how", HOWS)
@pytest.mark.parametrize("config", ["shared_vec", "shared_duo", "latched_chain", "private_vec", "radix_duo"])
def test_a_counted_probe_stands_for_its_rows(spark, how, config):
    b = spark.createDataFrame([(1, 1), (1, 2), (2, 3), (4, 4), (None, 5)], "k long, b_val long")
    p = spark.createDataFrame([(1,), (1,), (2,), (3,), (3,), (3,), (None,), (None,)], "k long")
    counted = p.groupBy("k").count()
    partitioning, store = ALL_CONFIGS[config]
    for output in ("count", "by_key"):
        a, c = (hash_join(b, x, "k", how=how, store=store, partitioning=partitioning, output=output, **more) for x, more in ((p, {}), (counted, {"times": "count"})))
        assert sorted(map(repr, a.collect())) == sorted(map(repr, c.collect()))
    with pytest.raises(ValueError):
        hash_join(b, counted, "k", how=how, times="count")
