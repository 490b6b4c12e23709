"""Worked examples, layouts and invariants of the stores, kernels against tables."""

from __future__ import annotations

import random

import pytest
from pyspark.sql import functions as F

from skewjoin.functions.hashing import duo_buckets, duo_locate
from skewjoin.operators import duo, kernels, stores
from skewjoin.plans import cost
from skewjoin.sources import datagen as G

EXAMPLE = [(7, "a"), (7, "b"), (7, "c"), (7, "d"), (7, "e"), (3, "x"), (13, "y")]
#: key: first table, (bucket, slot) in table 0, (bucket, slot) in table 1, for 16 buckets
ADDRESSES = {0: (0, 2, 3, 10, 0), 1: (1, 10, 3, 9, 0), 7: (1, 3, 3, 15, 0), 8: (0, 13, 0, 2, 2), 42: (0, 9, 0, 15, 0), 1500: (0, 9, 3, 3, 0), 14999: (1, 13, 1, 9, 0), -3: (1, 11, 1, 12, 1)}


def example(spark):
    return spark.createDataFrame([(k, v, i) for i, (k, v) in enumerate(EXAMPLE)], "k long, v string, ord long")


def keyed(spark, keys):
    return spark.createDataFrame([(k, i) for i, k in enumerate(keys)], "k long, ord long")


@pytest.mark.parametrize("key, chain, vec, reads", [(7, 5, 1, 5), (13, 2, 2, 1), (17, 5, 1, 0), (4, 0, 0, 0)])
def test_bucket_example(spark, key, chain, vec, reads):
    b, p = example(spark), spark.createDataFrame([(key,)], "k long")
    assert cost.observed_chain(b, p, "k", 10).first().lookups == chain
    assert cost.observed_vecchain(b, p, "k", 10).first().lookups == vec
    assert cost.observed_reads(b, p, "k").first().reads == reads


def test_layouts(spark):
    chain = stores.chain_layout(example(spark), "k", 10).orderBy("bucket", "pos").collect()
    assert [(r.bucket, r.pos, r.v) for r in chain] == [(3, 1, "x"), (3, 2, "y"), *[(7, i + 1, v) for i, v in enumerate("abcde")]]
    vec = stores.vec_layout(example(spark), "k", 10, values=True).orderBy("bucket", "pos").collect()
    assert [(r.bucket, r.pos, r.k, r.f, [x.v for x in r.vv]) for r in vec] == [(3, 1, 3, 1, ["x"]), (3, 2, 13, 1, ["y"]), (7, 1, 7, 5, list("abcde"))]


@pytest.mark.parametrize("max_len", [1, 2, 7, None])
def test_chunks_hold_all_values(spark, max_len):
    v = stores.vectorize(example(spark), "k", ["v"], max_len)
    assert sorted((r.k, x.v) for r in v.collect() for x in r.vv) == sorted(EXAMPLE)
    assert v.agg(F.sum("f")).first()[0] == len(EXAMPLE)


def test_addresses(spark):
    rows = spark.createDataFrame([(k,) for k in ADDRESSES], "k long").select("k", duo_locate(F.col("k"), 16).alias("a")).collect()
    assert {r.k: tuple(r.a) for r in rows} == ADDRESSES


def check_layout(layout, keys):
    rows = layout.collect()
    assert sorted(r.k for r in rows) == sorted(set(keys))
    placed = [r for r in rows if r.tbl >= 0]
    assert len({(r.tbl, r.bucket, r.slot) for r in placed}) == len(placed)
    b = rows[0].buckets
    at = {r.k: r.a for r in layout.select("k", duo_locate(F.col("k"), b).alias("a")).collect()}
    assert all((r.bucket, r.slot) == ((at[r.k].b0, at[r.k].s0) if r.tbl == 0 else (at[r.k].b1, at[r.k].s1)) for r in placed)
    return rows


@pytest.mark.parametrize("keys", [range(300), [2 * i for i in range(300)], [2 * i + 1 for i in range(300)], [64 * i for i in range(200)], [0, -1, -3, 5, 5, 5], [7]])
def test_placement(spark, keys):
    rows = check_layout(duo.duo_build(keyed(spark, keys), "k"), keys)
    assert all(r.tbl in (0, 1) for r in rows)


def test_displacement(spark):
    """Two keys whose first address is the same: the later one stays, the other goes to its second address."""
    rows = {r.k: (r.tbl, r.bucket, r.slot) for r in duo.duo_build(keyed(spark, [1, 14999]), "k", buckets=16).collect()}
    assert sorted(rows.values()) in ([(0, 10, 3), (1, 9, 0)], [(0, 13, 1), (1, 9, 0)])


@pytest.mark.parametrize("on_fail", ["grow", "stash"])
def test_full_store_loses_nothing(spark, on_fail):
    rows = check_layout(duo.duo_build(keyed(spark, range(500)), "k", buckets=64, on_fail=on_fail), range(500))
    if on_fail == "grow":
        assert rows[0].buckets > 64 and all(r.tbl >= 0 for r in rows)


def test_probe_find_delete(spark):
    layout = duo.duo_build(keyed(spark, range(100)), "k")
    p = spark.createDataFrame([(k, j) for k in range(50, 150) for j in range(2)], "k long, p long")
    got = duo.duo_probe(layout, p)
    assert got.count() == 100 and got.agg(F.max("lookups")).first()[0] <= 2
    assert duo.duo_find(layout, p.select("k").distinct()).count() == 50
    assert duo.duo_delete(layout, p.select("k").distinct()).count() == 50


@pytest.mark.parametrize("on_fail", ["grow", "reseed", "stash"])
def test_probe_after_a_failed_insert(spark, on_fail):
    keys = keyed(spark, range(200))
    layout = duo.duo_build(keys, "k", buckets=32 if on_fail != "reseed" else 128, on_fail=on_fail)
    got = duo.duo_probe(layout, keys.select("k"))
    assert got.count() == 200 and got.agg(F.max("lookups")).first()[0] <= (3 if on_fail == "stash" else 2)


@pytest.mark.parametrize("parts", [1, 3])
def test_local_stores(spark, parts):
    keys = keyed(spark, [*range(300), -5, 2**40, 7, 7])
    layout, shape = duo.duo_build_local(keys, "k", parts)
    rows = layout.collect()
    placed = [(r.part, r.tbl, r.bucket, r.slot) for r in rows if r.tbl >= 0]
    assert len(rows) == 302 and len(set(placed)) == len(placed) >= 295
    got = duo.duo_probe(layout, keys.select("k"), shape=shape)
    assert got.count() == 304 and duo.duo_probe(layout, keys.select((F.col("k") + 1000).alias("k")), shape=shape).count() == 0


def test_rounds_in_one_task_keep_the_invariants():
    import numpy as np

    r = np.random.default_rng(2)
    for n, slots in ((1, 8), (200, 400), (200, 220), (0, 4)):
        x = (r.integers(0, slots, n), r.integers(0, slots, n))
        table, steps = duo.place(r.integers(0, 2, n), x, r.integers(0, 1 << 40, n), 8)
        at = [(t, x[t][i]) for i, t in enumerate(table.tolist()) if t >= 0]
        assert len(set(at)) == len(at) and (steps[table >= 0] <= 8).all()


def test_first_table_rule(spark):
    even = keyed(spark, [2 * i for i in range(300)])
    assert {r.tbl: r["keys"] for r in cost.first_table_balance(even, "k").collect()} == {0: 300}
    both = keyed(spark, range(300))
    assert {r.tbl: r["keys"] for r in cost.first_table_balance(both, "k").collect()} == {0: 150, 1: 150}
    assert {r.tbl: r["keys"] for r in cost.first_table_balance(both, "k", "zero").collect()} == {0: 300}


@pytest.mark.parametrize("name", kernels.STORES)
def test_kernels_agree(name):
    r = random.Random(1)
    keys, queries = [r.randrange(200) for _ in range(600)], [r.randrange(300) for _ in range(400)]
    s = kernels.STORES[name](len(set(keys)))
    for k in keys:
        s.insert(k)
    assert [s.find(k) for k in queries] == [keys.count(k) for k in queries]


def test_lookup_bounds():
    keys = list(range(2000))
    duo_store, full, chain, vec = kernels.Duo(2000), kernels.BucketCuckoo(2000), kernels.Chain(1), kernels.VecChain(1)
    for s in (duo_store, full, chain, vec):
        for k in keys[:200] if s in (chain, vec) else keys:
            s.insert(k)
    for k in keys:
        before = duo_store.lookups
        duo_store.find(k)
        assert duo_store.lookups - before <= 2
    for k in keys:
        before = full.lookups
        full.find(k)
        assert full.lookups - before <= 8
    for k in keys[:200]:
        chain.find(k), vec.find(k)
    assert chain.lookups == 200 * 200 and vec.lookups == 200 * 201 // 2  # K, and (K + 1) / 2 on average


def test_kernel_counts_are_the_tables(spark, sf):
    b, p = G.make(spark, sf, "gauss_1n")
    got = kernels.kernel_join(b, p, "k", "duo", 4).agg(F.sum("pairs"), F.sum("probe_rows"), F.sum("probe_slots")).first()
    assert got[0] == cost.join_cardinality(b, p, "k").first().pairs and got[1] <= got[2] <= 2 * got[1]


def test_sizing():
    assert duo_buckets(1) == 1 and duo_buckets(15_000) == 8192 and all(8 * duo_buckets(n) >= 4 * n for n in (1, 3, 100, 12345))


def test_models_and_costs(spark, sf):
    b, p = G.make(spark, sf, "sequential_1n")
    one = cost.observed_chain(b, p, "k", 4096).first().lookups
    assert one == cost.observed_vecchain(b, p, "k", 4096).first().lookups == p.count()  # one key a bucket
    m = cost.models(b, p, "k", 256).first()
    assert m.chain_model == cost.observed_chain(b, p, "k", 256).first().lookups and m.unique_model * 2 == m.chain_model
    z = G.make(spark, sf, "zipf_mn")
    ratio = cost.observed_chain(*z, "k", 2048).first().lookups / cost.observed_vecchain(*z, "k", 2048).first().lookups
    assert ratio > 500  # skew makes the chain's lookups explode, the vector's not
