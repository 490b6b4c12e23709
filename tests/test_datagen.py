"""The data sets' published shapes, and equality of both engines."""

from __future__ import annotations

import oracle
import pytest
from pyspark.sql import functions as F

from skewjoin.plans import cost
from skewjoin.sources import datagen as G

#: set: build rows, distinct keys, largest frequency, probe rows, join pairs, chain lookups and vector lookups at B buckets
SHAPES = {
    "sequential_1n": (1500, 1500, 1, 24000, 24000, 1024, 39232, 31616),
    "near_repeat_1n": (1500, 487, 5, 24000, 90080, 1024, 90080, 24000),
    "zipf_mn": (1500, 53, 893, 24000, 13976864, 2048, 13976864, 24000),
}


@pytest.mark.parametrize("name", SHAPES)
def test_shapes(spark, sf, name):
    n, u, top, probes, pairs, buckets, chain, vec = SHAPES[name]
    b, p = G.make(spark, sf, name)
    f = b.groupBy("k").count()
    assert (b.count(), f.count(), f.agg(F.max("count")).first()[0], p.count()) == (n, u, top, probes)
    assert cost.join_cardinality(b, p, "k").first().pairs == pairs
    assert cost.observed_chain(b, p, "k", buckets).first().lookups == chain
    assert cost.observed_vecchain(b, p, "k", buckets).first().lookups == vec


@pytest.mark.parametrize("name", G.SETS)
def test_orders_hold_the_same_rows(spark, sf, name):
    a, b = (G.make(spark, sf, name, o) for o in G.ORDERS)
    for x, y, v in zip(a, b, ("b_val", "p_val")):
        assert x.select("k", v).exceptAll(y.select("k", v)).count() == 0
        n = y.count()
        assert y.agg(F.count_distinct("ord"), F.min("ord"), F.max("ord")).first()[:] == (n, 0, n - 1)
    assert b[1].orderBy("ord").limit(50).select("k").collect() != a[1].orderBy("ord").limit(50).select("k").collect()


def test_caps_and_ranges(spark, sf):
    for name in ("gauss_1n", "zipf_1n"):
        assert G.make(spark, sf, name)[1].groupBy("k").count().agg(F.max("count")).first()[0] <= G.N
    per = G.make(spark, sf, "gauss_mk")[1].withColumn("r", F.floor(F.col("ord") / G.N)).groupBy("r").count()
    assert per.agg(F.min("count"), F.max("count")).first()[:] == (2, 15)
    assert G.make(spark, sf, "near_repeat_1n", max_repeat=16)[0].groupBy("k").count().agg(F.max("count")).first()[0] > 5


def test_extra_key_sets(spark):
    rows = spark.range(1000).withColumnRenamed("id", "i")
    assert {r.k % 2 for r in G.parity_keys(rows, 1).collect()} == {1}
    assert {r.k % 64 for r in G.one_bucket_keys(rows, 64).collect()} == {0}
    assert G.uniform_keys(rows, 1000).agg(F.min("k"), F.max("k")).first()[0] >= 1


@pytest.mark.parametrize("name", G.SETS)
def test_sql_gives_the_same_rows(spark, sf, name):
    con = oracle.connect(sf)
    for order in G.ORDERS:
        for side, df in zip(("build", "probe"), G.make(spark, sf, name, order)):
            sums = df.agg(F.count(F.lit(1)).alias("n"), F.sum(F.xxhash64("k").isNotNull().cast("long") * F.col("k") * (F.col("ord") % 101)).alias("s"))
            assert oracle.compare(con, sums, G.make_sql(name, order) + f" SELECT count(*) AS n, sum(k * (ord % 101))::BIGINT AS s FROM {side}") is None


@pytest.mark.parametrize("name", ["near_repeat_1n", "zipf_mn"])
def test_rows_are_not_broadcast_to_their_blocks(spark, sf, name):
    """Estimates leave generators out, so the planner took the rows for the smaller side and sent them to the driver."""
    from skewjoin.plans import locality

    probe = G.make(spark, sf, name, "shuffled")[1]
    for df in (probe.groupBy("k").count(), locality.far_jumps(probe, locality.modulo_address("k", 64), 4)):
        text = df._jdf.queryExecution().executedPlan().toString()
        assert "SortMergeJoin [_block" in text and "BroadcastHashJoin [_block" not in text and "BroadcastHashJoin [block" not in text


def test_rows_are_dealt_out_before_they_multiply(spark, tmp_path):
    """A file of one row group is read by one task; the hashes and the copies of its rows are made by all of them."""
    spark.range(50_000).select(F.col("id").alias("o_orderkey")).coalesce(1).write.parquet(f"{tmp_path}/orders.parquet")
    for order in G.ORDERS:
        rows = G.make(spark, str(tmp_path), "sequential_1n", order)[1].groupBy(F.spark_partition_id()).count().collect()
        assert len(rows) == 4 and max(r["count"] for r in rows) < 500_000


def test_ranks_come_from_bytes_of_the_hash(spark):
    from skewjoin.functions import hashing as H

    d = spark.range(3000).select("id", H.u("sh", F.col("id")).alias("u"), H.hex_bytes(H.digits("sh", F.col("id"))).alias("b"))
    assert [r.id for r in d.orderBy("u").collect()] == [r.id for r in d.orderBy("b").collect()]
    got = G.shuffled(d.select("id", F.col("id").alias("ord"))).orderBy("ord").collect()
    assert [(r.id, r.ord) for r in got] == [(r.id, n) for n, r in enumerate(d.orderBy("u").collect())]
