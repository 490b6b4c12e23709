"""What SQL users call: registered functions and table functions."""

from __future__ import annotations

from pyspark.sql import functions as F

from skewjoin.functions import udfs
from skewjoin.functions.hashing import duo_locate_sql, u, u_sql
from skewjoin.registry import register
from skewjoin.sources.tables import load


def views(spark, d):
    udfs.register(spark)
    load(spark, d, "orders", ["o_orderkey", "o_custkey"]).createOrReplaceTempView("udf_orders")


@register("sql_duo_address", f"SELECT o_orderkey, {duo_locate_sql('o_orderkey', 4096)} FROM orders")
def _(spark, d):
    views(spark, d)
    return spark.sql("SELECT o_orderkey, a.* FROM (SELECT o_orderkey, duo_address(o_orderkey, 4096) AS a FROM udf_orders)")


@register("sql_bucket_of", "SELECT o_orderkey % 64 AS bucket, count(*) AS n FROM orders GROUP BY 1")
def _(spark, d):
    views(spark, d)
    return spark.sql("SELECT bucket_of(o_orderkey, 64) AS bucket, count(*) AS n FROM udf_orders GROUP BY 1")


@register("sql_vec_chunks", "SELECT o_custkey, ((r - 1) // 4)::INTEGER AS chunk, count(*) AS n, sum(o_orderkey)::BIGINT AS total FROM (SELECT o_custkey, o_orderkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderkey) AS r FROM orders) GROUP BY 1, 2")
def _(spark, d):
    views(spark, d)
    return spark.sql("WITH v AS (SELECT o_custkey, array_sort(collect_list(o_orderkey)) AS vv FROM udf_orders GROUP BY 1) SELECT o_custkey, c.chunk, cast(size(c.vv) AS BIGINT) AS n, aggregate(c.vv, 0L, (a, x) -> a + x) AS total FROM v, LATERAL vec_chunks(vv, 4) c")


@register("sql_duo_probe", f"SELECT o_orderkey, {u_sql('h0', 'o_orderkey')} & 63 AS bucket FROM orders")
def _(spark, d):
    views(spark, d)
    return spark.sql("SELECT o_orderkey, p.bucket FROM udf_orders o, LATERAL duo_probe(o_orderkey, 64) p WHERE p.tbl = 0")


@register("udf_duo_slot", f"SELECT o_orderkey, CAST(({u_sql('h0', 'o_orderkey')} >> 40) & 3 AS INTEGER) AS slot FROM orders")
def _(spark, d):
    return load(spark, d, "orders", ["o_orderkey"]).select("o_orderkey", udfs.duo_slot(u("h0", F.col("o_orderkey"))).alias("slot"))


@register("udf_zipf_exponent", "WITH f AS (SELECT event_type, user_id, count(*) AS f FROM events GROUP BY 1, 2), r AS (SELECT event_type, f, row_number() OVER (PARTITION BY event_type ORDER BY f DESC) AS r FROM f) SELECT event_type, round(-regr_slope(ln(f), ln(r)), 6) AS exponent FROM r GROUP BY 1")
def _(spark, d):
    f = load(spark, d, "events", ["event_type", "user_id"]).groupBy("event_type", "user_id").agg(F.count(F.lit(1)).alias("f"))
    return f.groupBy("event_type").agg(F.round(udfs.zipf_exponent("f"), 6).alias("exponent"))
