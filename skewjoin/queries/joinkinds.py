"""Join kinds around the stores: outer, semi, null-safe, composite, typed keys, residual, range, as-of, salted, chunked."""

from __future__ import annotations

import uuid
from functools import reduce

from pyspark.sql import functions as F

from skewjoin.operators.joins import ALL_CONFIGS, CONFIGS, CONFIGS_CROSS, HOWS, as_of_join, hash_join, null_safe_counts, range_join, residual_join
from skewjoin.operators.skew import heavy_hitters, split_hot
from skewjoin.operators.stores import vectorize
from skewjoin.registry import register
from skewjoin.operators.partitioning import radix_bits
from skewjoin.operators.sizes import size_of
from skewjoin.sources.datagen import ORDERS, make, make_sql
from skewjoin.sources.tables import load, save_bucketed

NULLED = "CASE WHEN o_custkey % 7 = 0 THEN NULL ELSE o_custkey END"


def sides(spark, d):
    """Customers under twice their key as build, orders with null keys among them as probe: both sides have rows without a partner."""
    b = load(spark, d, "customer", ["c_custkey", "c_nationkey"]).select((F.col("c_custkey") * 2).alias("k"), F.col("c_nationkey").cast("long").alias("b_val"))
    p = load(spark, d, "orders", ["o_orderkey", "o_custkey"]).select(F.expr(NULLED).alias("k"), F.col("o_orderkey").alias("p_val"))
    return b, p


SIDES = f"WITH b AS (SELECT c_custkey * 2 AS k, c_nationkey::BIGINT AS b_val FROM customer), p AS (SELECT {NULLED} AS k, o_orderkey AS p_val FROM orders)"
SQL_HOW = {"inner": "p JOIN b", "left": "p LEFT JOIN b", "right": "p RIGHT JOIN b", "full": "p FULL JOIN b", "semi": "p SEMI JOIN b", "anti": "p ANTI JOIN b"}

for _how in ("left", "right", "full"):
    for _store in ("vecchain", "duo", "chain", "spark"):
        register(f"kind_{_how}_{_store}", f"{SIDES} SELECT coalesce(p.k, b.k) AS k, p_val, b_val FROM {SQL_HOW[_how]} ON p.k = b.k")(lambda spark, d, h=_how, s=_store: hash_join(*sides(spark, d), "k", how=h, store=s).select("k", "p_val", "b_val"))
for _part in ("latched", "private", "radix"):
    register(f"kind_left_{_part}", f"{SIDES} SELECT p.k, p_val, b_val FROM p LEFT JOIN b ON p.k = b.k")(lambda spark, d, x=_part: hash_join(*sides(spark, d), "k", how="left", partitioning=x))


def _every_output(how, config):
    """Rows by key from each output mode of one kind of join in one configuration, under the mode's name."""
    partitioning, store = ALL_CONFIGS[config]

    def query(spark, d):
        b, p = sides(spark, d)
        join = lambda output: hash_join(b, p, "k", how=how, store=store, partitioning=partitioning, output=output)
        n = F.count(F.lit(1)) if how in ("semi", "anti") else F.sum(F.coalesce("f", F.lit(1)))
        out = [
            join("pairs").groupBy("k").agg(F.count(F.lit(1)).alias("n")).select(F.lit("pairs").alias("output"), "k", "n"),
            join("factorized").groupBy("k").agg(n.alias("n")).select(F.lit("factorized").alias("output"), "k", "n"),
            join("by_key").select(F.lit("by_key").alias("output"), "k", F.col("pairs").alias("n")),
            join("count").select(F.lit("count").alias("output"), F.lit(None).cast("long").alias("k"), F.col("pairs").alias("n")),
        ]
        return reduce(lambda x, y: x.unionByName(y), out)

    key = {"inner": "p.k", "semi": "k", "anti": "k"}.get(how, "coalesce(p.k, b.k)")
    sql = f"{SIDES}, j AS (SELECT {key} AS k FROM {SQL_HOW[how]} ON p.k = b.k), g AS (SELECT k, count(*) AS n FROM j GROUP BY 1) SELECT o.output, k, n FROM g, (VALUES ('pairs'), ('factorized'), ('by_key')) o(output) UNION ALL SELECT 'count', NULL, count(*) FROM j"
    return query, sql


for _how in HOWS:
    for _config in ALL_CONFIGS:
        _query, _sql = _every_output(_how, _config)
        register(f"kind_{_how}_{_config}_outputs", _sql)(_query)
for _how, _op in (("semi", "IN"), ("anti", "NOT IN")):
    register(f"kind_{_how}", f"{SIDES} SELECT k, p_val FROM p WHERE " + ("k IN (SELECT k FROM b)" if _how == "semi" else "k IS NULL OR k NOT IN (SELECT k FROM b)"))(lambda spark, d, h=_how: hash_join(*sides(spark, d), "k", how=h))
register("kind_semi_duo", f"{SIDES} SELECT k, p_val FROM p WHERE k IN (SELECT k FROM b)")(lambda spark, d: hash_join(*sides(spark, d), "k", how="semi", store="duo"))


@register("kind_null_safe", f"WITH p AS (SELECT {NULLED} AS k FROM orders), f AS (SELECT k, count(*) AS f FROM p GROUP BY 1), b AS (SELECT CASE WHEN c_custkey % 5 = 0 THEN NULL ELSE c_custkey END AS k FROM customer), g AS (SELECT k, count(*) AS g FROM b GROUP BY 1) SELECT f.k, (f * g)::BIGINT AS pairs FROM f JOIN g ON f.k IS NOT DISTINCT FROM g.k")
def _null_safe(spark, d):
    b = load(spark, d, "customer", ["c_custkey"]).select(F.expr("CASE WHEN c_custkey % 5 = 0 THEN NULL ELSE c_custkey END").alias("k"))
    return null_safe_counts(b, sides(spark, d)[1].select("k"), "k")


@register("kind_composite", "SELECT a.l_partkey, a.l_suppkey, count(*) AS pairs FROM lineitem a JOIN lineitem b ON a.l_partkey = b.l_partkey AND a.l_suppkey = b.l_suppkey GROUP BY 1, 2")
def _composite(spark, d):
    li = load(spark, d, "lineitem", ["l_partkey", "l_suppkey"]).select(F.struct("l_partkey", "l_suppkey").alias("k"))
    return hash_join(li, li, "k", output="by_key").select("k.l_partkey", "k.l_suppkey", "pairs")


def _self(table, column):
    def query(spark, d):
        x = load(spark, d, table, [column]).withColumnRenamed(column, "k")
        return hash_join(x, x, "k", output="by_key").withColumnRenamed("k", column)

    return query


for _name, _table, _col in (("brand", "part", "p_brand"), ("event", "events", "event_type"), ("text", "documents", "text"), ("lang", "documents", "lang"), ("source", "documents", "source"), ("size", "part", "p_size"), ("linenumber", "lineitem", "l_linenumber")):
    register(f"kind_self_{_name}", f"SELECT {_col}, (count(*) * count(*))::BIGINT AS pairs FROM {_table} GROUP BY 1")(_self(_table, _col))


def _self_in(table, column, config):
    partitioning, store = ALL_CONFIGS[config]

    def query(spark, d):
        x = load(spark, d, table, [column]).withColumnRenamed(column, "k")
        return hash_join(x, x, "k", store=store, partitioning=partitioning, output="by_key").withColumnRenamed("k", column)

    return query


for _name, _table, _col in (("lang", "documents", "lang"), ("source", "documents", "source"), ("text", "documents", "text"), ("size", "part", "p_size")):
    for _config in CONFIGS:
        register(f"kind_self_{_name}_{_config}", f"SELECT {_col}, (count(*) * count(*))::BIGINT AS pairs FROM {_table} WHERE {_col} IS NOT NULL GROUP BY 1")(_self_in(_table, _col, _config))


@register("kind_timestamp", "WITH s AS (SELECT l_shipdate AS k, count(*) AS f FROM lineitem GROUP BY 1), o AS (SELECT o_orderdate AS k, count(*) AS f FROM orders GROUP BY 1) SELECT k, (s.f * o.f)::BIGINT AS pairs FROM s JOIN o USING (k)")
def _timestamp(spark, d):
    return hash_join(load(spark, d, "orders", ["o_orderdate"]).select(F.col("o_orderdate").alias("k")), load(spark, d, "lineitem", ["l_shipdate"]).select(F.col("l_shipdate").alias("k")), "k", output="by_key")


@register("kind_decimal", "WITH p AS (SELECT p_retailprice::DECIMAL(12,2) AS k FROM part) SELECT k, (count(*) * count(*))::BIGINT AS pairs FROM p GROUP BY 1")
def _decimal(spark, d):
    p = load(spark, d, "part", ["p_retailprice"]).select(F.col("p_retailprice").cast("decimal(12,2)").alias("k"))
    return hash_join(p, p, "k", output="by_key")


@register("kind_double_keys", "WITH x AS (SELECT CASE o_orderkey % 5 WHEN 0 THEN 'nan' WHEN 1 THEN 'zero' WHEN 2 THEN 'zero' ELSE 'price' END AS name, CASE WHEN o_orderkey % 5 > 2 THEN o_totalprice END AS price FROM orders WHERE o_orderkey % 5 <= 2 OR o_totalprice IS NOT NULL), g AS (SELECT name, price, count(*) AS n FROM x GROUP BY 1, 2) SELECT name, sum(n * n)::BIGINT AS pairs FROM g GROUP BY 1")
def _doubles(spark, d):
    """Prices of orders, some of them replaced by NaN and by zeros of both signs: NaN meets NaN, and -0.0 meets 0.0."""
    at = F.pmod("o_orderkey", F.lit(5))
    k = F.when(at == 0, F.lit(float("nan"))).when(at == 1, F.lit(0.0)).when(at == 2, F.lit(-0.0)).otherwise(F.col("o_totalprice"))
    x = load(spark, d, "orders", ["o_orderkey", "o_totalprice"]).select(k.alias("k"))
    name = F.when(F.isnan("k"), "nan").when(F.col("k") == 0, "zero").otherwise("price").alias("name")
    return hash_join(x, x, "k", output="by_key").groupBy(name).agg(F.sum("pairs").alias("pairs"))


@register("kind_residual", "SELECT o_custkey AS k, o_orderkey AS p_val, c_nationkey::BIGINT AS b_val FROM orders JOIN customer ON o_custkey = c_custkey WHERE c_nationkey < o_orderkey % 25")
def _residual(spark, d):
    b = load(spark, d, "customer", ["c_custkey", "c_nationkey"]).select(F.col("c_custkey").alias("k"), F.col("c_nationkey").cast("long").alias("b_val"))
    p = load(spark, d, "orders", ["o_custkey", "o_orderkey"]).select(F.col("o_custkey").alias("k"), F.col("o_orderkey").alias("p_val"))
    return residual_join(b, p, "k", lambda v: v["b_val"] < F.col("p_val") % 25)


@register("kind_range", "SELECT o_orderkey, c_custkey FROM orders JOIN customer ON o_orderkey >= c_custkey * 9 AND o_orderkey < c_custkey * 9 + c_nationkey")
def _range(spark, d):
    spans = load(spark, d, "customer", ["c_custkey", "c_nationkey"]).select("c_custkey", (F.col("c_custkey") * 9).alias("low"), (F.col("c_custkey") * 9 + F.col("c_nationkey")).alias("high"))
    return range_join(load(spark, d, "orders", ["o_orderkey"]), spans, "o_orderkey", "low", "high", 32).select("o_orderkey", "c_custkey")


@register("kind_as_of", "SELECT e.event_id, s.value AS last_value FROM events e ASOF LEFT JOIN (SELECT user_id, ts, max(value) AS value FROM events WHERE event_type = (SELECT min(event_type) FROM events) GROUP BY 1, 2) s ON e.user_id = s.user_id AND e.ts >= s.ts")
def _as_of(spark, d):
    e = load(spark, d, "events", ["event_id", "user_id", "ts", "event_type", "value"])
    first = e.agg(F.min("event_type").alias("_t"))
    s = e.join(F.broadcast(first), F.col("event_type") == F.col("_t")).groupBy("user_id", "ts").agg(F.max("value").alias("last_value"))
    return as_of_join(e.select("event_id", "user_id", "ts"), s, "user_id", "ts", "ts", ["last_value"]).select("event_id", "last_value")


@register("kind_cross", "SELECT count(*) AS pairs, sum((s_nationkey = r_regionkey)::INTEGER)::BIGINT AS same FROM supplier, region")
def _cross(spark, d):
    return load(spark, d, "supplier", ["s_nationkey"]).crossJoin(F.broadcast(load(spark, d, "region", ["r_regionkey"]))).agg(F.count(F.lit(1)).alias("pairs"), F.sum((F.col("s_nationkey") == F.col("r_regionkey")).cast("long")).alias("same"))


GROUPED = " SELECT k % 64 AS g, count(*) AS pairs, sum(b_val)::BIGINT AS b_sum, sum(p_val)::BIGINT AS p_sum FROM build JOIN probe USING (k) GROUP BY 1"


def grouped(pairs):
    return pairs.groupBy(F.pmod("k", F.lit(64)).alias("g")).agg(F.count(F.lit(1)).alias("pairs"), F.sum("b_val").alias("b_sum"), F.sum("p_val").alias("p_sum"))


def grouped_vectors(b, p, **how):
    """grouped() of a join without its expansion: probe rows are counted and summed by key first, and what they meet are
    the unexpanded vectors (or their chunks), each summed once."""
    once = p.groupBy("k").agg(F.count(F.lit(1)).alias("_n"), F.sum("p_val").alias("_s"))
    both = hash_join(b, once, "k", output="factorized", **how)
    b_sum = F.aggregate("vv", F.lit(0).cast("long"), lambda a, v: a + v["b_val"])
    return both.groupBy(F.pmod("k", F.lit(64)).alias("g")).agg(F.sum(F.col("f") * F.col("_n")).alias("pairs"), F.sum(b_sum * F.col("_n")).alias("b_sum"), F.sum(F.col("f") * F.col("_s")).alias("p_sum"))


def grouped_split(b, p, salts):
    """grouped() of a split join: each salted probe row meets its key's count and sum in place of all its values."""
    once = b.groupBy("k").agg(F.count(F.lit(1)).alias("_n"), F.sum("b_val").alias("_s"))
    both = split_hot(once, p, "k", 64, salts)
    return both.groupBy(F.pmod("k", F.lit(64)).alias("g")).agg(F.sum("_n").alias("pairs"), F.sum("_s").alias("b_sum"), F.sum(F.col("_n") * F.col("p_val")).alias("p_sum"))


def small(spark, d, name, **how):
    b, p = make(spark, d, name, **how)
    return b.select("k", "b_val"), p.select("k", "p_val")


for _salts in (1, 8):
    register(f"kind_hot_split_{_salts}", make_sql("gauss_mn") + GROUPED)(lambda spark, d, s=_salts: grouped_split(*small(spark, d, "gauss_mn"), s))
for _len in (1, 7, 4096):
    register(f"kind_chunked_{_len}", make_sql("gauss_mn") + GROUPED)(lambda spark, d, n=_len: grouped_vectors(*small(spark, d, "gauss_mn", once=True), max_len=n))
for _set in ("sequential_1n", "near_repeat_1n", "gauss_mn"):
    for _order in ORDERS:
        register(f"auto_{_set}_{_order}", make_sql(_set, _order) + GROUPED)(lambda spark, d, s=_set, o=_order: grouped(hash_join(make(spark, d, s, o)[0], make(spark, d, s, o)[1].select("k", "p_val"), "k", store="auto", partitioning="auto", order="ord")))
for _store in ("vecchain", "duo"):
    for _part in ("latched", "private", "radix"):
        register(f"kind_chunked_{_part}_{_store}", make_sql("gauss_mn") + GROUPED)(lambda spark, d, s=_store, x=_part: grouped_vectors(*small(spark, d, "gauss_mn", once=True), store=s, partitioning=x, max_len=7))
register("kind_radix_bits", make_sql("gauss_mn") + GROUPED)(lambda spark, d: grouped(hash_join(*small(spark, d, "gauss_mn"), "k", partitioning="radix", bits=radix_bits(size_of(small(spark, d, "gauss_mn")[0]).bytes, 1 << 16, 1 << 12))))


for _tasks in (1, 2, 4, 8):
    for _part in ("latched", "private"):
        register(f"kind_parallel_{_tasks}_{_part}", make_sql("gauss_mn") + GROUPED)(lambda spark, d, n=_tasks, x=_part: grouped_vectors(*small(spark, d, "gauss_mn", once=True), partitioning=x, parts=n))


@register("kind_stored_build", "SELECT o_custkey % 64 AS g, count(*) AS pairs, sum(o_orderkey)::BIGINT AS total FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1")
def _stored(spark, d):
    """Both sides from tables that were bucketed by the key when they were written."""
    b = save_bucketed(load(spark, d, "customer", ["c_custkey", "c_nationkey"]), f"stored_{uuid.uuid4().hex[:8]}", "c_custkey", 8)
    p = save_bucketed(load(spark, d, "orders", ["o_custkey", "o_orderkey"]), f"stored_{uuid.uuid4().hex[:8]}", "o_custkey", 8)
    return p.join(b, p.o_custkey == b.c_custkey).groupBy(F.pmod("o_custkey", F.lit(64)).alias("g")).agg(F.count(F.lit(1)).alias("pairs"), F.sum("o_orderkey").alias("total"))


for _config in (*CONFIGS, *CONFIGS_CROSS):
    def _events(spark, d, c=_config):
        """The stream's join as a batch in each configuration."""
        partitioning, store = ALL_CONFIGS[c]
        b = load(spark, d, "customer", ["c_custkey", "c_nationkey"]).select(F.col("c_custkey").alias("k"), F.col("c_nationkey").alias("b_val"))
        return hash_join(b, load(spark, d, "events", ["user_id"]).withColumnRenamed("user_id", "k"), "k", store=store, partitioning=partitioning, output="by_key")

    register(f"workload_W18_{_config}", "SELECT user_id AS k, count(*) AS pairs FROM events JOIN customer ON user_id = c_custkey GROUP BY 1")(_events)
register("kind_heavy_hitters", make_sql("zipf_mn") + " SELECT k, count(*) AS _n FROM build GROUP BY 1 HAVING count(*) > (SELECT count(*) FROM build) * 1.0 / 16")(lambda spark, d: heavy_hitters(make(spark, d, "zipf_mn")[0], "k", 16))
register("kind_factorized", make_sql("gauss_1n") + ", f AS (SELECT k, count(*) AS f FROM build GROUP BY k) SELECT k, p_val, f FROM probe JOIN f USING (k)")(lambda spark, d: hash_join(*small(spark, d, "gauss_1n"), "k", output="factorized").select("k", "p_val", "f"))
for _empty in ("build", "probe", "both"):
    def _none(spark, d, e=_empty):
        b, p = small(spark, d, "sequential_1n")
        return hash_join(b.where("false") if e != "probe" else b, p.where("false") if e != "build" else p, "k", how="left" if e == "build" else "inner").agg(F.count(F.lit(1)).alias("rows"), F.count("b_val").alias("matched"))

    register(f"kind_empty_{_empty}", (make_sql("sequential_1n") + " SELECT count(*) AS rows, 0::BIGINT AS matched FROM probe") if _empty == "build" else "SELECT 0::BIGINT AS rows, 0::BIGINT AS matched")(_none)


@register("kind_rejoined", make_sql("gauss_mn") + """ , f AS (SELECT k, count(*) AS fb FROM build GROUP BY k), p AS (SELECT k, count(*) AS fp FROM probe GROUP BY k)
SELECT c_nationkey, sum(fb * fp)::BIGINT AS pairs FROM f JOIN p USING (k) JOIN orders ON k = o_orderkey JOIN customer ON o_custkey = c_custkey GROUP BY 1""")
def _rejoined(spark, d):
    """A skewed result joined twice more, without ever expanding it."""
    pairs = hash_join(*small(spark, d, "gauss_mn"), "k", output="by_key")
    o = load(spark, d, "orders", ["o_orderkey", "o_custkey"])
    c = load(spark, d, "customer", ["c_custkey", "c_nationkey"])
    return pairs.join(o, pairs["k"] == o["o_orderkey"]).join(c, F.col("o_custkey") == F.col("c_custkey")).groupBy("c_nationkey").agg(F.sum("pairs").alias("pairs"))


@register("kind_nested_payload", "SELECT label, count(*) AS pairs, sum(len(embedding))::BIGINT AS numbers FROM embeddings GROUP BY 1")
def _nested(spark, d):
    """Vectors whose values are arrays."""
    e = load(spark, d, "embeddings", ["label", "vec_id", "embedding"])
    v = vectorize(e, "label", ["vec_id", "embedding"])
    return v.selectExpr("label", "inline(vv)").groupBy("label").agg(F.count(F.lit(1)).alias("pairs"), F.sum(F.size("embedding")).alias("numbers"))


for _hint in ("merge", "shuffle_hash", "broadcast", "shuffle_replicate_nl"):
    def _forced(spark, d, h=_hint):
        s = load(spark, d, "supplier", ["s_suppkey", "s_nationkey"])
        if h == "shuffle_replicate_nl":
            # Every pair is compared, so lines are counted by supplier before: suppliers squared in place of lines times suppliers.
            lines = load(spark, d, "lineitem", ["l_suppkey"]).groupBy("l_suppkey").agg(F.count(F.lit(1)).alias("_n"))
            return lines.join(s.hint(h), F.col("l_suppkey") == F.col("s_suppkey")).groupBy("s_nationkey").agg(F.sum("_n").alias("n"))
        return load(spark, d, "lineitem", ["l_suppkey"]).join(s.hint(h), F.col("l_suppkey") == F.col("s_suppkey")).groupBy("s_nationkey").agg(F.count(F.lit(1)).alias("n"))

    register(f"kind_builtin_{_hint}", "SELECT s_nationkey, count(*) AS n FROM lineitem JOIN supplier ON l_suppkey = s_suppkey GROUP BY 1")(_forced)
