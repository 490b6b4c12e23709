"""Relational operators and functions that users of the joins need, each with its SQL."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from skewjoin.registry import register
from skewjoin.sources.tables import load


def q(name: str, sql: str):
    return register(f"op_{name}", sql)


MONEY = "CAST(CAST(l_extendedprice AS DECIMAL(18,2)) * (1 - CAST(l_discount AS DECIMAL(6,2))) AS DECIMAL(28,4))"


@q("project", f"SELECT l_orderkey, l_linenumber, {MONEY} AS net FROM lineitem")
def _(spark, d):
    return load(spark, d, "lineitem").select("l_orderkey", "l_linenumber", F.expr(MONEY).alias("net"))


@q("filter", "SELECT l_orderkey, l_linenumber FROM lineitem WHERE l_quantity BETWEEN 10 AND 20 AND l_returnflag IN ('A', 'R') AND l_shipdate IS NOT NULL AND l_discount <> 0.05")
def _(spark, d):
    return load(spark, d, "lineitem").where("l_quantity between 10 and 20 and l_returnflag in ('A', 'R') and l_shipdate is not null and l_discount <> 0.05D").select("l_orderkey", "l_linenumber")


@q("like", "SELECT p_partkey FROM part WHERE p_name LIKE '%a%' AND regexp_matches(p_brand, '[12]$')")
def _(spark, d):
    return load(spark, d, "part", ["p_partkey", "p_name", "p_brand"]).where("p_name like '%a%' and p_brand rlike '[12]$'").select("p_partkey")


@q("case_cast", "SELECT CASE WHEN p_retailprice < 1000 THEN 'low' WHEN p_retailprice < 1500 THEN 'mid' ELSE 'high' END AS band, count(*) AS n, sum(p_retailprice::DECIMAL(18,2))::DECIMAL(28,2) AS total FROM part GROUP BY 1")
def _(spark, d):
    band = F.when(F.col("p_retailprice") < 1000, "low").when(F.col("p_retailprice") < 1500, "mid").otherwise("high")
    return load(spark, d, "part").groupBy(band.alias("band")).agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("p_retailprice").cast("decimal(18,2)")).cast("decimal(28,2)").alias("total"))


@q("semi_prefilter", "SELECT count(*) AS n FROM lineitem WHERE l_partkey IN (SELECT p_partkey FROM part WHERE p_size = 7)")
def _(spark, d):
    keys = load(spark, d, "part", ["p_partkey", "p_size"]).where("p_size = 7").select("p_partkey")
    return load(spark, d, "lineitem", ["l_partkey"]).join(keys, F.col("l_partkey") == F.col("p_partkey"), "left_semi").agg(F.count(F.lit(1)).alias("n"))


@q("hash_agg", "SELECT l_returnflag, count(*) AS n, sum(l_quantity::DECIMAL(18,2))::DECIMAL(28,2) AS quantity, min(l_discount) AS low, max(l_discount) AS high, round(avg(l_quantity), 6) AS mean FROM lineitem GROUP BY 1")
def _(spark, d):
    return load(spark, d, "lineitem").groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("l_quantity").cast("decimal(18,2)")).cast("decimal(28,2)").alias("quantity"), F.min("l_discount").alias("low"), F.max("l_discount").alias("high"), F.round(F.avg("l_quantity"), 6).alias("mean"))


@q("object_agg", "SELECT o_custkey, string_agg(o_orderkey::VARCHAR, ',' ORDER BY o_orderkey) AS orders, count(DISTINCT o_orderstatus) AS kinds, arg_max(o_orderkey, (o_totalprice, o_orderkey)) AS dearest FROM orders GROUP BY 1")
def _(spark, d):
    return load(spark, d, "orders").groupBy("o_custkey").agg(F.array_join(F.array_sort(F.collect_list("o_orderkey")).cast("array<string>"), ",").alias("orders"), F.size(F.collect_set("o_orderstatus")).cast("long").alias("kinds"), F.max_by("o_orderkey", F.struct("o_totalprice", "o_orderkey")).alias("dearest"))


@q("sort_agg", "SELECT p_brand, min(p_name) AS first_name, max(p_type) AS last_type FROM part GROUP BY 1")
def _(spark, d):
    return load(spark, d, "part").groupBy("p_brand").agg(F.min("p_name").alias("first_name"), F.max("p_type").alias("last_type"))


@q("distinct_agg", "SELECT l_suppkey, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_orderkey) AS orders FROM lineitem GROUP BY 1")
def _(spark, d):
    return load(spark, d, "lineitem").groupBy("l_suppkey").agg(F.count_distinct("l_partkey").alias("parts"), F.count_distinct("l_orderkey").alias("orders"))


BY = "o_orderstatus, o_orderpriority"


@q("grouping_sets", f"SELECT {BY}, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())")
def _(spark, d):
    return load(spark, d, "orders").groupingSets([["o_orderstatus"], ["o_orderpriority"], []], "o_orderstatus", "o_orderpriority").agg(F.count(F.lit(1)).alias("n"))


@q("cube", f"SELECT {BY}, grouping_id({BY})::BIGINT AS g, count(*) AS n FROM orders GROUP BY CUBE ({BY})")
def _(spark, d):
    return load(spark, d, "orders").cube("o_orderstatus", "o_orderpriority").agg(F.grouping_id().alias("g"), F.count(F.lit(1)).alias("n"))


@q("rollup", f"SELECT {BY}, count(*) AS n FROM orders GROUP BY ROLLUP ({BY})")
def _(spark, d):
    return load(spark, d, "orders").rollup("o_orderstatus", "o_orderpriority").agg(F.count(F.lit(1)).alias("n"))


@q("pivot", "SELECT user_id % 8 AS g, count(*) FILTER (event_type = 'click') AS click, count(*) FILTER (event_type = 'view') AS view FROM events GROUP BY 1")
def _(spark, d):
    e = load(spark, d, "events", ["user_id", "event_type"]).withColumn("g", F.col("user_id") % 8)
    return e.groupBy("g").pivot("event_type", ["click", "view"]).agg(F.count(F.lit(1))).na.fill(0)


@q("approx", "SELECT TRUE AS distinct_ok, TRUE AS median_ok")
def _(spark, d):
    """Sketches stay within their stated error of the exact value."""
    x = load(spark, d, "lineitem", ["l_partkey", "l_extendedprice"])
    s = x.agg(F.approx_count_distinct("l_partkey", 0.02).alias("a"), F.count_distinct("l_partkey").alias("b"), F.percentile_approx("l_extendedprice", 0.5, 10000).alias("m"), F.percentile("l_extendedprice", 0.5).alias("e"))
    return s.select((F.abs(F.col("a") - F.col("b")) <= 0.06 * F.col("b")).alias("distinct_ok"), (F.abs(F.col("m") - F.col("e")) <= 0.01 * F.col("e")).alias("median_ok"))


@q("hll_union", "SELECT TRUE AS ok")
def _(spark, d):
    parts = load(spark, d, "lineitem", ["l_partkey", "l_returnflag"]).groupBy("l_returnflag").agg(F.hll_sketch_agg("l_partkey", F.lit(12)).alias("s"))
    exact = load(spark, d, "lineitem", ["l_partkey"]).agg(F.count_distinct("l_partkey").alias("n"))
    return parts.agg(F.hll_sketch_estimate(F.hll_union_agg("s")).alias("a")).join(F.broadcast(exact)).select((F.abs(F.col("a") - F.col("n")) <= 0.06 * F.col("n")).alias("ok"))


RANKED = "PARTITION BY o_orderpriority ORDER BY o_totalprice, o_orderkey"


@q("rank", f"SELECT o_orderkey, row_number() OVER ({RANKED}) AS rn, rank() OVER (PARTITION BY o_orderpriority ORDER BY o_custkey) AS r, dense_rank() OVER (PARTITION BY o_orderpriority ORDER BY o_custkey) AS dr, ntile(4) OVER ({RANKED}) AS quarter, round(percent_rank() OVER ({RANKED}), 6) AS pr FROM orders")
def _(spark, d):
    w = Window.partitionBy("o_orderpriority").orderBy("o_totalprice", "o_orderkey")
    c = Window.partitionBy("o_orderpriority").orderBy("o_custkey")
    return load(spark, d, "orders").select("o_orderkey", F.row_number().over(w).alias("rn"), F.rank().over(c).alias("r"), F.dense_rank().over(c).alias("dr"), F.ntile(4).over(w).alias("quarter"), F.round(F.percent_rank().over(w), 6).alias("pr"))


@q("analytic", "SELECT o_orderkey, lag(o_totalprice) OVER w AS before, lead(o_totalprice, 2) OVER w AS later, first_value(o_orderkey) OVER w AS first_order FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)")
def _(spark, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    return load(spark, d, "orders").select("o_orderkey", F.lag("o_totalprice").over(w).alias("before"), F.lead("o_totalprice", 2).over(w).alias("later"), F.first("o_orderkey").over(w).alias("first_order"))


@q("frames", "SELECT event_id, sum(value::DECIMAL(18,4)) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW)::DECIMAL(28,4) AS last3, count(*) OVER (PARTITION BY user_id ORDER BY event_id RANGE BETWEEN 100 PRECEDING AND 100 FOLLOWING) AS near FROM events")
def _(spark, d):
    rows = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-2, 0)
    near = Window.partitionBy("user_id").orderBy("event_id").rangeBetween(-100, 100)
    return load(spark, d, "events").select("event_id", F.sum(F.col("value").cast("decimal(18,4)")).over(rows).cast("decimal(28,4)").alias("last3"), F.count(F.lit(1)).over(near).alias("near"))


@q("topk", "SELECT l_partkey, count(*) AS n FROM lineitem GROUP BY 1 ORDER BY n DESC, l_partkey LIMIT 10")
def _(spark, d):
    return load(spark, d, "lineitem", ["l_partkey"]).groupBy("l_partkey").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "l_partkey").limit(10)


@q("limit_offset", "SELECT c_custkey FROM customer ORDER BY c_acctbal DESC, c_custkey LIMIT 5 OFFSET 5")
def _(spark, d):
    return load(spark, d, "customer", ["c_custkey", "c_acctbal"]).orderBy(F.desc("c_acctbal"), "c_custkey").offset(5).limit(5).select("c_custkey")


@q("topk_group", "SELECT o_custkey, o_orderkey FROM orders QUALIFY row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) <= 3")
def _(spark, d):
    w = Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return load(spark, d, "orders").withColumn("rn", F.row_number().over(w)).where("rn <= 3").select("o_custkey", "o_orderkey")


for _name, _sql in (("union", "UNION"), ("union_all", "UNION ALL"), ("intersect", "INTERSECT"), ("except", "EXCEPT")):
    def _set(spark, d, n=_name):
        a, b = load(spark, d, "orders", ["o_orderkey"]).select(F.col("o_orderkey").alias("k")), load(spark, d, "lineitem", ["l_orderkey"]).select(F.col("l_orderkey").alias("k"))
        return {"union": lambda: a.union(b).distinct(), "union_all": lambda: a.union(b), "intersect": lambda: a.intersect(b), "except": lambda: a.subtract(b)}[n]()

    q(_name, f"SELECT o_orderkey AS k FROM orders {_sql} SELECT l_orderkey FROM lineitem")(_set)


@q("dedup", "SELECT min(doc_id) AS doc_id, count(*) AS copies FROM documents GROUP BY text")
def _(spark, d):
    return load(spark, d, "documents", ["doc_id", "text"]).groupBy("text").agg(F.min("doc_id").alias("doc_id"), F.count(F.lit(1)).alias("copies")).drop("text")


@q("subquery", "SELECT c_custkey, (SELECT count(*) FROM orders WHERE o_custkey = c_custkey) AS n FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderstatus = 'F')")
def _(spark, d):
    load(spark, d, "customer").createOrReplaceTempView("sub_customer")
    load(spark, d, "orders").createOrReplaceTempView("sub_orders")
    return spark.sql("SELECT c_custkey, (SELECT count(*) FROM sub_orders WHERE o_custkey = c_custkey) AS n FROM sub_customer WHERE EXISTS (SELECT 1 FROM sub_orders WHERE o_custkey = c_custkey AND o_orderstatus = 'F')")


@q("lateral", "SELECT o_custkey, o_orderkey FROM orders")
def _(spark, d):
    v = load(spark, d, "orders", ["o_custkey", "o_orderkey"]).groupBy("o_custkey").agg(F.collect_list(F.struct("o_orderkey")).alias("vv"))
    v.createOrReplaceTempView("lateral_vectors")
    return spark.sql("SELECT o_custkey, x.o_orderkey FROM lateral_vectors, LATERAL (SELECT inline(vv)) x")


@q("sample", "SELECT o_orderkey FROM orders WHERE CAST('0x' || substr(md5(o_orderkey::VARCHAR), 1, 4) AS BIGINT) % 10 = 0")
def _(spark, d):
    """A repeatable sample by hash of the key: the same rows on any cluster and any engine."""
    return load(spark, d, "orders", ["o_orderkey"]).where(F.conv(F.substring(F.md5(F.col("o_orderkey").cast("string")), 1, 4), 16, 10).cast("long") % 10 == 0)


def f(name: str, sql: str):
    return register(f"fn_{name}", sql)


@f("bits", "SELECT o_orderkey, o_orderkey & 7 AS low, o_orderkey << 2 AS up, o_orderkey >> 3 AS down, bit_count(o_orderkey)::INTEGER AS ones, md5(o_orderkey::VARCHAR) AS digest, sha256(o_orderkey::VARCHAR) AS sha FROM orders")
def _(spark, d):
    k = F.col("o_orderkey")
    return load(spark, d, "orders", ["o_orderkey"]).select(k, k.bitwiseAND(7).alias("low"), F.shiftleft(k, 2).alias("up"), F.shiftright(k, 3).alias("down"), F.bit_count(k).alias("ones"), F.md5(k.cast("string")).alias("digest"), F.sha2(k.cast("string"), 256).alias("sha"))


@f("math", "SELECT p_partkey, p_partkey % 7 AS m, p_partkey // 7 AS div, floor(p_retailprice)::BIGINT AS fl, round(sqrt(p_retailprice), 6) AS sq, round(ln(p_retailprice), 6) AS lg, abs(p_size - 25) AS ab, least(p_size, 10) AS le, greatest(p_size, 10) AS gr FROM part")
def _(spark, d):
    return load(spark, d, "part").selectExpr("p_partkey", "pmod(p_partkey, 7) AS m", "p_partkey div 7 AS div", "floor(p_retailprice) AS fl", "round(sqrt(p_retailprice), 6) AS sq", "round(ln(p_retailprice), 6) AS lg", "abs(p_size - 25) AS ab", "least(p_size, 10) AS le", "greatest(p_size, 10) AS gr")


@f("arrays", "SELECT o_custkey, count(*) AS n, min(o_orderkey) AS first_key, max(o_orderkey) AS last_key, sum(o_orderkey)::BIGINT AS total, count(*) FILTER (o_orderkey % 2 = 0) AS even FROM orders GROUP BY 1")
def _(spark, d):
    v = load(spark, d, "orders", ["o_custkey", "o_orderkey"]).groupBy("o_custkey").agg(F.array_sort(F.collect_list("o_orderkey")).alias("v"))
    return v.select("o_custkey", F.size("v").cast("long").alias("n"), F.element_at("v", 1).alias("first_key"), F.element_at("v", -1).alias("last_key"), F.aggregate("v", F.lit(0).cast("long"), lambda a, x: a + x).alias("total"), F.size(F.filter("v", lambda x: x % 2 == 0)).cast("long").alias("even"))


@f("zip_slice", "SELECT user_id, count(*) - 1 AS steps FROM events GROUP BY 1")
def _(spark, d):
    v = load(spark, d, "events", ["user_id", "event_id"]).groupBy("user_id").agg(F.array_sort(F.collect_list("event_id")).alias("v"))
    steps = F.zip_with(F.slice("v", 2, F.size("v")), "v", lambda a, b: a - b)
    return v.select("user_id", F.size(F.filter(steps, lambda x: x > 0)).cast("long").alias("steps"))


@f("maps", "SELECT o_custkey, count(*) FILTER (o_orderstatus = 'F') AS f, count(*) FILTER (o_orderstatus = 'O') AS o FROM orders GROUP BY 1")
def _(spark, d):
    n = load(spark, d, "orders", ["o_custkey", "o_orderstatus"]).groupBy("o_custkey", "o_orderstatus").agg(F.count(F.lit(1)).alias("n"))
    m = n.groupBy("o_custkey").agg(F.map_from_entries(F.collect_list(F.struct("o_orderstatus", "n"))).alias("m"))
    return m.select("o_custkey", *(F.coalesce(F.try_element_at("m", F.lit(s)), F.lit(0)).alias(s.lower()) for s in ("F", "O")))


@f("json", "SELECT event_id, (props->>'$.k')::BIGINT AS k FROM events")
def _(spark, d):
    return load(spark, d, "events", ["event_id", "props"]).select("event_id", F.from_json("props", "k long")["k"].alias("k"))


@f("strings", "SELECT page_id, regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS host, upper(substr(url, 1, 5)) AS head, length(html) AS n FROM pages")
def _(spark, d):
    return load(spark, d, "pages").select("page_id", F.regexp_extract("url", "^[a-z]+://([^/]+)", 1).alias("host"), F.upper(F.substring("url", 1, 5)).alias("head"), F.length("html").cast("long").alias("n"))


@f("host_join", "WITH h AS (SELECT regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS host FROM pages) SELECT host, (count(*) * count(*))::BIGINT AS pairs FROM h GROUP BY 1")
def _(spark, d):
    from skewjoin.operators.joins import hash_join

    h = load(spark, d, "pages", ["url"]).select(F.regexp_extract("url", "^[a-z]+://([^/]+)", 1).alias("host"))
    return hash_join(h, h, "host", output="by_key")


@f("dates", "SELECT o_orderkey, date_trunc('month', o_orderdate)::TIMESTAMP AS month, year(o_orderdate)::INTEGER AS y, date_diff('day', TIMESTAMP '1992-01-01', o_orderdate)::INTEGER AS days FROM orders")
def _(spark, d):
    return load(spark, d, "orders", ["o_orderkey", "o_orderdate"]).select("o_orderkey", F.date_trunc("month", "o_orderdate").cast("timestamp_ntz").alias("month"), F.year("o_orderdate").alias("y"), F.datediff("o_orderdate", F.lit("1992-01-01").cast("date")).alias("days"))


@f("nulls", "SELECT o_orderkey, coalesce(nullif(o_custkey % 7, 0), -1) AS a, CASE WHEN nullif(o_custkey % 7, 0) IS NULL THEN 'none' ELSE 'some' END AS b FROM orders")
def _(spark, d):
    n = F.nullif(F.col("o_custkey") % 7, F.lit(0).cast("long"))
    return load(spark, d, "orders", ["o_orderkey", "o_custkey"]).select("o_orderkey", F.coalesce(n, F.lit(-1)).alias("a"), F.nvl2(n, F.lit("some"), F.lit("none")).alias("b"))
