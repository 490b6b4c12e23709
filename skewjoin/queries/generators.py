"""Data sets, joins on them and on natural keys, and their costs."""

from __future__ import annotations

from pyspark.sql import functions as F

from skewjoin.functions.hashing import bucket_of, duo_buckets, duo_locate, duo_locate_sql, u_sql
from skewjoin.operators import duo
from skewjoin.operators.joins import ALL_CONFIGS, CONFIGS, CONFIGS_CROSS, CONFIGS_LEGACY, factorized, factorized_by, hash_join
from skewjoin.operators.kernels import kernel_join
from skewjoin.operators.stores import layout_bytes
from skewjoin.plans import advisor, cost, locality
from skewjoin.plans import profile as profiles
from skewjoin.registry import register
from skewjoin.sources.datagen import ORDERS, SETS, make, make_sql, numbered, one_bucket_keys, parity_keys, uniform_keys
from skewjoin.sources.tables import literal, load

PARTS, BUCKETS = 16, 1024
FREQ = "bf AS (SELECT k, count(*) AS f FROM build GROUP BY k), pf AS (SELECT k, count(*) AS fp FROM probe GROUP BY k)"
PAIRS = f", {FREQ} SELECT coalesce(sum(f::HUGEINT * fp), 0)::BIGINT AS pairs FROM bf JOIN pf USING (k)"


def each(name_of, items):
    """Registers a family: items yields (arguments of name_of, function, sql)."""
    for args, f, sql in items:
        register(name_of(*args), sql)(f)


# --- data sets -------------------------------------------------------------------------------------------------

def _stats(name, order):
    def query(spark, sf_dir):
        b, p = make(spark, sf_dir, name, order)
        one = b.agg(F.count(F.lit(1)).alias("build_rows"), F.sum("k").alias("key_sum"), F.sum(F.col("k") * F.pmod("ord", F.lit(1000))).alias("order_sum"))
        two = p.agg(F.count(F.lit(1)).alias("probe_rows"), F.sum(F.col("k") * F.pmod("ord", F.lit(1000))).alias("probe_order_sum"))
        f = b.groupBy("k").agg(F.count(F.lit(1)).alias("f")).agg(F.count(F.lit(1)).alias("keys"), F.max("f").alias("max_f"), F.sum(F.col("f") * F.col("f")).alias("sum_f2"))
        return one.join(F.broadcast(two)).join(F.broadcast(f)).join(F.broadcast(cost.join_cardinality(b, p, "k")))

    sql = make_sql(name, order) + f""", {FREQ}
SELECT (SELECT count(*) FROM build) AS build_rows, (SELECT sum(k)::BIGINT FROM build) AS key_sum, (SELECT sum(k * (ord % 1000))::BIGINT FROM build) AS order_sum,
(SELECT count(*) FROM probe) AS probe_rows, (SELECT sum(k * (ord % 1000))::BIGINT FROM probe) AS probe_order_sum,
(SELECT count(*) FROM bf) AS keys, (SELECT max(f) FROM bf) AS max_f, (SELECT sum(f * f)::BIGINT FROM bf) AS sum_f2,
(SELECT coalesce(sum(f::HUGEINT * fp), 0)::BIGINT FROM bf JOIN pf USING (k)) AS pairs"""
    return query, sql


each(lambda s, o: f"gen_{s}_{o}_stats", [((s, o), *_stats(s, o)) for s in SETS for o in ORDERS])
each(lambda s: f"gen_{s}_build_rows", [((s,), lambda spark, d, s=s: make(spark, d, s)[0], make_sql(s) + " SELECT k, b_val, ord FROM build") for s in ("sequential_1n", "near_repeat_1n", "gauss_mn", "zipf_mn")])
each(lambda s: f"gen_{s}_closed_range_rows", [((s,), lambda spark, d, s=s: make(spark, d, s, k_range="closed")[1].agg(F.count(F.lit(1)).alias("probe_rows")), make_sql(s, k_range="closed") + " SELECT count(*) AS probe_rows FROM probe") for s in ("gauss_mk", "zipf_mk")])
OPTIONS = {"distinct": {"match_per": "distinct"}, "keep_dup": {"scale_mode": "keep_dup"}}
for _s, _option in (("near_repeat_1n", "distinct"), ("gauss_mn", "distinct"), ("gauss_mk", "distinct"), ("zipf_mn", "distinct"), ("gauss_mn", "keep_dup")):
    register(f"gen_{_s}_{_option}", make_sql(_s, **OPTIONS[_option]) + f", {FREQ} SELECT (SELECT count(*) FROM bf) AS keys, (SELECT max(f) FROM bf) AS max_f, sum(fp)::BIGINT AS probe_rows, sum(k * fp)::BIGINT AS weighted FROM pf")(lambda spark, d, s=_s, o=_option: (lambda b, p: b.groupBy("k").agg(F.count(F.lit(1)).alias("f")).agg(F.count(F.lit(1)).alias("keys"), F.max("f").alias("max_f")).join(F.broadcast(p.agg(F.count(F.lit(1)).alias("probe_rows"), F.sum("k").alias("weighted")))))(*make(spark, d, s, **OPTIONS[o])))
register("gen_near_repeat_16_rows", make_sql("near_repeat_1n", max_repeat=16) + " SELECT count(*) AS build_rows, count(DISTINCT k) AS keys FROM build")(lambda spark, d: make(spark, d, "near_repeat_1n", max_repeat=16)[0].agg(F.count(F.lit(1)).alias("build_rows"), F.count_distinct("k").alias("keys")))


# --- joins on generated sets -----------------------------------------------------------------------------------

def _count(name, order, config):
    partitioning, store = ALL_CONFIGS[config]

    def query(spark, sf_dir):
        b, p = make(spark, sf_dir, name, order)
        return hash_join(b.select("k", "b_val"), p.select("k", "p_val"), "k", store=store, partitioning=partitioning, output="count")

    return query, make_sql(name, order) + PAIRS


each(lambda s, o, c: f"wl_{s}_{o}_{c}_count", [((s, o, c), *_count(s, o, c)) for s in SETS for o in ORDERS for c in CONFIGS])
each(lambda s, o, c: f"wl_{s}_{o}_{c}_count", [((s, o, c), *_count(s, o, c)) for s in ("sequential_1n", "gauss_mn", "zipf_mn") for o in ORDERS for c in CONFIGS_LEGACY])


def _pairs(name, config):
    partitioning, store = ALL_CONFIGS[config]

    def query(spark, sf_dir):
        b, p = make(spark, sf_dir, name)
        pairs = hash_join(b.select("k", "b_val"), p.select("k", "p_val"), "k", store=store, partitioning=partitioning, parts=PARTS)
        return pairs.groupBy(F.pmod("k", F.lit(64)).alias("g")).agg(F.count(F.lit(1)).alias("pairs"), F.sum(F.col("b_val") * F.col("p_val")).alias("products"), F.sum(F.col("k") * (F.col("b_val") + 1)).alias("weighted"))

    sql = make_sql(name) + " SELECT k % 64 AS g, count(*) AS pairs, sum(b_val * p_val)::BIGINT AS products, sum(k * (b_val + 1))::BIGINT AS weighted FROM build JOIN probe USING (k) GROUP BY 1"
    return query, sql


each(lambda s, c: f"wl_{s}_{c}_pairs", [((s, c), *_pairs(s, c)) for s in ("sequential_1n", "near_repeat_1n", "gauss_1n", "zipf_1n") for c in CONFIGS])
each(lambda s, c: f"wl_{s}_{c}_pairs", [((s, c), *_pairs(s, c)) for s in ("gauss_mn",) for c in (*CONFIGS, *CONFIGS_LEGACY)])


def _cross(name, config):
    """Pairs and key lookups of a cuckoo store inside a partitioning, by the join itself."""
    partitioning, store = ALL_CONFIGS[config]

    def query(spark, sf_dir):
        b, p = make(spark, sf_dir, name)
        pairs = hash_join(b.select("k", "b_val"), p.select("k", "p_val"), "k", store=store, partitioning=partitioning, parts=PARTS)
        return pairs.groupBy(F.pmod("k", F.lit(64)).alias("g")).agg(F.count(F.lit(1)).alias("pairs"), F.sum(F.col("b_val") * F.col("p_val")).alias("products"))

    return query, make_sql(name) + " SELECT k % 64 AS g, count(*) AS pairs, sum(b_val * p_val)::BIGINT AS products FROM build JOIN probe USING (k) GROUP BY 1"


each(lambda s, c: f"wl_{s}_{c}_pairs", [((s, c), *_cross(s, c)) for s in ("sequential_1n", "near_repeat_1n", "gauss_mn") for c in CONFIGS_CROSS])
each(lambda s, o, c: f"wl_{s}_{o}_{c}_count", [((s, o, c), *_count(s, o, c)) for s in ("gauss_mn", "zipf_mn") for o in ORDERS for c in CONFIGS_CROSS])
each(lambda s: f"kernel_store_{s}", [((s,), lambda spark, d, s=s: kernel_join(*make(spark, d, "gauss_1n"), "k", s).agg(F.sum("pairs").alias("pairs")), make_sql("gauss_1n") + PAIRS) for s in ("chain", "vecchain", "duo", "bucket_cuckoo", "bucket_cuckoo_linear", "plain_cuckoo", "plain_cuckoo_4_tables")])
each(lambda s: f"fact_{s}", [((s,), lambda spark, d, s=s: factorized(*make(spark, d, s), "k", "b_val", "p_val"), make_sql(s) + """, b AS (SELECT k, count(*) AS nb, sum(b_val) AS sb, min(b_val) AS lb, max(b_val) AS hb FROM build GROUP BY k), p AS (SELECT k, count(*) AS np, sum(p_val) AS sp, min(p_val) AS lp, max(p_val) AS hp FROM probe GROUP BY k)
SELECT sum(nb::HUGEINT * np)::BIGINT AS pairs, sum(sb * sp)::DECIMAL(38,0) AS product_sum, min(lb + lp)::BIGINT AS least_sum, max(hb + hp)::BIGINT AS largest_sum, sum(sb * sp)::DECIMAL(38,0)::DOUBLE / sum(nb::HUGEINT * np)::DOUBLE AS product_mean FROM b JOIN p USING (k)""") for s in ("gauss_mn", "zipf_mn", "gauss_mk", "zipf_mk")])

each(lambda s: f"fact_rollup_{s}", [((s,), lambda spark, d, s=s: factorized_by(*make(spark, d, s), "k", "b_val", F.pmod("p_val", F.lit(10))), make_sql(s) + """, b AS (SELECT k, count(*) AS n, sum(b_val) AS t FROM build GROUP BY k), p AS (SELECT k, p_val % 10 AS g, count(*) AS fp FROM probe GROUP BY 1, 2)
SELECT g, sum(n::HUGEINT * fp)::BIGINT AS pairs, sum(t::HUGEINT * fp)::BIGINT AS b_sum, sum(t::HUGEINT * fp)::BIGINT::DOUBLE / sum(n::HUGEINT * fp)::BIGINT::DOUBLE AS b_mean FROM p JOIN b USING (k) GROUP BY 1""") for s in ("gauss_mn", "zipf_mn")])

# --- natural keys ------------------------------------------------------------------------------------------------

NATURAL = {
    "orders_lineitem": ("orders", "o_orderkey", "o_custkey", "lineitem", "l_orderkey", "l_linenumber"),
    "part_lineitem": ("part", "p_partkey", "p_size", "lineitem", "l_partkey", "l_linenumber"),
    "supplier_lineitem": ("supplier", "s_suppkey", "s_nationkey", "lineitem", "l_suppkey", "l_linenumber"),
    "customer_orders": ("customer", "c_custkey", "c_nationkey", "orders", "o_custkey", "o_orderkey"),
    "customer_supplier": ("customer", "c_nationkey", "c_custkey", "supplier", "s_nationkey", "s_suppkey"),
}


def _natural(name, config):
    partitioning, store = ALL_CONFIGS[config]
    bt, bk, bv, pt, pk, pv = NATURAL[name]

    def query(spark, sf_dir):
        b = load(spark, sf_dir, bt, [bk, bv]).select(F.col(bk).cast("long").alias("k"), F.col(bv).cast("long").alias("b_val"))
        p = load(spark, sf_dir, pt, [pk, pv]).select(F.col(pk).cast("long").alias("k"), F.col(pv).cast("long").alias("p_val"))
        pairs = hash_join(b, p, "k", store=store, partitioning=partitioning)
        return pairs.groupBy(F.pmod("k", F.lit(32)).alias("g")).agg(F.count(F.lit(1)).alias("pairs"), F.sum("b_val").alias("b_sum"), F.sum("p_val").alias("p_sum"))

    sql = f"SELECT {bk}::BIGINT % 32 AS g, count(*) AS pairs, sum({bv})::BIGINT AS b_sum, sum({pv})::BIGINT AS p_sum FROM {bt} JOIN {pt} ON {bk} = {pk} GROUP BY 1"
    return query, sql


each(lambda n, c: f"join_{n}_{c}", [((n, c), *_natural(n, c)) for n in NATURAL for c in (*CONFIGS, "shared_chain")])


# --- costs -------------------------------------------------------------------------------------------------------

def _cost(f):
    return lambda spark, d: f(*make(spark, d, "gauss_mn"))


MN = make_sql("gauss_mn")
CHAIN = f"""{MN}, {FREQ}, bb AS (SELECT k % {BUCKETS} AS bucket, sum(f)::BIGINT AS n, count(*) AS u FROM bf GROUP BY 1), pb AS (SELECT k % {BUCKETS} AS bucket, sum(fp)::BIGINT AS p FROM pf GROUP BY 1)"""
LAYOUT = f"""{CHAIN}, lay AS (SELECT k, f, k % {BUCKETS} AS bucket, row_number() OVER (PARTITION BY k % {BUCKETS} ORDER BY first) AS pos FROM (SELECT k, min(ord) AS first, count(*) AS f FROM build GROUP BY k))"""

register("cost_chain_hist", MN + f" SELECT length, count(*) AS chains FROM (SELECT k % {BUCKETS} AS bucket, count(*) AS length FROM build GROUP BY 1) GROUP BY 1")(_cost(lambda b, p: cost.chain_histogram(b, "k", BUCKETS)))
register("cost_vecchain_hist", MN + f" SELECT length, count(*) AS chains FROM (SELECT k % {BUCKETS} AS bucket, count(DISTINCT k) AS length FROM build GROUP BY 1) GROUP BY 1")(_cost(lambda b, p: cost.chain_histogram(b, "k", BUCKETS, distinct=True)))
for _s in ("sequential_1n", "near_repeat_1n", "gauss_1n", "gauss_mn", "gauss_mk", "zipf_1n", "zipf_mn", "zipf_mk"):
    _sql = make_sql(_s) + f", {FREQ}"
    register(f"cost_obs_chain_{_s}", _sql + f", bb AS (SELECT k % {BUCKETS} AS bucket, sum(f)::BIGINT AS n FROM bf GROUP BY 1) SELECT sum(fp::HUGEINT * n)::BIGINT AS lookups FROM pf JOIN bb ON pf.k % {BUCKETS} = bb.bucket")(lambda spark, d, s=_s: cost.observed_chain(*make(spark, d, s), "k", BUCKETS))
    register(f"cost_obs_vec_{_s}", _sql + f", lay AS (SELECT k, row_number() OVER (PARTITION BY k % {BUCKETS} ORDER BY first) AS pos FROM (SELECT k, min(ord) AS first FROM build GROUP BY k)) SELECT sum(fp * pos)::BIGINT AS lookups FROM pf JOIN lay USING (k)")(lambda spark, d, s=_s: cost.observed_vecchain(*make(spark, d, s), "k", BUCKETS))
    register(f"cost_reads_{_s}", _sql + " SELECT sum(fp::HUGEINT * coalesce(f, 0))::BIGINT AS reads, coalesce(sum(CASE WHEN f IS NOT NULL THEN fp END), 0)::BIGINT AS vectors, coalesce(sum(CASE WHEN f IS NULL THEN fp END), 0)::BIGINT AS misses FROM pf LEFT JOIN bf USING (k)")(lambda spark, d, s=_s: cost.observed_reads(*make(spark, d, s), "k"))
register("cost_model", CHAIN + " SELECT sum(coalesce(p, 0) * n)::BIGINT AS chain_model, (sum(coalesce(p, 0) * n) / 2.0)::DECIMAL(28,1) AS unique_model, sum(coalesce(p, 0)::DECIMAL(10,0) * round(u / 2.0 + n / u::DOUBLE, 6)::DECIMAL(28,6))::DECIMAL(38,6) AS skewed_model FROM bb LEFT JOIN pb USING (bucket)")(_cost(lambda b, p: cost.models(b, p, "k", BUCKETS)))
register("cost_error", LAYOUT + """, per AS (SELECT bucket, sum(fp)::BIGINT AS p, sum(fp * (pos + lay.f))::BIGINT AS seen FROM pf JOIN lay USING (k) GROUP BY 1), size AS (SELECT bucket, sum(f)::BIGINT AS n, count(*) AS u FROM lay GROUP BY 1),
e AS (SELECT p, round(abs(seen::DOUBLE / p - (u / 2.0 + n / u::DOUBLE)) / (seen::DOUBLE / p) * 10000, 0)::BIGINT AS err FROM per JOIN size USING (bucket)) SELECT trunc(sum(p * err)::DOUBLE / sum(p))::BIGINT AS error_e4 FROM e""")(_cost(lambda b, p: cost.model_error(b, p, "k", BUCKETS)))
register("cost_build_walk", LAYOUT + " SELECT sum(pos - 1 + (f - 1) * pos)::BIGINT AS walked FROM lay")(_cost(lambda b, p: cost.vec_build_lookups(b, "k", BUCKETS)))
#: The layout has 64 pages and the page table 64 entries, so only a task's first access to a page misses.
PAGES = """{}, a AS (SELECT floor(ord * 8 / (SELECT max(ord) + 1 FROM probe)::DOUBLE)::INTEGER AS task, k % 16384 // 256 AS page FROM probe)
SELECT task, count(*) AS accesses, count(DISTINCT page) AS misses FROM a GROUP BY 1"""
for _o in ORDERS:
    for _a, _spark, _duck, _page in (("modulo", lambda: locality.modulo_address("k", 16384), "k % 16384", 256), ("duo", lambda: locality.duo_address("k", 4096), f"CASE WHEN k & 1 = 0 THEN {u_sql('h0', 'k')} & 4095 ELSE {u_sql('h1', 'k')} & 4095 END", 64)):
        register(f"cost_far_jumps_{_a}_{_o}", make_sql("zipf_1n", _o) + f", a AS (SELECT {_duck} AS a, ord FROM probe), l AS (SELECT a, lag(a) OVER (ORDER BY ord) AS b FROM a) SELECT count(b) AS neighbours, sum(CASE WHEN abs(a - b) >= {_page} THEN 1 ELSE 0 END)::BIGINT AS far FROM l WHERE b IS NOT NULL")(lambda spark, d, o=_o, a=_spark, page=_page: locality.far_jumps(make(spark, d, "zipf_1n", o)[1], a(), page))
    register(f"cost_page_misses_{_o}", PAGES.format(make_sql("zipf_1n", _o)))(lambda spark, d, o=_o: locality.lru_misses(make(spark, d, "zipf_1n", o)[1], locality.modulo_address("k", 16384), 256))
for _rule, _t in (("lsb", "(k & 1)::INTEGER"), ("zero", "0")):
    register(f"cost_balance_{_rule}", MN + f" SELECT {_t} AS tbl, count(*) AS keys FROM (SELECT DISTINCT k FROM build) GROUP BY 1")(lambda spark, d, r=_rule: cost.first_table_balance(make(spark, d, "gauss_mn")[0], "k", r))
for _s in ("sequential_1n", "gauss_mn", "zipf_mn"):
    register(f"cost_latch_share_{_s}", make_sql(_s) + f""", r AS (SELECT min(k) AS low, max(k) AS high FROM build), d AS (SELECT greatest(0, least({PARTS - 1}, floor((k - low) * {PARTS} / (high - low + 1)::DOUBLE)))::INTEGER AS part FROM build, r), c AS (SELECT part, count(*) AS n FROM d GROUP BY 1)
SELECT count(*) AS parts, sum(n)::BIGINT AS rows, max(n) AS largest, floor(max(n) * 1000 * count(*) / sum(n)::DOUBLE)::BIGINT AS max_to_mean_e3 FROM c""")(lambda spark, d, s=_s: cost.latch_share(make(spark, d, s)[0], "k", PARTS))
for _o in ORDERS:
    register(f"cost_fragments_{_o}", make_sql("sequential_1n", _o) + " SELECT count(*) AS fragments, count(DISTINCT part) AS parts FROM (SELECT DISTINCT floor(ord * 8 / (SELECT max(ord) + 1 FROM build)::DOUBLE)::INTEGER AS task, k // 64 % 256 AS part FROM build)")(lambda spark, d, o=_o: cost.fragments(make(spark, d, "sequential_1n", o)[0].withColumn("k", F.floor(F.col("k") / 64)), "k", 256, 8))
register("cost_contention", MN + f", a AS (SELECT {duo_locate_sql('k', 4096)} FROM (SELECT DISTINCT k FROM build)), c AS (SELECT count(*) AS n FROM a GROUP BY tbl, CASE WHEN tbl = 0 THEN b0 ELSE b1 END) SELECT sum(n - 1)::BIGINT AS waiting, max(n) AS largest FROM c")(_cost(lambda b, p: cost.contention(b, "k", 4096)))
for _s in SETS:
    register(f"cost_cardinality_{_s}", make_sql(_s) + PAIRS)(lambda spark, d, s=_s: cost.join_cardinality(*make(spark, d, s), "k"))

# --- cuckoo store ------------------------------------------------------------------------------------------------

# Keys from -3 on, so that some are negative.
register("duo_addresses", f"SELECT k, {duo_locate_sql('k', 16)} FROM (SELECT o_orderkey - 3 AS k FROM orders)")(lambda spark, d: load(spark, d, "orders", ["o_orderkey"]).select((F.col("o_orderkey") - 3).alias("k")).select("k", duo_locate(F.col("k"), 16).alias("a")).select("k", "a.*"))


def _layout(spark, d, name="gauss_mn", **how):
    return duo.duo_build(make(spark, d, name)[0], "k", **how)


register("duo_keys_stored", MN + " SELECT count(DISTINCT k) AS n, sum(DISTINCT k)::BIGINT AS key_sum FROM build")(lambda spark, d: _layout(spark, d).agg(F.count(F.lit(1)).alias("n"), F.sum("k").alias("key_sum")))
register("duo_dup_address_zero", "SELECT 0::BIGINT AS shared")(lambda spark, d: _layout(spark, d).groupBy("tbl", "bucket", "slot").count().where("count > 1").agg(F.count(F.lit(1)).alias("shared")))
register("duo_wrong_address_zero", "SELECT 0::BIGINT AS wrong")(lambda spark, d: (lambda la: la.withColumn("a", duo_locate(F.col("k"), la.first()["buckets"])).where("not ((tbl = 0 and bucket = a.b0 and slot = a.s0) or (tbl = 1 and bucket = a.b1 and slot = a.s1))").agg(F.count(F.lit(1)).alias("wrong")))(_layout(spark, d)))


def _lookups(spark, d):
    """Slots read by the two-address join itself."""
    b, p = make(spark, d, "gauss_mn")
    layout, shape = duo.duo_build_local(b, "k")
    found = duo.duo_probe(layout, p.select("k", "p_val"), shape=shape)
    return found.agg(F.count(F.lit(1)).alias("found"), F.sum((F.col("lookups") > 2).cast("long")).alias("beyond_two"))


register("duo_lookup_le2", MN + " SELECT count(*) AS found, 0::BIGINT AS beyond_two FROM probe WHERE k IN (SELECT k FROM build)")(_lookups)
register("duo_find", MN + " SELECT count(*) AS found FROM (SELECT DISTINCT k FROM build) WHERE k IN (SELECT o_custkey FROM orders)")(lambda spark, d: duo.duo_find(_layout(spark, d), load(spark, d, "orders", ["o_custkey"]).select(F.col("o_custkey").alias("k")).distinct()).agg(F.count(F.lit(1)).alias("found")))
register("duo_delete", MN + " SELECT count(*) AS n FROM (SELECT DISTINCT k FROM build) WHERE k NOT IN (SELECT o_custkey FROM orders)")(lambda spark, d: duo.duo_delete(_layout(spark, d), load(spark, d, "orders", ["o_custkey"]).select(F.col("o_custkey").alias("k")).distinct()).agg(F.count(F.lit(1)).alias("n")))
for _fail in ("grow", "reseed", "stash"):
    register(f"duo_full_{_fail}", "SELECT count(*) AS n FROM orders")(lambda spark, d, f=_fail: duo.duo_build(load(spark, d, "orders", ["o_orderkey"]).select(F.col("o_orderkey").alias("k")), "k", buckets=duo_buckets(load(spark, d, "orders", ["o_orderkey"]).count()) // (2 if f != "reseed" else 1), on_fail=f).agg(F.count(F.lit(1)).alias("n")))
register("duo_first_table_zero", MN + " SELECT count(DISTINCT k) AS n FROM build")(lambda spark, d: _layout(spark, d, rule="zero").agg(F.count(F.lit(1)).alias("n")))

# --- worked example ----------------------------------------------------------------------------------------------

#: Of seven orders five go to key 7, one to 3 and one to 13: a bucket of one hot key and a bucket of two keys.
EXAMPLE_KEY = "CASE WHEN o_orderkey % 7 < 5 THEN 7 WHEN o_orderkey % 7 = 5 THEN 3 ELSE 13 END"


def _example(spark, d):
    b = load(spark, d, "orders", ["o_orderkey"]).select(F.expr(EXAMPLE_KEY).cast("long").alias("k"), F.col("o_orderkey").alias("ord"))
    out = None
    for k in (7, 13, 17, 4):
        p = literal(spark, [(k,)], "k long")
        row = cost.observed_chain(b, p, "k", 10).select(F.lit(k).cast("long").alias("k"), F.col("lookups").alias("chain"))
        row = row.join(cost.observed_vecchain(b, p, "k", 10).select(F.col("lookups").alias("vecchain"))).join(cost.observed_reads(b, p, "k").select("reads", "vectors"))
        out = row if out is None else out.unionByName(row)
    return out


register("bucket_example_reads", f"""WITH b AS (SELECT {EXAMPLE_KEY}::BIGINT AS k, o_orderkey AS ord FROM orders), g AS (SELECT k, count(*) AS f, min(ord) AS first FROM b GROUP BY k), s AS (SELECT *, row_number() OVER (PARTITION BY k % 10 ORDER BY first) AS pos FROM g)
SELECT p.k, coalesce(sum(s.f), 0)::BIGINT AS chain, coalesce(max(s.pos) FILTER (s.k = p.k), count(s.k))::BIGINT AS vecchain, coalesce(max(s.f) FILTER (s.k = p.k), 0)::BIGINT AS reads, count(*) FILTER (s.k = p.k) AS vectors FROM (VALUES (7::BIGINT), (13), (17), (4)) p(k) LEFT JOIN s ON s.k % 10 = p.k % 10 GROUP BY 1""")(_example)

# --- profile and advice ------------------------------------------------------------------------------------------

PROFILE = """, f AS (SELECT k, count(*) AS f FROM build GROUP BY k), l AS (SELECT k, lag(k) OVER (ORDER BY ord) AS b FROM build),
prof AS (SELECT (SELECT sum(f)::BIGINT FROM f) AS n, (SELECT count(*) FROM f) AS u, (SELECT max(f) FROM f) AS max_f, (SELECT sum(f::HUGEINT * f)::BIGINT FROM f) AS sum_f2, (SELECT min(k) FROM f) AS low, (SELECT max(k) FROM f) AS high,
(SELECT count(*) FROM l WHERE k > b) AS ups, (SELECT count(*) FROM l WHERE k < b) AS downs)"""
ADVICE = """, s AS (SELECT *, n / u AS d, coalesce(ups / nullif(ups + downs, 0), 1.0) AS ordered, u / (high - low + 1) AS dense, max_f / n AS top, n * 24 AS bytes FROM prof),
r AS (SELECT *, CASE """ + " ".join(f"WHEN {c.format(parts=8, limit=8 << 30)} THEN '{n}'" for n, c, _, _ in advisor.RULES) + """ END AS rule FROM s)
SELECT rule, CASE rule """ + " ".join(f"WHEN '{n}' THEN '{p}'" for n, _, p, _ in advisor.RULES) + " END AS partitioning, CASE rule " + " ".join(f"WHEN '{n}' THEN '{s}'" for n, _, _, s in advisor.RULES) + " END AS store, (top > 1.0 / 8 OR u < 32) AS veto_latched, (d > 1.01 AND ordered <= 0.6) AS veto_private FROM r"
for _s in ("sequential_1n", "near_repeat_1n", "gauss_mn", "zipf_mn"):
    for _o in ORDERS:
        register(f"profile_{_s}_{_o}", make_sql(_s, _o) + PROFILE + " SELECT * FROM prof")(lambda spark, d, s=_s, o=_o: profiles.profile(make(spark, d, s, o)[0], "k"))
        register(f"advise_{_s}_{_o}", make_sql(_s, _o) + PROFILE + ADVICE)(lambda spark, d, s=_s, o=_o: advisor.advice(profiles.profile(make(spark, d, s, o)[0], "k")))
register("profile_match_rate", make_sql("gauss_1n") + " SELECT count(*) AS rows, sum(CASE WHEN o_custkey IN (SELECT k FROM probe) THEN 1 ELSE 0 END)::BIGINT AS matched FROM orders")(lambda spark, d: profiles.match_rate(make(spark, d, "gauss_1n")[1], load(spark, d, "orders", ["o_custkey"]).select(F.col("o_custkey").alias("k")), "k"))
register("profile_zipf_exponent", make_sql("zipf_mn") + ", f AS (SELECT k, count(*) AS f FROM build GROUP BY k), r AS (SELECT f, row_number() OVER (ORDER BY f DESC, k) AS r FROM f) SELECT round(-regr_slope(ln(f), ln(r)), 4) AS exponent FROM r")(lambda spark, d: profiles.zipf_exponent(make(spark, d, "zipf_mn")[0], "k"))
register("profile_sketch", "WITH f AS (SELECT l_partkey, count(*) AS f FROM lineitem GROUP BY 1) SELECT sum(f)::BIGINT AS n, TRUE AS about, max(f) AS sample_max_f FROM f")(lambda spark, d: profiles.sketch(load(spark, d, "lineitem", ["l_partkey"]), "l_partkey").join(F.broadcast(load(spark, d, "lineitem", ["l_partkey"]).agg(F.count_distinct("l_partkey").alias("u")))).select("n", (F.abs(F.col("u_about") - F.col("u")) <= 0.1 * F.col("u")).alias("about"), "sample_max_f"))

# --- key sets for throughput and worst cases, widths, hash families, sizes ----------------------------------------

for _odd in (0, 1):
    register(f"gen_parity_{_odd}", f"SELECT 2 * o_orderkey + {_odd} AS k, o_orderkey AS ord FROM orders")(lambda spark, d, o=_odd: parity_keys(numbered(spark, d), o))
    register(f"duo_parity_{_odd}_stored", "SELECT count(*) AS n FROM orders")(lambda spark, d, o=_odd: duo.duo_build(parity_keys(numbered(spark, d), o), "k").agg(F.count(F.lit(1)).alias("n")))
    register(f"cost_balance_parity_{_odd}", f"SELECT {_odd} AS tbl, count(*) AS keys FROM orders")(lambda spark, d, o=_odd: cost.first_table_balance(parity_keys(numbered(spark, d), o), "k"))
register("gen_one_bucket", "SELECT 64 * o_orderkey AS k, o_orderkey AS ord FROM orders")(lambda spark, d: one_bucket_keys(numbered(spark, d), 64))
register("cost_one_bucket_chain", "SELECT 64::BIGINT * o_orderkey % 64 AS bucket, count(*) AS n FROM orders GROUP BY 1")(lambda spark, d: one_bucket_keys(numbered(spark, d), 64).groupBy(bucket_of(F.col("k"), 64).alias("bucket")).agg(F.count(F.lit(1)).alias("n")))
register("gen_uniform_keys", f"SELECT {u_sql('uk', 'o_orderkey')} % (SELECT count(*) FROM orders) + 1 AS k, o_orderkey AS ord FROM orders")(lambda spark, d: (lambda rows: uniform_keys(rows, rows.count()))(numbered(spark, d)))
for _ways in (1, 2, 8):
    register(f"duo_ways_{_ways}", MN + " SELECT count(DISTINCT k) AS n FROM build")(lambda spark, d, w=_ways: _layout(spark, d, ways=w, buckets=4 * duo_buckets(20_000) // w).agg(F.count(F.lit(1)).alias("n")))
for _family in ("xx", "murmur3"):
    register(f"duo_family_{_family}", MN + " SELECT count(DISTINCT k) AS n FROM build")(lambda spark, d, f=_family: _layout(spark, d, family=f).agg(F.count(F.lit(1)).alias("n")))
register("duo_local_stored", MN + " SELECT count(DISTINCT k) AS n, sum(DISTINCT k)::BIGINT AS key_sum FROM build")(lambda spark, d: duo.duo_build_local(make(spark, d, "gauss_mn")[0], "k")[0].agg(F.count(F.lit(1)).alias("n"), F.sum("k").alias("key_sum")))
register("duo_steps_bounded", "SELECT TRUE AS bounded")(lambda spark, d: _layout(spark, d).agg((F.max("steps") <= F.log2(F.max("buckets"))).alias("bounded")))
register("cost_layout_bytes", MN + ", s AS (SELECT count(*) AS n, count(DISTINCT k) AS u FROM build) SELECT n * 24 AS chain, u * 48 + n * 8 AS vecchain, 32768 * 40 + n * 8 AS duo FROM s")(lambda spark, d: make(spark, d, "gauss_mn")[0].agg(F.count(F.lit(1)).alias("n"), F.count_distinct("k").alias("u")).select(*(c.alias(name) for name, c in layout_bytes(F.col("n"), F.col("u"), F.lit(32768)).items())))
