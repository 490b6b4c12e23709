"""The eight skew data sets in ordered and shuffled form, regenerated from the orders table.

Row i of a set comes from order key i, all random numbers from hashes, so any engine with MD5 makes the same rows.
Build is (k, b_val, ord), probe is (k, p_val, ord); `ord` is the arrival order, which a DataFrame does not keep.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from skewjoin.functions.hashing import digits, hex_bytes, u, u_sql, uniform, uniform_sql
from skewjoin.sources.scratch import Scratch
from skewjoin.sources.tables import load

SETS = ("sequential_1n", "near_repeat_1n", "gauss_1n", "gauss_mn", "gauss_mk", "zipf_1n", "zipf_mn", "zipf_mk")
ORDERS = ("ordered", "shuffled")
N = 16
#: Rows that stay together when the table's rows are dealt out to tasks.
RUN = 1024
#: Weights are whole numbers of 2**40 / rank**2, so ranks beyond 2**20 have none and the table has a fixed bound.
ZIPF_TOP, ZIPF_RANKS = 1 << 40, 1 << 20


def gauss(salt: str, x: Column, mean: float, sd: float, multi: float) -> Column:
    """Whole part of |N(mean, sd)| · multi by Box-Muller, rounded first so that libraries' last bits do not matter."""
    z = F.sqrt(F.lit(-2.0) * F.ln(uniform(salt + "a", x))) * F.cos(F.lit(2.0) * F.pi() * uniform(salt + "b", x))
    return F.floor(F.round(F.abs(F.lit(mean) + F.lit(sd) * z) * F.lit(multi), 6)).cast("long")


def gauss_sql(salt: str, x: str, mean: float, sd: float, multi: float) -> str:
    z = f"sqrt(-2.0 * ln({uniform_sql(salt + 'a', x)})) * cos(2.0 * pi() * {uniform_sql(salt + 'b', x)})"
    return f"CAST(floor(round(abs({mean} + {sd} * {z}) * {multi}, 6)) AS BIGINT)"


def zipf(salt: str, x: Column, n: int) -> Column:
    """Rank drawn with weight 1 / rank**2 among 1..n, by search in the exact whole-number distribution."""
    ranks = min(n, ZIPF_RANKS)

    def look_up(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        ends = np.cumsum(ZIPF_TOP // np.arange(1, ranks + 1, dtype=np.int64) ** 2)
        for draw in batches:
            yield pd.Series(np.searchsorted(ends, draw.to_numpy() % ends[-1], "right") + 1)

    return F.pandas_udf(look_up, "long")(u(salt, x))


def prefix_sums(df: DataFrame, block: Column, order: list, value: str, name: str) -> DataFrame:
    """Adds the sum of `value` over all earlier rows, by (block, order): sums of blocks first, then inside blocks.

    Blocks must follow the order, so no window holds all rows; the window over blocks holds one row for each. The
    join is a sorted one by hint: rows lie sorted by block already, and estimates leave generators out, so that the
    planner takes the rows for the smaller side and broadcasts them.
    """
    df = df.withColumn("_block", block)
    sums = df.groupBy("_block").agg(F.sum(value).alias("_s"))
    before = sums.select("_block", F.coalesce(F.sum("_s").over(Window.orderBy("_block").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("_before"))
    inside = Window.partitionBy("_block").orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    return df.withColumn("_in", F.coalesce(F.sum(value).over(inside), F.lit(0))).join(before.hint("merge"), "_block").withColumn(name, F.col("_before") + F.col("_in")).drop("_block", "_in", "_before")


def shuffled(df: DataFrame) -> DataFrame:
    """The same rows with `ord` replaced by their rank under a hash of it.

    The hash is u() as bytes, which sort as the number does: turning digits into a number costs more than the hash. Each
    task sorts one range of hashes, its block, so a rank is the place in its block after the rows of all blocks before. The
    join is a sorted one by hint, as in prefix_sums.
    """
    parts = min(16**4, int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    rows = df.withColumn("_hex", digits("sh", F.col("ord")))
    # A digit's value from its character: 0 to 9 are codes 48 to 57, a to f codes 97 to 102.
    code = [F.ascii(F.substring("_hex", i, 1)) for i in (1, 2, 3, 4)]
    first = sum((c.bitwiseAND(F.lit(15)) + F.shiftright(c, 6) * 9) * 16 ** (3 - i) for i, c in enumerate(code))
    rows = rows.withColumn("_block", F.shiftright(first.cast("long") * parts, 16).cast("int"))
    sizes = rows.groupBy("_block").agg(F.count(F.lit(1)).alias("_s"))
    before = sizes.select("_block", F.coalesce(F.sum("_s").over(Window.orderBy("_block").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("_before"))
    placed = rows.withColumn("_u", hex_bytes(F.col("_hex"))).drop("_hex").repartitionById(parts, "_block").sortWithinPartitions("_u", "ord")
    placed = placed.withColumn("_in", F.monotonically_increasing_id().bitwiseAND(F.lit((1 << 33) - 1)))
    return placed.join(before.repartitionById(parts, "_block").hint("merge"), "_block").withColumn("ord", F.col("_before") + F.col("_in")).select(df.columns)


def uniform_keys(df: DataFrame, n: int) -> DataFrame:
    """Keys drawn uniformly from 1..n for the throughput comparison."""
    return df.select((F.pmod(u("uk", F.col("i")), F.lit(n)) + 1).alias("k"), F.col("i").alias("ord"))


def parity_keys(df: DataFrame, odd: int) -> DataFrame:
    """All even or all odd keys: the worst case for choosing a table by the low bit."""
    return df.select((2 * F.col("i") + odd).alias("k"), F.col("i").alias("ord"))


def one_bucket_keys(df: DataFrame, buckets: int) -> DataFrame:
    """Keys that all fall into one modulo bucket."""
    return df.select((F.lit(buckets) * F.col("i")).cast("long").alias("k"), F.col("i").alias("ord"))


def numbered(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "orders", ["o_orderkey"]).select(F.col("o_orderkey").alias("i"))


def spread(n: int, scale_mode: str) -> float:
    """Width of the Gaussian key range: absolute, or such that keys are as often repeated as among 2**24 rows."""
    if scale_mode not in ("absolute", "keep_dup"):
        raise ValueError(f"unknown scale_mode {scale_mode!r}")
    return 10000 if scale_mode == "absolute" else 10000 * n / (1 << 24)


def build_side(rows: DataFrame, name: str, n: int, max_repeat: int = 5, scale_mode: str = "absolute") -> DataFrame:
    """(k, ord) in order of arrival."""
    i = F.col("i")
    if name in ("sequential_1n", "gauss_1n", "zipf_1n"):
        return rows.select((i + 1).alias("k"), i.alias("ord"))
    if name.startswith("gauss"):
        return rows.select(gauss("gb", i, 0.015, 0.6, spread(n, scale_mode)).alias("k"), i.alias("ord"))
    if name.startswith("zipf"):
        return rows.select(zipf("zb", i, n).alias("k"), i.alias("ord"))
    if name == "near_repeat_1n":
        keys = rows.select((i + 1).alias("k")).withColumn("_c", (F.pmod(u("rep", F.col("k")), F.lit(max_repeat)) + 1).cast("int"))
        keys = prefix_sums(keys, F.floor(F.col("k") / 4096), ["k"], "_c", "_start").where(F.col("_start") < n)
        return keys.select("k", F.explode(F.sequence(F.col("_start"), F.col("_start") + F.col("_c") - 1)).alias("ord")).where(F.col("ord") < n)
    raise ValueError(f"unknown data set {name!r}")


def matches(name: str, n: int, k_range: str = "open") -> Column:
    """How many probe rows a build record has."""
    i = F.col("ord")
    if name in ("sequential_1n", "near_repeat_1n", "gauss_mn", "zipf_mn"):
        return F.lit(N)
    if name == "gauss_1n":
        return F.least(F.lit(N), gauss("gp", i, 0.015, 0.3, 10).cast("int"))
    if name == "zipf_1n":
        return F.least(F.lit(N), zipf("zp", i, n).cast("int"))
    low, span = (2, 14) if k_range == "open" else (1, 16)
    return (F.pmod(u("mk", i), F.lit(span)) + low).cast("int")


def make(spark: SparkSession, sf_dir: str, name: str, order: str = "ordered", max_repeat: int = 5, k_range: str = "open", match_per: str = "record", scale_mode: str = "absolute", once: bool = False) -> tuple[DataFrame, DataFrame]:
    """(build, probe) of a set.

    Probe rows follow the build order in the ordered form. `max_repeat`, `k_range`, `match_per` (probe rows for each
    build "record" or for each "distinct" key, at its first arrival) and `scale_mode` ("absolute" or "keep_dup", see
    both sides read them, for jobs that go over the set several times; else each pass hashes every row again, and a filter on
    the key does so in the few tasks that read the table.
    """
    rows = numbered(spark, sf_dir)
    n = rows.count()
    # A file of few row groups is read by few tasks, and each row becomes up to N with hashes of its own. Runs stay together.
    rows = rows.repartition(int(spark.conf.get("spark.sql.shuffle.partitions")), F.floor(F.col("i") / RUN))
    build = build_side(rows, name, n, max_repeat, scale_mode)
    if once:
        build = Scratch(spark, "set").save(build)
    if match_per not in ("record", "distinct"):
        raise ValueError(f"unknown match_per {match_per!r}")
    records = build if match_per == "record" else build.groupBy("k").agg(F.min("ord").alias("ord"))
    probe = records.withColumn("_m", matches(name, n, k_range)).where("_m > 0")
    probe = probe.select("k", F.explode(F.sequence(F.col("ord") * N, F.col("ord") * N + F.col("_m") - 1)).alias("ord"))
    build = build.select("k", F.pmod(F.col("ord"), F.lit(1000)).alias("b_val"), "ord")
    probe = probe.select("k", F.pmod(F.col("ord"), F.lit(1000)).alias("p_val"), "ord")
    return (shuffled(build), shuffled(probe)) if order == "shuffled" else (build, probe)


def make_sql(name: str, order: str = "ordered", max_repeat: int = 5, k_range: str = "open", match_per: str = "record", scale_mode: str = "absolute") -> str:
    """WITH clauses for DuckDB that define build and probe."""
    zipf_draw = lambda salt, x: f"{u_sql(salt, x)} % (SELECT sum(w)::BIGINT FROM zw)"
    ctes = ["n AS (SELECT count(*)::BIGINT AS n FROM orders)"]
    wide = 10000 if scale_mode == "absolute" else "(10000 * (SELECT n FROM n) / 16777216.0)"
    if "zipf" in name:
        ctes.append(f"zw AS (SELECT r, {ZIPF_TOP} // (r * r) AS w FROM (SELECT unnest(range(1, (SELECT least(n, {ZIPF_RANKS}) + 1 FROM n))) AS r))")
        ctes.append("zc AS (SELECT r, (sum(w) OVER (ORDER BY r) - w)::BIGINT AS before FROM zw)")
    if name in ("sequential_1n", "gauss_1n", "zipf_1n"):
        ctes.append("b0 AS (SELECT o_orderkey + 1 AS k, o_orderkey AS ord FROM orders)")
    elif name.startswith("gauss"):
        ctes.append(f"b0 AS (SELECT {gauss_sql('gb', 'o_orderkey', 0.015, 0.6, wide)} AS k, o_orderkey AS ord FROM orders)")
    elif name.startswith("zipf"):
        ctes.append(f"b0 AS (SELECT zc.r AS k, d.ord FROM (SELECT o_orderkey AS ord, {zipf_draw('zb', 'o_orderkey')} AS draw FROM orders) d ASOF JOIN zc ON d.draw >= zc.before)")
    else:
        ctes.append(f"rep AS (SELECT o_orderkey + 1 AS k, {u_sql('rep', 'o_orderkey + 1')} % {max_repeat} + 1 AS c FROM orders)")
        ctes.append("reps AS (SELECT k, c, (sum(c) OVER (ORDER BY k) - c)::BIGINT AS start FROM rep)")
        ctes.append("b0 AS (SELECT * FROM (SELECT k, start + unnest(range(0, c)) AS ord FROM reps) WHERE ord < (SELECT n FROM n))")
    recs = "b0"
    if match_per == "distinct":
        ctes.append("b1 AS (SELECT k, min(ord) AS ord FROM b0 GROUP BY k)")
        recs = "b1"
    if name in ("sequential_1n", "near_repeat_1n", "gauss_mn", "zipf_mn"):
        ctes.append(f"m AS (SELECT k, ord, {N} AS m FROM {recs})")
    elif name == "gauss_1n":
        ctes.append(f"m AS (SELECT k, ord, least({N}, {gauss_sql('gp', 'ord', 0.015, 0.3, 10)}) AS m FROM {recs})")
    elif name == "zipf_1n":
        ctes.append(f"m AS (SELECT d.k, d.ord, least({N}, zc.r) AS m FROM (SELECT k, ord, {zipf_draw('zp', 'ord')} AS draw FROM {recs}) d ASOF JOIN zc ON d.draw >= zc.before)")
    else:
        low, span = (2, 14) if k_range == "open" else (1, 16)
        ctes.append(f"m AS (SELECT k, ord, {u_sql('mk', 'ord')} % {span} + {low} AS m FROM {recs})")
    ctes.append(f"p0 AS (SELECT k, ord * {N} + unnest(range(0, m)) AS ord FROM m)")
    rank = f"row_number() OVER (ORDER BY {u_sql('sh', 'ord')}, ord) - 1" if order == "shuffled" else "ord"
    ctes.append(f"build AS (SELECT k::BIGINT AS k, (ord % 1000)::BIGINT AS b_val, ({rank})::BIGINT AS ord FROM b0)")
    ctes.append(f"probe AS (SELECT k::BIGINT AS k, (ord % 1000)::BIGINT AS p_val, ({rank})::BIGINT AS ord FROM p0)")
    return "WITH " + ",\n".join(ctes)
