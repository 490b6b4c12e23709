"""Exact lookup, read and balance counts of the stores, and the models they are held against.

All are aggregates over frequencies, so nothing is expanded.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from skewjoin.functions.hashing import bucket_of, duo_locate
from skewjoin.operators.partitioning import range_part
from skewjoin.operators.stores import frequencies, vec_layout


def chain_histogram(build: DataFrame, key: str, buckets: int, distinct: bool = False) -> DataFrame:
    """(length, chains): how many chains have which length, in pairs or in distinct keys."""
    keys = build.select(key).distinct() if distinct else build.select(key)
    per = keys.groupBy(bucket_of(F.col(key), buckets).alias("bucket")).agg(F.count(F.lit(1)).alias("length"))
    return per.groupBy("length").agg(F.count(F.lit(1)).alias("chains"))


def bucket_stats(build: DataFrame, probe: DataFrame, key: str, buckets: int, times: str | None = None) -> DataFrame:
    """(bucket, n, u, p): build rows, distinct build keys and probe rows of each bucket with a build key.

    times, here and below: the column of a counted probe that says how many rows each of its rows stands for.
    """
    b = frequencies(build, key).withColumn("bucket", bucket_of(F.col(key), buckets)).groupBy("bucket").agg(F.sum("f").alias("n"), F.count(F.lit(1)).alias("u"))
    p = frequencies(probe, key, "fp", times).withColumn("bucket", bucket_of(F.col(key), buckets)).groupBy("bucket").agg(F.sum("fp").alias("p"))
    return b.join(p, "bucket", "left").select("bucket", "n", "u", F.coalesce("p", F.lit(0)).alias("p"))


def wide(c: Column | str) -> Column:
    return (F.col(c) if isinstance(c, str) else c).cast("decimal(19,0)")


def observed_chain(build: DataFrame, probe: DataFrame, key: str, buckets: int, times: str | None = None) -> DataFrame:
    """One row: lookups when each probe walks its whole chain, hit or miss."""
    return bucket_stats(build, probe, key, buckets, times).agg(F.coalesce(F.sum(wide("p") * wide("n")), F.lit(0)).cast("long").alias("lookups"))


def observed_vecchain(build: DataFrame, probe: DataFrame, key: str, buckets: int, times: str | None = None) -> DataFrame:
    """One row: lookups when a probe stops at its key's place among the bucket's distinct keys; a miss sees them all."""
    layout = vec_layout(build, key, buckets).select(key, "bucket", "pos")
    u = layout.groupBy("bucket").agg(F.count(F.lit(1)).alias("u"))
    p = frequencies(probe, key, "fp", times).withColumn("bucket", bucket_of(F.col(key), buckets))
    seen = p.join(layout.drop("bucket"), key, "left").join(u, "bucket", "left")
    return seen.agg(F.coalesce(F.sum(wide("fp") * wide(F.coalesce("pos", "u", F.lit(0)))), F.lit(0)).cast("long").alias("lookups"))


def observed_duo(layout: DataFrame, probe: DataFrame, key: str, buckets: int, rule: str = "lsb") -> DataFrame:
    """One row: lookups and the most for one probe: 1 at the first table, 2 otherwise and for a miss."""
    p = frequencies(probe, key, "fp").withColumn("first", duo_locate(F.col(key), buckets, rule=rule)["tbl"])
    seen = p.join(layout.select(key, "tbl"), key, "left").withColumn("n", F.when(F.col("tbl") == F.col("first"), 1).otherwise(2))
    return seen.agg(F.coalesce(F.sum(wide("fp") * F.col("n")), F.lit(0)).cast("long").alias("lookups"), F.max("n").alias("most"))


def observed_reads(build: DataFrame, probe: DataFrame, key: str) -> DataFrame:
    """One row: values read by all probes, vectors touched, and probes without a match."""
    both = frequencies(probe, key, "fp").join(frequencies(build, key), key, "left")
    return both.agg(
        F.coalesce(F.sum(wide("fp") * wide(F.coalesce("f", F.lit(0)))), F.lit(0)).cast("long").alias("reads"),
        F.coalesce(F.sum(F.when(F.col("f").isNotNull(), F.col("fp"))), F.lit(0)).alias("vectors"),
        F.coalesce(F.sum(F.when(F.col("f").isNull(), F.col("fp"))), F.lit(0)).alias("misses"),
    )


def models(build: DataFrame, probe: DataFrame, key: str, buckets: int) -> DataFrame:
    """One row: the three models summed over probes: K, K / 2, and K / (2 D) + D with K pairs and D = n / u of a bucket.

    The last is rounded to six digits in each bucket, so that the sum is exact decimal in any engine.
    """
    s = bucket_stats(build, probe, key, buckets)
    skewed = F.round(F.col("u") / F.lit(2.0) + F.col("n") / F.col("u"), 6).cast("decimal(28,6)")
    return s.agg(
        F.sum(wide("p") * wide("n")).cast("long").alias("chain_model"),
        (F.sum(wide("p") * wide("n")) / 2).cast("decimal(28,1)").alias("unique_model"),
        F.sum(F.col("p").cast("decimal(10,0)") * skewed).cast("decimal(38,6)").alias("skewed_model"),
    )


def model_error(build: DataFrame, probe: DataFrame, key: str, buckets: int) -> DataFrame:
    """One row: mean relative error of the skewed model against lookups plus reads, weighted by probes, in ten-thousandths."""
    layout = vec_layout(build, key, buckets)
    p = frequencies(probe, key, "fp")
    per = p.join(layout, key).groupBy("bucket").agg(F.sum("fp").alias("p"), F.sum(wide("fp") * wide(F.col("pos") + F.col("f"))).alias("seen"))
    size = layout.groupBy("bucket").agg(F.sum("f").alias("n"), F.count(F.lit(1)).alias("u"))
    both = per.join(size, "bucket").withColumn("observed", F.col("seen").cast("double") / F.col("p")).withColumn("model", F.col("u") / F.lit(2.0) + F.col("n") / F.col("u"))
    error = F.round(F.abs(F.col("observed") - F.col("model")) / F.col("observed") * 10000, 0).cast("long")
    return both.agg((F.sum(F.col("p") * error).cast("double") / F.sum("p")).cast("long").alias("error_e4"))


def join_cardinality(build: DataFrame, probe: DataFrame, key: str) -> DataFrame:
    """One row: how many pairs a full expansion would make."""
    both = frequencies(build, key).join(frequencies(probe, key, "fp"), key)
    return both.agg(F.coalesce(F.sum(wide("f") * wide("fp")), F.lit(0)).cast("long").alias("pairs"))


def balance(df: DataFrame, part: Column, most: int = 1000) -> DataFrame:
    """One row: parts with rows, rows, largest part, and its ratio to the mean in thousandths."""
    per = df.groupBy(part.alias("part")).agg(F.count(F.lit(1)).alias("n"))
    return per.agg(F.count(F.lit(1)).alias("parts"), F.sum("n").alias("rows"), F.max("n").alias("largest"), F.floor(F.max("n") * most * F.count(F.lit(1)) / F.sum("n")).cast("long").alias("max_to_mean_e3"))


def first_table_balance(build: DataFrame, key: str, rule: str = "lsb") -> DataFrame:
    """(tbl, keys): how many distinct keys try which table first."""
    t = F.col(key).bitwiseAND(F.lit(1)).cast("int") if rule == "lsb" else F.lit(0)
    return build.select(key).distinct().groupBy(t.alias("tbl")).agg(F.count(F.lit(1)).alias("keys"))


def latch_share(build: DataFrame, key: str, parts: int) -> DataFrame:
    """As balance(), for shared partitions by key range: the largest share is what its latch serialises."""
    low_high = build.agg(F.min(key).alias("_low"), F.max(key).alias("_high"))
    dealt = build.join(F.broadcast(low_high))
    return balance(dealt, range_part(F.col(key), F.col("_low"), F.col("_high"), parts))


def fragments(build: DataFrame, key: str, parts: int, tasks: int, order: str = "ord", how: str = "modulo") -> DataFrame:
    """One row: non-empty (task, partition) pairs if each task takes an equal share of the arrivals."""
    n = build.agg((F.max(order) + 1).alias("_n"))
    task = F.floor(F.col(order) * tasks / F.col("_n")).cast("int")
    pairs = build.join(F.broadcast(n)).select(task.alias("task"), bucket_of(F.col(key), parts, how).alias("part")).distinct()
    return pairs.agg(F.count(F.lit(1)).alias("fragments"), F.count_distinct("part").alias("parts"))


def contention(build: DataFrame, key: str, buckets: int) -> DataFrame:
    """One row: first-round arrivals at a bucket beyond the first, over all distinct keys, and the largest of them."""
    a = build.select(key).distinct().withColumn("a", duo_locate(F.col(key), buckets))
    per = a.groupBy("a.tbl", F.when(F.col("a.tbl") == 0, F.col("a.b0")).otherwise(F.col("a.b1")).alias("b")).agg(F.count(F.lit(1)).alias("n"))
    return per.agg(F.sum(F.col("n") - 1).alias("waiting"), F.max("n").alias("largest"))


def vec_build_lookups(build: DataFrame, key: str, buckets: int, order: str = "ord") -> DataFrame:
    """One row: positions walked while inserting: to the key's place, or past all keys there if it is new.

    A key's later rows stop at its place; its first row sees the keys before it.
    """
    layout = vec_layout(build, key, buckets, order=order)
    return layout.agg(F.sum(wide("pos") - 1 + wide(F.col("f") - 1) * wide("pos")).cast("long").alias("walked"))
