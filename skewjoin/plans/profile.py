"""One row of statistics about a join side: size, duplication, skew, order, range."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

BLOCK = 4096


def profile(df: DataFrame, key: str, order: str = "ord") -> DataFrame:
    """n, u, max_f, sum_f2, low, high, ups and downs of neighbours in arrival order (ties count for neither)."""
    f = df.where(F.col(key).isNotNull()).groupBy(key).agg(F.count(F.lit(1)).alias("f"))
    shape = f.agg(F.coalesce(F.sum("f"), F.lit(0)).alias("n"), F.count(F.lit(1)).alias("u"), F.max("f").alias("max_f"), F.sum(F.col("f").cast("decimal(19,0)") * F.col("f")).cast("long").alias("sum_f2"), F.min(key).alias("low"), F.max(key).alias("high"))
    return shape.join(F.broadcast(order_share(df, key, order)))


def order_share(df: DataFrame, key: str, order: str = "ord") -> DataFrame:
    """One row: neighbours with a rising and with a falling key, by blocks as in locality.far_jumps."""
    rows = df.select(F.col(order).alias("o"), F.col(key).alias("k")).withColumn("block", F.floor(F.col("o") / BLOCK))
    ends = rows.groupBy("block").agg(F.max_by("k", "o").alias("end"))
    ends = ends.select("block", F.lag("end").over(Window.orderBy("block")).alias("before"))
    inside = F.lag("k").over(Window.partitionBy("block").orderBy("o"))
    pairs = rows.withColumn("last", inside).join(ends, "block").withColumn("last", F.coalesce("last", "before"))
    count = lambda c: F.coalesce(F.sum(F.when(c, 1).otherwise(0)), F.lit(0))
    return pairs.agg(count(F.col("k") > F.col("last")).alias("ups"), count(F.col("k") < F.col("last")).alias("downs"))


def sketch(df: DataFrame, key: str) -> DataFrame:
    """What profile() says of size and skew without the order: (n, u_about, sample_max_f).

    The number of keys comes from a sketch. The largest frequency, named sample_max_f, is exact over all rows: counts
    combine before the shuffle, so a hot key sends one row from each task.
    """
    total = df.agg(F.count(key).alias("n"), F.approx_count_distinct(key, 0.02).alias("u_about"))
    f = df.where(F.col(key).isNotNull()).groupBy(key).agg(F.count(F.lit(1)).alias("f"))
    return total.join(F.broadcast(f.agg(F.coalesce(F.max("f"), F.lit(0)).alias("sample_max_f"))))


def zipf_exponent(df: DataFrame, key: str) -> DataFrame:
    """One row: slope of log frequency against log rank over all keys, sign turned.

    Keys of one frequency fill a run of ranks, so the sums come from the histogram of frequencies, which has at most
    sqrt(2 n) rows, and no window holds all keys. A run's sum of ln(rank) and of its square are taken from its ranks.
    """
    f = df.where(F.col(key).isNotNull()).groupBy(key).agg(F.count(F.lit(1)).alias("f"))
    runs = f.groupBy("f").agg(F.count(F.lit(1)).alias("c"))
    ends = runs.withColumn("to", F.sum("c").over(Window.orderBy(F.desc("f"))))
    # A long run is summed in pieces of BLOCK ranks, so that none is one row's work.
    starts = F.sequence(F.col("to") - F.col("c") + 1, F.col("to"), F.lit(BLOCK).cast("long"))
    pieces = ends.select("f", "to", F.explode(starts).alias("a")).withColumn("r", F.explode(F.sequence("a", F.least("to", F.col("a") + BLOCK - 1))))
    return pieces.agg(F.round(-F.regr_slope(F.ln("f"), F.ln("r")), 4).alias("exponent"))


def match_rate(build: DataFrame, probe: DataFrame, key: str) -> DataFrame:
    """One row: probe rows and those with a match."""
    fp = probe.groupBy(key).agg(F.count(F.lit(1)).alias("fp"))
    both = fp.join(build.select(F.col(key).alias("_k")).distinct(), F.col(key) == F.col("_k"), "left")
    return both.agg(F.sum("fp").alias("rows"), F.coalesce(F.sum(F.when(F.col("_k").isNotNull(), F.col("fp"))), F.lit(0)).alias("matched"))
