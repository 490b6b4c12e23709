"""Hot keys: found by a combining count, salted on the probe side, replicated on the build side."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from skewjoin.operators.stores import vectorize


def heavy_hitters(df: DataFrame, key: str, parts: int, theta: float = 1.0) -> DataFrame:
    """Keys with more than theta · rows / parts rows: at most parts / theta of them."""
    counts = df.groupBy(key).agg(F.count(F.lit(1)).alias("_n"))
    total = counts.agg((F.sum("_n") * theta / parts).alias("_limit"))
    return counts.join(F.broadcast(total)).where(F.col("_n") > F.col("_limit")).select(key, "_n")


def split_hot(build: DataFrame, probe: DataFrame, on: str, parts: int, salts: int = 8, theta: float = 1.0) -> DataFrame:
    """Inner join (key, probe columns, build columns) in which a hot probe key is spread over `salts` tasks.

    Hot keys are at most parts / theta, so the broadcast of their list is bounded. Build rows of hot keys are
    replicated `salts` times as vectors, all others once. A sorted join by hint: estimates leave generators out, and a
    broadcast of either side would undo the split.
    """
    hot = F.broadcast(heavy_hitters(probe, on, parts, theta).select(F.col(on).alias("_hot")))
    p = probe.join(hot, F.col(on) == F.col("_hot"), "left")
    spread = F.pmod(F.xxhash64(*[c for c in probe.columns if c != on] or [on]), F.lit(salts)).cast("int")
    p = p.withColumn("_salt", F.when(F.col("_hot").isNotNull(), spread).otherwise(0)).drop("_hot")
    b = vectorize(build, on).drop("f").join(hot, F.col(on) == F.col("_hot"), "left")
    b = b.withColumn("_salt", F.explode(F.when(F.col("_hot").isNotNull(), F.sequence(F.lit(0), F.lit(salts - 1))).otherwise(F.array(F.lit(0))))).drop("_hot")
    joined = p.join(b.hint("merge"), [on, "_salt"]).drop("_salt")
    return joined.selectExpr("*", "inline(vv)").drop("vv")
