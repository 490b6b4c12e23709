"""Chooses partitioning and store from the build side's statistics."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

UNIQUE = 1.01
ORDERED, SHUFFLED = 0.9, 0.6


@dataclass(frozen=True)
class Advice:
    partitioning: str
    store: str
    rule: str
    max_len: int | None = None


#: In this order; the first whose condition holds decides. The same text serves Spark and DuckDB.
RULES: list[tuple[str, str, str, str]] = [
    ("A9", "bytes > {limit}", "radix", "vecchain"),
    ("A1", "d <= 1.01 AND ordered >= 0.9 AND dense >= 0.5", "shared", "chain"),
    ("A2", "d <= 1.01 AND ordered >= 0.9", "shared", "vecchain"),
    ("A3", "d >= 1.5 AND d <= 5 AND max_f <= 3 * d AND ordered <= 0.6", "radix", "vecchain"),
    ("A4", "max_f <= 10 * d AND u >= 100 * {parts} AND d > 1.01", "shared", "vecchain"),
    ("A5", "ordered <= 0.6", "shared", "duo"),
    ("A8", "TRUE", "shared", "vecchain"),
]


def derived(stats: DataFrame, row_bytes: int = 24) -> DataFrame:
    """d, ordered and dense shares, top share and bytes from a profile row."""
    return stats.select(
        "*",
        (F.col("n") / F.col("u")).alias("d"),
        F.coalesce(F.col("ups") / F.nullif(F.col("ups") + F.col("downs"), F.lit(0)), F.lit(1.0)).alias("ordered"),
        (F.col("u") / (F.col("high") - F.col("low") + 1)).alias("dense"),
        (F.col("max_f") / F.col("n")).alias("top"),
        (F.col("n") * row_bytes).alias("bytes"),
    )


def advice(stats: DataFrame, parts: int = 8, limit: int = 8 << 30) -> DataFrame:
    """(rule, partitioning, store, veto_latched, veto_private) for each profile row.

    veto_latched: a narrow key range or a heavy key; veto_private: duplicated keys in shuffled order.
    """
    s = derived(stats)
    rule = F.lit(None).cast("string")
    for name, condition, _, _ in reversed(RULES):
        rule = F.when(F.expr(condition.format(parts=parts, limit=limit)), name).otherwise(rule)
    pick = lambda i: F.create_map(*[F.lit(x) for r in RULES for x in (r[0], r[i])])[F.col("rule")]
    s = s.withColumn("rule", rule)
    return s.select("rule", pick(2).alias("partitioning"), pick(3).alias("store"), ((F.col("top") > 1.0 / parts) | (F.col("u") < 4 * parts)).alias("veto_latched"), ((F.col("d") > UNIQUE) & (F.col("ordered") <= SHUFFLED)).alias("veto_private"))


def choose(stats: DataFrame, parts: int = 8, limit: int = 8 << 30, chunk: int = 4096) -> Advice:
    """The advice for one profile row (one row comes to the driver); chunked vectors where the build is large or a key hot."""
    row = advice(stats, parts, limit).first()
    hot = row["rule"] == "A9" or row["veto_latched"]
    return Advice(row["partitioning"], row["store"], row["rule"], chunk if hot and row["store"] == "vecchain" else None)
