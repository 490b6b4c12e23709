"""The partitioned variants' partition phases.

Each function adds reserved partition columns to a side and deals its rows out by them; joins keep these columns among
their keys, so no second exchange is planned.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Reserved names of temporary columns; hash_join refuses sides that use the prefix.
PREFIX = "_sj_"
PART, DIGIT1, DIGIT2 = "_sj_part", "_sj_r1", "_sj_r2"
#: Bytes of a side that one task takes, and of a piece inside it.
TASK_BYTES, INNER_BYTES = 128 << 20, 1 << 20
ORDERED = ("byte", "short", "integer", "long", "float", "double", "decimal", "date", "timestamp", "timestamp_ntz", "string", "boolean")


def position(key: Column, kind: str) -> Column:
    """A key of any ordered type as a number in the same order (texts by their first six bytes)."""
    if kind == "string":
        return F.conv(F.hex(F.substring(F.rpad(key.cast("binary"), 6, b"\x00"), 1, 6)), 16, 10).cast("double")
    if kind == "date":
        return F.unix_date(key).cast("double")
    if kind.startswith("timestamp"):
        return key.cast("timestamp").cast("double")
    return key.cast("double")


def range_part(key: Column, low: Column, high: Column, parts: int) -> Column:
    """Shared partitions follow the key's range: a narrow range of hot keys falls into few of them; null is in the first.

    In double precision, so that the span of 64-bit keys does not overflow.
    """
    key, low, high = (c.cast("double") for c in (key, low, high))
    return F.coalesce(F.greatest(F.lit(0), F.least(F.lit(parts - 1), F.floor((key - low) * parts / (high - low + 1)))), F.lit(0)).cast("int")


def key_range(build: DataFrame, key: str) -> DataFrame:
    """One row: smallest and largest position of the keys."""
    kind = build.schema[key].dataType.typeName().split("(")[0]
    if kind not in ORDERED:
        raise ValueError(f"shared partitions need a key with an order, not {kind}")
    at = position(F.col(key), kind)
    return build.agg(F.min(at).alias("_sj_low"), F.max(at).alias("_sj_high"))


def latched(df: DataFrame, key: str, bounds: DataFrame, parts: int, deal: bool = True) -> DataFrame:
    """All rows of one key range in one shared partition; the row of bounds is one, so its broadcast is bounded.

    A partition takes whatever its range holds, and a narrow range collapses into one task: that is the weakness this
    variant is measured for, so use it as a baseline.
    """
    at = position(F.col(key), df.schema[key].dataType.typeName().split("(")[0])
    part = range_part(at, F.col("_sj_low"), F.col("_sj_high"), parts)
    out = df.join(F.broadcast(bounds)).withColumn(PART, part).drop("_sj_low", "_sj_high")
    return out.repartitionById(parts, PART) if deal else out


def private(df: DataFrame, key: str, parts: int) -> DataFrame:
    """The partition number alone. No row moves before the build: the partial aggregate of the grouping that follows
    holds one fragment for each (task, partition, key), and the exchange merges the fragments of all tasks."""
    return df.withColumn(PART, F.pmod(F.xxhash64(key), F.lit(parts)).cast("int"))


def radix(df: DataFrame, key: str, bits: tuple[int, int] = (3, 3), deal: bool = True) -> DataFrame:
    """Two passes of hash bits: the first deals rows out over tasks, the second is a digit inside a task."""
    h = F.xxhash64(key)
    digits = df.withColumn(DIGIT1, h.bitwiseAND(F.lit((1 << bits[0]) - 1)).cast("int")).withColumn(DIGIT2, F.shiftrightunsigned(h, bits[0]).bitwiseAND(F.lit((1 << bits[1]) - 1)).cast("int"))
    return digits.repartitionById(1 << bits[0], DIGIT1) if deal else digits


def radix_bits(build_bytes: int, target_bytes: int = TASK_BYTES, inner_bytes: int = INNER_BYTES, most: int = 20) -> tuple[int, int]:
    """Bits of the first pass from the memory of a task, of the second from a cache-sized piece."""
    first = min(most, max(0, math.ceil(math.log2(max(1, build_bytes / target_bytes)))))
    second = min(most, max(0, math.ceil(math.log2(max(1, min(build_bytes, target_bytes) / inner_bytes)))))
    return first, second
