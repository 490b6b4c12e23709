"""Hash-table stores as logical layouts: chains, chains with value vectors, and the vectors alone.

Cost notation: n build rows, U distinct keys, K entries of a bucket, D = n / U.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from skewjoin.functions.hashing import bucket_of


def payload_of(df: DataFrame, key: list[str], payload: list[str] | None) -> list[str]:
    return [c for c in df.columns if c not in key] if payload is None else payload


def vectorize(df: DataFrame, key: str | list[str], payload: list[str] | None = None, max_len: int | None = None) -> DataFrame:
    """One row for each distinct key: key, f (how many rows), vv (their payloads, sorted by the payload fields).

    With `max_len` a key's rows are spread over chunks of about max_len / 2 rows by a hash of the payload, which
    adds a column `chunk`: no vector then outgrows a row or a task. Frequencies come from a count that combines
    before the shuffle. Null keys get a vector like any key; joins drop them.
    """
    key = [key] if isinstance(key, str) else key
    fields = payload_of(df, key, payload)
    item = F.struct(*fields) if fields else F.struct(F.lit(1).alias("_row"))
    grouped = list(key)
    if max_len:
        sizes = df.groupBy(*key).agg(F.count(F.lit(1)).alias("_f")).where(F.col("_f") > max_len)
        spread = F.pmod(F.xxhash64(item), F.ceil(F.col("_f") * 2 / max_len).cast("long"))
        same = [F.col(f"d.{k}").eqNullSafe(F.col(f"s.{k}")) for k in key]
        df = df.alias("d").join(sizes.alias("s"), same, "left").select("d.*", F.coalesce(spread, F.lit(0)).cast("int").alias("chunk"))
        grouped.append("chunk")
    return df.groupBy(*grouped).agg(F.count(F.lit(1)).alias("f"), F.array_sort(F.collect_list(item)).alias("vv"))


def frequencies(df: DataFrame, key: str | list[str], name: str = "f", times: str | None = None) -> DataFrame:
    """A vectorised side without its values: enough for counts, sums and semi joins.

    With `times` each row stands for so many as that column says, as in a side that is counted already.
    """
    n = F.sum(times).cast("long") if times else F.count(F.lit(1))
    return df.groupBy(*([key] if isinstance(key, str) else key)).agg(n.alias(name))


def chain_layout(df: DataFrame, key: str, buckets: int, how: str = "modulo", order: str = "ord") -> DataFrame:
    """Every pair in its bucket's chain, duplicates and all: adds bucket and pos (1 for the first arrival).

    A bucket is a window partition: with few buckets for many rows this layout is for measurement, not production.
    """
    at = Window.partitionBy("bucket").orderBy(order)
    return df.withColumn("bucket", bucket_of(F.col(key), buckets, how)).withColumn("pos", F.row_number().over(at))


def vec_layout(df: DataFrame, key: str, buckets: int, how: str = "modulo", order: str = "ord", values: bool = False) -> DataFrame:
    """One entry for each distinct key, in the order of first arrivals: (bucket, pos, key, first, f[, vv])."""
    more = [F.array_sort(F.collect_list(F.struct(order, *payload_of(df, [key, order], None)))).alias("vv")] if values else []
    keys = df.groupBy(key).agg(F.min(order).alias("first"), F.count(F.lit(1)).alias("f"), *more)
    at = Window.partitionBy("bucket").orderBy("first")
    return keys.withColumn("bucket", bucket_of(F.col(key), buckets, how)).withColumn("pos", F.row_number().over(at))


def inline_values(joined: DataFrame, vv: str = "vv", outer: bool = False) -> DataFrame:
    """Late expansion: one row for each value of a vector."""
    return joined.selectExpr("*", f"inline{'_outer' if outer else ''}({vv})").drop(vv)


def layout_bytes(n: Column, keys: Column, slots: Column, pair: int = 16, link: int = 8, header: int = 24) -> dict[str, Column]:
    """Bytes of each store: chains pay a link for each pair, vectors a header for each key, the cuckoo store its slots."""
    value = pair // 2
    return {"chain": n * (pair + link), "vecchain": keys * (pair + link + header) + n * value, "duo": slots * (pair + header) + n * value}
