"""Functions for SQL users, and Python twins of column expressions for differential tests."""

from __future__ import annotations

import hashlib

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import types as T
from pyspark.sql.functions import pandas_udf, udtf



def portable(salt: str, k: int) -> int:
    """The portable hash of hashing.u in Python."""
    return int(hashlib.md5(f"{salt}:{k}".encode()).hexdigest()[:13], 16)


@pandas_udf(T.IntegerType())
def duo_slot(h: pd.Series) -> pd.Series:
    """Slot of a hash in a four-slot bucket."""
    return ((h // (1 << 40)) % 4).astype("int32")


@pandas_udf(T.DoubleType())
def zipf_exponent(frequencies: pd.Series) -> float:
    """Slope of log frequency against log rank, sign turned: for groups whose frequencies fit one task."""
    import numpy as np

    f = np.sort(frequencies.to_numpy(dtype=float))[::-1]
    f = f[f > 0]
    if len(f) < 2:
        return float("nan")
    return float(-np.polyfit(np.log(np.arange(1, len(f) + 1)), np.log(f), 1)[0])


@udtf(returnType=T.StructType([T.StructField("chunk", T.IntegerType()), T.StructField("vv", T.ArrayType(T.LongType()))]))
class VecChunks:
    """Cuts one vector of whole numbers into chunks of at most max_len values."""

    def eval(self, vv: list, max_len: int):
        for i in range(0, len(vv or []), max(1, max_len)):
            yield i // max(1, max_len), vv[i : i + max(1, max_len)]


@udtf(returnType=T.StructType([T.StructField("tbl", T.IntegerType()), T.StructField("bucket", T.LongType()), T.StructField("slot", T.IntegerType())]))
class DuoProbe:
    """A key's two addresses, the first to be tried first."""

    def eval(self, k: int, buckets: int):
        if k is None:
            return
        for t in (k & 1, 1 - (k & 1)):
            h = portable(f"h{t}", k)
            yield t, h & (buckets - 1), (h >> 40) & 3


ADDRESS = """struct(cast(k & 1 AS INT) AS tbl,
  cast(conv(substr(md5('h0:' || k), 1, 13), 16, 10) AS BIGINT) & (buckets - 1) AS b0, cast(shiftrightunsigned(cast(conv(substr(md5('h0:' || k), 1, 13), 16, 10) AS BIGINT), 40) & 3 AS INT) AS s0,
  cast(conv(substr(md5('h1:' || k), 1, 13), 16, 10) AS BIGINT) & (buckets - 1) AS b1, cast(shiftrightunsigned(cast(conv(substr(md5('h1:' || k), 1, 13), 16, 10) AS BIGINT), 40) & 3 AS INT) AS s1)"""


def register(spark: SparkSession) -> None:
    """Session functions: duo_address(k, buckets) and bucket_of(k, buckets) in SQL, duo_slot, zipf_exponent, and the table functions vec_chunks and duo_probe."""
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION duo_address(k BIGINT, buckets BIGINT) RETURNS STRUCT<tbl: INT, b0: BIGINT, s0: INT, b1: BIGINT, s1: INT> RETURN {ADDRESS}")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION bucket_of(k BIGINT, buckets BIGINT) RETURNS BIGINT RETURN pmod(k, buckets)")
    spark.udf.register("duo_slot", duo_slot)
    spark.udf.register("zipf_exponent", zipf_exponent)
    spark.udtf.register("vec_chunks", VecChunks)
    spark.udtf.register("duo_probe", DuoProbe)
