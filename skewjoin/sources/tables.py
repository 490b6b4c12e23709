"""Scans, literal relations and round trips through other formats."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

FORMATS = ("parquet", "orc", "json", "csv")


def load(spark: SparkSession, sf_dir: str, name: str, cols: list[str] | None = None) -> DataFrame:
    """One table; naming columns prunes the scan."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*cols) if cols else df


def literal(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(rows, schema)


def rows(spark: SparkSession, n: int) -> DataFrame:
    return spark.range(n)


def save(df: DataFrame, path: str, fmt: str = "parquet", by: list[str] | None = None) -> None:
    w = df.write.mode("overwrite").format(fmt)
    if fmt == "csv":
        w = w.option("header", True)
    (w.partitionBy(*by) if by else w).save(path)


def read(spark: SparkSession, path: str, fmt: str, schema: str) -> DataFrame:
    """With a given schema: nothing is inferred by an extra pass."""
    r = spark.read.format(fmt).schema(schema)
    return (r.option("header", True) if fmt == "csv" else r).load(path)


def save_bucketed(df: DataFrame, name: str, key: str, buckets: int) -> DataFrame:
    """A stored, pre-partitioned build side: later joins on the key read it without an exchange."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).format("parquet").saveAsTable(name)
    return df.sparkSession.table(name)


def drain(df: DataFrame) -> None:
    """Runs a plan to the end and keeps nothing: the sink for timing joins whose result stays in memory."""
    df.write.format("noop").mode("overwrite").save()
