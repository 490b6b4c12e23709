"""Streams of probe rows against a static or growing store."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from skewjoin.operators.stores import vectorize

EVENT = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def source(spark: SparkSession, path: str, files: int = 1) -> DataFrame:
    """Events as a stream from Parquet files that match a path; time as TIMESTAMP, which watermarks ask for."""
    folder, _, name = path.rpartition("/")
    stream = spark.readStream.schema(EVENT).option("maxFilesPerTrigger", files).option("pathGlobFilter", name).parquet(folder)
    return stream.withColumn("ts", F.col("ts").cast("timestamp"))


def to_table(stream: DataFrame, name: str, checkpoint: str, mode: str = "append") -> DataFrame:
    """Runs over all that is there, ends, and gives the sink's rows, also as a view of that name.

    Rows go to files beside the checkpoint, a folder for each batch, so the driver holds none of them. Complete results
    are those of the last batch; a batch that is run again after a failure overwrites its own folder.
    """
    folder, last = f"{checkpoint}-rows", []

    def write(batch: DataFrame, epoch: int) -> None:
        batch.write.mode("overwrite").parquet(f"{folder}/batch={epoch}")
        last[:] = [epoch]

    q = stream.writeStream.foreachBatch(write).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination()
    spark = stream.sparkSession
    if not last:
        out = spark.createDataFrame([], stream.schema)
    elif mode == "complete":
        out = spark.read.schema(stream.schema).parquet(f"{folder}/batch={last[0]}")
    else:
        out = spark.read.schema(stream.schema).parquet(f"{folder}/batch=*")
    out.createOrReplaceTempView(name)
    return out


def probe_static(stream: DataFrame, build: DataFrame, on: str, stream_key: str) -> DataFrame:
    """Each event with its key's vector: the build side is grouped once, outside the stream."""
    return stream.join(vectorize(build, on), F.col(stream_key) == F.col(on))


def tumbling(stream: DataFrame, length: str = "1 day", late: str = "10 minutes") -> DataFrame:
    return stream.withWatermark("ts", late).groupBy(F.window("ts", length), "event_type").agg(F.count(F.lit(1)).alias("n"))


def sliding(stream: DataFrame, length: str = "2 days", step: str = "1 day", late: str = "10 minutes") -> DataFrame:
    return stream.withWatermark("ts", late).groupBy(F.window("ts", length, step), "event_type").agg(F.count(F.lit(1)).alias("n"))


def sessions(stream: DataFrame, gap: str = "1 day", late: str = "10 minutes") -> DataFrame:
    return stream.withWatermark("ts", late).groupBy(F.session_window("ts", gap), "user_id").agg(F.count(F.lit(1)).alias("n"))


def deduplicated(stream: DataFrame, keys: list[str], late: str = "10 minutes") -> DataFrame:
    return stream.withWatermark("ts", late).dropDuplicatesWithinWatermark(keys)


def paired(left: DataFrame, right: DataFrame, key: str, within: str = "1 hour", late: str = "10 minutes") -> DataFrame:
    """Two streams on a key, the right event at most `within` after the left: bounded state on both sides."""
    a = left.withWatermark("ts", late).select(F.col(key).alias("key"), F.col("ts").alias("left_ts"), F.col("event_id").alias("left_id"))
    b = right.withWatermark("ts", late).select(F.col(key).alias("right_key"), F.col("ts").alias("right_ts"), F.col("event_id").alias("right_id"))
    return a.join(b, F.expr(f"key = right_key and right_ts >= left_ts and right_ts <= left_ts + interval {within}"))


def growing_store(stream: DataFrame, key: str, value: str, most: int = 4096) -> DataFrame:
    """(key, n, total) after each batch: a key's state is its vector of values, appended on arrival.

    State keeps `most` values and a running count and sum of those before, so no key's state grows without bound.
    """

    def append(k: tuple, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        n, total, values = state.get if state.exists else (0, 0.0, [])
        values = list(values)
        for f in frames:
            new = f[value].tolist()
            n, total = n + len(new), total + sum(new)
            values = (values + new)[-most:]
        state.update((n, total, values))
        yield pd.DataFrame({"key": [k[0]], "n": [n], "total": [total]})

    return stream.groupBy(key).applyInPandasWithState(append, "key long, n long, total double", "n long, total double, values array<double>", "update", "NoTimeout")


def running_profile(stream: DataFrame, key: str, into: list, checkpoint: str) -> None:
    """After each batch, its rows, distinct keys and largest frequency go to `into`: what the advisor reads."""

    def look(batch: DataFrame, epoch: int) -> None:
        f = batch.groupBy(key).agg(F.count(F.lit(1)).alias("f"))
        row = f.agg(F.coalesce(F.sum("f"), F.lit(0)).alias("n"), F.count(F.lit(1)).alias("u"), F.max("f").alias("max_f")).first()
        into.append({"epoch": epoch, **row.asDict()})

    q = stream.writeStream.foreachBatch(look).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination()
