"""Locality of bucket accesses: far jumps between neighbours in arrival order, and a small LRU as a TLB."""

from __future__ import annotations

from collections import OrderedDict

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from skewjoin.functions.hashing import bucket_of, duo_locate

BLOCK = 4096


def modulo_address(key: str, buckets: int) -> Column:
    return bucket_of(F.col(key), buckets)


def duo_address(key: str, buckets: int) -> Column:
    """Bucket of the first try."""
    a = duo_locate(F.col(key), buckets)
    return F.when(a["tbl"] == 0, a["b0"]).otherwise(a["b1"])


def far_jumps(df: DataFrame, address: Column, page: int, order: str = "ord") -> DataFrame:
    """One row: neighbours in arrival order, and those at least `page` buckets apart.

    Arrivals are cut into blocks; a block's first row meets the last row of the block before, which is one row a
    block, so no window holds all arrivals. The join is sorted by hint, as in datagen.prefix_sums.
    """
    rows = df.select(F.col(order).alias("o"), address.alias("a")).withColumn("block", F.floor(F.col("o") / BLOCK))
    ends = rows.groupBy("block").agg(F.max_by("a", "o").alias("end"))
    ends = ends.select("block", F.lag("end").over(Window.orderBy("block")).alias("before"))
    inside = F.lag("a").over(Window.partitionBy("block").orderBy("o"))
    pairs = rows.withColumn("last", inside).join(ends.hint("merge"), "block").withColumn("last", F.coalesce("last", "before")).where("last is not null")
    return pairs.agg(F.count(F.lit(1)).alias("neighbours"), F.sum(F.when(F.abs(F.col("a") - F.col("last")) >= page, 1).otherwise(0)).alias("far"))


def lru_misses(df: DataFrame, address: Column, page: int, entries: int = 64, order: str = "ord", tasks: int = 8) -> DataFrame:
    """(task, accesses, misses): each task reads its share of arrivals through a page table of `entries` pages."""

    def run(batches):
        held: OrderedDict[int, None] = OrderedDict()
        task, n, misses = None, 0, 0
        for b in batches:
            for t, a in zip(b.column(0).to_pylist(), b.column(2).to_pylist()):
                if t != task:
                    if task is not None:
                        yield row(task, n, misses)
                    task, n, misses = t, 0, 0
                    held.clear()
                n += 1
                p = a // page
                if p in held:
                    held.move_to_end(p)
                else:
                    misses += 1
                    held[p] = None
                    if len(held) > entries:
                        held.popitem(last=False)
        if task is not None:
            yield row(task, n, misses)

    def row(task: int, n: int, misses: int) -> pa.RecordBatch:
        return pa.RecordBatch.from_pydict({"task": pa.array([task], pa.int32()), "accesses": pa.array([n], pa.int64()), "misses": pa.array([misses], pa.int64())})

    n = df.agg((F.max(order) + 1).alias("_n"))
    dealt = df.join(F.broadcast(n)).select(F.floor(F.col(order) * tasks / F.col("_n")).cast("int").alias("task"), F.col(order).alias("o"), address.cast("long").alias("a"))
    return dealt.repartition(tasks, "task").sortWithinPartitions("task", "o").mapInArrow(run, "task int, accesses long, misses long")
