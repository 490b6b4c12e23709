"""Helpers shared by the training-data operators: table access, Arrow maps, scratch tables, components."""

from __future__ import annotations

import ctypes
import zlib
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark import cloudpickle
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

import skewjoin.llm
from skewjoin.sources.scratch import Scratch  # noqa: F401

#: Functions of this part travel to the executors by value, so they need not be installed there.
cloudpickle.register_pickle_by_value(skewjoin.llm)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def crc_mod(col: str, n: int) -> Column:
    """crc32 of the id written as text, modulo n; null for a null id."""
    return F.crc32(F.col(col).cast("string").cast("binary")) % n


def py_crc_mod(value: int | None, n: int) -> int | None:
    return None if value is None else zlib.crc32(str(value).encode()) % n


#: Bytes of texts that a map holds as Python objects at a time, and rows that Spark sends to Python at once.
SLICE_BYTES, ARROW_ROWS = 4 << 20, 2000


def slices(batch: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
    """Parts of a batch of about SLICE_BYTES, one row at least."""
    rows = max(1, min(batch.num_rows, batch.num_rows * SLICE_BYTES // max(1, batch.nbytes)))
    for at in range(0, batch.num_rows, rows):
        yield batch.slice(at, rows)


def bound_batches(df: DataFrame) -> DataFrame:
    """Bounds the rows that Spark sends to Python at once, unless the session has a bound of its own."""
    conf = df.sparkSession.conf
    if int(conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")) == 10_000:
        conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(ARROW_ROWS))
    return df


def give_back() -> None:
    """Returns freed memory of this Python to the machine; workers outlive their tasks, the driver its fits."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        pass


def map_batches(df: DataFrame, run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]], schema: str) -> DataFrame:
    """mapInArrow with bounded batches; the worker gives memory back when its task ends."""

    def bounded(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        try:
            yield from run(batches)
        finally:
            give_back()

    return bound_batches(df).mapInArrow(bounded, schema)


def arrow_map(df: DataFrame, make: Callable[[], Callable[[pa.RecordBatch], pa.RecordBatch | None]], schema: str) -> DataFrame:
    """map_batches of a function on small parts of batches; `make` runs once in each task and returns that function."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        f = make()
        for b in batches:
            if b.num_rows:
                for part in slices(b):
                    if (out := f(part)) is not None:
                        yield out
                    del part, out

    return map_batches(df, run, schema)


def parts(spark: SparkSession, at_least: int = 1) -> int:
    return max(at_least, int(spark.conf.get("spark.sql.shuffle.partitions")))


def components(edges: DataFrame, scratch: Scratch, max_rounds: int = 60) -> DataFrame:
    """Smallest id reachable over undirected edges (src, dst): (id, component) for each id with an edge.

    Minimum labels travel along edges and by pointer jumping, so rounds grow with the logarithm of the
    diameter. Each round reads two written tables: its joins are plain shuffles on both sides, which AQE may
    split when one node has many edges, and minima combine on the map side. Nothing is collected but a count.
    Null ids have no edges. Raises if the rounds do not suffice.
    """
    e = edges.where("src <> dst").select("src", "dst")
    e = scratch.save(e.union(e.select(F.col("dst").alias("src"), F.col("src").alias("dst"))).distinct())
    labels = scratch.save(e.groupBy(F.col("src").alias("id")).agg(F.min("dst").alias("m")).select("id", F.least("id", "m").alias("component")))
    for _ in range(max_rounds):
        near = e.join(labels, e.dst == labels.id).select(e.src.alias("id"), "component")
        jump = labels.alias("a").join(labels.alias("b"), F.col("a.component") == F.col("b.id")).select(F.col("a.id").alias("id"), F.col("b.component").alias("component"))
        new = scratch.save(near.union(jump).union(labels.select("id", "component")).groupBy("id").agg(F.min("component").alias("component")))
        changed = new.alias("n").join(labels.alias("o"), "id").where("n.component <> o.component").limit(1).count()
        scratch.drop(labels)
        labels = new
        if not changed:
            return labels
    raise RuntimeError("components did not settle")


class Forest:
    """Union-find over the positions of one block; yields a spanning forest of what was linked."""

    def __init__(self, n: int):
        self.up = list(range(n))

    def find(self, a: int) -> int:
        up = self.up
        while up[a] != a:
            up[a] = up[up[a]]
            a = up[a]
        return a

    def link(self, a: int, b: int) -> bool:
        a, b = self.find(a), self.find(b)
        if a == b:
            return False
        self.up[max(a, b)] = min(a, b)
        return True


def strings(column: pa.Array) -> list[str]:
    """Texts of an Arrow column, null as empty."""
    return [x or "" for x in column.to_pylist()]


def batch_of(schema: pa.Schema, *columns) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([c if isinstance(c, pa.Array) else pa.array(c, t) for c, t in zip(columns, schema.types, strict=True)], schema=schema)
