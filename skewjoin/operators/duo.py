"""The two-table cuckoo store with four-slot buckets as tables.

A key has exactly two addresses (table, bucket, slot). Global placement runs in rounds over all keys: at each
address the newest arrival stays, all others move to their address in the other table. The result is the same on
every run, keeps each key in one of its two addresses and never two keys at one.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from skewjoin.functions.hashing import duo_buckets, duo_locate, key_hash
from skewjoin.operators.partitioning import PART
from skewjoin.operators.sizes import Size, size_of
from skewjoin.sources.scratch import Scratch

ADDRESS = ["tbl", "bucket", "slot"]


def at_table(t) -> list:
    """bucket and slot for the table a key is at."""
    first = t == 0
    return [F.when(first, F.col("a.b0")).otherwise(F.col("a.b1")).alias("bucket"), F.when(first, F.col("a.s0")).otherwise(F.col("a.s1")).alias("slot")]


def duo_build(df: DataFrame, key: str = "k", buckets: int | None = None, ways: int = 4, family: str = "portable", rule: str = "lsb", on_fail: str = "grow", integer: bool = True) -> DataFrame:
    """Layout (key, tbl, bucket, slot, steps, buckets, family) of the distinct non-null keys of df.

    A displaced key carries one step more than the key that displaced it. More than log2 of the bucket count is a
    failure: "grow" doubles the buckets, "reseed" takes the other hash family, both starting anew with every key,
    displaced ones included; "stash" leaves the failed keys over with table -1, to be looked up third.
    """
    if on_fail not in ("grow", "reseed", "stash"):
        raise ValueError(f"unknown on_fail {on_fail!r}")
    scratch = Scratch(df.sparkSession, "duo")
    keys = scratch.save(df.select(key).where(F.col(key).isNotNull()).distinct())
    buckets = buckets or duo_buckets(keys.count())
    for _ in range(40):
        placed, failed = _rounds(keys, key, buckets, ways, family, rule, integer, scratch)
        if not failed or on_fail == "stash":
            return placed
        if on_fail == "grow":
            buckets *= 2
        else:
            family = {"portable": "xx", "xx": "murmur3", "murmur3": "portable"}[family]
    raise RuntimeError("no placement found")


def _rounds(keys: DataFrame, key: str, buckets: int, ways: int, family: str, rule: str, integer: bool, scratch: Scratch) -> tuple[DataFrame, int]:
    most = max(1, int(math.log2(buckets)) if buckets > 1 else 1)
    a = duo_locate(F.col(key), buckets, ways, family, rule, integer)
    state = keys.withColumn("a", a).select(key, "a", F.col("a.tbl").alias("tbl"), F.lit(0).alias("arrived"), F.lit(0).alias("steps"))
    newest = Window.partitionBy("tbl", "bucket", "slot").orderBy(F.desc("arrived"), key_hash(F.col(key), 0, family), key)
    state = scratch.save(state)
    for r in range(1, 10 * most + 10):
        there = state.where("tbl >= 0").select("*", *at_table(F.col("tbl")))
        ranked = there.withColumn("_n", F.row_number().over(newest)).withColumn("_by", F.first("steps").over(newest))
        moved = F.col("_n") > 1
        steps = F.when(moved, F.col("_by") + 1).otherwise(F.col("steps"))
        to = F.when(moved & (steps > most), F.lit(-1)).when(moved, 1 - F.col("tbl")).otherwise(F.col("tbl"))
        new = ranked.select(key, "a", to.alias("tbl"), F.when(moved, F.lit(r)).otherwise(F.col("arrived")).alias("arrived"), steps.alias("steps"), moved.alias("moved"))
        new = scratch.save(new.unionByName(state.where("tbl < 0").withColumn("moved", F.lit(False))) if r > 1 else new)
        open_keys = new.where("moved and tbl >= 0").limit(1).count()
        state = new.drop("moved")
        if not open_keys:
            break
    failed = state.where("tbl < 0").count()
    return state.select(key, F.col("tbl").cast("int").alias("tbl"), *at_table(F.col("tbl")), "steps", F.lit(buckets).cast("long").alias("buckets"), F.lit(family).alias("family")), failed


def place(first: np.ndarray, address: tuple[np.ndarray, np.ndarray], tie: np.ndarray, most: int) -> tuple[np.ndarray, np.ndarray]:
    """(table, steps) of the keys of one store by the rounds of duo_build; -1 for keys that fail."""
    n = len(first)
    table, arrived, steps = first.astype(np.int8), np.zeros(n, np.int32), np.zeros(n, np.int32)
    open_rows = np.arange(n)
    for r in range(1, 10 * most + 10):
        held = np.flatnonzero(table >= 0)
        at = np.where(table[held] == 0, address[0][held] * 2, address[1][held] * 2 + 1)
        order = np.lexsort((tie[held], -arrived[held], at))
        rows, at = held[order], at[order]
        start = np.concatenate([[True], at[1:] != at[:-1]]) if len(at) else np.zeros(0, bool)
        stays = rows[start][np.cumsum(start) - 1] if len(at) else rows
        moved = ~start
        if not moved.any():
            break
        open_rows = rows[moved]
        steps[open_rows] = steps[stays[moved]] + 1
        table[open_rows] = np.where(steps[open_rows] > most, -1, 1 - table[open_rows])
        arrived[open_rows] = r
    return table, steps


#: Bytes of a build side that one local store takes.
STORE_BYTES = 32 << 20
ADDR, FIRST, SECOND = "_sj_addr", "_sj_first", "_sj_second"


@dataclass(frozen=True)
class Shape:
    """What a probe has to know of local stores: their number, the buckets of each, and whether keys are whole numbers."""

    parts: int
    buckets: int
    integer: bool
    ways: int = 4
    rule: str = "lsb"
    family: str = "xx"


def whole(df: DataFrame, key: str) -> bool:
    return df.schema[key].dataType.typeName() in ("byte", "short", "integer", "long")


def parts_for(spark: SparkSession, size: Size) -> int:
    """Local stores for a build side: a few in a small one, else one for STORE_BYTES and for each task at least."""
    tasks = int(spark.conf.get("spark.sql.shuffle.partitions"))
    return max(1, min(tasks, size.rows // 20_000)) if size.small() else max(tasks, -(-size.bytes // STORE_BYTES))


def buckets_for(size: Size, parts: int) -> int:
    """Buckets of a local store at a load of an eighth at most; free slots cost nothing here, so rows stand for keys and
    estimated sizes get eight times as many."""
    return 2 * duo_buckets(-(-size.rows * (1 if size.exact else 8) // parts))


def addresses(key: str, shape: Shape) -> tuple[Column, Column]:
    """A key's addresses in its local store, (table, bucket, slot) in one long, in the order in which they are tried."""
    a = duo_locate(F.col(key), shape.buckets, shape.ways, shape.family, shape.rule, shape.integer)
    at = [(F.lit(t) * shape.buckets + a[f"b{t}"]) * shape.ways + a[f"s{t}"] for t in (0, 1)]
    return F.when(a["tbl"] == 0, at[0]).otherwise(at[1]), F.when(a["tbl"] == 0, at[1]).otherwise(at[0])


def stored(rows: DataFrame, key: str, shape: Shape) -> DataFrame:
    """rows (with the number of their local store in PART) and the address ADDR at which their key lives.

    Placement takes one pass, as no eviction leaves a store. Rows with one key (chunks of its vector) share its address.
    A key that finds no place within log2 of the buckets stays at its first address beside that slot's owner, so two
    lookups always do. A task holds one local store at a time besides the batch it reads.
    """
    first, second = addresses(key, shape)
    low = lambda t: key_hash(F.col(key), t, shape.family)
    tasks = min(shape.parts, max(1, int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))))
    names = rows.columns
    work = rows.select("*", first.alias(FIRST), second.alias(SECOND), low(0).alias("_sj_h0"), low(1).alias("_sj_h1"))
    work = work.repartitionById(tasks, F.pmod(F.col(PART), F.lit(tasks)).cast("int")).sortWithinPartitions(PART, "_sj_h0", "_sj_h1")
    most = max(1, int(math.log2(shape.buckets)))
    half = shape.buckets * shape.ways

    def settle(t: pa.Table) -> pa.Table:
        part, x, y, h0, h1 = (np.asarray(t.column(c).combine_chunks()).astype(np.int64) for c in (PART, FIRST, SECOND, "_sj_h0", "_sj_h1"))
        new = np.ones(len(part), bool)
        new[1:] = (part[1:] != part[:-1]) | (h0[1:] != h0[:-1]) | (h1[1:] != h1[:-1])
        shift = part[new] * (2 * half)
        start = (x[new] >= half).astype(np.int8)
        at = [np.where(start == table, x[new], y[new]) for table in (0, 1)]
        table, _ = place(start, (at[0] + shift, at[1] + shift), h0[new], most)
        home = np.where(table == 0, at[0], np.where(table == 1, at[1], x[new]))
        return t.select(names).append_column(ADDR, pa.array(home[np.cumsum(new) - 1], pa.int64()))

    def run(batches):
        held: list[pa.RecordBatch] = []
        n = 0
        for b in batches:
            if not b.num_rows:
                continue
            held.append(b)
            n += b.num_rows
            if n < 200_000:
                continue
            t = pa.Table.from_batches(held)
            part = np.asarray(t.column(PART).combine_chunks())
            whole_parts = int(np.searchsorted(part, part[-1]))
            if whole_parts:
                yield from settle(t.slice(0, whole_parts)).to_batches(max_chunksize=10_000)
                held = t.slice(whole_parts).combine_chunks().to_batches()
                n -= whole_parts
        if held:
            yield from settle(pa.Table.from_batches(held)).to_batches(max_chunksize=10_000)

    schema = T.StructType([*rows.schema.fields, T.StructField(ADDR, T.LongType())])
    return work.mapInArrow(run, schema)


def two_lookups(store: DataFrame, probe: DataFrame, key: str, shape: Shape, held: list[str], broadcast: bool) -> DataFrame:
    """All probe rows with the store's `held` columns (null: not found) and `_sj_lookups`: 1 or 2 slots read.

    The first lookup asks for the key at its first address; only rows that miss there ask at the second. Both sides have
    PART. Without broadcast each side of local stores is dealt out by PART once, for both lookups.
    """
    first, second = addresses(key, shape)
    tasks = min(shape.parts, max(1, int(probe.sparkSession.conf.get("spark.sql.shuffle.partitions"))))
    task = F.pmod(F.coalesce(F.col(PART), F.lit(0)), F.lit(tasks)).cast("int")
    rows = probe.withColumn("_sj_task", task).withColumn(FIRST, first).withColumn(SECOND, second)
    side = store.withColumn("_sj_task", task)
    if deal := not broadcast and shape.parts > 1:
        rows, side = rows.repartitionById(tasks, "_sj_task"), side.repartitionById(tasks, "_sj_task")
    on = ["_sj_task", PART, ADDR, key]

    def at(rows: DataFrame, address: str, n: int) -> DataFrame:
        slot = side.select(*[F.col(c).alias(f"{c}_{n}") for c in (*on, *held)], F.lit(n).alias(f"_sj_hit_{n}"))
        slot = F.broadcast(slot) if broadcast else slot.hint("shuffle_hash") if deal else slot
        same = (rows[key] == slot[f"{key}_{n}"]) & (rows[PART] == slot[f"{PART}_{n}"]) & (rows[address] == slot[f"{ADDR}_{n}"])
        if deal:
            same = same & (rows["_sj_task"] == slot[f"_sj_task_{n}"])
        return rows.join(slot, same, "left").drop(*[f"{c}_{n}" for c in on])

    rows = at(rows, FIRST, 1)
    rows = at(rows.withColumn(SECOND, F.when(F.col("_sj_hit_1").isNull(), F.col(SECOND))), SECOND, 2)
    got = [F.coalesce(f"{c}_1", f"{c}_2").alias(c) for c in held]
    return rows.select(*[c for c in probe.columns if c != PART], *got, F.when(F.col("_sj_hit_1") == 1, 1).otherwise(2).alias("_sj_lookups"))


def duo_build_local(df: DataFrame, key: str = "k", parts: int | None = None, rule: str = "lsb") -> tuple[DataFrame, Shape]:
    """(layout, shape): the distinct non-null keys in local cuckoo stores: (key, part, tbl, bucket, slot)."""
    size = size_of(df.select(key))
    parts = parts or parts_for(df.sparkSession, size)
    shape = Shape(parts, buckets_for(size, parts), whole(df, key), rule=rule)
    keys = df.select(key).where(F.col(key).isNotNull()).distinct().withColumn(PART, part_of(key, parts))
    at, half = F.col(ADDR), shape.buckets * shape.ways
    out = stored(keys, key, shape).select(key, F.col(PART).alias("part"), F.floor(at / half).cast("int").alias("tbl"), F.floor(F.pmod(at, F.lit(half)) / shape.ways).alias("bucket"), F.pmod(at, F.lit(shape.ways)).cast("int").alias("slot"))
    return out, shape


def part_of(key: str, parts: int) -> Column:
    return F.pmod(F.xxhash64(key, F.lit("part")), F.lit(parts)).cast("int")


def duo_probe(layout: DataFrame, probe: DataFrame, key: str = "k", ways: int = 4, rule: str = "lsb", how: str = "inner", integer: bool = True, shape: Shape | tuple | None = None) -> DataFrame:
    """Probe rows with the layout's other columns and `lookups`: 1 if found at the first try, 2 at the second.

    Two joins on (table, bucket, slot) and key: the second asks only for rows that missed at the first. Keys that a full
    store left over (table -1) are looked up third. An empty layout matches nothing. For a layout of local stores give the
    shape that came with it. how: inner or semi.
    """
    held = [c for c in layout.columns if c not in (key, "steps", "buckets", "family", "part", *ADDRESS)]
    if isinstance(shape, Shape):
        store, probe_in, left_over = layout.withColumn(PART, F.col("part")), probe.withColumn(PART, part_of(key, shape.parts)), False
    else:
        buckets, family = shape or layout.select("buckets", "family").first() or (1, "portable")
        shape = Shape(1, buckets, integer, ways, rule, family)
        store, probe_in = layout.withColumn(PART, F.lit(0)), probe.withColumn(PART, F.lit(0))
        left_over = layout.where("tbl < 0").limit(1).count() > 0
    at = (F.col("tbl") * shape.buckets + F.col("bucket")) * shape.ways + F.col("slot")
    store = store.where("tbl >= 0").select(key, PART, at.alias(ADDR), F.lit(1).alias("_sj_there"), *held)
    found = two_lookups(store, probe_in, key, shape, ["_sj_there", *held], broadcast=size_of(layout.select(key, *held)).small())
    third = probe.join(layout.where("tbl < 0").select(key, *held), key).select(*probe.columns, *held, F.lit(3).alias("lookups")) if left_over else None
    out = found.where("_sj_there = 1").select(*probe.columns, *held, F.col("_sj_lookups").alias("lookups"))
    out = out.unionByName(third) if third is not None else out
    return out if how == "inner" else out.select(*probe.columns)


def duo_find(layout: DataFrame, keys: DataFrame, key: str = "k") -> DataFrame:
    """The keys that are stored."""
    return keys.join(layout.select(key), key, "left_semi")


def duo_delete(layout: DataFrame, keys: DataFrame, key: str = "k") -> DataFrame:
    """The layout without these keys; their slots are free because no row names them (no key value means vacant)."""
    return layout.join(keys.select(key), key, "left_anti")
