"""Stores inside one task, with counters: what a lookup or an insert costs in slots and steps.

They measure; joins in production stay in Spark's operators. Keys are whole numbers of 64 bits.
"""

from __future__ import annotations

import math
import time

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

MASK = (1 << 64) - 1


def mixed(k: int, seed: int) -> int:
    """A 64-bit hash by multiply and shift."""
    x = (k + (seed + 1) * 0x9E3779B97F4A7C15) & MASK
    x = ((x ^ x >> 30) * 0xBF58476D1CE4E5B9) & MASK
    x = ((x ^ x >> 27) * 0x94D049BB133111EB) & MASK
    return x ^ x >> 31


class Chain:
    """Each bucket chains every pair; a probe has to walk the whole chain."""

    def __init__(self, n: int):
        self.size = max(1, n)
        self.buckets: dict[int, list[int]] = {}
        self.inserts = self.lookups = 0

    def insert(self, k: int) -> None:
        self.buckets.setdefault(k % self.size, []).append(k)
        self.inserts += 1

    def find(self, k: int) -> int:
        chain = self.buckets.get(k % self.size, ())
        self.lookups += len(chain)
        return sum(x == k for x in chain)


class VecChain:
    """Each bucket chains distinct keys; a probe stops at its key and takes the whole vector."""

    def __init__(self, n: int):
        self.size = max(1, n)
        self.buckets: dict[int, dict[int, int]] = {}
        self.inserts = self.lookups = 0

    def _place(self, chain: dict[int, int], k: int) -> int:
        return next((i for i, x in enumerate(chain, 1) if x == k), len(chain))

    def insert(self, k: int) -> None:
        chain = self.buckets.setdefault(k % self.size, {})
        self.inserts += self._place(chain, k)
        chain[k] = chain.get(k, 0) + 1

    def find(self, k: int) -> int:
        chain = self.buckets.get(k % self.size, {})
        self.lookups += self._place(chain, k)
        return chain.get(k, 0)


class Duo:
    """Two tables, one slot in each for a key; a full store doubles and places the key in hand with all others."""

    def __init__(self, n: int, ways: int = 4, rule: str = "lsb"):
        self.buckets, self.ways, self.rule = 1, ways, rule
        while 2 * ways * self.buckets < 4 * max(1, n):
            self.buckets *= 2
        self.slots: dict[tuple[int, int], list[int]] = {}
        self.inserts = self.lookups = self.moves = self.rebuilds = 0

    def address(self, k: int, table: int) -> tuple[int, int]:
        h = mixed(k, table)
        return table, (h & (self.buckets - 1)) * self.ways + (h >> 40) % self.ways

    def first(self, k: int) -> int:
        return k & 1 if self.rule == "lsb" else 0

    def _have(self, k: int) -> list[int] | None:
        for table in (self.first(k), 1 - self.first(k)):
            self.inserts += 1
            if (held := self.slots.get(self.address(k, table))) and held[0] == k:
                return held
        return None

    def insert(self, k: int, f: int = 1) -> None:
        if held := self._have(k):
            held[1] += f
            return
        item, table = [k, f], self.first(k)
        for _ in range(max(1, int(math.log2(self.buckets * self.ways)))):
            at = self.address(item[0], table)
            item, self.slots[at] = self.slots.get(at), item
            if item is None:
                return
            self.moves += 1
            table = 1 - at[0]
        self._grow(item)

    def _grow(self, item: list[int]) -> None:
        held = [*self.slots.values(), item]
        self.buckets, self.slots = self.buckets * 2, {}
        self.rebuilds += 1
        for k, f in held:
            self.insert(k, f)

    def find(self, k: int) -> int:
        for table in (self.first(k), 1 - self.first(k)):
            self.lookups += 1
            if (held := self.slots.get(self.address(k, table))) and held[0] == k:
                return held[1]
        return 0


class BucketCuckoo:
    """Two candidate buckets of `ways` slots, all scanned: "full" counts whole buckets, "linear" stops at the key."""

    def __init__(self, n: int, ways: int = 4, scan: str = "full", tables: int = 2):
        self.ways, self.scan, self.tables = ways, scan, tables
        self.size = max(2, math.ceil(max(1, n) / (0.45 * tables * ways) if ways == 1 else max(1, n) / (0.85 * tables * ways)))
        self.rows: dict[tuple[int, int], dict[int, int]] = {}
        self.inserts = self.lookups = self.moves = self.rebuilds = 0

    def _bucket(self, k: int, table: int) -> dict[int, int]:
        return self.rows.setdefault((table, mixed(k, table) % self.size), {})

    def _seen(self, k: int) -> tuple[dict[int, int] | None, int]:
        slots = 0
        for table in range(self.tables):
            b = self._bucket(k, table)
            if k in b:
                return b, slots + (self.ways if self.scan == "full" else list(b).index(k) + 1)
            slots += self.ways
        return None, slots

    def insert(self, k: int, f: int = 1) -> None:
        b, slots = self._seen(k)
        self.inserts += slots
        if b is not None:
            b[k] += f
            return
        item, table = (k, f), 0
        for step in range(4 * max(1, int(math.log2(self.size * self.ways))) + 8):
            b = self._bucket(item[0], table)
            if len(b) < self.ways:
                b[item[0]] = item[1]
                return
            out = list(b)[step % self.ways]
            out = (out, b.pop(out))
            b[item[0]] = item[1]
            item, table = out, (table + 1) % self.tables
            self.moves += 1
        held = [x for b in self.rows.values() for x in b.items()] + [item]
        self.size, self.rows = self.size * 2, {}
        self.rebuilds += 1
        for x in held:
            self.insert(*x)

    def find(self, k: int) -> int:
        b, slots = self._seen(k)
        self.lookups += slots
        return b[k] if b is not None else 0


STORES = {
    "chain": Chain,
    "vecchain": VecChain,
    "duo": Duo,
    "bucket_cuckoo": BucketCuckoo,
    "bucket_cuckoo_linear": lambda n: BucketCuckoo(n, scan="linear"),
    "plain_cuckoo": lambda n: BucketCuckoo(n, ways=1),
    "plain_cuckoo_4_tables": lambda n: BucketCuckoo(n, ways=1, tables=4),
}

COUNTERS = "part int, build_rows long, probe_rows long, pairs long, insert_slots long, probe_slots long, moves long, rebuilds long"


def kernel_join(build: DataFrame, probe: DataFrame, on: str, store: str, parts: int = 8) -> DataFrame:
    """One row of counters for each partition: both sides dealt out by key hash, joined inside the task.

    Keys with a hot frequency make one part large; this is instrumentation and needs a part in memory.
    """
    part = F.pmod(F.xxhash64(on), F.lit(parts)).cast("int").alias("part")
    b, p = (d.where(F.col(on).isNotNull()).select(part, F.col(on).cast("long").alias("k")) for d in (build, probe))

    def run(key, left: pa.Table, right: pa.Table) -> pa.Table:
        keys, queries = left.column("k").to_pylist(), right.column("k").to_pylist()
        s = STORES[store](len(set(keys)))
        for k in keys:
            s.insert(k)
        pairs = sum(s.find(k) for k in queries)
        values = [key[0].as_py(), len(keys), len(queries), pairs, s.inserts, s.lookups, getattr(s, "moves", 0), getattr(s, "rebuilds", 0)]
        names = [c.split()[0] for c in COUNTERS.split(", ")]
        return pa.table({n: pa.array([v], pa.int32() if n == "part" else pa.int64()) for n, v in zip(names, values)})

    return b.groupBy("part").cogroup(p.groupBy("part")).applyInArrow(run, COUNTERS)


def throughput(keys: np.ndarray, store: str) -> dict[str, float]:
    """Inserts and reads in a second of one store in this process."""
    values = keys.tolist()
    s = STORES[store](len(set(values)))
    t0 = time.perf_counter()
    for k in values:
        s.insert(k)
    t1 = time.perf_counter()
    for k in values:
        s.find(k)
    t2 = time.perf_counter()
    return {"inserts_per_s": len(values) / (t1 - t0), "reads_per_s": len(values) / (t2 - t1), "insert_slots": s.inserts, "probe_slots": s.lookups}
