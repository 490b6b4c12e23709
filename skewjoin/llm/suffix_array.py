"""Distributed difference-cover suffix sorting, and repeats by comparing neighbours in suffix order.

A level's string is a table (i, c) with whole-number signs, missing places count as 0. Suffixes at i mod 3 in
{1, 2} are sampled: their triples of signs are sorted and named; if names repeat, the string of names is sorted by
the same function. The remaining suffixes sort by their sign and the next suffix's rank, and both orders merge by
counting, for each suffix, how many of the other kind come before it. All ranks are made in ranges and shifted
by the counts of the ranges before, so no task holds a whole level.

It is exact, and it moves each position some dozens of times; README has figures. The registered query for
repeated substrings uses repeats.py.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from skewjoin.llm.common import Scratch, arrow_map, batch_of, parts

#: Empty places after each document, so that a triple never reaches the next one.
GAP = 3


def ranked(df: DataFrame, by: list[str], name: str, scratch: Scratch, dense: bool = False) -> DataFrame:
    """Adds the rank of each row (from 1) in the order of `by`; dense: equal rows share one and none is left out."""
    rows = df.select(*by).distinct() if dense else df
    rows = rows.repartitionByRange(parts(df.sparkSession), *by).withColumn("_p", F.spark_partition_id())
    rows = scratch.save(rows)
    before = Window.orderBy("_p").rowsBetween(Window.unboundedPreceding, -1)
    shift = rows.groupBy("_p").agg(F.count(F.lit(1)).alias("_n")).select("_p", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_shift"))
    rows = rows.withColumn("_r", F.row_number().over(Window.partitionBy("_p").orderBy(*by))).join(F.broadcast(shift), "_p")
    rows = rows.withColumn(name, (F.col("_r") + F.col("_shift")).cast("long")).drop("_p", "_r", "_shift")
    return scratch.save(df.join(rows, by) if dense else rows)


def shifted(s: DataFrame, columns: dict[str, tuple[str, int]]) -> DataFrame:
    """For each place i of s the value of `column` at i + k (0 where there is none), for name: (column, k)."""
    spread = F.explode(F.array(*[F.struct((F.col("i") - k).alias("j"), F.lit(n).alias("n"), F.col(c).alias("v")) for n, (c, k) in columns.items()]))
    values = s.select(spread.alias("x")).select("x.*").groupBy(F.col("j").alias("i")).agg(*[F.coalesce(F.max(F.when(F.col("n") == n, F.col("v"))), F.lit(0)).alias(n) for n in columns])
    return s.select("i").join(values, "i", "left").na.fill(0)


def suffix_ranks(s: DataFrame, scratch: Scratch, depth: int = 40) -> DataFrame:
    """(i, rank) of all suffixes of a level's string (i, c)."""
    if depth == 0:
        raise RuntimeError("names never became unique")
    triples = scratch.save(shifted(s, {"c": ("c", 0), "c1": ("c", 1), "c2": ("c", 2)}))
    sample = triples.where("i % 3 <> 0")
    named = ranked(sample.select("i", "c", "c1", "c2"), ["c", "c1", "c2"], "name", scratch, dense=True)
    stats = named.agg(F.count(F.lit(1)).alias("n"), F.max("name").alias("m"), F.max("i").alias("last")).first()
    if stats["n"] == (stats["m"] or 0):
        order = named.select("i", F.col("name").alias("rank"))
    else:
        half = stats["last"] // 3 + GAP + 1
        place = F.expr(f"i div 3 + CASE WHEN i % 3 = 2 THEN {half} ELSE 0 END")
        deeper = suffix_ranks(scratch.save(named.select(place.alias("i"), F.col("name").alias("c"))), scratch, depth - 1)
        back = F.expr(f"CASE WHEN i >= {half} THEN (i - {half}) * 3 + 2 ELSE i * 3 + 1 END")
        order = scratch.save(deeper.select(back.alias("i"), "rank"))
    keys = triples.join(order, "i", "left").select("i", "c", "c1", F.coalesce("rank", F.lit(0)).alias("own"))
    next_ranks = shifted(order.select("i", "rank").unionByName(triples.where("i % 3 = 0").select("i", F.lit(0).cast("long").alias("rank"))), {"r1": ("rank", 1), "r2": ("rank", 2)})
    keys = scratch.save(keys.join(next_ranks, "i"))
    rest = keys.where("i % 3 = 0")
    first = ranked(rest.select("i", "c", "r1"), ["c", "r1", "i"], "own_rank", scratch).select("i", "own_rank")
    # Against suffixes at 1 mod 3: (sign, next rank); against those at 2 mod 3: (two signs, the rank after).
    one = ranked(keys.where("i % 3 <> 2").select("i", "c", "r1"), ["c", "r1", "i"], "both", scratch)
    two = ranked(keys.where("i % 3 <> 1").select("i", "c", "c1", "r2"), ["c", "c1", "r2", "i"], "both", scratch)
    ones = ranked(one.where("i % 3 = 1").select("i", "both"), ["both"], "alone", scratch)
    twos = ranked(two.where("i % 3 = 2").select("i", "both"), ["both"], "alone", scratch)
    sampled = order.join(ones.union(twos).select("i", (F.col("both") - F.col("alone")).alias("fewer")), "i").select("i", (F.col("rank") + F.col("fewer")).alias("rank"))
    zero = first.join(one.select("i", F.col("both").alias("b1")), "i").join(two.select("i", F.col("both").alias("b2")), "i")
    zero = zero.select("i", (F.col("b1") + F.col("b2") - F.col("own_rank")).alias("rank"))
    return scratch.save(sampled.unionByName(zero))


def repeated_starts(spark: SparkSession, docs: DataFrame, length: int, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, start): byte places whose string of `length` bytes also starts elsewhere, by neighbours in suffix order.

    Null texts are empty; ids must be distinct and not null.
    """
    scratch = Scratch(spark, "suffixes")
    raw = docs.select(docs[doc_id].alias("doc_id"), F.encode(F.coalesce(docs[text], F.lit("")), "UTF-8").alias("raw"))
    sized = ranked(raw.select("doc_id", F.length("raw").alias("n")), ["doc_id"], "place", scratch)
    total = Window.orderBy("place").rowsBetween(Window.unboundedPreceding, -1)
    at = scratch.save(sized.select("doc_id", (F.coalesce(F.sum(F.col("n") + GAP).over(total), F.lit(0)) + 1).alias("at")))
    bytes_of = F.posexplode(F.transform(F.sequence(F.lit(1), F.length("raw")), lambda k: F.conv(F.hex(F.substring("raw", k, 1)), 16, 10).cast("long") + 1)).alias("p", "c")
    signs = scratch.save(raw.join(at, "doc_id").where(F.length("raw") > 0).select("doc_id", "at", bytes_of).select("doc_id", F.col("p").cast("long").alias("p"), (F.col("at") + F.col("p")).alias("i"), "c"))
    rank = suffix_ranks(signs.select("i", "c"), scratch)
    strings = raw.join(at, "doc_id").where(F.length("raw") >= length).select("doc_id", "at", F.posexplode(F.transform(F.sequence(F.lit(1), F.length("raw") - length + 1), lambda k: F.substring(F.col("raw"), k, F.lit(length)))).alias("p", "x"))
    whole = strings.select("doc_id", F.col("p").cast("long").alias("start"), (F.col("at") + F.col("p")).alias("i"), F.sha2("x", 256).alias("x")).join(rank, "i")
    # Places with a whole string, ranked anew: equal strings are neighbours.
    line = ranked(whole, ["rank"], "k", scratch)
    spots = line.select("doc_id", "start", "k", "x", F.explode(F.array(F.col("k") - 1, F.col("k"))).alias("pair"))
    same = spots.groupBy("pair").agg(F.min("x").alias("a"), F.max("x").alias("b"), F.count(F.lit(1)).alias("n")).where("n = 2 and a = b").select("pair")
    return spots.join(same, "pair").select("doc_id", "start").distinct()


def remove_repeats(spark: SparkSession, docs: DataFrame, doc_id: str = "doc_id", text: str = "text", length: int = 400) -> DataFrame:
    """The columns of repeats.remove_repeats by suffix order; ids must be distinct and not null.

    A document's repeated starts come together in one row, so they are bounded by its length.
    """
    starts = repeated_starts(spark, docs, length, doc_id, text).groupBy("doc_id").agg(F.sort_array(F.collect_list("start")).alias("starts"))
    rows = docs.select(docs[doc_id].alias("doc_id"), docs[text].cast("string").alias("text")).join(starts, "doc_id", "left")
    kinds = [("n_bytes", pa.int64()), ("n_removed", pa.int64()), ("n_spans", pa.int64()), ("kept_sha256", pa.string())]

    def make():
        def run(batch: pa.RecordBatch) -> pa.RecordBatch:
            out = []
            for t, found in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist()):
                raw = (t or "").encode("utf-8", "surrogatepass")
                gone = np.zeros(len(raw) + 2, np.int64)
                if found:
                    at = np.array(found)
                    np.add.at(gone, at, 1)
                    np.add.at(gone, at + length, -1)
                covered = np.concatenate([[False], np.cumsum(gone)[: len(raw)] > 0])
                kept = np.frombuffer(raw, np.uint8)[~covered[1:]].tobytes()
                out.append((len(raw), int(covered.sum()), int((covered[1:] & ~covered[:-1]).sum()), hashlib.sha256(kept).hexdigest()))
            return batch_of(pa.schema([("doc_id", batch.column(0).type), *kinds]), batch.column(0), *map(list, zip(*out)))

        return run

    return arrow_map(rows, make, f"doc_id {docs.schema[doc_id].dataType.simpleString()}, n_bytes long, n_removed long, n_spans long, kept_sha256 string")
