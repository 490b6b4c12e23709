"""Passages of many words that repeat across documents, however few bytes they have.

The same anchors as in repeats.py, over words instead of bytes: runs of windows are named, anchors met in two documents
are told by a count that combines before the shuffle, and single windows are named only where runs alone cannot tell. Equal texts in two rows are two documents; a passage that repeats inside one document alone does not count.
Names are 64-bit hashes: what is told here is a measure beside the bytes that repeats.py removes, not a ground to remove.
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from skewjoin.llm.common import Scratch, batch_of, map_batches, slices
from skewjoin.llm.repeats import MULTIPLIER, Filter, Hasher, broadcast_filter, mix, new_names, text_hash, tid_of

SALTS = 8
#: Bytes of a text that are hashed at once.
PIECE = 1 << 20
GAP = re.compile(rb"[ \t-\r]")


class Words:
    """Hashes of a text's words, all at once: differences of prefix sums between white space and white space."""

    def __init__(self):
        self.byte = mix(np.arange(1, 257, dtype=np.uint64) * np.uint64(0xD1342543DE82EF95))
        self.gap = np.zeros(256, bool)
        self.gap[[9, 10, 11, 12, 13, 32]] = True
        self._powers(1 << 16)

    def _powers(self, n: int) -> None:
        one = np.ones(1, np.uint64)
        self.power, self.inverse = (np.multiply.accumulate(np.concatenate([one, np.full(n, m, np.uint64)])) for m in (MULTIPLIER, pow(MULTIPLIER, -1, 1 << 64)))

    def of(self, raw: bytes) -> np.ndarray:
        out, at = [], 0
        while at < len(raw):  # long texts in pieces that end at white space
            to = len(raw) if at + PIECE >= len(raw) else next((m.end() for m in GAP.finditer(raw, at + PIECE)), len(raw))
            a = np.frombuffer(raw, np.uint8, to - at, at)
            if len(a) > len(self.power) - 1:
                self._powers(2 * len(a))
            edges = np.flatnonzero(np.diff(self.gap[a], prepend=True, append=True))
            c = np.zeros(len(a) + 1, np.uint64)
            np.cumsum(self.byte[a] * self.power[: len(a)], out=c[1:])
            start, end = edges[0::2], edges[1::2]
            out.append(mix((c[end] - c[start]) * self.inverse[start]))
            at = to
        return np.concatenate(out) if out else np.zeros(0, np.uint64)


class WordHasher(Hasher):
    """Symbols are the words' own hashes."""

    wide = False

    def symbols(self, block: np.ndarray, k: int) -> np.ndarray:
        return block


def texts_of(batches, words: int):
    """(raw texts, their documents) of each small part of the batches; texts that are too short are left out."""
    for b in (part for whole in batches if whole.num_rows for part in slices(whole)):
        count: dict[bytes, int] = {}
        for t in b.column(0).to_pylist():
            if t and len(t) >= 2 * words - 1:
                raw = t.encode("utf-8", "surrogatepass")
                count[raw] = count.get(raw, 0) + 1
        if count:
            yield list(count), np.array(list(count.values()))


def runs_of(hasher: WordHasher, known: Words, raws: list[bytes]) -> tuple[list[np.ndarray], np.ndarray]:
    """Words of each text, and the runs of all of them with t the number of their text."""
    symbols = [known.of(raw) for raw in raws]
    found = [hasher.runs(x) for x in symbols]
    rows = np.concatenate(found)
    rows["t"] = np.repeat(np.arange(len(raws)), [len(x) for x in found])
    return symbols, rows


NAMES = pa.schema([("g", pa.int64()), ("h", pa.int64()), ("w", pa.int32())])


def named_runs(words: int, inner: int):
    """(g, h, w): anchors and run names with the number of documents of a part of a batch that hold them, two at most."""

    def run(batches):
        hasher, known = WordHasher(words, inner), Words()
        for raws, copies in texts_of(batches, words):
            _, rows = runs_of(hasher, known, raws)
            if not len(rows):
                continue
            rows = rows[np.lexsort((rows["t"], rows["h"], rows["g"]))]
            rows = rows[new_names(rows, "g", "h", "t")]
            at = np.flatnonzero(new_names(rows, "g", "h"))
            w = np.minimum(2, np.add.reduceat(np.minimum(2, copies)[rows["t"]], at)).astype(np.int32)
            first = rows[at]
            yield batch_of(NAMES, *(pa.array(np.ascontiguousarray(first[c]).view(np.int64)) for c in "gh"), pa.array(w))

    return run


def keys_of(raws: list[bytes]) -> np.ndarray:
    return np.array([text_hash(tid_of(raw)) for raw in raws], np.uint64)


PLACES = pa.schema([("key", pa.int64()), ("g", pa.int64()), ("h", pa.int64()), ("w", pa.int32()), ("s", pa.int32()), ("n", pa.int32())])


def signed(a: np.ndarray) -> pa.Array:
    return pa.array(np.ascontiguousarray(a).astype(np.uint64).view(np.int64))


def places(words: int, inner: int, shared):
    """(key of the text, g, h, w, s, n) for the runs whose anchor may be in several documents."""

    def run(batches):
        hasher, known, met = WordHasher(words, inner), Words(), Filter(*shared.value)
        for raws, copies in texts_of(batches, words):
            _, rows = runs_of(hasher, known, raws)
            rows = rows[met.hits(rows["g"])]
            if len(rows):
                rows = rows[np.lexsort((rows["s"], rows["h"], rows["g"], rows["t"]))]
                # A document counts for a name once, however often the run is in it.
                w = np.where(new_names(rows, "t", "g", "h"), np.minimum(2, copies)[rows["t"]], 0)
                yield batch_of(PLACES, signed(keys_of(raws)[rows["t"]]), signed(rows["g"]), signed(rows["h"]), *(pa.array(x.astype(np.int32)) for x in (w, rows["s"], rows["n"])))

    return run


SINGLES = pa.schema([("key", pa.int64()), ("h", pa.int64()), ("w", pa.int32()), ("s", pa.int32())])


def singles(words: int, inner: int, texts, runs):
    """(key, h, w, s) for the single windows of the runs that ask for them; other texts cost a digest."""

    def run(batches):
        hasher, known = WordHasher(words, inner), Words()
        asked, at = Filter(*texts.value), Filter(*runs.value)
        for raws, copies in texts_of(batches, words):
            out = []
            for raw, key, n in zip(raws, keys_of(raws), copies.tolist()):
                if not asked.hit(int(key)):
                    continue
                symbols = known.of(raw)
                rows = hasher.runs(symbols)
                rows = rows[at.hits(rows["g"] ^ key)]
                if len(rows):
                    first, many = rows["s"].astype(np.int64), rows["n"].astype(np.int64)
                    starts = np.repeat(first, many) + (np.arange(many.sum()) - np.repeat(np.cumsum(many) - many, many))
                    h, _ = hasher.windows(symbols, starts)
                    w = np.zeros(len(h), np.int64)
                    w[np.unique(h, return_index=True)[1]] = min(2, n)
                    out.append((np.full(len(h), key, np.uint64), h, w, starts))
            if out:
                key, h, w, starts = (np.concatenate(x) for x in zip(*out))
                yield batch_of(SINGLES, signed(key), signed(h), pa.array(w.astype(np.int32)), pa.array(starts.astype(np.int32)))

    return run


def shared_words(spark: SparkSession, texts: DataFrame, scratch: Scratch, words: int = 51, inner: int | None = None) -> DataFrame:
    """(key, n_shared_words) for each different text of a table of texts with words that lie in a string of `words` words
    that some other row holds too; key is xxhash64 of the text's digest. Words are runs of bytes without ASCII white space.

    A run whose name two documents hold is shared as a whole. Single windows are named only under anchors that also have
    a run of one document alone: those of that run, and of two documents for each shared name.
    """
    inner = inner or max(1, words // 4)
    names = map_batches(texts, named_runs(words, inner), "g long, h long, w int")
    met = scratch.save(names.groupBy("g").agg(F.sum("w").alias("w")).where("w > 1").select("g"))
    found = scratch.save(map_batches(texts, places(words, inner, broadcast_filter(met, F.col("g"))), "key long, g long, h long, w int, s int, n int"))
    by_name = scratch.save(found.groupBy("g", "h").agg(F.sum("w").alias("w"), F.min("key").alias("low"), F.max("key").alias("high")))
    open_g = by_name.groupBy("g").agg(F.count(F.lit(1)).alias("names"), F.min("w").alias("least")).where("names > 1 and least = 1").select("g")
    salted = by_name.withColumn("salt", F.pmod("h", F.lit(SALTS)).cast("int"))
    asking = scratch.save(salted.join(open_g.select("g", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))).alias("salt")), ["g", "salt"], "left_semi").select("g", F.explode(F.array("low", "high")).alias("key")).distinct())
    filters = [broadcast_filter(asking, c) for c in (F.col("key"), F.col("key").bitwiseXOR(F.col("g")))]
    windows = scratch.save(map_batches(texts, singles(words, inner, *filters), "key long, h long, w int, s int"))
    # What many documents hold is one row on the side that is copied to all salts.
    salts = F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))).alias("salt")
    salt = F.pmod("key", F.lit(SALTS)).cast("int").alias("salt")
    whole = found.select("key", "g", "h", "s", "n", salt).join(by_name.where("w > 1").select("g", "h", salts), ["g", "h", "salt"])
    twice = windows.groupBy("h").agg(F.sum("w").alias("w")).where("w > 1").select("h", salts)
    alone = windows.select("key", "h", "s", F.lit(1).alias("n"), salt).join(twice, ["h", "salt"])
    ranges = whole.select("key", "s", "n").union(alone.select("key", "s", "n")).groupBy("key").agg(F.array_sort(F.collect_set(F.struct("s", "n"))).alias("r"))
    start = F.struct(F.lit(0).alias("end"), F.lit(0).cast("long").alias("n"))

    def add(a: Column, x: Column) -> Column:
        to = x["s"] + x["n"] + (words - 1)
        more = F.greatest(to - F.greatest(x["s"], a["end"]), F.lit(0))
        return F.struct(F.greatest(a["end"], to).alias("end"), (a["n"] + more).alias("n"))

    return ranges.select("key", F.aggregate("r", start, add, lambda a: a["n"]).alias("n_shared_words"))


def brute_force(texts: list[str | None], words: int = 51) -> list[int]:
    """Words of each text that lie in a string of that many words which another text holds too."""
    split = [(t or "").encode("utf-8", "surrogatepass").split() for t in texts]
    seen: dict[tuple, set[int]] = {}
    for d, w in enumerate(split):
        for i in range(len(w) - words + 1):
            seen.setdefault(tuple(w[i : i + words]), set()).add(d)
    out = []
    for w in split:
        gone = np.zeros(len(w), bool)
        for i in range(len(w) - words + 1):
            if len(seen[tuple(w[i : i + words])]) > 1:
                gone[i : i + words] = True
        out.append(int(gone.sum()))
    return out
