"""Pattern packing by non-negative least squares.

Documents become token pieces of at most `limit` tokens. The histogram of piece lengths (at most `limit` numbers)
is all that planning needs: few-document patterns of lengths that fill a sequence are enumerated, their repeat
counts fitted to the histogram by non-negative least squares, rounded to what the histogram holds, and what is
left is packed best-fit on the histogram. The plan maps a piece's rank among pieces of its length to a sequence
and an offset, so assigning pieces is a distributed lookup, whatever their number.
"""

from __future__ import annotations

import bisect
import json
import zlib
from collections import defaultdict

import numpy as np
import pyarrow as pa
import tiktoken
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from skewjoin.llm.common import Scratch, arrow_map, batch_of

VOCABULARY = "byte_bpe_50k.json"
END = 2


def byte_of_sign() -> dict[str, int]:
    """The printable sign that a byte-level vocabulary file writes for each byte."""
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    hidden = [b for b in range(256) if b not in shown]
    return {chr(b): b for b in shown} | {chr(256 + i): b for i, b in enumerate(hidden)}


class Encoder:
    """Token ids of whole texts by the byte-level merges of a tokenizers file.

    The file's ids are merge ranks, so the same ids come from the faster of the two public implementations (tiktoken).
    Added tokens in a text have their own ids, as the file says.
    """

    def __init__(self, path: str | None = None):
        from skewjoin import _tokenizer_assets

        sign = byte_of_sign()
        with open(path or _tokenizer_assets.path(VOCABULARY), encoding="utf-8") as f:
            file = json.load(f)
        special = {t["content"]: t["id"] for t in file["added_tokens"]}
        if any(t["single_word"] or t["lstrip"] or t["rstrip"] or t["normalized"] for t in file["added_tokens"]):
            raise ValueError("added tokens that take in or ask for signs around them are not supported")
        ranks = {bytes(sign[c] for c in token): rank for token, rank in file["model"]["vocab"].items() if token not in special}
        self.encoding = tiktoken.Encoding("byte level", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens=special)
        self.special = tuple(special)

    def ids(self, text: str) -> bytes:
        """Little-endian 32-bit ids."""
        ids = self.encoding.encode(text, allowed_special="all") if any(x in text for x in self.special) else self.encoding.encode_ordinary(text)
        return np.array(ids, "<u4").tobytes()


def pieces(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", limit: int = 1024, path: str | None = None, with_ids: bool = False) -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32[, ids]): each text's ids and the end id, cut only if longer than `limit`.

    Pieces are full but for the first. A null text is empty: one piece that holds the end id.
    """
    kinds = [("piece", pa.int32()), ("start", pa.int64()), ("length", pa.int64()), ("ids_crc32", pa.int64())] + [("ids", pa.binary())] * with_ids

    def make():
        encoder = Encoder(path)
        end = np.array([END], "<u4").tobytes()

        def run(batch: pa.RecordBatch) -> pa.RecordBatch:
            owner, rows = [], []
            for i, t in enumerate(batch.column(1).to_pylist()):
                raw = encoder.ids(t or "") + end
                n = len(raw) // 4
                cuts = [0, *range(n % limit or min(n, limit), n, limit)]
                for k, (a, b) in enumerate(zip(cuts, [*cuts[1:], n])):
                    part = raw[4 * a : 4 * b]
                    owner.append(i)
                    rows.append((k, a, b - a, zlib.crc32(part), *[part] * with_ids))
            ids = batch.column(0).take(pa.array(owner))
            return batch_of(pa.schema([("doc_id", ids.type), *kinds]), ids, *map(list, zip(*rows)))

        return run

    schema = f"doc_id {docs.schema[doc_id].dataType.simpleString()}, piece int, start long, length long, ids_crc32 long" + ", ids binary" * with_ids
    return arrow_map(docs.select(docs[doc_id], docs[text].cast("string")), make, schema)


def enumerate_patterns(limit: int, present: list[int], stride: int) -> list[tuple[int, ...]]:
    """Lengths that fill a sequence: full ones, all pairs, and triples whose middle length is on a grid."""
    have = set(present)
    out = [(limit,)] if limit in have else []
    out += [(limit - b, b) for b in range(1, limit // 2 + 1) if b in have and limit - b in have]
    for b in range(stride, limit // 2 + 1, stride):
        out += [(limit - b - c, b, c) for c in range(1, b + 1) if limit - b - c >= b and {b, c, limit - b - c} <= have]
    return out


def fit_repeats(patterns: list[tuple[int, ...]], counts: np.ndarray, rounds: int = 400) -> np.ndarray:
    """Non-negative least squares of pattern repeats against the histogram, by accelerated projected gradients.

    Residuals of short lengths weigh less: short pieces fill gaps later, long ones cannot.
    """
    who = np.concatenate([np.full(len(p), i) for i, p in enumerate(patterns)])
    at = np.concatenate([np.array(p) for p in patterns])
    weight = 0.1 + np.arange(len(counts)) / len(counts)
    used = lambda x: np.bincount(at, x[who], len(counts))
    back = lambda r: np.bincount(who, r[at], len(patterns))
    v = np.ones(len(patterns))
    for _ in range(30):
        v = back(weight * used(v))
        top = np.linalg.norm(v)
        v /= top
    x = y = np.zeros(len(patterns))
    t = 1.0
    for _ in range(rounds):
        new = np.maximum(0, y - back(weight * (used(y) - counts)) / top)
        s = (1 + np.sqrt(1 + 4 * t * t)) / 2
        y, x, t = new + (t - 1) / s * (new - x), new, s
    return x


def best_fit(counts: dict[int, int], limit: int) -> list[tuple[dict[int, int], int]]:
    """Best-fit decreasing over a histogram: groups of equal sequences (length -> how often in each, repeats).

    Work depends on the number of different lengths and groups, not on how many pieces there are.
    """
    done: list[tuple[dict[int, int], int]] = []
    bins: dict[int, list[tuple[dict[int, int], int]]] = defaultdict(list)
    gaps: list[int] = []

    def put(held: dict[int, int], length: int, each: int, repeats: int, gap: int) -> None:
        new, rest = {**held, length: held.get(length, 0) + each}, gap - each * length
        if not rest:
            done.append((new, repeats))
            return
        if not bins[rest]:
            bisect.insort(gaps, rest)
        bins[rest].append((new, repeats))

    for length in sorted(counts, reverse=True):
        left = counts[length]
        while left:
            i = bisect.bisect_left(gaps, length)
            if i == len(gaps):
                each, rest = limit // length, left % (limit // length)
                if left >= each:
                    put({}, length, each, left // each, limit)
                if rest:
                    put({}, length, rest, 1, limit)
                break
            gap = gaps[i]
            held, repeats = bins[gap].pop()
            if not bins[gap]:
                gaps.pop(i)
            each = gap // length
            full = min(repeats, left // each)
            rest = left - full * each if full < repeats else 0
            if full:
                put(held, length, each, full, gap)
            if rest:
                put(held, length, rest, 1, gap)
            if untouched := repeats - full - bool(rest):
                if not bins[gap]:
                    bisect.insort(gaps, gap)
                bins[gap].append((held, untouched))
            left -= full * each + rest
    return done + [g for groups in bins.values() for g in groups]


def plan(counts: dict[int, int], limit: int = 1024, stride: int = 32) -> list[tuple[dict[int, int], int]]:
    """Groups of equal sequences that hold exactly the histogram's pieces."""
    left = np.zeros(limit + 1, np.int64)
    for length, n in counts.items():
        left[length] = n
    out: list[tuple[dict[int, int], int]] = []
    if patterns := enumerate_patterns(limit, [int(x) for x in np.flatnonzero(left)], stride):
        repeats = fit_repeats(patterns, left.astype(float))
        for i in np.argsort(-repeats, kind="stable").tolist():
            if repeats[i] < 0.5:
                break
            need: dict[int, int] = {}
            for length in patterns[i]:
                need[length] = need.get(length, 0) + 1
            n = min(round(repeats[i]), *(int(left[k]) // m for k, m in need.items()))
            if n > 0:
                out.append((need, n))
                for k, m in need.items():
                    left[k] -= m * n
    return out + best_fit({int(k): int(left[k]) for k in np.flatnonzero(left)}, limit)


def slots(groups: list[tuple[dict[int, int], int]], limit: int) -> dict[int, tuple[np.ndarray, ...]]:
    """For each length: first ranks, first sequence, how many in a sequence, offset; ranks go group by group."""
    rows: dict[int, list[tuple[int, int, int, int]]] = defaultdict(list)
    used: dict[int, int] = defaultdict(int)
    sequence = 0
    for held, repeats in groups:
        offset = 0
        for length in sorted(held, reverse=True):
            rows[length].append((used[length], sequence, held[length], offset))
            used[length] += held[length] * repeats
            offset += held[length] * length
        sequence += repeats
    return {k: tuple(np.array(c, np.int64) for c in zip(*r)) for k, r in rows.items()}


def assign(spark: SparkSession, cut: DataFrame, limit: int = 1024, each: int = 200_000) -> DataFrame:
    """Adds sequence_id and offset to written pieces.

    Ranks among equal lengths are counted in hashed shares of about `each` rows and shifted by the counts of the
    shares before, so a length that a third of all pieces have is not ranked in one task. What the driver
    gathers is the histogram: at most `limit` rows.
    """
    counts = {r["length"]: r["n"] for r in cut.groupBy("length").agg(F.count(F.lit(1)).alias("n")).collect()}
    if not counts:
        return cut.withColumn("sequence_id", F.lit(None).cast("long")).withColumn("offset", F.lit(None).cast("long"))
    where = slots(plan(counts, limit), limit)
    shares = spark.createDataFrame([(k, max(8, -(-n // each))) for k, n in counts.items()], "length long, shares long")
    keyed = cut.join(F.broadcast(shares), "length").withColumn("share", F.pmod(F.xxhash64("doc_id", "piece", "ids_crc32"), F.col("shares"))).drop("shares")
    before = Window.partitionBy("length").orderBy("share").rowsBetween(Window.unboundedPreceding, -1)
    offsets = keyed.groupBy("length", "share").agg(F.count(F.lit(1)).alias("n")).select("length", "share", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("before"))
    local = F.row_number().over(Window.partitionBy("length", "share").orderBy("doc_id", "piece", "ids_crc32"))
    ranked = keyed.withColumn("local", local).join(offsets, ["length", "share"]).withColumn("rank", F.col("before") + F.col("local") - 1)
    names = [c for c in cut.columns]
    at = names.index("length")

    def make():
        def run(batch: pa.RecordBatch) -> pa.RecordBatch:
            length, rank = np.asarray(batch.column(at)), np.asarray(batch.column(len(names)))
            sequence, offset = np.empty(len(rank), np.int64), np.empty(len(rank), np.int64)
            for k in np.unique(length).tolist():
                mine = length == k
                first, base, many, start = where[k]
                i = np.searchsorted(first, rank[mine], "right") - 1
                place = rank[mine] - first[i]
                sequence[mine], offset[mine] = base[i] + place // many[i], start[i] + place % many[i] * k
            return pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array(sequence), pa.array(offset)], names=[*names, "sequence_id", "offset"])

        return run

    schema = cut.schema.simpleString()[len("struct<") : -1]
    return arrow_map(ranked.select(*names, "rank"), make, f"{schema},sequence_id:bigint,offset:bigint")


def pack(spark: SparkSession, docs: DataFrame, doc_id: str = "doc_id", text: str = "text", limit: int = 1024, path: str | None = None, with_ids: bool = False) -> DataFrame:
    """One row for each piece: (doc_id, piece, start, length, ids_crc32[, ids], sequence_id, offset).

    Null and empty texts give one piece with the end id. Rows with a null or repeated id are packed like any other
    and keep that id. Other columns are ignored. An empty table gives no rows. Special strings in a text are
    ordinary text.
    """
    scratch = Scratch(spark, "pieces")
    return assign(spark, scratch.save(pieces(docs, doc_id, text, limit, path, with_ids)), limit)
