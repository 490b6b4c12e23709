"""SimHash near-duplicates with bit-sliced comparison.

Fingerprints that differ in at most r bits agree wholly on at least c of r+c bit blocks, so a fingerprint is
filed under each choice of c blocks and only fingerprints in one file are compared: no link is lost. Inside a
file 64 bit planes are kept vertically, one machine word for 64 fingerprints. Distances of one fingerprint to a
whole block are updated plane by plane in carry-save counters, and the block is given up once all exceed r.
"""

from __future__ import annotations

import itertools

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from skewjoin.llm.common import Forest, Scratch, arrow_map, batch_of, components, map_batches, parts, strings

SEED = 42
BITS = 64
ONE = np.uint64(1)


def fingerprint(text: str, words: int = 4) -> int:
    """Majority bits of the shingles' hashes; repeats count, a short text is one shingle, no words give zero.

    Only A-Z are lower-cased and only byte 32 and bytes 9 to 13 part words, on the UTF-8 form. Long texts are
    taken in runs of shingles, so memory stays bounded.
    """
    w = text.encode("utf-8", "surrogatepass").lower().split()
    if not w:
        return 0
    joined = b" ".join(w)
    ends = np.cumsum(np.fromiter(map(len, w), np.int64, len(w)) + 1) - 1
    starts = ends - np.fromiter(map(len, w), np.int64, len(w))
    n = max(1, len(w) - words + 1)
    total = np.zeros(BITS, np.int64)
    for at in range(0, n, 1 << 16):
        to = min(n, at + (1 << 16))
        a, b = starts[at:to].tolist(), ends[np.minimum(np.arange(at, to) + words - 1, len(w) - 1)].tolist()
        h = np.fromiter((xxhash.xxh64_intdigest(joined[x:y], SEED) for x, y in zip(a, b)), np.uint64, to - at)
        total += np.unpackbits(h.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int(np.packbits(2 * total > n, bitorder="little").view(np.uint64)[0])


def signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def fingerprints(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", words: int = 4) -> DataFrame:
    """(doc_id, fp) for each row; fp is the fingerprint as a signed long. Null texts count as empty."""

    def make():
        def run(batch: pa.RecordBatch) -> pa.RecordBatch:
            fps = [signed(fingerprint(t, words)) for t in strings(batch.column(1))]
            return batch_of(pa.schema([("doc_id", batch.column(0).type), ("fp", pa.int64())]), batch.column(0), fps)

        return run

    return arrow_map(docs.select(docs[doc_id], docs[text].cast("string")), make, f"doc_id {docs.schema[doc_id].dataType.simpleString()}, fp long")


def planes_of(fps: np.ndarray) -> np.ndarray:
    """Bit planes of up to 64·k fingerprints: row i holds bit i of all of them, 64 to a word."""
    n = -(-len(fps) // 64) * 64
    padded = np.zeros(n, np.uint64)
    padded[: len(fps)] = fps
    bits = np.unpackbits(padded.view(np.uint8).reshape(n, 8), axis=1, bitorder="little")
    return np.packbits(np.ascontiguousarray(bits.T), axis=1, bitorder="little").view(np.uint64)


def within(planes: np.ndarray, queries: np.ndarray, radius: int) -> np.ndarray:
    """(queries, words) masks of the fingerprints at most `radius` bits away.

    Counters are bit planes themselves and hold 2**k - 1 - radius at the start, so "too far" is a carry out of
    the top plane, which sticks. Every eight planes the block is abandoned if all have gone too far.
    """
    k = max(1, int(radius + 1).bit_length())
    full = np.uint64(0xFFFFFFFFFFFFFFFF)
    shape = (len(queries), planes.shape[1])
    start = (1 << k) - 1 - radius
    counter = [np.full(shape, full if start >> i & 1 else np.uint64(0)) for i in range(k)]
    far = np.zeros(shape, np.uint64)
    masks = np.where((queries[None, :] >> np.arange(BITS, dtype=np.uint64)[:, None]) & ONE, full, np.uint64(0))
    for i in range(BITS):
        carry = planes[i][None, :] ^ masks[i][:, None]
        for j in range(k):
            counter[j], carry = counter[j] ^ carry, counter[j] & carry
        far |= carry
        if i % 8 == 7 and (far == full).all():
            break
    return ~far


def block_edges(left: np.ndarray, right: np.ndarray, radius: int, same: bool, step: int = 64) -> list[tuple[int, int]]:
    """A spanning forest of the links between two blocks of distinct fingerprints, as positions in left ++ right."""
    forest, out = Forest(len(left) + (0 if same else len(right))), []
    planes, shift = planes_of(right), 0 if same else len(left)
    for at in range(0, len(left), step):
        q = left[at : at + step]
        near = np.unpackbits(within(planes, q, radius).view(np.uint8), axis=1, bitorder="little")[:, : len(right)]
        for a, b in zip(*(x.tolist() for x in np.nonzero(near))):
            a, b = a + at, b + shift
            if a != b and forest.link(a, b):
                out.append((a, b))
    return out


def block_masks(blocks: int) -> list[int]:
    cuts = [round(i * BITS / blocks) for i in range(blocks + 1)]
    return [sum(1 << b for b in range(cuts[i], cuts[i + 1])) for i in range(blocks)]


def blocks_for(n: int, radius: int, least: int = 2, fill: int = 64) -> int:
    """Equal blocks that keep files of n evenly spread fingerprints at `fill` rows or fewer."""
    agree = least
    while agree < 16 and n > fill << int(BITS * agree / (radius + agree)):
        agree += 1
    return agree


def file_links(filed: DataFrame, radius: int, most: int = 512) -> DataFrame:
    """Edges (src, dst) between fingerprints of one file. filed: (key, fp), sets within a key.

    Files with more rows than `most` are cut into pieces by a hash, and each pair of pieces is a task unit of its
    own, so no file has to fit one task and none is truncated.
    """
    sizes = filed.groupBy("key").agg(F.count(F.lit(1)).alias("n"))
    several = sizes.where("n > 1").withColumn("g", F.ceil(F.col("n") / most).cast("int"))
    rows = filed.join(several.select("key", "g"), "key")
    piece = F.pmod(F.xxhash64("fp"), F.col("g")).cast("int")
    rows = rows.withColumn("p", piece).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("g") - 1)))
    cells = rows.select("key", F.least("p", "other").alias("i"), F.greatest("p", "other").alias("j"), (F.col("p") > F.col("other")).alias("second"), "fp")
    spark = filed.sparkSession
    dealt = cells.repartition(parts(spark), "key", "i", "j").sortWithinPartitions("key", "i", "j", "second", "fp")
    return map_batches(dealt, _cells(radius), "src long, dst long")


def _cells(radius: int):
    out_schema = pa.schema([("src", pa.int64()), ("dst", pa.int64())])

    def flush(fps: np.ndarray, second: np.ndarray, diagonal: bool) -> list[tuple[int, int]]:
        both = fps.view(np.uint64)
        cut = len(both) if diagonal else int((~second).sum())
        if diagonal:
            links = block_edges(both, both, radius, True)
        elif 0 < cut < len(both):
            links = block_edges(both[:cut], both[cut:], radius, False)
        else:
            links = []
        ids = fps.tolist()
        return [(ids[a], ids[b]) for a, b in links]

    def run(batches):
        held: list[np.ndarray] = []
        for b in batches:
            if not b.num_rows:
                continue
            cols = np.column_stack([np.asarray(b.column(i)).astype(np.int64) for i in range(5)])
            held.append(cols)
            whole = np.concatenate(held) if len(held) > 1 else cols
            starts = np.flatnonzero((whole[1:, :3] != whole[:-1, :3]).any(1)) + 1
            if not len(starts):
                held = [whole]
                continue
            held = [whole[starts[-1] :]]
            yield from emit(whole[: starts[-1]], starts[:-1])
        if held:
            whole = np.concatenate(held)
            yield from emit(whole, np.flatnonzero((whole[1:, :3] != whole[:-1, :3]).any(1)) + 1)

    def emit(rows: np.ndarray, cuts: np.ndarray):
        edges: list[tuple[int, int]] = []
        bounds = [0, *cuts.tolist(), len(rows)]
        for s, e in zip(bounds, bounds[1:]):
            if e - s == 2 and rows[s, 1] == rows[s, 2]:
                a, b = int(rows[s, 4]), int(rows[s + 1, 4])
                if ((a ^ b) & 0xFFFFFFFFFFFFFFFF).bit_count() <= radius:
                    edges.append((a, b))
            elif e - s > 1:
                edges += flush(np.ascontiguousarray(rows[s:e, 4]), rows[s:e, 3].astype(bool), rows[s, 1] == rows[s, 2])
        if edges:
            yield batch_of(out_schema, *map(list, zip(*edges)))

    return run


def fingerprint_links(distinct: DataFrame, radius: int, agree: int | None = None) -> DataFrame:
    """Edges (src, dst) between distinct fingerprints `fp`, enough to join all that links of `radius` bits join."""
    agree = agree or blocks_for(distinct.count(), radius)
    masks = block_masks(radius + agree)
    keys = []
    for n, chosen in enumerate(itertools.combinations(masks, agree)):
        keys.append(F.xxhash64(F.lit(n), F.col("fp").bitwiseAND(F.lit(signed(sum(chosen))))))
    return file_links(distinct.select(F.explode(F.array(*keys)).alias("key"), "fp"), radius)


def near_duplicates(spark: SparkSession, docs: DataFrame, doc_id: str = "doc_id", text: str = "text", words: int = 4, radius: int = 4, agree: int | None = None) -> DataFrame:
    """(doc_id, fingerprint, component_id) for each row.

    Rows whose fingerprints are at most `radius` bits apart are linked; component_id is the smallest id reachable.
    Null texts count as empty, empty ones have fingerprint zero and link with each other like any. A row with a
    null id has its own fingerprint, passes links on, and its component_id is the smallest non-null id of its
    component (null if there is none). Repeated rows stay. An empty table gives no rows. Other columns are ignored.
    `agree` is the number of equal blocks that a file asks for: more give smaller files and more copies of a row. By
    default it follows from the number of distinct fingerprints (blocks_for).
    """
    scratch = Scratch(spark, "simhash")
    fps = scratch.save(fingerprints(docs, doc_id, text, words))
    distinct = scratch.save(fps.groupBy("fp").agg(F.min("doc_id").alias("first_id")))
    of_fp = components(fingerprint_links(distinct, radius, agree), scratch)
    ids = distinct.join(of_fp, distinct.fp == of_fp.id, "left").select("fp", "first_id", F.coalesce("component", "fp").alias("c"))
    ids = scratch.save(ids)
    least = scratch.save(ids.groupBy("c").agg(F.min("first_id").alias("component_id")))
    named = scratch.save(ids.join(least, "c").select("fp", "component_id"))
    return fps.join(named, "fp").select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def keep_one(spark: SparkSession, docs: DataFrame, doc_id: str = "doc_id", text: str = "text", **how) -> DataFrame:
    """All columns of docs for the row with the smallest id of each component; rows with a null id stay.

    Repeated rows of one id stay together, since an id names one document. Only the ids that go are joined.
    """
    found = near_duplicates(spark, docs.select(doc_id, text), doc_id, text, **how)
    gone = Scratch(spark, "gone").save(found.where(F.col("doc_id") != F.col("component_id")).select(F.col("doc_id").alias("_gone_id")).distinct())
    return docs.join(gone, docs[doc_id] == gone["_gone_id"], "left_anti")
