"""Repeated substrings over all documents, exact to the byte.

Every byte covered by a string of `length` bytes that also starts elsewhere is removed. A window (string of that
length) is owned by the smallest hash among its inner k-byte strings, its anchor: equal windows have equal
anchors at equal distances. Neighbouring windows with one anchor form a run, and a run is named by a hash of all
its bytes. Sorting names by anchor tells most of the answer: a name met twice is repeated as a whole, an anchor
with one single name met once repeats nothing. Only where an anchor has several names are single windows named,
sorted and compared. Texts never go to one place: what travels are names and places, then the texts concerned.

The suffix-array route (difference-cover triples, names, recursion, merge) is in suffix_array.py; README has the
figures why the registered query does not take it.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark import Broadcast
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from skewjoin.llm.common import Scratch, batch_of, map_batches, parts, slices
from skewjoin.operators.sizes import scanned_bytes

BLOCK = 1 << 16
LOW = np.uint64((1 << 17) - 1)
MULTIPLIER = 0x9E3779B97F4A7C15
#: g: an anchor's hash; h and c: 96 bits that name a run or a window; t, s, n: text, first window, windows; w: copies.
ENTRY = np.dtype([("g", "<u8"), ("h", "<u8"), ("c", "<u4"), ("t", "<u4"), ("s", "<u4"), ("n", "<u2"), ("w", "u1")])
WINDOW = np.dtype([("h", "<u8"), ("c", "<u4"), ("t", "<u4"), ("s", "<u4"), ("w", "u1")])
RANGE = np.dtype([("s", "<u4"), ("n", "<u4"), ("w", "u1")])
SEVERAL = 3
SCHEMA = pa.schema([("kind", pa.string()), ("bucket", pa.int32()), ("tid", pa.binary()), ("tids", pa.binary()), ("blob", pa.binary())])
#: Bytes of text for one bucket, and how many of them a byte of a stored table stands for.
BUCKET_BYTES, UNPACKED = 256 << 20, 3
COLUMNS = "kind string, bucket int, tid binary, tids binary, blob binary"


def mix(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    h = (h ^ (h >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(31))


def new_names(rows: np.ndarray, *fields: str) -> np.ndarray:
    """Where a sorted array's row differs from the one before in any of these fields."""
    out = np.ones(len(rows), bool)
    out[1:] = False
    for f in fields:
        out[1:] |= rows[f][1:] != rows[f][:-1]
    return out


class Hasher:
    """Polynomial hashes modulo 2**64 of substrings of one block, by prefix sums: one to choose anchors and name strings,
    another with a multiplier and symbol values of its own for 32 further bits of names (left out if not wide)."""

    wide = True

    def __init__(self, length: int, inner: int):
        self.length, self.inner = length, inner
        n = BLOCK + length + 1
        self.power, self.inverse = [], []
        for m in (MULTIPLIER, 0xD6E8FEB86659FD93):
            power, inverse = np.ones(n, np.uint64), np.ones(n, np.uint64)
            power[1:] = np.multiply.accumulate(np.full(n - 1, m, np.uint64))
            inverse[1:] = np.multiply.accumulate(np.full(n - 1, pow(m, -1, 1 << 64), np.uint64))
            self.power.append(power)
            self.inverse.append(inverse)
        values = np.arange(1, 257, dtype=np.uint64)
        self.byte = [mix(values * np.uint64(0xD1342543DE82EF95)), mix(values * np.uint64(0xAF251AF3B0F025B5))]

    def symbols(self, block: np.ndarray, k: int) -> np.ndarray:
        return self.byte[k][block]

    def sums(self, block: np.ndarray, k: int) -> np.ndarray:
        c = np.zeros(len(block) + 1, np.uint64)
        np.cumsum(self.symbols(block, k) * self.power[k][: len(block)], out=c[1:])
        return c

    def between(self, c: np.ndarray, a: np.ndarray, b: np.ndarray, k: int) -> np.ndarray:
        return mix((c[b] - c[a]) * self.inverse[k][a])

    def blocks(self, whole: np.ndarray) -> Iterator[tuple[int, np.ndarray]]:
        """(first window, symbols) so that each window lies in one block."""
        for at in range(0, len(whole) - self.length + 1, BLOCK):
            yield at, whole[at : at + BLOCK + self.length - 1]

    def runs(self, whole: np.ndarray) -> np.ndarray:
        """Runs of windows with one anchor: g anchor's hash, h and c name, s first window, n windows."""
        out = []
        for at, block in self.blocks(whole):
            c = self.sums(block, 0)
            n = len(block) - self.inner + 1
            hashes = mix((c[self.inner :] - c[: -self.inner]) * self.inverse[0][:n])
            low = (hashes & ~LOW) | np.arange(n, dtype=np.uint64)
            span, have = self.length - self.inner + 1, 1
            while have * 2 <= span:
                low = np.minimum(low[:-have], low[have:])
                have *= 2
            if have < span:
                low = np.minimum(low[: len(low) - (span - have)], low[span - have :])
            anchor = (low & LOW).astype(np.int64)
            first = np.concatenate([[0], np.flatnonzero(anchor[1:] != anchor[:-1]) + 1])
            last = np.concatenate([first[1:] - 1, [len(anchor) - 1]])
            a = anchor[first]
            rows = np.zeros(len(first), ENTRY)
            rows["g"] = hashes[a]
            shape = ((a - first).astype(np.uint64) * np.uint64(0xC2B2AE3D27D4EB4F)) ^ ((last - first + 1).astype(np.uint64) * np.uint64(0x165667B19E3779F9))
            rows["h"] = mix(self.between(c, first, last + self.length, 0) ^ shape)
            if self.wide:
                rows["c"] = mix(self.between(self.sums(block, 1), first, last + self.length, 1) ^ shape) >> np.uint64(32)
            rows["s"], rows["n"] = first + at, last - first + 1
            out.append(rows)
        return np.concatenate(out) if out else np.zeros(0, ENTRY)

    def windows(self, whole: np.ndarray, starts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Names (h, c) of single windows; starts ascend."""
        h, extra = np.empty(len(starts), np.uint64), np.zeros(len(starts), np.uint32)
        for at, block in self.blocks(whole):
            i, j = np.searchsorted(starts, [at, at + BLOCK])
            if i < j:
                a = starts[i:j] - at
                h[i:j] = self.between(self.sums(block, 0), a, a + self.length, 0)
                if self.wide:
                    extra[i:j] = self.between(self.sums(block, 1), a, a + self.length, 1) >> np.uint64(32)
        return h, extra


def octets(raw: bytes) -> np.ndarray:
    return np.frombuffer(raw, np.uint8)


def ranges_rows(kind: str, t: np.ndarray, rows: np.ndarray, tids: list[bytes], buckets: int) -> Iterator[tuple]:
    """One row for each text that has ranges."""
    order = np.argsort(t, kind="stable")
    t, rows = t[order], rows[order]
    cuts = [0, *(np.flatnonzero(t[1:] != t[:-1]) + 1).tolist(), len(t)]
    for a, b in zip(cuts, cuts[1:]):
        if b > a:
            tid = tids[int(t[a])]
            yield kind, bucket_of(tid, buckets), tid, None, rows[a:b].tobytes()


def bucket_of(tid: bytes, buckets: int) -> int:
    return int.from_bytes(tid[:6], "little") % buckets


def as_ranges(starts: np.ndarray, n: np.ndarray, w: np.ndarray | int) -> np.ndarray:
    out = np.zeros(len(starts), RANGE)
    out["s"], out["n"], out["w"] = starts, n, w
    return out


def dealt(kind: str, names: np.ndarray, rows: np.ndarray, tids: list[bytes], buckets: int) -> Iterator[tuple]:
    """Entries by the bucket of their name, with the texts they refer to."""
    where = (names % np.uint64(buckets)).astype(np.int64)
    order = np.argsort(where, kind="stable")
    where, rows = where[order], rows[order]
    cuts = [0, *(np.flatnonzero(where[1:] != where[:-1]) + 1).tolist(), len(where)]
    for a, b in zip(cuts, cuts[1:]):
        if b > a:
            part = rows[a:b].copy()
            used, part["t"] = np.unique(part["t"], return_inverse=True)
            yield kind, int(where[a]), None, b"".join(tids[i] for i in used.tolist()), part.tobytes()


def batches_of(rows: list[tuple], most: int = 2000) -> Iterator[pa.RecordBatch]:
    for i in range(0, len(rows), most):
        yield batch_of(SCHEMA, *map(list, zip(*rows[i : i + most])))


def tid_of(raw: bytes) -> bytes:
    return hashlib.sha256(raw).digest()[:16]


def first_pass(length: int, inner: int, buckets: int):
    """Documents to named runs. What a batch can tell by itself (a name met twice in it) leaves as a message at once."""

    def run(batches):
        hasher = Hasher(length, inner)
        for b in (part for whole in batches if whole.num_rows for part in slices(whole)):
            count: dict[bytes, int] = {}
            for t in b.column(0).to_pylist():
                if t and len(t) * 4 >= length and len(raw := t.encode("utf-8", "surrogatepass")) >= length:
                    count[raw] = count.get(raw, 0) + 1
            found, tids, copies = [], [], []
            for i, (raw, n) in enumerate(count.items()):
                rows = hasher.runs(octets(raw))
                rows["t"] = i
                found.append(rows)
                tids.append(tid_of(raw))
                copies.append(min(n, 2))
            if not found:
                continue
            rows = np.concatenate(found)
            rows["w"] = np.array(copies, np.uint8)[rows["t"]]
            rows = rows[np.lexsort((rows["c"], rows["h"], rows["g"]))]
            new_g, new_h = new_names(rows, "g"), new_names(rows, "g", "h", "c")
            g_at, h_at = np.flatnonzero(new_g), np.flatnonzero(new_h)
            g_of, h_of = np.cumsum(new_g) - 1, np.cumsum(new_h) - 1
            several = (np.add.reduceat(new_h.astype(np.int64), g_at) > 1)[g_of]
            weight = np.minimum(2, np.add.reduceat(rows["w"].astype(np.int64), h_at))[h_of]
            out = []
            twice = rows[~several & (weight >= 2)]
            out += ranges_rows("r", twice["t"], as_ranges(twice["s"], twice["n"], 2), tids, buckets)
            mixed = rows[several]
            out += ranges_rows("x", mixed["t"], as_ranges(mixed["s"], mixed["n"], mixed["w"]), tids, buckets)
            one = h_at[~several[h_at]]
            send = rows[one].copy()
            send["w"] = weight[one]
            marks = rows[g_at[several[g_at]]].copy()
            marks["w"] = SEVERAL
            send = np.concatenate([send, marks])
            out += dealt("e", send["g"], send, tids, buckets)
            yield from batches_of(out)

    return run


def gathered(held: list[tuple[bytes, bytes]], dtype: np.dtype) -> tuple[np.ndarray, list[bytes]]:
    """All entries of a bucket in one array, and their texts."""
    rows, tids = [], []
    for names, blob in held:
        part = np.frombuffer(blob, dtype).copy()
        part["t"] += len(tids)
        tids += [names[i : i + 16] for i in range(0, len(names), 16)]
        rows.append(part)
    return np.concatenate(rows) if rows else np.zeros(0, dtype), tids


def judge_runs(buckets: int):
    """Names of one bucket's anchors against each other: messages of what is repeated ("r") or needs single windows ("x")."""

    def run(batches):
        held: list[tuple[bytes, bytes]] = []
        for b in batches:
            entry = np.asarray(b.column(0).to_numpy(zero_copy_only=False) == "e", bool)
            if not entry.all():
                yield b.filter(pa.array(~entry))
            held += [(n, x) for n, x, e in zip(b.column(3).to_pylist(), b.column(4).to_pylist(), entry) if e]
        rows, tids = gathered(held, ENTRY)
        del held
        if not len(rows):
            return
        rows = rows[np.lexsort((rows["c"], rows["h"], rows["g"]))]
        new_g, new_h = new_names(rows, "g"), new_names(rows, "g", "h", "c")
        g_at = np.flatnonzero(new_g)
        g_of = np.cumsum(new_g) - 1
        marked = np.maximum.reduceat(rows["w"], g_at) == SEVERAL
        several = (marked | (np.add.reduceat(new_h.astype(np.int64), g_at) > 1))[g_of]
        weight = np.add.reduceat(rows["w"].astype(np.int64), g_at)[g_of]
        r = rows[~several & (weight >= 2) & (rows["w"] == 1)]
        x = rows[several & (rows["w"] != SEVERAL)]
        out = [*ranges_rows("r", r["t"], as_ranges(r["s"], r["n"], 2), tids, buckets), *ranges_rows("x", x["t"], as_ranges(x["s"], x["n"], x["w"]), tids, buckets)]
        yield from batches_of(out)

    return run


def judge_windows(buckets: int):
    """As judge_runs, for single windows."""

    def run(batches):
        held: list[tuple[bytes, bytes]] = []
        for b in batches:
            entry = np.asarray(b.column(0).to_numpy(zero_copy_only=False) == "w", bool)
            if not entry.all():
                yield b.filter(pa.array(~entry))
            held += [(n, x) for n, x, e in zip(b.column(3).to_pylist(), b.column(4).to_pylist(), entry) if e]
        rows, tids = gathered(held, WINDOW)
        del held
        if not len(rows):
            return
        rows = rows[np.lexsort((rows["c"], rows["h"]))]
        new = new_names(rows, "h", "c")
        weight = np.add.reduceat(rows["w"].astype(np.int64), np.flatnonzero(new))[np.cumsum(new) - 1]
        yes = rows[(weight >= 2) & (rows["w"] == 1)]
        yield from batches_of(list(ranges_rows("r", yes["t"], as_ranges(yes["s"], np.ones(len(yes), np.int64), 2), tids, buckets)))

    return run


def by_text(batches) -> Iterator[tuple[bytes, bytes | None, dict[str, list[bytes]]]]:
    """(tid, text, blobs by kind) of rows sorted by tid; kind "t" carries the packed text."""
    tid, text, blobs = None, None, {}
    for b in batches:
        for kind, key, blob in zip(b.column(0).to_pylist(), b.column(2).to_pylist(), b.column(4).to_pylist()):
            if key != tid:
                if tid is not None:
                    yield tid, text, blobs
                tid, text, blobs = key, None, {}
            if kind == "t":
                text = text or blob
            else:
                blobs.setdefault(kind, []).append(blob)
    if tid is not None:
        yield tid, text, blobs


def expand(length: int, inner: int, buckets: int, most: int = 400_000):
    """Single windows of runs whose anchor has several names."""

    def run(batches):
        hasher = Hasher(length, inner)
        held, tids, n = [], [], 0

        def flush():
            rows = np.concatenate(held)
            rows = rows[np.lexsort((rows["c"], rows["h"]))]
            new = new_names(rows, "h", "c")
            at = np.flatnonzero(new)
            weight = np.minimum(2, np.add.reduceat(rows["w"].astype(np.int64), at))
            yes = rows[(weight >= 2)[np.cumsum(new) - 1]]
            send = rows[at].copy()
            send["w"] = weight
            out = [*ranges_rows("r", yes["t"], as_ranges(yes["s"], np.ones(len(yes), np.int64), 2), tids, buckets), *dealt("w", send["h"], send, tids, buckets)]
            yield from batches_of(out)

        for tid, packed, blobs in by_text(batches):
            if packed is None or "x" not in blobs:
                continue
            r = np.frombuffer(b"".join(blobs["x"]), RANGE)
            if not len(r):
                continue
            many = r["n"].astype(np.int64)
            starts = np.repeat(r["s"].astype(np.int64), many) + (np.arange(many.sum()) - np.repeat(np.cumsum(many) - many, many))
            starts, back = np.unique(starts, return_inverse=True)
            rows = np.zeros(len(starts), WINDOW)
            rows["w"] = np.minimum(2, np.bincount(back, np.repeat(r["w"], many), len(starts)))
            rows["h"], rows["c"] = hasher.windows(octets(zlib.decompress(packed)), starts)
            rows["s"], rows["t"] = starts, len(tids)
            tids.append(tid)
            held.append(rows)
            n += len(rows)
            if n >= most:
                yield from flush()
                held, tids, n = [], [], 0
        if held:
            yield from flush()

    return run


RESULT = pa.schema([("tid", pa.binary()), ("n_removed", pa.int64()), ("n_spans", pa.int64()), ("kept_sha256", pa.string())])


def cut_out(length: int):
    """Removes what the ranges cover; one row for each text that loses something."""

    def run(batches):
        out = []
        for tid, packed, blobs in by_text(batches):
            if packed is None or "r" not in blobs:
                continue
            raw = zlib.decompress(packed)
            r = np.frombuffer(b"".join(blobs["r"]), RANGE)
            start, end = r["s"].astype(np.int64), r["s"].astype(np.int64) + r["n"] - 1 + length
            order = np.argsort(start, kind="stable")
            start, end = start[order], np.maximum.accumulate(end[order])
            new = np.concatenate([[True], start[1:] > end[:-1]])
            a, b = start[new], end[np.concatenate([np.flatnonzero(new)[1:] - 1, [len(end) - 1]])]
            h, at = hashlib.sha256(), 0
            for x, y in zip(a.tolist(), b.tolist()):
                h.update(raw[at:x])
                at = y
            h.update(raw[at:])
            out.append((tid, int((b - a).sum()), len(a), h.hexdigest()))
            if len(out) >= 5000:
                yield batch_of(RESULT, *map(list, zip(*out)))
                out = []
        if out:
            yield batch_of(RESULT, *map(list, zip(*out)))

    return run


@dataclass(frozen=True)
class Filter:
    """A bit set of 2**bits places, sized by what it holds up to 2**MOST_BITS; a false hit only carries a row along."""

    bits: int
    held: bytes

    def hit(self, hashed: int) -> bool:
        p = hashed & ((1 << self.bits) - 1)
        return bool(self.held[p >> 3] >> (p & 7) & 1)

    def hits(self, hashed: np.ndarray) -> np.ndarray:
        p = hashed.astype(np.uint64) & np.uint64((1 << self.bits) - 1)
        held = np.frombuffer(self.held, np.uint8)
        return (held[(p >> np.uint64(3)).astype(np.int64)] >> (p & np.uint64(7)).astype(np.uint8) & 1).astype(bool)


#: Bits of the largest filter (64 MB): beyond some 30 million entries ever more rows are carried along, at worst each once.
LEAST_BITS, MOST_BITS = 20, 29


def broadcast_filter(rows: DataFrame, hashed: Column) -> Broadcast:
    """The fields of a filter of these hashes on all executors, as plain values: they need not know this module by name."""
    f = filter_of(rows, hashed)
    return rows.sparkSession.sparkContext.broadcast((f.bits, f.held))


def filter_of(rows: DataFrame, hashed: Column) -> Filter:
    """The filter of a column of hashes; its bits are gathered as at most 2**(MOST_BITS - 15) rows of 4096 bytes."""
    n = rows.agg(F.approx_count_distinct(hashed)).first()[0]
    bits = min(MOST_BITS, max(LEAST_BITS, (16 * n).bit_length()))
    place = hashed.bitwiseAND(F.lit((1 << bits) - 1))
    pieces = rows.select(place.alias("p")).groupBy(F.shiftright("p", 15).alias("b")).agg(F.bitmap_construct_agg(F.col("p").bitwiseAND(F.lit((1 << 15) - 1))).alias("bits"))
    out = bytearray(1 << (bits - 3))
    for r in pieces.toLocalIterator():
        out[r["b"] << 12 : (r["b"] << 12) + len(r["bits"])] = r["bits"]
    return Filter(bits, bytes(out))


def text_hash(tid: bytes) -> int:
    return xxhash.xxh64_intdigest(tid, 42)


def remove_repeats(spark: SparkSession, docs: DataFrame, doc_id: str = "doc_id", text: str = "text", length: int = 400, inner: int | None = None, words: int | None = 51) -> DataFrame:
    """(doc_id, n_bytes, n_removed, n_spans, kept_sha256[, n_shared_words]) for each row.

    Texts are UTF-8 bytes, null is empty; matches never cross rows; equal texts get equal results (a text of
    `length` bytes or more that occurs twice is removed whole). Repeated rows and null ids keep their rows. Other
    columns are ignored. Texts may be of any length up to 4 GiB. An empty table gives no rows. Strings are
    compared by 96 bits of two hashes of their bytes.

    n_shared_words says nothing of what is removed: it counts the words in passages of at least `words` words that
    another row holds too (passages.shared_words), of which many have fewer than 400 bytes. words=None leaves it out.
    """
    inner = inner or max(1, length * 3 // 4)
    scratch = Scratch(spark, "repeats")
    buckets = max(parts(spark, 48), -(-UNPACKED * scanned_bytes(docs) // BUCKET_BYTES))
    texts = docs.select(docs[text].cast("string").alias("text"))
    entries = map_batches(texts, first_pass(length, inner, buckets), COLUMNS)
    messages = scratch.save(map_batches(entries.repartitionById(buckets, "bucket"), judge_runs(buckets), COLUMNS))
    shared = broadcast_filter(messages, F.xxhash64("tid"))
    ids = docs.schema[doc_id].dataType.simpleString()
    rows = scratch.save(map_batches(docs.select(docs[doc_id].alias("doc_id"), docs[text].cast("string").alias("text")), second_pass(shared, length, buckets), f"doc_id {ids}, tid binary, n_bytes long, sha string, bucket int, packed binary"))
    # A common text comes from each task once; what one task reads of it combines before the shuffle.
    packed = rows.where("packed is not null").groupBy("bucket", "tid").agg(F.first("packed").alias("blob"))
    held = packed.select(F.lit("t").alias("kind"), "bucket", "tid", F.lit(None).cast("binary").alias("tids"), "blob")
    together = lambda m: held.union(m).repartitionById(buckets, "bucket").sortWithinPartitions("tid")
    single = map_batches(together(messages.where("kind = 'x'")), expand(length, inner, buckets), COLUMNS)
    more = scratch.save(map_batches(single.repartitionById(buckets, "bucket"), judge_windows(buckets), COLUMNS))
    result = scratch.save(map_batches(together(messages.where("kind = 'r'").union(more)), cut_out(length), "tid binary, n_removed long, n_spans long, kept_sha256 string"))
    own = rows.select("doc_id", "tid", "n_bytes", "sha")
    zero = F.lit(0).cast("long")
    out = own.join(result, "tid", "left")
    columns = ["doc_id", "n_bytes", *(F.coalesce(c, zero).alias(c) for c in ("n_removed", "n_spans")), F.coalesce("kept_sha256", "sha").alias("kept_sha256")]
    if words:
        from skewjoin.llm.passages import shared_words

        out = out.withColumn("key", F.xxhash64("tid")).join(scratch.save(shared_words(spark, texts, scratch, words)), "key", "left")
        columns.append(F.coalesce("n_shared_words", zero).alias("n_shared_words"))
    return out.select(*columns)


def second_pass(shared, length: int, buckets: int):
    """A row for each document, with its packed text if it is concerned and the first of its kind in the task."""

    def run(batches):
        filtered = Filter(*shared.value)
        done: set[bytes] = set()
        for b in (part for whole in batches if whole.num_rows for part in slices(whole)):
            rows = []
            for t in b.column(1).to_pylist():
                raw = (t or "").encode("utf-8", "surrogatepass")
                digest = hashlib.sha256(raw)
                tid = digest.digest()[:16]
                packed = None
                if len(raw) >= length and tid not in done and filtered.hit(text_hash(tid)):
                    done.add(tid)
                    packed = zlib.compress(raw, 1)
                rows.append((tid, len(raw), digest.hexdigest(), bucket_of(tid, buckets), packed))
            schema = pa.schema([("doc_id", b.column(0).type), ("tid", pa.binary()), ("n_bytes", pa.int64()), ("sha", pa.string()), ("bucket", pa.int32()), ("packed", pa.binary())])
            yield batch_of(schema, b.column(0), *map(list, zip(*rows)))

    return run


def brute_force(texts: list[str | None], length: int = 400) -> list[tuple[int, int, int, str]]:
    """(n_bytes, n_removed, n_spans, kept_sha256) by counting every string of that length."""
    raws = [(t or "").encode("utf-8", "surrogatepass") for t in texts]
    seen: dict[bytes, int] = {}
    for raw in raws:
        for i in range(len(raw) - length + 1):
            seen[raw[i : i + length]] = seen.get(raw[i : i + length], 0) + 1
    out = []
    for raw in raws:
        gone = np.zeros(len(raw) + 1, bool)
        for i in range(len(raw) - length + 1):
            if seen[raw[i : i + length]] > 1:
                gone[i : i + length] = True
        kept = bytes(np.frombuffer(raw, np.uint8)[~gone[:-1]])
        out.append((len(raw), int(gone.sum()), int((gone[1:] < gone[:-1]).sum()), hashlib.sha256(kept).hexdigest()))
    return out
