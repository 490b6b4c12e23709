"""Near-duplicates by the Jaccard similarity of word shingles.

Min-hash bands name candidates and exact sets decide. First each text is compared with the least one of each of its
buckets. Buckets whose texts are all joined by these links can add nothing; the others are compared in pairs of
pieces, where only texts that are not joined yet need a look. So a large group of copies costs no pair of its own.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from skewjoin.llm import simhash
from skewjoin.llm.common import Forest, Scratch, arrow_map, batch_of, components, map_batches, parts, strings
from skewjoin.llm.repeats import Filter, broadcast_filter

#: A pair with a similarity of 0.8 shares a band with probability 1 - (1 - 0.8**5)**20 = 0.9996.
BANDS, ROWS = 20, 5
SEED = 42
EDGE = pa.schema([("src", pa.int64()), ("dst", pa.int64())])


def shingles(text: str, words: int) -> np.ndarray:
    """Sorted hashes of the different shingles, words as in the fingerprints; a short text is one shingle."""
    w = text.encode("utf-8", "surrogatepass").lower().split()
    if not w:
        return np.zeros(0, np.uint64)
    joined = b" ".join(w)
    lengths = np.fromiter(map(len, w), np.int64, len(w))
    ends = np.cumsum(lengths + 1) - 1
    n = max(1, len(w) - words + 1)
    a, b = (ends - lengths)[:n].tolist(), ends[np.minimum(np.arange(n) + words - 1, len(w) - 1)].tolist()
    return np.unique(np.fromiter((xxhash.xxh64_intdigest(joined[x:y], SEED) for x, y in zip(a, b)), np.uint64, n))


def hashers() -> tuple[np.ndarray, np.ndarray]:
    r = np.random.default_rng(SEED)
    top = np.iinfo(np.uint64).max
    return r.integers(0, top, (BANDS * ROWS, 1), np.uint64), r.integers(0, top, (BANDS * ROWS, 1), np.uint64) | np.uint64(1)


def bands(s: np.ndarray, mask: np.ndarray, factor: np.ndarray, step: int = 4096) -> list[int]:
    """One signed long for each band; texts without words have bands of their own."""
    least = np.full(BANDS * ROWS, np.iinfo(np.uint64).max, np.uint64)
    for at in range(0, len(s), step):
        np.minimum(least, ((s[None, at : at + step] ^ mask) * factor).min(1), out=least)
    rows = least.reshape(BANDS, ROWS)
    return [xxhash.xxh64_intdigest(rows[k].tobytes(), k) - (1 << 63) for k in range(BANDS)]


def similar(a: np.ndarray, b: np.ndarray, percent: int) -> bool:
    """Whether the similarity is at least percent / 100; equal sets are similar, empty ones too."""
    if 100 * min(len(a), len(b)) < percent * max(len(a), len(b)):
        return False
    both = len(np.intersect1d(a, b, assume_unique=True))
    return 100 * both >= percent * (len(a) + len(b) - both)


def filed(rows: DataFrame, words: int) -> DataFrame:
    """(node, bucket) of the different nodes among rows of (node, text)."""

    def make():
        mask, factor = hashers()

        def run(batch: pa.RecordBatch) -> pa.RecordBatch:
            out = [bands(shingles(t, words), mask, factor) for t in strings(batch.column(1))]
            return batch_of(pa.schema([("node", pa.int64()), ("buckets", pa.list_(pa.int64()))]), batch.column(0), out)

        return run

    each = arrow_map(rows, make, "node long, buckets array<long>").groupBy("node").agg(F.first("buckets").alias("buckets"))
    return each.select("node", F.explode(F.array_distinct("buckets")).alias("bucket"))


class Sets:
    """Shingle sets of packed texts, the last ones kept: a text that many are compared with is unpacked once."""

    def __init__(self, words: int, most: int = 1 << 21):
        self.words, self.most = words, most
        self.held: dict[int, np.ndarray] = {}
        self.n = 0

    def of(self, node: int, packed: bytes) -> np.ndarray:
        got = self.held.get(node)
        if got is None:
            got = shingles(zlib.decompress(packed).decode("utf-8", "surrogatepass"), self.words)
            if self.n + len(got) > self.most:
                self.held, self.n = {}, 0
            self.held[node] = got
            self.n += len(got)
        return got


def packed_texts(rows: DataFrame, nodes: DataFrame) -> DataFrame:
    """(node, text) for these nodes, one row each, texts compressed: a quarter of what their sets would take.

    A filter of fixed size says which texts to pack, so texts that are no candidate do not travel; a false hit does.
    """
    shared = broadcast_filter(nodes, F.col("node"))

    def make():
        wanted, done = Filter(*shared.value), set()

        def run(batch: pa.RecordBatch) -> pa.RecordBatch:
            hits = wanted.hits(np.asarray(batch.column(0)).astype(np.uint64))
            kept, raw = [], []
            for i, (node, t) in enumerate(zip(batch.column(0).to_pylist(), strings(batch.column(1)))):
                if hits[i] and node not in done:
                    done.add(node)
                    kept.append(node)
                    raw.append(zlib.compress(t.encode("utf-8", "surrogatepass"), 6))
            return batch_of(pa.schema([("node", pa.int64()), ("text", pa.binary())]), kept, raw)

        return run

    return arrow_map(rows, make, "node long, text binary").groupBy("node").agg(F.first("text").alias("text"))


def checked(edges: DataFrame, texts: DataFrame, words: int, percent: int) -> DataFrame:
    """Edges whose sets are similar."""

    def make():
        sets = Sets(words)

        def run(batch: pa.RecordBatch) -> pa.RecordBatch:
            ok = [similar(sets.of(a, x), sets.of(b, y), percent) for a, b, x, y in zip(*(c.to_pylist() for c in batch.columns))]
            return pa.RecordBatch.from_arrays([batch.column(0), batch.column(1)], schema=EDGE).filter(pa.array(ok, pa.bool_()))

        return run

    left, right = (texts.select(F.col("node").alias(c), F.col("text").alias(f"{c}_text")) for c in ("src", "dst"))
    # Sorted joins at every size: where the texts are few, a broadcast would hide what they cost where they are many.
    both = edges.join(left.hint("merge"), "src").join(right.hint("merge"), "dst").select("src", "dst", "src_text", "dst_text")
    return arrow_map(both, make, "src long, dst long")


def open_links(members: DataFrame, words: int, percent: int, most: int) -> DataFrame:
    """Links between members (bucket, node, component, text) of different components, as a forest of each cell."""
    sizes = members.groupBy("bucket").agg(F.ceil(F.count(F.lit(1)) / most).cast("int").alias("g"))
    rows = members.join(sizes, "bucket").withColumn("p", F.pmod(F.xxhash64("node"), F.col("g")).cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("g") - 1)))
    cells = rows.select("bucket", F.least("p", "other").alias("i"), F.greatest("p", "other").alias("j"), (F.col("p") > F.col("other")).alias("second"), "node", "component", "text")

    def compare(sets: Sets, cell: list[tuple]) -> list[tuple[int, int]]:
        place: dict[int, int] = {}
        at = [place.setdefault(row[5], len(place)) for row in cell]
        own = [sets.of(row[4], row[6]) for row in cell]
        forest, out = Forest(len(place)), []
        diagonal = cell[0][1] == cell[0][2]
        cut = 0 if diagonal else sum(not row[3] for row in cell)
        for a in range(cut, len(cell)):
            for b in range(a if diagonal else cut):
                if forest.find(at[a]) != forest.find(at[b]) and similar(own[a], own[b], percent):
                    forest.link(at[a], at[b])
                    out.append((cell[a][4], cell[b][4]))
        return out

    def run(batches):
        held: list[tuple] = []
        sets = Sets(words)
        for b in batches:
            out = []
            for row in zip(*(c.to_pylist() for c in b.columns)):
                if held and row[:3] != held[0][:3]:
                    out += compare(sets, held)
                    held = []
                held.append(row)
            if out:
                yield batch_of(EDGE, *map(list, zip(*out)))
        if held and (out := compare(sets, held)):
            yield batch_of(EDGE, *map(list, zip(*out)))

    dealt = cells.repartition(parts(members.sparkSession), "bucket", "i", "j").sortWithinPartitions("bucket", "i", "j", "second", "node")
    return map_batches(dealt, run, "src long, dst long")


def by_fingerprint(texts: DataFrame, radius: int, scratch: Scratch) -> DataFrame:
    """Candidates (src, dst) among nodes of (node, text): links of their fingerprints, and equal fingerprints."""
    fps = scratch.save(simhash.fingerprints(texts, "node", "text").groupBy(F.col("doc_id").alias("node")).agg(F.first("fp").alias("fp")))
    least = scratch.save(fps.groupBy("fp").agg(F.min("node").alias("least")))
    links = simhash.fingerprint_links(least, radius)
    src, dst = (least.select(F.col("fp").alias(f"{c}_fp"), F.col("least").alias(f"{c}_node")) for c in ("src", "dst"))
    between = links.join(src, links.src == F.col("src_fp")).join(dst, links.dst == F.col("dst_fp")).select(F.col("src_node").alias("src"), F.col("dst_node").alias("dst"))
    same = fps.join(least, "fp").where("node <> least").select(F.col("node").alias("src"), F.col("least").alias("dst"))
    return scratch.save(between.union(same))


def near_duplicates(spark: SparkSession, docs: DataFrame, doc_id: str = "doc_id", text: str = "text", words: int = 5, percent: int = 80, most: int = 256, radius: int | None = None) -> DataFrame:
    """(doc_id, component_id) for each row.

    Texts whose sets of shingles have a Jaccard similarity of at least percent / 100 are linked, none below it, and
    equal texts always; component_id is the smallest id reachable. Null texts count as empty, and texts without
    words link with each other. A row with a null id passes links on; its component_id is the smallest non-null id
    of its component (null if there is none). Repeated rows stay. An empty table gives no rows. Texts are told
    apart by 60 bits of a digest. With `radius` fingerprints at most so many bits apart name candidates beside the bands.
    """
    scratch = Scratch(spark, "shingles")
    body = F.coalesce(docs[text].cast("string"), F.lit(""))
    node = F.conv(F.substring(F.md5(body.cast("binary")), 1, 15), 16, 10).cast("long")
    rows = docs.select(docs[doc_id].alias("doc_id"), node.alias("node"), body.alias("text"))
    texts = rows.select("node", "text")
    buckets = scratch.save(filed(texts, words))
    sizes = buckets.groupBy("bucket").agg(F.count(F.lit(1)).alias("n"), F.min("node").alias("least")).where("n > 1")
    shared = scratch.save(buckets.join(sizes.hint("merge"), "bucket"))
    edges, nodes = shared.where("node <> least").select(F.col("node").alias("src"), F.col("least").alias("dst")), shared.select("node")
    if radius is not None:
        named = by_fingerprint(texts, radius, scratch)
        edges, nodes = edges.union(named), nodes.union(named.select("src")).union(named.select("dst"))
    edges = scratch.save(edges.distinct())
    packed = scratch.save(packed_texts(texts, nodes.distinct()))
    links = scratch.save(checked(edges, packed, words, percent))
    # Two texts of a bucket have met; larger ones are done if one component holds all of them.
    known = components(links, scratch)
    larger = shared.where("n > 2").join(known, shared.node == known.id, "left").select("bucket", "node", F.coalesce("component", "node").alias("component"))
    larger = scratch.save(larger)
    several = larger.groupBy("bucket").agg(F.min("component").alias("a"), F.max("component").alias("b")).where("a <> b").select("bucket")
    more = scratch.save(open_links(larger.join(several, "bucket").join(packed, "node").select("bucket", "node", "component", "text"), words, percent, most))
    whole = components(links.union(more), scratch)
    ids = rows.select("doc_id", "node")
    named = scratch.save(ids.distinct().join(whole, F.col("node") == whole.id, "left").select("doc_id", "node", F.coalesce("component", "node").alias("c")))
    least = named.groupBy("c").agg(F.min("doc_id").alias("component_id"))
    by_node = scratch.save(named.select("node", "c").distinct().join(least, "c").select("node", "component_id"))
    return ids.join(by_node, "node").select("doc_id", "component_id")


def keep_one(spark: SparkSession, docs: DataFrame, doc_id: str = "doc_id", text: str = "text", **how) -> DataFrame:
    """All columns of docs for the row with the smallest id of each component; rows with a null id stay."""
    found = near_duplicates(spark, docs.select(doc_id, text), doc_id, text, **how)
    gone = Scratch(spark, "gone").save(found.where(F.col("doc_id") != F.col("component_id")).select(F.col("doc_id").alias("_gone_id")).distinct())
    return docs.join(gone, docs[doc_id] == gone["_gone_id"], "left_anti")
