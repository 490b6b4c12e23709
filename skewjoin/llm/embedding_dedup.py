"""Near-duplicate vectors by a pivot-permutation index.

Each vector is described by its nearest reference points (pivots) in order. Inverted lists run from pivots to
vectors; two vectors are candidates if their prefixes share at least two pivots, which is read off by filing a
vector under each pair of pivots of its prefix. Inside a file shared pivots are counted over longer prefixes,
then candidates are verified by cosine in double precision. Pairs are counted in one file only (that of their
first common pair of pivots) and links leave a file as counts and a spanning forest, never as all pairs.

Pivots lie apart from each other, so that a dense group holds one of them at most and all its members rank the
same pivots first; else each member would rank the group's own pivots in an order of its own.
"""

from __future__ import annotations

import itertools

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from skewjoin.llm.common import Forest, Scratch, batch_of, components, map_batches, parts

#: Vectors and numbers of a piece of a large file at most.
PIECE, PIECE_NUMBERS = 16384, 1 << 22
OUT = pa.schema([("src", pa.int64()), ("dst", pa.int64()), ("links", pa.int64())])


def unit_rows(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(rows that can link, their unit vectors in double precision); null, zero and non-finite ones are left out."""
    kept, rows = [], []
    for i, v in enumerate(column.to_pylist()):
        if v and None not in v:
            a = np.array(v, np.float64)
            top = np.abs(a).max()
            if np.isfinite(top) and top > 0:
                a = a / top
                kept.append(i)
                rows.append(a / np.sqrt((a * a).sum()))
    return np.array(kept, np.int64), rows


#: No two pivots have this cosine: well below any threshold, so that links do not run between many pivots.
APART = 0.7
#: Vectors and numbers that the driver holds at once while it chooses pivots.
SAMPLE_ROWS, SAMPLE_NUMBERS = 8192, 1 << 21


def pivots_of(vectors: DataFrame, n: int, size: int) -> np.ndarray:
    """At most n vectors of one length, no two with a cosine of APART, in the order of a hash of their values.

    They come from a bounded, repeatable sample that is larger than n, so that a group with most of the rows does
    not leave too few for the rest. Sooner or later met groups get smaller or larger numbers.
    """
    sample = max(n, min(SAMPLE_ROWS, SAMPLE_NUMBERS // size))
    rows = vectors.where(F.size("v") == size).orderBy(F.xxhash64("v"), "v").limit(sample).collect()
    _, units = unit_rows(pa.array([r["v"] for r in rows], pa.list_(pa.float64())))
    out = np.empty((min(n, len(units)), size))
    m = 0
    for u in units:
        if m < len(out) and (not m or (out[:m] @ u).max() < APART):
            out[m] = u
            m += 1
    return out[:m]


def prefixes(units: np.ndarray, pivots: np.ndarray, n: int) -> np.ndarray:
    """Numbers of the n nearest pivots, nearest first, equal distances by number."""
    closeness = units @ pivots.T
    return np.argsort(-closeness, axis=1, kind="stable")[:, :n]


def prefix_length(pivots: int) -> int:
    """How many of so many pivots describe a vector: links at a cosine of 0.9 share two of them with probability 0.98 at
    least, measured on vectors without any structure in 64 and 384 dimensions, the hardest case."""
    return 6 if pivots <= 150 else 8 if pivots <= 640 else 10


def describe(distinct: DataFrame, pivots: dict[int, np.ndarray], long: int) -> DataFrame:
    """(rep, many, raw, near): vectors as bytes of their own precision and their pivot prefix.

    pivots: those of each length of vectors. Numbers run on from length to length; a prefix longer than its
    pivots ends in -1.
    """
    first = dict(zip(pivots, np.cumsum([0, *map(len, pivots.values())]).tolist()))
    schema = pa.schema([("rep", pa.int64()), ("many", pa.int64()), ("raw", pa.binary()), ("near", pa.list_(pa.int32()))])
    kind = number_type(distinct)

    def run(batches):
        for b in batches:
            kept, units = unit_rows(b.column(2))
            for size in sorted({len(u) for u in units} & set(pivots)):
                fit = [k for k, u in enumerate(units) if len(u) == size]
                m = np.array([units[k] for k in fit])
                near = np.full((len(fit), long), -1, np.int32)
                found = prefixes(m, pivots[size], long) + first[size]
                near[:, : found.shape[1]] = found
                at = pa.array(kept[fit])
                raw = [np.array(x, kind).tobytes() for x in b.column(2).take(at).to_pylist()]
                yield batch_of(schema, b.column(0).take(at), b.column(1).take(at), raw, list(near))

    return distinct.select("rep", "many", "v").mapInArrow(run, "rep long, many long, raw binary, near array<int>")


def number_type(distinct: DataFrame) -> str:
    """Numpy's name of the vectors' element type: half of what travels where vectors are single precision."""
    return "<f4" if distinct.schema["v"].dataType.elementType.typeName() == "float" else "<f8"


def units_of(raw: list[bytes], kind: str) -> np.ndarray:
    """Unit vectors in double precision of rows of equal length."""
    m = np.frombuffer(b"".join(raw), kind).reshape(len(raw), -1).astype(np.float64)
    m /= np.abs(m).max(1, keepdims=True)
    m /= np.sqrt((m * m).sum(1, keepdims=True))
    return m


def first_common(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Row by row for two arrays of pivot numbers: the two smallest common numbers and how many are common."""
    top = np.iinfo(np.int32).max
    common = np.where(((a[:, :, None] == b[:, None, :]) & (a[:, :, None] >= 0)).any(2), a, top)
    common.sort(axis=1)
    return common[:, 0], common[:, 1], (common < top).sum(1)


def earlier(near: np.ndarray, key: tuple[int, int]) -> np.ndarray:
    """Bit sets of the numbers in each row that would come before the file's: two rows meet here if they share none."""
    other = (near >= 0) & (near < key[1]) & (near != key[0])
    numbers, place = np.unique(near[other], return_inverse=True)
    bits = np.zeros((len(near), len(numbers) // 64 + 1), np.uint64)
    np.bitwise_or.at(bits, (np.nonzero(other)[0], place // 64), np.uint64(1) << (place % 64).astype(np.uint64))
    return bits


def join_blocks(forest: Forest, hits: np.ndarray, at: int, at2: int) -> list[tuple[int, int]]:
    """Links what hits say of rows from `at` and columns from `at2`; returns the edges that joined two trees."""
    out = []
    while True:
        a = np.array([forest.find(p) for p in range(at, at + hits.shape[0])])
        b = np.array([forest.find(q) for q in range(at2, at2 + hits.shape[1])])
        new = hits & (a[:, None] != b)
        i = np.flatnonzero(new.any(1))
        if not len(i):
            return out
        j = np.flatnonzero(new.any(0))
        for p, q in [*zip(i, new.argmax(1)[i]), *zip(new.argmax(0)[j], j)]:
            p, q = at + int(p), at2 + int(q)
            if forest.link(p, q):
                out.append((p, q))


def compare(rows: dict[str, np.ndarray], cut: int, key: tuple[int, int], threshold: float, short: int, shared: int, step: int = 512, few: int = 4096):
    """(src, dst, links) of one cell: counts for each vector as (id, id, n) and forest edges as (a, b, 0).

    cut: where the second piece starts; 0 if the cell is a piece with itself. Blocks with at most `few` hits look
    up the first common pair of each hit; once a block has more, bit sets tell it for whole blocks.
    """
    units, near, ids, many = rows["unit"], rows["near"], rows["rep"], rows["many"]
    n = len(ids)
    forest, links, edges, bits = Forest(n), np.zeros(n, np.int64), [], None
    weight = many.astype(np.float64)
    left, right = (range(n), (0, n)) if not cut else (range(cut), (cut, n))
    for at in range(left.start, left.stop, step):
        to = min(left.stop, at + step)
        for at2 in range(right[0] if cut else at, right[1], step):
            to2 = min(right[1], at2 + step)
            here = None
            if bits is not None:
                here = ~(bits[at:to, None] & bits[None, at2:to2]).any(2)
                if not here.any():
                    continue
            hits = units[at:to] @ units[at2:to2].T >= threshold
            if not cut and at == at2:
                hits = np.triu(hits, 1)
            met = np.count_nonzero(hits)
            if not met:
                continue
            if bits is None and met > few:
                bits = earlier(near[:, :short], key)
                here = ~(bits[at:to, None] & bits[None, at2:to2]).any(2)
            if here is not None:
                hits &= here
            if here is None or shared > 2:
                i, j = np.nonzero(hits)
                for s in range(0, len(i), 1 << 16):
                    p, q = i[s : s + (1 << 16)], j[s : s + (1 << 16)]
                    a, b = near[p + at], near[q + at2]
                    x, y, _ = first_common(a[:, :short], b[:, :short])
                    ok = (x == key[0]) & ((y == key[1]) | (key[0] == key[1]))
                    if shared > 2:
                        ok &= first_common(a, b)[2] >= shared
                    hits[p[~ok], q[~ok]] = False
            if hits.any():
                links[at:to] += (hits @ weight[at2:to2]).astype(np.int64)
                links[at2:to2] += (weight[at:to] @ hits).astype(np.int64)
                edges += [(int(ids[p]), int(ids[q]), 0) for p, q in join_blocks(forest, hits, at, at2)]
    return edges + [(int(ids[k]), int(ids[k]), int(links[k])) for k in np.flatnonzero(links)]


def cells(threshold: float, short: int, shared: int, kind: str):
    """Reads cells sorted by (x, y, i, j, second) and compares each; a cell is at most two pieces of a file."""

    def table(held: list[pa.RecordBatch]) -> tuple[np.ndarray, dict[str, np.ndarray | list], np.ndarray]:
        t = pa.Table.from_batches(held).combine_chunks()
        at = np.column_stack([np.asarray(t.column(c)).astype(np.int64) for c in range(4)])
        near = np.asarray(t.column(8).combine_chunks().flatten()).reshape(t.num_rows, -1)
        return at, {"rep": np.asarray(t.column(5)), "many": np.asarray(t.column(6)), "raw": t.column(7).to_pylist(), "near": near}, np.asarray(t.column(4)).astype(bool)

    def work(held: list[pa.RecordBatch], last: bool):
        at, rows, second = table(held)
        bounds = [0, *(np.flatnonzero((at[1:] != at[:-1]).any(1)) + 1).tolist(), len(at)]
        stop = len(bounds) - 1 if last else len(bounds) - 2
        out = []
        for s, e in zip(bounds[:stop], bounds[1 : stop + 1]):
            diagonal = at[s, 2] == at[s, 3]
            cut = 0 if diagonal else int((~second[s:e]).sum())
            if e - s > 1 and (diagonal or 0 < cut < e - s):
                own = {k: v[s:e] for k, v in rows.items()}
                own["unit"] = units_of(own.pop("raw"), kind)
                out += compare(own, cut, (int(at[s, 0]), int(at[s, 1])), threshold, short, shared)
        return out, bounds[stop]

    def run(batches):
        held: list[pa.RecordBatch] = []
        for b in batches:
            if not b.num_rows:
                continue
            held.append(b)
            if sum(x.num_rows for x in held) < 20_000 and sum(x.nbytes for x in held) < 64 << 20:
                continue
            out, done = work(held, False)
            rest = pa.Table.from_batches(held).slice(done).combine_chunks().to_batches()
            held = rest
            if out:
                yield batch_of(OUT, *map(list, zip(*out)))
        if held:
            out, _ = work(held, True)
            if out:
                yield batch_of(OUT, *map(list, zip(*out)))

    return run


def near_duplicates(spark: SparkSession, vectors: DataFrame, vec_id: str = "vec_id", vector: str = "embedding", threshold: float = 0.9, pivots: int | None = None, short: int | None = None, long: int | None = None, shared: int = 2, most: int = 2048) -> DataFrame:
    """(vec_id, n_links, component_id, kept) for each row with an id.

    Pairs of vectors with a cosine of at least `threshold` that share two of their `short` nearest pivots are
    linked; none below it is. n_links counts other rows linked directly, equal vectors included; component_id is
    the smallest id reachable. Null, empty, zero and non-finite vectors link with nothing, and vectors of different
    lengths not with each other. Equal vectors are compared once and may be any number. Rows with a null id are left
    out of links and come back with no links, a null component and kept null. Rows that repeat an id with equal
    vectors count as rows; an id with different vectors joins their components. An empty table gives no rows.

    Pivots are at most 0.6·sqrt(rows) and 2048 for each length of vectors, from a bounded sample; every row is
    indexed, and prefixes grow with the pivots (prefix_length). `pivots=1` is the exact way: one file for each length of
    vectors, compared pair by pair. A file with more than `most` vectors is cut into pieces, and each pair of pieces is
    a task unit. Each vector goes to as many units as its file has pieces: a file of n distinct vectors sends
    n * n / PIECE of them, since all its pairs have to meet.
    """
    scratch = Scratch(spark, "pivots")
    rows = vectors.select(vectors[vec_id].cast("long").alias("vec_id"), vectors[vector].alias("v"))
    known = rows.where("vec_id is not null")
    good = known.where("v is not null and size(v) > 0 and not exists(v, x -> x is null or isnan(x) or x in (double('infinity'), double('-infinity'))) and exists(v, x -> x <> 0)")
    distinct = scratch.save(good.groupBy("v").agg(F.min("vec_id").alias("rep"), F.count(F.lit(1)).alias("many")))
    lengths = sorted((r["size"], r["count"]) for r in distinct.groupBy(F.size("v").alias("size")).count().collect())
    reference = {size: pivots_of(distinct, pivots or min(2048, max(16, int(0.6 * n**0.5))), size) for size, n in lengths}
    reference = {size: p for size, p in reference.items() if len(p)}
    everyone = known.select("vec_id")
    alone = everyone.select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"), F.lit(True).alias("kept"))
    nameless = rows.where("vec_id is null").select("vec_id", F.lit(0).cast("long").alias("n_links"), F.lit(None).cast("long").alias("component_id"), F.lit(None).cast("boolean").alias("kept"))
    if not reference:
        return alone.unionByName(nameless)
    short = max(short or prefix_length(max(map(len, reference.values()))), 2)
    long = max(long or short, short)
    described = scratch.save(describe(distinct, reference, long))
    # A vector's prefix is short, so its pairs of pivots are few; with one pivot alone there is one file.
    pairs = list(itertools.combinations(range(short), 2))
    pair = [F.struct(F.least(F.col("near")[a], F.col("near")[b]).alias("x"), F.greatest(F.col("near")[a], F.col("near")[b]).alias("y")) for a, b in pairs]
    only = F.array(F.struct(F.col("near")[0].alias("x"), F.col("near")[0].alias("y")))
    keys = F.when(F.col("near")[1] < 0, only).otherwise(F.filter(F.array(*pair), lambda k: k["x"] >= 0))
    filed = described.withColumn("key", F.explode(keys)).select("key.x", "key.y", "rep", "many", "raw", "near")
    sizes = filed.groupBy("x", "y").agg(F.count(F.lit(1)).alias("n")).where("n > 1")
    piece = max(most, min(PIECE, PIECE_NUMBERS // max(reference)))
    sizes = sizes.select("x", "y", F.greatest(F.least(F.ceil(F.col("n") / most), F.lit(4)), F.ceil(F.col("n") / piece)).cast("int").alias("g"))
    filed = filed.join(sizes, ["x", "y"])
    filed = filed.withColumn("p", F.pmod(F.xxhash64("rep"), F.col("g")).cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("g") - 1)))
    dealt = filed.select("x", "y", F.least("p", "other").alias("i"), F.greatest("p", "other").alias("j"), (F.col("p") > F.col("other")).alias("second"), "rep", "many", "raw", "near")
    dealt = dealt.repartition(parts(spark), "x", "y", "i", "j").sortWithinPartitions("x", "y", "i", "j", "second", "rep")
    found = scratch.save(map_batches(dealt, cells(threshold, short, shared, number_type(distinct)), "src long, dst long, links long"))
    links = found.where("src = dst").groupBy("src").agg(F.sum("links").alias("links"))
    by_vector = good.select("vec_id", "v").join(distinct, "v").select("vec_id", "rep", "many")
    own = scratch.save(by_vector)
    whole = components(found.where("src <> dst").select("src", "dst").union(own.where("vec_id <> rep").select("vec_id", "rep")), scratch)
    per_rep = scratch.save(distinct.select("rep", "many").join(links, F.col("rep") == F.col("src"), "left").select("rep", (F.coalesce("links", F.lit(0)) + F.col("many") - 1).alias("n_links")))
    counted = own.join(per_rep, "rep").select("vec_id", "n_links")
    bad = known.join(good.select("vec_id").distinct(), "vec_id", "left_anti").select("vec_id", F.lit(0).cast("long").alias("n_links"))
    out = counted.unionByName(bad).join(whole.withColumnRenamed("id", "vec_id"), "vec_id", "left")
    out = out.select("vec_id", "n_links", F.coalesce("component", "vec_id").alias("component_id"))
    return out.withColumn("kept", F.col("vec_id") == F.col("component_id")).unionByName(nameless)


def sql(threshold: float = 0.9) -> str:
    """The registered query for DuckDB: every pair compared, labels by recursion."""
    return f"""WITH RECURSIVE v AS (SELECT vec_id, embedding::DOUBLE[] AS v FROM embeddings),
good AS (SELECT * FROM v WHERE len(v) > 0 AND len(list_filter(v, lambda x: x IS NULL OR NOT isfinite(x))) = 0 AND len(list_filter(v, lambda x: x <> 0)) > 0),
link AS (SELECT a.vec_id AS a, b.vec_id AS b FROM good a JOIN good b ON a.vec_id <> b.vec_id AND len(a.v) = len(b.v) WHERE list_cosine_similarity(a.v, b.v) >= {threshold}),
reach AS (SELECT vec_id, vec_id AS there FROM v UNION SELECT r.vec_id, l.b FROM reach r JOIN link l ON r.there = l.a),
whole AS (SELECT vec_id, min(there) AS component_id FROM reach GROUP BY 1), degree AS (SELECT a, count(*) AS n FROM link GROUP BY 1)
SELECT vec_id, coalesce(n, 0)::BIGINT AS n_links, component_id, vec_id = component_id AS kept FROM whole LEFT JOIN degree ON vec_id = a"""
