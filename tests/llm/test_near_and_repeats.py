"""SimHash, repeated substrings and suffix sorting against brute force."""

from __future__ import annotations

import random
from collections import Counter

import helpers
import numpy as np
import pytest
import xxhash

from skewjoin.llm import passages, repeats, simhash, suffix_array
from skewjoin.llm.common import Scratch, table


def plain_fingerprint(text: str) -> int:
    w = text.encode().lower().split()
    if not w:
        return 0
    shingles = [b" ".join(w[i : i + 4]) for i in range(max(1, len(w) - 3))]
    h = [xxhash.xxh64_intdigest(s, 42) for s in shingles]
    return sum((2 * sum(x >> b & 1 for x in h) > len(h)) << b for b in range(64))


def test_fingerprints():
    for n in (0, 1, 3, 4, 5, 200):
        text = helpers.prose(n, n).upper() + "\tÉ x"
        assert simhash.fingerprint(text) == plain_fingerprint(text)


def test_masks_of_near_fingerprints():
    r = np.random.default_rng(1)
    f = r.integers(0, 1 << 63, 130, dtype=np.uint64)
    f[1:20] = f[0] ^ (np.uint64(1) << r.integers(0, 64, 19).astype(np.uint64))
    for radius in (0, 1, 3, 4, 7):
        got = np.unpackbits(simhash.within(simhash.planes_of(f), f, radius).view(np.uint8), axis=1, bitorder="little")[:, : len(f)]
        assert (got == (np.bitwise_count(f[:, None] ^ f[None, :]) <= radius)).all()


@pytest.mark.parametrize("most", [8, 512])
def test_links_are_complete(spark, most, monkeypatch):
    r = random.Random(4)
    fps = [r.getrandbits(64) for _ in range(60)]
    for f in list(fps[:6]):
        for _ in range(40):
            f ^= 1 << r.randrange(64)
            fps.append(f)
    fps = sorted(set(map(simhash.signed, fps)))
    d = spark.createDataFrame([(f,) for f in fps], "fp long")
    masks = simhash.block_masks(6)
    import itertools

    from pyspark.sql import functions as F

    keys = [F.xxhash64(F.lit(n), F.col("fp").bitwiseAND(F.lit(simhash.signed(sum(c))))) for n, c in enumerate(itertools.combinations(masks, 2))]
    edges = simhash.file_links(d.select(F.explode(F.array(*keys)).alias("key"), "fp"), 4, most)
    up = {f: f for f in fps}

    def find(a):
        while up[a] != a:
            a = up[a]
        return a

    def join(pairs):
        up.update({f: f for f in fps})
        for a, b in pairs:
            up[max(find(a), find(b))] = min(find(a), find(b))
        return [find(f) for f in fps]

    got = join((e.src, e.dst) for e in edges.collect())
    assert got == join((a, b) for a in fps for b in fps if ((a ^ b) & (2**64 - 1)).bit_count() <= 4)


def test_near_duplicates_of_the_table(spark, sf):
    docs = table(spark, sf, "documents")
    got = {r.doc_id: r for r in simhash.near_duplicates(spark, docs).collect()}
    fps = {r.doc_id: plain_fingerprint(r.text) for r in docs.collect()}
    up = {i: i for i in fps}

    def find(a):
        while up[a] != a:
            a = up[a]
        return a

    for a in fps:
        for b in fps:
            if a < b and (fps[a] ^ fps[b]).bit_count() <= 4:
                up[max(find(a), find(b))] = min(find(a), find(b))
    assert all(int(got[i].fingerprint, 16) == fps[i] and got[i].component_id == find(i) for i in fps)


def mixed_texts() -> list:
    r = random.Random(5)
    base = ["".join(r.choice("abé ") for _ in range(300)) for _ in range(6)]
    texts: list = []
    for _ in range(80):
        s = "".join(r.choice("abcé ") for _ in range(r.randint(0, 200)))
        for _ in range(r.randint(0, 3)):
            b, a = r.choice(base), r.randint(0, 100)
            s += b[a : a + r.randint(30, 200)] + "".join(r.choice("abcé ") for _ in range(r.randint(0, 60)))
        texts.append(s)
    return [*texts, None, "", "x" * 39, "x" * 40, "x" * 41, "x" * 500, "ab" * 300, texts[3], texts[3], texts[4]]


@pytest.mark.parametrize("parts", [1, 5])
def test_repeats_to_the_byte(spark, parts):
    texts = mixed_texts()
    d = helpers.documents(spark, list(enumerate(texts))).repartition(parts)
    got = {r.doc_id: tuple(r)[1:] for r in repeats.remove_repeats(spark, d, length=40, words=None).collect()}
    assert got == dict(enumerate(repeats.brute_force(texts, 40)))


@pytest.mark.parametrize("words, partitions", [(4, 1), (4, 7), (51, 3)])
def test_shared_passages(spark, words, partitions):
    r = random.Random(words + partitions)
    vocabulary = ["ab", "c", "d", "éf"] if words == 4 else [f"w{i}" for i in range(500)]
    some = lambda n: [r.choice(vocabulary) for _ in range(n)]
    texts = [" ".join(some(r.randint(0, 3 * words))) for _ in range(60)]
    passage, line = some(words), some(words - 1)
    texts += [" ".join(some(r.randint(0, 20)) + passage + some(r.randint(0, 20))) for _ in range(5)]
    texts += [" ".join(some(9) + line + some(9)) for _ in range(5)]
    texts += [" \n".join(["only", "here"] * words), "", None, texts[3], texts[3], " ".join(some(70_000) + passage)]
    d = helpers.documents(spark, list(enumerate(texts))).repartition(partitions)
    got = {x.doc_id: x.n_shared_words for x in repeats.remove_repeats(spark, d, words=words).collect()}
    assert got == dict(enumerate(passages.brute_force(texts, words)))


def test_passages_by_their_bytes(spark):
    """Passages of 51 to 120 words among words of six letters: those under 400 bytes are told by words alone."""
    r = random.Random(8)
    some = lambda n: " ".join("".join(r.choice("abcdefgh") for _ in range(r.randint(3, 8))) for _ in range(n))
    planted = {n: some(n) for n in (51, 55, 60, 66, 80, 120)}
    rows = [(100 * n + k, f"{some(60)} {p} {some(60)}") for n, p in planted.items() for k in range(2)] + [(k, some(150)) for k in range(20)]
    got = {x.doc_id: x for x in repeats.remove_repeats(spark, helpers.documents(spark, rows)).collect()}
    for n, p in planted.items():
        for k in range(2):
            assert got[100 * n + k].n_shared_words == n
            assert (got[100 * n + k].n_removed > 0) == (len(p.encode()) + 2 >= 400)
    assert len(planted[55].encode()) < 398 < len(planted[80].encode())
    assert all(got[k].n_shared_words == got[k].n_removed == 0 for k in range(20))


def test_words_are_those_of_split(monkeypatch):
    r = random.Random(4)
    raw = "".join(r.choice(["a", "b", " ", "\n", "\x0b", "\x0c", "é", "\u2003", "cd "]) for _ in range(5000)).encode()
    for piece in (1 << 20, 7):
        monkeypatch.setattr(passages, "PIECE", piece)
        for x in (raw, b"", b"   ", b"one", b" x" * 9, b"y" * 70_000):
            got, words = passages.Words().of(x).tolist(), x.split()
            assert len(got) == len(words) and len(set(got)) == len(set(words)) == len(set(zip(got, words)))


def test_filters_follow_their_size(spark):
    from pyspark.sql import functions as F

    d = spark.range(1000).select(F.xxhash64("id").alias("x"))
    f = repeats.filter_of(d, F.col("x"))
    held = np.array([r.x for r in d.collect()]).view(np.uint64)
    assert f.hits(held).all() and all(f.hit(int(x)) for x in held[:20])
    others = np.array([r.x for r in spark.range(1000, 21_000).select(F.xxhash64("id").alias("x")).collect()]).view(np.uint64)
    assert f.hits(others).mean() < 0.01
    assert not repeats.filter_of(d.where("false"), F.col("x")).hits(held).any()


def test_blocks_of_long_texts():
    r = random.Random(6)
    text = bytes(r.choice(b"abcd") for _ in range(200_000))
    h = repeats.Hasher(400, 300)
    runs = h.runs(repeats.octets(text))
    assert int(runs["n"].sum()) == len(text) - 399 and (np.diff(runs["s"].astype(int)) == runs["n"][:-1]).all()
    starts = np.array([0, 65535, 65536, 131_071, 199_600])
    assert len(set(h.windows(repeats.octets(text), starts)[0].tolist())) == 5


@pytest.mark.parametrize("text", ["banana", "mississippi", "aaaaaaa", "abcabcabcab"])
def test_suffix_order(spark, text):
    s = spark.createDataFrame([(i + 1, ord(c)) for i, c in enumerate(text)], "i long, c long")
    got = {r.i - 1: r["rank"] for r in suffix_array.suffix_ranks(s, Scratch(spark, "suffix")).collect()}
    assert sorted(got, key=got.get) == sorted(range(len(text)), key=lambda i: text[i:])


def test_neighbours_in_suffix_order(spark):
    texts = ["abababab", "xxabab", "", "bab"]
    got = {(r.doc_id, r.start) for r in suffix_array.repeated_starts(spark, helpers.documents(spark, list(enumerate(texts))), 4).collect()}
    n = Counter(t[i : i + 4] for t in texts for i in range(len(t) - 3))
    assert got == {(d, i) for d, t in enumerate(texts) for i in range(len(t) - 3) if n[t[i : i + 4]] > 1}


def test_both_routes_give_the_same(spark):
    texts = ["abcabcabc" * 2, "xxabcabcabcyy", None, "", "zzz", "abcabcabc" * 2]
    d = helpers.documents(spark, list(enumerate(texts)))
    got = {r.doc_id: tuple(r)[1:] for r in suffix_array.remove_repeats(spark, d, length=6).collect()}
    assert got == dict(enumerate(repeats.brute_force(texts, 6)))
    assert got == {r.doc_id: tuple(r)[1:] for r in repeats.remove_repeats(spark, d, length=6, words=None).collect()}
