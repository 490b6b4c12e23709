from __future__ import annotations

import numpy as np

from skewjoin.llm import embedding_dedup as D


def truth(ids, x, threshold):
    u = x / np.linalg.norm(x, axis=1)[:, None]
    near = u @ u.T >= threshold
    up = {i: i for i in ids}

    def find(a):
        while up[a] != a:
            a = up[a]
        return a

    for a, b in zip(*np.nonzero(near)):
        a, b = sorted((find(ids[a]), find(ids[b])))
        up[b] = a
    return {i: (int(near[k].sum()) - 1, find(i)) for k, i in enumerate(ids)}


def test_against_brute_force(spark):
    r = np.random.default_rng(3)
    centres = r.standard_normal((40, 16))
    x = np.concatenate([centres, *(c + 0.15 * r.standard_normal((n, 16)) for c, n in zip(centres[:4], (300, 40, 5, 2))), centres[:7]])
    ids = [int(i) for i in r.permutation(10 * len(x))[: len(x)]]
    d = spark.createDataFrame([(i, v.tolist()) for i, v in zip(ids, x)], "vec_id long, embedding array<double>")
    want = truth(ids, x, 0.9)
    got = {q.vec_id: q for q in D.near_duplicates(spark, d, most=64).collect()}
    links = sum(w[0] for w in want.values())
    assert all(got[i].n_links <= want[i][0] for i in ids)
    assert sum(g.n_links for g in got.values()) >= 0.98 * links
    assert sum(got[i].component_id != want[i][1] for i in ids) <= 0.02 * len(ids)
    assert all(g.kept == (g.component_id == g.vec_id) for g in got.values())


def test_pieces_of_a_file_give_the_same(spark):
    r = np.random.default_rng(5)
    x = r.standard_normal(8) + 0.1 * r.standard_normal((200, 8))
    d = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<double>")
    one, many = (sorted(map(tuple, D.near_duplicates(spark, d, pivots=8, most=m).collect())) for m in (10_000, 16))
    assert one == many


def test_dense_group_of_distinct_vectors(spark):
    r = np.random.default_rng(7)
    x = r.standard_normal((1500, 64))
    x[:700] = x[0] + 0.204 * r.standard_normal((700, 64))
    ids = list(range(len(x)))
    d = spark.createDataFrame([(i, v.tolist()) for i, v in zip(ids, x)], "vec_id long, embedding array<double>")
    want = truth(ids, x, 0.9)
    got = {q.vec_id: q for q in D.near_duplicates(spark, d, pivots=150).collect()}
    assert all(got[i].n_links <= want[i][0] for i in ids)
    assert sum(g.n_links for g in got.values()) >= 0.98 * sum(w[0] for w in want.values())
    assert all(got[i].component_id == want[i][1] for i in ids)


def test_large_pieces_and_each_length(spark):
    r = np.random.default_rng(9)
    x = [*(r.standard_normal(8) + 0.1 * r.standard_normal((150, 8))), *(r.standard_normal(5) + 0.1 * r.standard_normal((90, 5))), np.ones(3)]
    d = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<double>")
    one, many = (sorted(map(tuple, D.near_duplicates(spark, d, most=m).collect())) for m in (10_000, 8))
    assert one == many
    want = truth(range(150), np.array(x[:150]), 0.9) | {150 + i: (n, 150 + c) for i, (n, c) in truth(range(90), np.array(x[150:240]), 0.9).items()} | {240: (0, 240)}
    assert {i: (n, c) for i, n, c, _ in one} == want


def test_recall_of_the_prefixes_at_every_number_of_pivots():
    """Pairs at a cosine of exactly 0.9 among vectors and pivots without structure: the hardest case, up to the cap."""
    r = np.random.default_rng(11)
    unit = lambda *shape: (lambda v: v / np.linalg.norm(v, axis=1, keepdims=True))(r.standard_normal(shape))
    for dims in (64, 384):
        for pivots in (30, 150, 151, 640, 641, 2048):
            reference, a = unit(pivots, dims), unit(1000, dims)
            n = unit(1000, dims)
            n -= (n * a).sum(1, keepdims=True) * a
            b = 0.9 * a + (1 - 0.81) ** 0.5 * n / np.linalg.norm(n, axis=1, keepdims=True)
            k = D.prefix_length(pivots)
            shared = (D.prefixes(a, reference, k)[:, :, None] == D.prefixes(b, reference, k)[:, None, :]).any(2).sum(1)
            assert (shared >= 2).mean() >= 0.97, (dims, pivots)


def test_one_pivot_is_the_exact_way(spark):
    r = np.random.default_rng(13)
    x = r.standard_normal((300, 12)).astype(np.float32)
    x[100:200] = x[:100] + 0.5 * r.standard_normal((100, 12)).astype(np.float32)
    d = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<float>")
    want = truth(range(300), x.astype(np.float64), 0.9)
    assert sum(n for n, _ in want.values()) > 50
    got = {q.vec_id: (q.n_links, q.component_id) for q in D.near_duplicates(spark, d, pivots=1, most=64).collect()}
    assert got == want


def test_planted_links_among_the_given_vectors(spark, sf):
    """The given table holds no link, so some of its vectors get neighbours at cosines around the threshold; 30 pivots."""
    from skewjoin.llm.common import table

    rows = table(spark, sf, "embeddings").collect()
    r = np.random.default_rng(17)
    x = np.array([q.embedding for q in rows])
    more = np.concatenate([x[:120] + s * np.linalg.norm(x[:120], axis=1, keepdims=True) / x.shape[1] ** 0.5 * r.standard_normal((120, x.shape[1])) for s in (0.1, 0.3, 0.45, 0.55)]).astype(np.float32)
    x = np.concatenate([x.astype(np.float32), more])
    ids = list(range(len(x)))
    d = spark.createDataFrame([(i, v.tolist()) for i, v in zip(ids, x)], "vec_id long, embedding array<float>")
    want = truth(ids, x.astype(np.float64), 0.9)
    got = {q.vec_id: q for q in D.near_duplicates(spark, d).collect()}
    links = sum(w[0] for w in want.values())
    assert links > 400 and all(got[i].n_links <= want[i][0] for i in ids)
    assert sum(g.n_links for g in got.values()) >= 0.97 * links
