from __future__ import annotations

import numpy as np

from skewjoin.llm import language_id as L
from skewjoin.llm.common import py_crc_mod, table


def test_gradients_are_those_of_the_loss():
    m = L.ByteGru(["a", "b"], hidden=3, embed=2)
    for k in m.p:
        m.p[k] = m.p[k].astype(np.float64)
    ids, y = L.encode([b"abc", b"xyz"], 3), np.array([0, 1])

    def loss():
        return -m.labels(ids)[np.arange(2), :, y].sum() / 6

    grad = m.step(ids, y, np.ones(2))
    for k in ("emb", "wf", "uf", "ub", "cb", "out"):
        at = np.unravel_index(np.abs(grad[k]).argmax(), grad[k].shape)
        keep, h = m.p[k][at], 1e-4
        m.p[k][at] = keep + h
        up = loss()
        m.p[k][at] = keep - h
        down = loss()
        m.p[k][at] = keep
        assert abs((up - down) / (2 * h) - grad[k][at]) < 2e-3 * max(1, abs(grad[k][at]))


def test_every_position_is_labelled():
    """Windows against one run over the text: equal for short texts, and for long ones up to what MARGIN bytes forget."""
    m = L.ByteGru(["a", "b", "c"])
    for text in ("x", "déjà vu, 42! " * 10, "y" * L.WINDOW):
        raw = text.encode()
        rows, counts = L.windows(raw)
        assert counts.sum() == len(raw) and len(rows) == 1
        row = np.full((1, len(raw) + 2 * L.MARGIN), L.EDGE, np.uint8)
        row[0, L.MARGIN : -L.MARGIN] = np.frombuffer(raw, np.uint8)
        whole = m.labels(row, L.MARGIN)[0].sum(0)
        logit = whole / len(raw) * min(400, len(raw))
        p = np.exp(logit - logit.max())
        assert np.allclose(L.Labeller(m).probabilities([text])[0], p / p.sum(), atol=1e-4)
    raw = ("the cat, le chat 17 " * 100).encode()
    rows, counts = L.windows(raw)
    assert b"".join(r[L.MARGIN : L.MARGIN + n].tobytes() for r, n in zip(rows, counts)) == raw
    assert rows[1][: L.MARGIN].tobytes() == raw[L.WINDOW - L.MARGIN : L.WINDOW]


def test_state_spans_words():
    """Changing one word changes the labels of another."""
    m = L.ByteGru(["a", "b"])
    a, b = (m.labels(L.encode([t], len(t)))[0] for t in (b"one two", b"six two"))
    assert not np.allclose(a[4:], b[4:], atol=1e-6)


def test_batches_change_nothing():
    m = L.ByteGru(["a", "b", "c"])
    texts = ["one two three one", "", "déjà vu " * 500, "x" * 100, " \n", "1234 " * 700]
    want = L.Labeller(m).probabilities(texts)
    for rows, long in ((1, 1), (2, 3), (7, 1 << 16)):
        assert np.allclose(L.Labeller(m, rows, long).probabilities(texts), want, atol=1e-4)


def test_held_out_accuracy(spark, sf):
    docs = table(spark, sf, "documents")
    got = {r.doc_id: r for r in L.identify(docs).collect()}
    known = {r.doc_id: r.lang for r in docs.collect()}
    assert set(got) == set(known) and all(r.held_out == (py_crc_mod(i, 4) == 2) for i, r in got.items())
    held = [i for i, r in got.items() if r.held_out]
    assert sum(got[i].lang_pred == known[i] for i in held) >= 0.95 * len(held)
    assert all(0 <= r.score <= 1 for r in got.values())


def test_no_letters_no_language(spark):
    rows = [(i, "the cat " * 5, "en") for i in range(20)] + [(100, "123 ...", "en"), (101, None, "en"), (102, "le chat " * 5, "fr")]
    d = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    got = {r.doc_id: r.lang_pred for r in L.identify(d, steps=30).collect()}
    assert got[100] == got[101] == "und" and got[1] != "und"
