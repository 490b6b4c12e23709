"""Nulls, empty and long texts, ties, repeated rows, empty tables and clashing columns, for every operator."""

from __future__ import annotations

import helpers
import pytest

from skewjoin.llm import embedding_dedup, language_id, media, mixing, packing, personal_data, repeats, secrets, simhash, toxicity

GRAMMAR = toxicity.Grammar({"idiot$": 9.0}, coefficients=(-5.0, 2.0, 0.0))
BY_DOCUMENT = {
    "language": lambda spark, d: language_id.identify(d, steps=20),
    "media": lambda spark, d: media.media_columns(d),
    "toxicity": lambda spark, d: toxicity.score(d, GRAMMAR),
    "simhash": simhash.near_duplicates,
    "secrets": lambda spark, d: secrets.find_secrets(d),
    "repeats": repeats.remove_repeats,
    "personal": personal_data.find_personal_data,
}


@pytest.mark.parametrize("name", BY_DOCUMENT)
def test_one_row_for_each_document(spark, name):
    got = BY_DOCUMENT[name](spark, helpers.awkward(spark)).collect()
    assert sorted(r.doc_id or 0 for r in got) == sorted(r[0] or 0 for r in helpers.AWKWARD)
    by_text = {}
    for r in got:
        text = next(t for i, t in helpers.AWKWARD if i == r.doc_id) or ""
        rest = {k: v for k, v in r.asDict().items() if k not in ("doc_id", "held_out")}
        assert by_text.setdefault(text, rest) == rest  # equal texts, equal values


@pytest.mark.parametrize("name", BY_DOCUMENT)
def test_empty_table(spark, name):
    assert BY_DOCUMENT[name](spark, helpers.empty(spark)).count() == 0


@pytest.mark.parametrize("what", ["packing", "mixing", "keep", "reject", "redact", "keep_one"])
def test_tables_in_tables_out(spark, what):
    run = {
        "packing": lambda d: packing.pack(spark, d),
        "mixing": lambda d: mixing.select(d),
        "keep": lambda d: mixing.keep(d, mixing.Mix(epochs=1, share_percent=100)),
        "reject": lambda d: toxicity.reject(d, GRAMMAR),
        "redact": lambda d: secrets.redact(d),
        "keep_one": lambda d: simhash.keep_one(spark, d),
    }[what]
    assert run(helpers.empty(spark)).count() == 0
    d = helpers.awkward(spark)
    got = run(d)
    if what in ("keep", "reject", "redact", "keep_one"):
        assert got.columns == d.columns
    n = got.count()
    if what in ("reject", "redact"):
        assert n == len(helpers.AWKWARD)
    if what == "keep":
        assert n >= sum(bool(t) for _, t in helpers.AWKWARD)


def test_vectors(spark):
    rows = [(1, [1.0, 0.0]), (2, [2.0, 0.0]), (3, [0.0, 1.0]), (4, None), (5, [0.0, 0.0]), (6, [float("nan"), 1.0]), (7, [None, 1.0]), (8, []), (9, [1.0, 0.1]), (9, [1.0, 0.1]), (None, [1.0, 0.0]), (10, [float("inf"), 0.0])]
    d = spark.createDataFrame(rows, "vec_id long, embedding array<float>").selectExpr("*", "1 AS rep", "'x' AS label")
    got = sorted((r.vec_id or 0, r.n_links, r.component_id or 0, r.kept) for r in embedding_dedup.near_duplicates(spark, d, pivots=4).collect())
    assert got == [(0, 0, 0, None), (1, 3, 1, True), (2, 3, 1, False), (3, 0, 3, True), (4, 0, 4, True), (5, 0, 5, True), (6, 0, 6, True), (7, 0, 7, True), (8, 0, 8, True), (9, 3, 1, False), (9, 3, 1, False), (10, 0, 10, True)]
    assert embedding_dedup.near_duplicates(spark, d.where("false")).count() == 0
