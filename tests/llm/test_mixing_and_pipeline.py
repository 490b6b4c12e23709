from __future__ import annotations

import random

import helpers
import oracle

from skewjoin.llm import mixing, queries, shingle_dedup
from skewjoin.llm.common import table


def test_budgets_stay_in_the_family(spark):
    leaves = [("web", "en", "a", 100), ("web", "en", "b", 10_000), ("web", "fr", "c", 10_000), ("curated", "en", "d", 50)]
    d = spark.createDataFrame(leaves, "domain string, lang string, source string, supply long")
    mix = mixing.Mix(domains={"web": 50, "curated": 50}, languages={"en": 50, "fr": 50}, share_percent=50, epochs=1)
    got = {r.source: r.budget for r in mixing.budgets(d, mix).collect()}
    total = sum(x[3] for x in leaves) // 2
    assert sum(got.values()) == total
    assert got["d"] == 50 and got["a"] == 100  # short leaves give all they have
    assert abs(got["b"] + got["a"] - got["c"]) <= 1  # a's shortage goes to b, its sibling; d's to web


def test_select_is_the_sql(spark, sf):
    assert oracle.compare(oracle.connect(sf), queries.op7_source_mixing(spark, sf), mixing.sql()) is None


def test_prefix_has_no_gap(spark):
    d = helpers.documents(spark, [(i, "x" * (4 * (i % 7))) for i in range(200)])
    rows = sorted((r.start, r.tokens, r.taken) for r in mixing.select(d, mixing.Mix(share_percent=70)).collect())
    at = 0
    for start, tokens, taken in rows:
        assert start == at and 0 <= taken <= tokens
        at += taken
    assert at == sum(i % 7 for i in range(200)) * 70 // 100


def test_each_stage(spark, sf):
    import corpus_pipeline

    docs = table(spark, sf, "documents")
    before = docs
    for name, stage in corpus_pipeline.STAGES[:-1]:
        after = stage(spark, before, sf).persist()
        assert after.columns == docs.columns and after.dtypes == docs.dtypes, name
        assert 0 < after.count() <= before.count(), name
        before = after
    packed = corpus_pipeline.STAGES[-1][1](spark, before, sf)
    assert {r.doc_id for r in packed.select("doc_id").collect()} == {r.doc_id for r in before.select("doc_id").collect()}


def test_stages_on_awkward_rows(spark, sf):
    import corpus_pipeline

    d = helpers.documents(spark, helpers.AWKWARD)
    for _, stage in corpus_pipeline.STAGES:
        d = stage(spark, d, sf)
    assert d.count() > 0
    e = helpers.empty(spark)
    for _, stage in corpus_pipeline.STAGES:
        e = stage(spark, e, sf)
    assert e.count() == 0


def jaccard_components(rows, words=5):
    sets = {i: {tuple(w[k : k + words]) for k in range(max(1, len(w) - words + 1))} if (w := (t or "").lower().split()) else set() for i, t in rows}
    up = {i: i for i in sets}

    def find(a):
        while up[a] != a:
            a = up[a]
        return a

    for a in sets:
        for b in sets:
            if a < b and 5 * len(sets[a] & sets[b]) >= 4 * len(sets[a] | sets[b]):
                up[max(find(a), find(b))] = min(find(a), find(b))
    return {i: find(i) for i in sets}


def test_near_copies_of_five_words(spark):
    import corpus_pipeline

    r = random.Random(11)
    rows = [(0, None), (1, " "), (2, "a b"), (3, "A  b"), (4, "a c")]
    for g in range(30):
        base = [f"w{r.randrange(5000)}" for _ in range(120)]
        for _ in range(6 if g else 150):  # words changed near the end and anywhere: similarities on both sides of 0.8
            w = list(base)
            for _ in range(r.randint(0, 3)):
                w[r.randrange(120)] = f"x{r.randrange(50)}"
            rows.append((len(rows), " ".join(w[: r.randint(108, 120)])))
    want = jaccard_components(rows)
    assert len(set(want.values())) < len(rows)
    d = helpers.documents(spark, rows)
    for most in (256, 16):
        assert {x.doc_id: x.component_id for x in shingle_dedup.near_duplicates(spark, d, most=most).collect()} == want
    assert {x.doc_id for x in corpus_pipeline.drop_near_duplicates(spark, d, "").collect()} == set(want.values())


def test_pipeline_against_plain_python_and_sql(spark, sf):
    """run() on the smallest tables: each stage by other means, the last one's pieces by the tokenizer itself."""
    import struct
    import zlib

    import corpus_pipeline
    from skewjoin import _tokenizer_assets
    from tokenizers import Tokenizer

    from skewjoin.llm import packing, secrets, toxicity

    docs = table(spark, sf, "documents")
    grammar = toxicity.train(docs, table(spark, sf, "labels"))
    machine = grammar.machine()
    rows = {r.doc_id: r for r in docs.collect() if grammar.score(machine.clauses(r.text or "")) < 0.5 or not r.text}
    whole = jaccard_components([(i, r.text) for i, r in rows.items()])
    rows = {i: r for i, r in rows.items() if whole[i] == i}
    assert len(rows) < docs.count()
    found, texts = secrets.automaton(), {}
    for i, r in rows.items():
        t = r.text or ""
        spans = [x for part in secrets.scan(t, found) for x in part]
        hidden = [False] * len(t)
        marks = {}
        for s, e, kind in sorted(spans, key=lambda x: (x[0], -x[1])):
            if not hidden[s]:
                marks[s] = f"[{kind}]"
            hidden[s:e] = [True] * (e - s)
        texts[i] = "".join(marks.get(k, "" if hidden[k] else c) for k, c in enumerate(t))
    con = oracle.connect(sf)
    con.execute("CREATE TABLE masked (doc_id BIGINT, text VARCHAR, lang VARCHAR, source VARCHAR)")
    con.executemany("INSERT INTO masked VALUES (?, ?, ?, ?)", [(i, t, rows[i].lang, rows[i].source) for i, t in texts.items()])
    con.execute("CREATE OR REPLACE VIEW documents AS SELECT * FROM masked")
    mixed = {r[0] for r in con.execute(f"SELECT doc_id FROM ({mixing.sql(corpus_pipeline.MIX)})").fetchall()}
    t = Tokenizer.from_file(_tokenizer_assets.path(packing.VOCABULARY))
    want = set()
    for i in mixed:
        ids = t.encode(texts[i], add_special_tokens=False).ids + [packing.END]
        at, first = 0, len(ids) % 1024 or min(len(ids), 1024)
        for piece, n in enumerate([first] + [1024] * ((len(ids) - first) // 1024)):
            want.add((i, piece, at, n, zlib.crc32(struct.pack(f"<{n}I", *ids[at : at + n]))))
            at += n
    got = corpus_pipeline.run(spark, sf).collect()
    assert {(r.doc_id, r.piece, r.start, r.length, r.ids_crc32) for r in got} == want and len(got) == len(want)
    fill = {}
    for r in got:
        fill.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for parts in fill.values():
        parts.sort()
        assert [o for o, _ in parts] == [sum(n for _, n in parts[:k]) for k in range(len(parts))] and sum(n for _, n in parts) <= 1024
    assert len(fill) <= -(-sum(r.length for r in got) // 1024) + 2


def test_fingerprints_name_candidates_in_the_pipeline(spark, monkeypatch):
    """Without bands the fingerprints alone find copies; what they name and shingles refuse stays."""
    import corpus_pipeline

    r = random.Random(5)
    long = [f"w{r.randrange(10**6)}" for _ in range(400)]
    rows = [(0, " ".join(long)), (1, " ".join(long[:399])), (2, " ".join(long).upper()), (3, "b a"), (4, "a b"), (5, ""), (6, None)]
    filed = shingle_dedup.filed
    monkeypatch.setattr(shingle_dedup, "filed", lambda texts, words: filed(texts, words).where("false"))
    kept = {x.doc_id for x in corpus_pipeline.drop_near_duplicates(spark, helpers.documents(spark, rows), "").collect()}
    assert kept == {0, 3, 4, 5}
