"""Secrets, personal data, toxicity and media against plain versions of themselves."""

from __future__ import annotations

import hashlib
import itertools
import random
import struct
import tracemalloc
import zlib

import helpers
import pytest

from skewjoin.llm import media, personal_data, secrets, toxicity
from skewjoin.llm.common import py_crc_mod, table


@pytest.mark.parametrize("seed", range(4))
def test_secret_spans(seed):
    r = random.Random(seed)
    bits = ["password", "PassWd", "secret", "token", "api_key", "ApiKey", "AKIA", "=", ":", '"', "'", " ", "abc123", "ABCDEF0123456789", "0123456789abcdef" * 2, "x", "\n", "é", "-", "K"]
    machine = secrets.automaton()
    for _ in range(3000):
        t = "".join(r.choice(bits) for _ in range(r.randint(0, 14)))
        assert sorted(secrets.scan(t, machine)[0]) == sorted(secrets.brute_force(t)), t


def test_checksummed_tokens(spark):
    body = "A1b2C3d4E5f6G7h8I9j0K1l2M3n4O5"
    n, check = zlib.crc32(body.encode()), ""
    for _ in range(6):
        n, k = divmod(n, 62)
        check = secrets.DIGITS62[k] + check
    good, bad = f"ghp_{body}{check}", f"ghp_{body}{check[:-1]}{'0' if check[-1] != '0' else '1'}"
    d = helpers.documents(spark, [(1, f"see {good} here"), (2, f"see {bad} here")])
    got = {x.doc_id: x.spans for x in secrets.find_secrets(d).collect()}
    assert got == {1: "crc_token:4:44", 2: ""}
    assert [x.text for x in secrets.redact(d).orderBy("doc_id").collect()] == ["see [crc_token] here", f"see {bad} here"]


@pytest.mark.parametrize("seed", range(4))
def test_personal_spans(seed):
    r = random.Random(seed)
    bits = ["@", "a.b", "x+y", ".com", "-", "1", "23", "456", ".", " ", "+", "(", ")", "4111 1111 1111 1111", "192.168.0.1", "999.1.1.1", "z\n"]
    for _ in range(3000):
        t = "".join(r.choice(bits) for _ in range(r.randint(0, 14)))
        want = [(*m.span(), "email") for m in personal_data.EMAIL.finditer(t)]
        want += [(*m.span(), "ip") for m in personal_data.IP.finditer(t) if all(int(p) < 256 for p in m[0].split("."))]
        want += [(*m.span(), "card") for m in personal_data.CARD.finditer(t) if personal_data._card(m)]
        want += [(*m.span(), "phone") for m in personal_data.PHONE.finditer(t) if 9 <= sum(c.isdigit() for c in m[0]) <= 15]
        assert sorted(personal_data.base_spans(t)) == sorted(want), t


def test_patterns_find_unseen_identifiers(spark):
    seeds = [(i, f"please write to user{i}@mail.example today") for i in range(12)]
    d = helpers.documents(spark, [*seeds, (50, "please write to KX-99812 now"), (51, "the number 55512345 stands alone"), (52, None)])
    got = {x.doc_id: x for x in personal_data.find_personal_data(spark, d).collect()}
    assert got[50].spans == "ctx_email:16:24" and got[50].n_email == 0
    assert got[51].spans == "" and got[52].spans == ""
    assert got[3].spans == "email:16:34" and got[3].base_sha256 == hashlib.sha256(b"email:16:34").hexdigest()


@pytest.mark.parametrize("gap", [" ", "\n", "\u00a0", "\x0c", "\x0b", "\x85", "\u2009", "\u3000", " \u00a0", "\n\x0c", "\u2009 "])
def test_identifiers_after_any_white_space(gap):
    token = "K-9921-88"
    at = len("ref" + gap)
    found = (at, at + len(token), None, ["ref _"])
    assert personal_data.mentions(f"ref{gap}{token}{gap}end") == [found]
    assert personal_data.mentions(f"x9 ref{gap}{token}") == [(at + 3, at + 3 + len(token), None, ["ref _"])]
    assert personal_data.mentions(f"{gap}{token}")[0][:2] == (len(gap), len(gap) + len(token))


def test_identifiers_without_digits():
    assert personal_data.mentions("write to max@firma, now") == [(9, 18, None, ["to _", "write to _"])]
    assert personal_data.mentions("a" * 200_000 + " @ at") == []


def test_unseen_identifiers_behind_no_break_spaces(spark):
    texts = [f"please mail to{g}user{chr(97 + i)}@mail.example.org now" for g in " \u00a0\x0c" for i in range(12)]
    texts.append("please mail to\u00a0max@firma now")
    d = helpers.documents(spark, list(enumerate(texts)))
    got = {x.doc_id: x.spans for x in personal_data.find_personal_data(spark, d).collect()}
    assert got[len(texts) - 1] == "ctx_email:15:24"


def test_contexts_are_whole_words():
    long = "w" * 5000
    assert personal_data.words_before(f"a {long} b 1", len(long) + 5) == [long, "b"]
    assert personal_data.words_before("one two three 4", 14) == ["two", "three"]
    assert personal_data.words_before("", 0) == [] and personal_data.words_before("x", 1) == ["x"]
    assert personal_data.mentions(f"mail {'v' * 90} to a@b.de")[0][3] == ["to _", f"{'v' * 90} to _"]


def test_many_magics_without_an_end():
    import time

    t = time.perf_counter()
    machine = media.automaton()
    assert media.sniff(b"PK\x03\x04" * 300_000, machine) == [] and media.sniff(b"%PDF-" * 300_000, machine) == []
    assert time.perf_counter() - t < 20
    assert media.sniff(b"%PDF-1 startxref %%EOF %PDF-2 %%EOF", machine) == [(0, 22, "pdf", None)]


def test_clauses_not_words():
    g = toxicity.Grammar({"idiot$": 4.0}, coefficients=(-4.0, 1.5, 0.0))
    m = g.machine()
    score = lambda t: g.score(m.clauses(t))
    assert score("You are an idiot.") > 0.5 > score("You are not an idiot.")
    assert score("an idiot stood there") > 0.5
    assert score("They said idiot.") < score("an idiot")
    assert score("I will kill you.") > score("They kill time.")
    assert score("") == score("idiotic idiots") < 0.5


def plain_clause(g, words):
    """The five machines as one loop with counters, written apart from them."""
    negation = near = waiting = 0
    reported, total, seen, plain = False, 0.0, False, False
    for w in words:
        negation = 3 if w in toxicity.NEGATIONS else negation
        reported |= w in toxicity.REPORTS
        if w in toxicity.TARGETS:
            near = 5
        scale = (g.negated if negation else 1) * (g.reported if reported else 1)
        gain = 0.0
        if w in toxicity.TARGETS and waiting:
            gain, waiting = g.threat, 0
        if w in toxicity.THREATS:
            waiting = 4
        elif g.weight(w):
            gain += g.weight(w) + (g.target if near else 0)
        if gain:
            total, seen, plain = total + scale * gain, True, plain or not (negation or reported)
        negation, near, waiting = max(0, negation - 1), max(0, near - 1), max(0, waiting - 1)
    return total, seen and not plain


def test_composed_transducers_are_the_machines_side_by_side():
    g = toxicity.Grammar({"idiot": 4.0}, negated=0.25, reported=0.5)
    m = g.machine()
    alphabet = ["idiot", "kill", "you", "not", "said", "the"]
    for n in range(7):
        for words in itertools.product(alphabet, repeat=n):
            assert m.clause(list(words)) == plain_clause(g, words)
    r = random.Random(3)
    for _ in range(3000):
        words = [r.choice(alphabet + ["the"] * 5) for _ in range(r.randint(7, 40))]
        assert m.clause(words) == pytest.approx(plain_clause(g, words))


def test_clauses_end_at_punctuation_alone():
    g = toxicity.Grammar({"idiot$": 3.0}, reported=0.5)
    m = g.machine()
    for n in (2, 20, 60, 5000):
        assert m.clauses("it was said " + "word " * n + "idiot") == [(1.5, True)]
        assert m.clauses("it was said so. " + "word " * n + "idiot") == [(3.0, False)]
    assert m.clauses("abcidiot idiotic") == []
    long = "idiot " * 50_000
    assert m.clauses(long) == [(150_000.0, False)]


def test_accents_and_apostrophes():
    g = toxicity.Grammar({"idiot$": 4.0})
    m = g.machine()
    assert m.clauses("you aren't idiot") == m.clauses("you arent idiot") == m.clauses("you aren’t IDIOT")
    assert m.clauses("du töten dich") == m.clauses("du toten dich") != []
    assert m.clauses("jamás idiot")[0][1]


def test_the_sample_is_bounded_by_bytes(spark):
    docs = spark.createDataFrame([(i, "x" * (10 if i % 2 else 2000)) for i in range(400)] + [(7, None)], "doc_id long, text string")
    labels = spark.createDataFrame([(i, i % 2) for i in range(400)], "doc_id long, toxic int")
    got = toxicity.labelled_sample(docs, labels, "doc_id", "text", 5, 0, 300, 300, 5000, 20_000)
    assert sum(len(t) for t, y in got if not y) <= 20_000 and sum(y for _, y in got) > 0
    assert not [t for t, _ in toxicity.labelled_sample(docs, labels, "doc_id", "text", 5, 0, 300, 300, 100, 20_000) if len(t) > 100]


def test_contexts_of_the_sample_take_little_memory():
    """Each context of a toxic text counts once, and none costs an object of its own."""
    r = random.Random(3)
    vocabulary = [f"w{'abcdefghij'[i % 10]}{i}" for i in range(500)]
    texts = [" ".join(r.choices(vocabulary, k=500)) for _ in range(400)]
    sample = [(t, 1) for t in texts] + [(texts[0] + " end", 1), ("calm words alone", 0)]
    tracemalloc.start()
    grammar = toxicity.induce(sample)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 12 << 20
    assert grammar.stems == {}
    # A copy with other words around it adds only its new contexts: insults of 40 contexts and of one context 40 times.
    many = [(f"a{i} grotfisk b{i}", 1) for i in range(40)] + [(f"same quibbler same {i}", 1) for i in range(40)] + [(f"a{i} tree b{i}", 0) for i in range(80)]
    assert [s for s in toxicity.induce(many).stems if s.startswith("gro")] and not [s for s in toxicity.induce(many).stems if s.startswith("qui")]


def test_held_out_toxicity(spark):
    sf = "/root/testdata/sf0.1"
    docs, labels = table(spark, sf, "documents"), table(spark, sf, "labels")
    got = {r.doc_id: r for r in toxicity.score(docs, toxicity.train(docs, labels)).collect()}
    known = {r.doc_id: r.toxic for r in labels.collect()}
    held = [i for i in known if got[i].held_out]
    assert all(got[i].held_out == (py_crc_mod(i, 5) == 0) for i in known)
    caught = sum(got[i].predicted for i in held if known[i])
    assert caught >= 0.85 * sum(known[i] for i in held)
    assert sum(got[i].predicted for i in held if not known[i]) <= 0.01 * len(held)


def test_media_round_trip(spark):
    d = helpers.documents(spark, [(1, "x" * 191), (2, "x" * 192), (3, "x" * 193), (4, None), (5, "a\0b é")])
    for r in media.media_columns(d, with_media=True).collect():
        text = {1: "x" * 191, 2: "x" * 192, 3: "x" * 193, 4: "", 5: "a\0b é"}[r.doc_id]
        payload, n = media.payload_of(text)
        assert (r.n_bytes, r.payload_bytes) == (n, len(payload)) and len(payload) % 192 == 0
        assert r.payload_sha256 == hashlib.sha256(payload).hexdigest() and r.tail_crc32 == zlib.crc32(payload[-16:])
        assert payload in bytes(r.media) and r.media_sha256 == hashlib.sha256(bytes(r.media)).hexdigest() and r.media_type == "wav"


def test_validators_confirm_lengths():
    def chunk(name, body):
        return struct.pack(">I", len(body)) + name + body + struct.pack(">I", zlib.crc32(name + body))

    png = b"\x89PNG\r\n\x1a\n" + chunk(b"IHDR", b"\0" * 13) + chunk(b"IEND", b"")
    m = media.automaton()
    wave = media.store_wave(b"abc" + png + b"zz")
    found = [(k, s, e) for s, e, k, _ in media.sniff(wave, m)]
    assert found == [("wav", 0, len(wave)), ("png", 47, 47 + len(png))]
    assert not media.sniff(png[:-1] + b"x", m) and not media.sniff(b"BM not a bitmap at all, RIFF neither", m)
    for magic, (_, check) in media.FORMATS.items():
        for k in range(40):
            check(magic + b"\0\xff" * k, 0)
