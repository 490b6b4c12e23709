"""Toxicity by a weighted finite-state pattern grammar.

Five small transducers (negation, reported speech, target, threat, insult) are lists of weighted arcs over word classes.
Each reads the symbol that the one before wrote, and composition makes one machine of them whose arcs carry a factor and
a gain: an insult counts by its learned log-odds, more if a target is near, less if it is negated or reported; a threat
counts only with a target after it. Clauses run from one punctuation sign to the next, however long; they are scored,
not single words, and a document's score is a calibrated function of its clauses.

Insult stems are induced from labelled documents: a stem's evidence is the number of different contexts (previous
and next word) in which it stands in toxic and in other documents, so copies of one passage count once.
"""

from __future__ import annotations

import functools
import math
import re
import unicodedata
from array import array
from collections import Counter
from dataclasses import dataclass, field

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from skewjoin.llm.common import arrow_map, batch_of, crc_mod, give_back, strings
from skewjoin.sources.scratch import trim

WORD = re.compile(r"\w+")
STOP = re.compile(r"[.!?;:\n]")
ACCENTS = re.compile("[̀-ͯ]+")
NOT = re.compile(r"n['’]t\b")

# Closed word classes in four languages, as fold() leaves words.
TARGETS = frozenset("you your yours yourself u he she they him her them du dich dir ihr euch sie dein tu te toi vous ton ta tes usted ustedes ti vos".split())
NEGATIONS = frozenset("not never no isnt arent wasnt nobody neither nor hardly nicht kein keine nie pas jamais aucun ne nunca ningun jamas tampoco".split())
REPORTS = frozenset("said says say wrote writes claimed claims quoted quotes called reported alleged sagte sagt schrieb behauptet dit disait affirme dijo dice escribio".split())
THREATS = frozenset("kill hurt destroy beat burn stab shoot strangle punch murder toten verletzen vernichten tuer blesser frapper matar herir golpear".split())

#: Word classes that a symbol may hold, and marks that transducers add to it.
INSULT, THREAT, TARGET, NEGATION, REPORT = 1, 2, 4, 8, 16
NEGATED, REPORTED, TARGETED, SPOKEN = 32, 64, 128, 256
CLASSES = 32


def fold(text: str) -> str:
    """Lower case without accents, and with the apostrophe of a negation joined to its word."""
    low = text.lower()
    if "t" in low and ("'" in low or "’" in low):
        low = NOT.sub("nt", low)
    return low if low.isascii() else ACCENTS.sub("", unicodedata.normalize("NFKD", low))


@dataclass(frozen=True)
class Arc:
    """From state to state on symbols that hold all of `needs`; adds `marks`. A word's weight is the product of the
    factors of all machines times the sum of their gains, `take` standing for the word's own stem weight."""

    state: int
    needs: int
    to: int
    marks: int = 0
    factor: float = 1.0
    gain: float = 0.0
    take: float = 0.0


@dataclass(frozen=True)
class Transducer:
    """Deterministic: of a state's arcs the first whose needs are met is taken; state 0 is the start, all states are final."""

    arcs: tuple[Arc, ...]

    def table(self, symbols: int = 512) -> dict[tuple[int, int], Arc]:
        by: dict[int, list[Arc]] = {}
        for a in self.arcs:
            by.setdefault(a.state, []).append(a)
        return {(q, s): next(a for a in arcs if s & a.needs == a.needs) for q, arcs in by.items() for s in range(symbols)}


def scope(trigger: int, mark: int, words: int, factor: float = 1.0) -> Transducer:
    """Marks the trigger and the words after it, `words` in all; another trigger starts anew."""
    arcs = [Arc(q, trigger, words - 1, mark, factor) for q in range(words)]
    return Transducer((*arcs, Arc(0, 0, 0), *(Arc(q, 0, q - 1, mark, factor) for q in range(1, words))))


def until_the_end(trigger: int, mark: int, factor: float = 1.0) -> Transducer:
    """Marks the trigger and all words after it in the clause."""
    return Transducer((Arc(0, trigger, 1, mark, factor), Arc(0, 0, 0), Arc(1, 0, 1, mark, factor)))


def threats(gain: float, words: int = 4) -> Transducer:
    """A threat waits for a target among the next words, and the target speaks it."""
    arcs = [Arc(0, THREAT, words - 1), Arc(0, 0, 0)]
    for q in range(1, words):
        arcs += [Arc(q, THREAT | TARGET, words - 1, SPOKEN, gain=gain), Arc(q, TARGET, 0, SPOKEN, gain=gain), Arc(q, THREAT, words - 1), Arc(q, 0, q - 1)]
    return Transducer(tuple(arcs))


def insults(bonus: float) -> Transducer:
    """An insult gains its stem's weight, and more near a target."""
    return Transducer((Arc(0, INSULT | TARGETED, 0, SPOKEN, gain=bonus, take=1.0), Arc(0, INSULT, 0, SPOKEN, take=1.0), Arc(0, 0, 0)))


@dataclass(frozen=True)
class Composed:
    """The product of transducers over input symbols of word classes: for state q and symbol s at q * CLASSES + s the
    next state, the weight as (constant, coefficient of the stem weight), and the marks of the symbol written."""

    to: tuple[int, ...]
    constant: tuple[float, ...]
    coefficient: tuple[float, ...]
    marks: tuple[int, ...]

    def read(self, symbols: list[tuple[int, float]]) -> tuple[float, bool]:
        """Weight of the path through a clause of (symbol, stem weight), and whether all it spoke was negated or reported."""
        q, total, seen, plain = 0, 0.0, False, False
        for s, stem in symbols:
            at = q * CLASSES + s
            if (marks := self.marks[at]) & SPOKEN:
                total += self.constant[at] + self.coefficient[at] * stem
                seen = True
                plain |= not marks & (NEGATED | REPORTED)
            q = self.to[at]
        return total, seen and not plain


def compose(machines: list[Transducer]) -> Composed:
    """Reachable product states only; each machine reads what the one before wrote."""
    tables = [m.table() for m in machines]
    number = {(0,) * len(machines): 0}
    order, to, constant, coefficient, written = list(number), [], [], [], []
    for state in order:
        for s in range(CLASSES):
            out, factor, gain, take, then = s, 1.0, 0.0, 0.0, []
            for q, table in zip(state, tables):
                a = table[q, out]
                out, factor, gain, take = out | a.marks, factor * a.factor, gain + a.gain, take + a.take
                then.append(a.to)
            if (then := tuple(then)) not in number:
                number[then] = len(number)
                order.append(then)
            to.append(number[then])
            constant.append(factor * gain)
            coefficient.append(factor * take)
            written.append(out)
    return Composed(tuple(to), tuple(constant), tuple(coefficient), tuple(written))


@dataclass
class Grammar:
    """Stems with weights and the weights of the transducers' arcs."""

    stems: dict[str, float] = field(default_factory=dict)  # a trailing "$" asks for the whole word
    negated: float = 0.25
    reported: float = 0.5
    target: float = 1.0
    threat: float = 3.0
    coefficients: tuple[float, float, float] = (-2.0, 0.0, 0.0)

    def transducers(self) -> list[Transducer]:
        return [scope(NEGATION, NEGATED, 3, self.negated), until_the_end(REPORT, REPORTED, self.reported), scope(TARGET, TARGETED, 5), threats(self.threat), insults(self.target)]

    def weight(self, word: str) -> float:
        """Heaviest stem that a word starts with (0: none)."""
        best = self.stems.get(word + "$", 0.0)
        for n in range(3, len(word) + 1):
            best = max(best, self.stems.get(word[:n], 0.0))
        return best

    def symbol(self, word: str) -> tuple[int, float]:
        """The word's classes and stem weight; a threat is no insult."""
        s = NEGATION * (word in NEGATIONS) | REPORT * (word in REPORTS) | TARGET * (word in TARGETS) | THREAT * (word in THREATS)
        w = 0.0 if s & THREAT else self.weight(word)
        return s | INSULT * (w > 0), w

    def machine(self) -> Machine:
        return Machine(self)

    def score(self, found: list[tuple[float, bool]]) -> float:
        a, b, c = self.coefficients
        x = a + b * sum(min(s, 12.0) for s, _ in found) + c * math.log1p(len(found))
        return 1 / (1 + math.exp(-max(-40.0, min(40.0, x))))


class Machine:
    """A grammar ready to read texts: the composed transducers behind an automaton that finds where a clause can speak."""

    def __init__(self, grammar: Grammar):
        self.composed = compose(grammar.transducers())
        self.symbol = functools.lru_cache(1 << 16)(grammar.symbol)
        self.hits = ahocorasick.Automaton()
        for stem in [*grammar.stems, *(w + "$" for w in THREATS)]:
            self.hits.add_word(stem.rstrip("$"), len(stem.rstrip("$")))
        self.hits.make_automaton()

    def clause(self, words: list[str]) -> tuple[float, bool]:
        return self.composed.read([self.symbol(w) for w in words])

    def clauses(self, text: str) -> list[tuple[float, bool]]:
        """Scores of all clauses that hold a hit, from stop to stop; a text without hits costs one pass of the automaton."""
        low, done, out = fold(text), 0, []
        for last, n in self.hits.iter(low):
            at = last - n + 1
            if at < done or at and (low[at - 1].isalnum() or low[at - 1] == "_"):
                continue
            left = max(low.rfind(c, done, at) for c in ".!?;:\n") + 1 or done
            stop = STOP.search(low, last + 1)
            done = stop.start() if stop else len(low)
            score, muted = self.clause(WORD.findall(low, left, done))
            if score > 0:
                out.append((score, muted))
        return out


def features_of(word: str) -> list[str]:
    """The whole word and its prefixes of 4 to 8 letters; none for short words and numbers."""
    if len(word) < 3 or word.isdigit():
        return []
    return [word + "$", *(word[:n] for n in range(4, min(len(word), 8) + 1))]


def induce(sample: list[tuple[str, int]], least: float = 30.0, purity: float = 8.0) -> Grammar:
    """Stems whose contexts favour toxic documents: G-squared of at least `least`, odds at least `purity` times the usual."""
    texts = list(dict.fromkeys(sample))
    words: tuple[Counter, Counter] = (Counter(), Counter())
    # Arrays in place of a set: an occurrence takes 12 bytes, not a hundred.
    number: dict[str, int] = {}
    contexts, owners = array("q"), array("i")
    for t, y in texts:
        w = WORD.findall(fold(t))
        if y:  # occurrences in different contexts; in other documents every occurrence speaks against a stem
            contexts.extend(map(hash, zip(["", *w], w, [*w[1:], ""])))
            owners.extend(number.setdefault(word, len(number)) for word in w)
        else:
            words[0].update(w)
    first = np.unique(np.array(contexts, np.int64), return_index=True)[1]
    times = np.bincount(np.array(owners, np.int64)[first], minlength=len(number))
    words[1].update({word: n for word, n in zip(number, times.tolist()) if n})
    del contexts, owners, number, first, times
    mass = [1 + words[y].total() for y in (0, 1)]
    by: tuple[Counter, Counter] = (Counter(), Counter())
    for y in (1, 0):
        for word, n in words[y].items():
            for f in features_of(word):
                if y or f in by[1]:
                    by[y][f] += n
    share = mass[1] / sum(mass)
    found = []
    for f, p in by[1].items():
        n = by[0][f]
        g = 2 * (p * math.log(p / ((p + n) * share)) + (n * math.log(n / ((p + n) * (1 - share))) if n else 0))
        odds = (p + 0.5) / (n + 0.5) * (1 - share) / share
        if g >= least and odds >= purity and p > (p + n) * share:
            found.append((g, len(f), f, math.log(odds)))
    grammar = Grammar()
    odds_of = {f: w for _, _, f, w in found}
    for _, _, f, w in sorted(found, key=lambda x: (-x[0], -x[1], x[2])):
        # A longer prefix that keeps most contexts is the safer stem.
        while not f.endswith("$") and (longer := max((x for x in odds_of if len(x) == len(f) + 1 and x.startswith(f) and x[-1] != "$"), key=lambda x: by[1][x], default=None)) and by[1][longer] >= 0.8 * by[1][f]:
            f, w = longer, odds_of[longer]
        stem = f.rstrip("$")
        # A word or longer stem under one already taken says nothing new; a shorter one would take in more words.
        if not any(stem[:k] in grammar.stems for k in range(4, len(stem) + 1)) and not any(s.rstrip("$").startswith(stem) for s in grammar.stems if not f.endswith("$")):
            grammar.stems[f] = w
    return calibrate(grammar, texts)


def calibrate(grammar: Grammar, texts: list[tuple[str, int]]) -> Grammar:
    """Factors of negation and report from documents in which nothing else speaks, then a logistic fit on clause sums."""
    machine = grammar.machine()
    found = [machine.clauses(t) for t, _ in texts]
    y = np.array([label for _, label in texts], float)
    muted = [label for f, (_, label) in zip(found, texts) if f and all(m for _, m in f)]
    grammar.negated = (0.25 * 4 + sum(muted)) / (4 + len(muted))
    grammar.reported = max(0.5, grammar.negated)
    machine = grammar.machine()
    found = [machine.clauses(t) for t, _ in texts]
    x = np.array([[1.0, sum(min(s, 12.0) for s, _ in f), math.log1p(len(f))] for f in found])
    w = np.array([math.log((y.sum() + 0.5) / (len(y) - y.sum() + 0.5)), 0.5, 0.0])
    penalty = np.diag([1e-3, 1e-2, 1e-2])
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        grad = x.T @ (p - y) + penalty @ (w - [w[0], 0.5, 0.0])
        hess = (x * (p * (1 - p))[:, None]).T @ x + penalty
        move = np.linalg.solve(hess, grad)
        w = w - move * min(1.0, 2.0 / max(1e-9, np.abs(move).max()))
        if np.abs(move).max() < 1e-6:
            break
    grammar.coefficients = tuple(float(v) for v in w)
    return grammar


def labelled_sample(docs: DataFrame, labels: DataFrame, doc_id: str, text: str, folds: int, held: int, positives: int, negatives: int, text_bytes: int, most_bytes: int) -> list[tuple[str, int]]:
    """At most positives + negatives labelled documents outside the held-out fold, chosen by a hash of the id, without
    texts of more than text_bytes and with most_bytes for each label in all.

    The ids are chosen from the label table first; so few that their broadcast has a fixed bound. Their lengths come to
    the driver before any text does.
    """
    known = labels.where((crc_mod("doc_id", folds) != held) & F.col("toxic").isin(0, 1)).select(F.col("doc_id").alias("_id"), F.col("toxic").cast("int").alias("_toxic"))
    place = F.xxhash64("_id", F.lit("toxicity"))
    chosen = [known.where(F.col("_toxic") == v).groupBy("_id", "_toxic").agg(F.first(place).alias("_place")).orderBy("_place", "_id").limit(n) for v, n in ((1, positives), (0, negatives))]
    ids = chosen[0].union(chosen[1])
    rows = docs.select(docs[doc_id].alias("_doc"), docs[text].cast("string").alias("_text"), F.coalesce(F.octet_length(docs[text].cast("string")), F.lit(0)).alias("_n"))
    sizes = rows.select("_doc", "_n").where(F.col("_n") <= text_bytes).join(F.broadcast(ids), F.col("_doc") == F.col("_id"))
    left, wanted = {0: most_bytes, 1: most_bytes}, []
    for r in sizes.groupBy("_id", "_toxic", "_place").agg(F.max("_n").alias("n")).orderBy("_place", "_id", "_toxic").collect():
        left[r["_toxic"]] -= r["n"]
        if left[r["_toxic"]] >= 0:
            wanted.append((r["_id"], r["_toxic"]))
    if not wanted:
        return []
    spark, kind = docs.sparkSession, docs.schema[doc_id].dataType.simpleString()
    few = F.broadcast(spark.createDataFrame(wanted, f"_id {kind}, _toxic int"))
    got = rows.where(F.col("_n") <= text_bytes).join(few, F.col("_doc") == F.col("_id")).select("_toxic", "_text")
    # Rows that repeat an id repeat its text as a rule; equal ones combine before they travel.
    return sorted((r["_text"] or "", r["_toxic"]) for r in got.distinct().limit(2 * (positives + negatives)).collect())


def train(docs: DataFrame, labels: DataFrame, doc_id: str = "doc_id", text: str = "text", folds: int = 5, held: int = 0, positives: int = 3000, negatives: int = 6000, text_bytes: int = 1 << 16, most_bytes: int = 8 << 20) -> Grammar:
    """A grammar from a bounded sample: rows by positives and negatives, bytes by text_bytes and most_bytes."""
    sample = labelled_sample(docs, labels, doc_id, text, folds, held, positives, negatives, text_bytes, most_bytes)
    grammar = induce(sample) if sample else Grammar()
    del sample
    give_back()
    trim(docs.sparkSession)
    return grammar


def score(docs: DataFrame, grammar: Grammar, doc_id: str = "doc_id", text: str = "text", folds: int = 5, held: int = 0) -> DataFrame:
    """(doc_id, held_out, score, predicted, n_clauses) for each row.

    Null and empty texts get the score of a text without any matched clause. Null ids are not held out. Repeated
    rows stay and equal texts get equal scores; other columns are ignored; texts are read whole; an empty table gives no
    rows.
    """

    def make():
        machine = grammar.machine()

        def run(batch: pa.RecordBatch) -> pa.RecordBatch:
            found = [machine.clauses(t) for t in strings(batch.column(1))]
            s = [grammar.score(f) for f in found]
            schema = pa.schema([("doc_id", batch.column(0).type), ("held_out", pa.bool_()), ("score", pa.float64()), ("predicted", pa.int32()), ("n_clauses", pa.int64())])
            return batch_of(schema, batch.column(0), batch.column(2), s, [int(v >= 0.5) for v in s], [len(f) for f in found])

        return run

    rows = docs.select(docs[doc_id], docs[text].cast("string"), F.coalesce(crc_mod(doc_id, folds) == held, F.lit(False)))
    return arrow_map(rows.toDF("doc_id", "text", "held_out"), make, f"doc_id {docs.schema[doc_id].dataType.simpleString()}, held_out boolean, score double, predicted int, n_clauses long")


def reject(docs: DataFrame, grammar: Grammar, text: str = "text") -> DataFrame:
    """All columns of the rows whose text is not predicted to be toxic.

    Null and empty texts stay; repeated rows go or stay together; texts are read whole; an empty table gives no rows.
    """
    at = docs.columns.index(text)

    def make():
        machine = grammar.machine()

        def run(batch: pa.RecordBatch) -> pa.RecordBatch:
            return batch.filter(pa.array([grammar.score(machine.clauses(t)) < 0.5 or not t for t in strings(batch.column(at))]))

        return run

    return arrow_map(docs, make, docs.schema)
