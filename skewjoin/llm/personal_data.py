"""Personal data by bootstrapped contextual extraction.

Seeds are what the base expressions find (mail and network addresses, card and telephone numbers). The words
before an identifier are its lexical pattern. Spark gathers all identifier-like tokens of the corpus with their
patterns as a bipartite graph and scores it in rounds: a pattern by the share of its instances that are known and
by how many different ones it has, an instance by its patterns. High-confidence patterns then mark unseen
identifiers, which are spans of their own beside the base spans.
"""

from __future__ import annotations

import hashlib
import re

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from skewjoin.llm.common import Scratch, arrow_map, batch_of, strings

KINDS = ("email", "ip", "card", "phone")
EMAIL = re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
IP = re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)")
CARD = re.compile(r"[0-9]([\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
DIGIT = re.compile(r"[0-9]")
#: Runs of signs that are no white space of any kind, with a digit or an at sign; read once from the left.
TOKEN = re.compile(r"(?<!\S)[^\s0-9@]*+[0-9@]\S*")


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        if i % 2:
            d = 2 * d - 9 * (d > 4)
        total += d
    return total % 10 == 0


def _card(m: re.Match) -> bool:
    digits = re.sub(r"[^0-9]", "", m[0])
    return 12 <= len(digits) <= 19 and luhn(digits)


LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")


def emails(text: str) -> list[tuple[int, int]]:
    """Matches of EMAIL, found from each at sign: its local part is the run of signs before, so time stays linear."""
    out, free, at = [], 0, text.find("@")
    while at >= 0:
        start = at
        while start > free and text[start - 1] in LOCAL:
            start -= 1
        if start < at and (m := EMAIL.match(text, start)):
            out.append(m.span())
            free = m.end()
        at = text.find("@", max(at + 1, free))
    return out


def base_spans(text: str) -> list[tuple[int, int, str]]:
    """(start, end, kind): leftmost matches of each kind that do not overlap within it, failing ones dropped.

    Texts without the sign that a kind needs are not scanned for it.
    """
    out = []
    if "@" in text:
        out += [(*span, "email") for span in emails(text)]
    if DIGIT.search(text):
        out += [(*m.span(), "ip") for m in IP.finditer(text) if all(int(p) <= 255 for p in m[0].split("."))]
        out += [(*m.span(), "card") for m in CARD.finditer(text) if _card(m)]
        if "+" in text:
            out += [(*m.span(), "phone") for m in PHONE.finditer(text) if 9 <= sum(map(str.isdigit, m[0])) <= 15]
    return out


def joined(spans: list[tuple[int, int, str]]) -> str:
    rank = {k: i for i, k in enumerate(KINDS)}
    return ",".join(f"{k}:{s}:{e}" for s, e, k in sorted(spans, key=lambda x: (x[0], rank.get(x[2], len(rank)), x[1])))


def like_identifier(token: str) -> bool:
    """Five signs or more, two of them digits, or one digit beside an at sign or a letter-digit mix of eight."""
    digits = sum("0" <= c <= "9" for c in token)
    return len(token) >= 5 and (digits >= 2 or digits == 1 and len(token) >= 8) or "@" in token[1:-1]


def context(words: list[str]) -> list[str]:
    """Lexical patterns from the words before: the last word, and the last two."""
    clean = [w.strip(".,;:!?\"'()[]<>|").lower() for w in words]
    clean = [w for w in clean if w and not any(c.isdigit() for c in w)]
    return ([f"{clean[-1]} _"] if clean else []) + ([f"{clean[-2]} {clean[-1]} _"] if len(clean) > 1 else [])


def words_before(text: str, at: int) -> list[str]:
    """The last two whole words before a place; the part looked at grows until a third one shows that both are whole."""
    n = 64
    while True:
        words = text[max(0, at - n) : at].split()
        if len(words) > 2 or n >= at:
            return words[-2:]
        n *= 4


def mentions(text: str) -> list[tuple[int, int, str | None, list[str]]]:
    """Identifier-like tokens that are no base span, and base spans, with their patterns: (start, end, kind or null, patterns)."""
    base = sorted(base_spans(text))
    out = []
    taken = 0
    for s, e, kind in base:
        if s >= taken:
            out.append((s, e, kind, context(words_before(text, s))))
            taken = e
    spots = iter([*((s, e) for s, e, *_ in out), (len(text) + 1, len(text) + 1)])
    s, e = next(spots)
    for m in TOKEN.finditer(text) if "@" in text or DIGIT.search(text) else ():
        while e <= m.start():
            s, e = next(spots)
        if s < m.end():
            continue
        left, right = m.start(), m.end()
        while left < right and not (text[left].isalnum() or text[left] in "#+"):
            left += 1
        while right > left and not text[right - 1].isalnum():
            right -= 1
        if like_identifier(text[left:right]):
            out.append((left, right, None, context(words_before(text, left))))
    return out


def gather(docs: DataFrame) -> DataFrame:
    """One row for each text (kind of row 'd') with its base results, and one for each identifier-like mention ('m').

    Columns: row, doc_id, key (digest of the text), n_email, n_ip, n_card, n_phone, base_sha256, spans, start,
    stop, kind, value (digest of the mention), patterns.
    """
    ids = docs.schema["doc_id"].dataType.simpleString()
    schema = f"row string, doc_id {ids}, key string, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string, start long, stop long, kind string, value string, patterns array<string>"

    def make():
        def run(batch: pa.RecordBatch) -> pa.RecordBatch:
            ids = batch.column(0).to_pylist()
            rows = []
            done = set()
            for i, t in zip(ids, strings(batch.column(1))):
                base = base_spans(t)
                found = mentions(t)
                key = hashlib.md5(t.encode("utf-8", "surrogatepass")).hexdigest() if found else None
                spans = joined(base)
                rows.append(("d", i, key, *(sum(k == kind for *_, k in base) for kind in KINDS), hashlib.sha256(spans.encode()).hexdigest(), spans, None, None, None, None, None))
                if key not in done:  # a copy in the same batch says nothing new
                    done.add(key)
                    rows += [("m", None, key, None, None, None, None, None, None, s, e, kind, hashlib.md5(t[s:e].encode("utf-8", "surrogatepass")).hexdigest(), p) for s, e, kind, p in found]
            kinds = [pa.string(), batch.column(0).type, pa.string(), *[pa.int64()] * 4, pa.string(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.list_(pa.string())]
            names = [x.split()[0] for x in schema.split(", ")]
            return batch_of(pa.schema(list(zip(names, kinds))), *map(list, zip(*rows)))

        return run

    return arrow_map(docs, make, schema)


def score_graph(links: DataFrame, scratch: Scratch, rounds: int = 3, least: int = 5, trust: float = 0.7) -> DataFrame:
    """(pattern, kind, score) of trusted patterns. links: distinct (pattern, value, kind), kind null for unknown values.

    A pattern's score for a kind is (mass of its instances of that kind) / (instances + 1), if it has at least
    `least` different instances with mass. An unknown instance takes 1 - prod(1 - score) over its trusted patterns
    and feeds the next round. All sums combine before the shuffle, so a common pattern is no hot spot.
    """
    known = links.where("kind is not null").select("pattern", "value", "kind", F.lit(1.0).alias("mass"))
    total = links.groupBy("pattern").agg(F.count_distinct("value").alias("n"))
    total = scratch.save(total)
    mass, trusted = known, None
    for _ in range(rounds):
        scored = mass.groupBy("pattern", "kind").agg(F.sum("mass").alias("m"), F.count(F.lit(1)).alias("c")).join(total, "pattern")
        scored = scored.select("pattern", "kind", (F.col("m") / (F.col("n") + 1)).alias("score"), "c").where((F.col("c") >= least) & (F.col("score") >= trust))
        trusted = scratch.save(scored.select("pattern", "kind", "score"))
        unseen = links.where("kind is null").select("pattern", "value").join(trusted, "pattern")
        found = unseen.groupBy("value", "kind").agg((1 - F.exp(F.sum(F.log(F.greatest(1 - F.col("score"), F.lit(1e-9)))))).alias("mass"))
        again = scratch.save(links.where("kind is null").select("pattern", "value").join(found, "value").select("pattern", "value", "kind", "mass"))
        mass = known.union(again)
    return trusted


def find_personal_data(spark: SparkSession, docs: DataFrame, doc_id: str = "doc_id", text: str = "text", **how) -> DataFrame:
    """Per row: counts of base kinds, digest of base spans, all spans (added ones have kind 'ctx_' + kind).

    Null texts count as empty. Equal texts get equal rows; repeated rows and null ids keep their rows. Other
    columns are ignored. Texts are scanned whole. An empty table gives no rows.
    """
    scratch = Scratch(spark, "personal")
    rows = scratch.save(gather(docs.select(docs[doc_id].alias("doc_id"), docs[text].cast("string").alias("text"))))
    m = rows.where("row = 'm'")
    links = scratch.save(m.select(F.explode("patterns").alias("pattern"), "value", "kind").distinct())
    trusted = score_graph(links, scratch, **how)
    unseen = m.where("kind is null").select("key", "start", "stop", F.explode("patterns").alias("pattern"))
    added = unseen.join(trusted, "pattern").groupBy("key", "start", "stop").agg(F.max_by("kind", F.struct("score", "kind")).alias("kind"))
    added = added.groupBy("key").agg(F.collect_list(F.struct("start", "stop", F.concat(F.lit("ctx_"), F.col("kind")).alias("kind"))).alias("more"))
    added = scratch.save(added)
    d = rows.where("row = 'd'").select("doc_id", "key", "n_email", "n_ip", "n_card", "n_phone", "base_sha256", "spans")
    out = d.join(added, "key", "left")
    return out.select("doc_id", "n_email", "n_ip", "n_card", "n_phone", "base_sha256", merged(F.col("spans"), F.col("more")).alias("spans"))


def merged(spans, more):
    """Base spans and added ones as one list by start, then kind as listed (added kinds last), then end."""
    part = lambda x, i: F.element_at(F.split(x, ":"), i)
    ranks = F.create_map(*[F.lit(v) for i, k in enumerate(KINDS) for v in (k, i)])
    base = F.transform(F.filter(F.split(spans, ","), lambda x: x != ""), lambda x: F.struct(part(x, 2).cast("long").alias("s"), F.coalesce(ranks[part(x, 1)], F.lit(9)).alias("r"), part(x, 3).cast("long").alias("e"), part(x, 1).alias("k")))
    new = F.transform(F.coalesce(more, F.array()), lambda x: F.struct(x["start"].alias("s"), F.lit(9).alias("r"), x["stop"].alias("e"), x["kind"].alias("k")))
    text = F.transform(F.array_sort(F.concat(base, new)), lambda x: F.concat_ws(":", x["k"], x["s"].cast("string"), x["e"].cast("string")))
    return F.when(more.isNull(), spans).otherwise(F.concat_ws(",", text))
