"""Secret scanning: Aho-Corasick keyword prefilter, anchored expressions near hits, embedded checksums.

One automaton run over the text finds keywords of every detector. Only around a hit the detector's
anchored expression is tried, so a text without keywords costs one linear scan. Formats which embed a
checksum are reported only if it holds. Hex runs have no keyword; one linear expression finds them.
"""

from __future__ import annotations

import base64
import binascii
import hashlib
import json
import re
import string
import zlib

import ahocorasick
import pyarrow as pa
from pyspark.sql import DataFrame

from skewjoin.llm.common import arrow_map, batch_of, strings

BASE_KINDS = ("assign", "access", "hex")
ASSIGN_WORDS = ("password", "passwd", "secret", "token", "api_key", "apikey")
# "token" in any case: the Kelvin sign and the long s are no letters of these words, so ASCII folding is exact.
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I | re.A)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]{24,}")

DIGITS62 = string.digits + string.ascii_uppercase + string.ascii_lowercase


def base62_crc(body: str, check: str) -> bool:
    """The six base-62 digits after a body hold the CRC-32 of it."""
    n = 0
    for c in check:
        n = n * 62 + DIGITS62.index(c)
    return n == zlib.crc32(body.encode())


def _crc_token(m: re.Match) -> bool:
    return base62_crc(m[1], m[2])


def _json_header(m: re.Match) -> bool:
    """A signed web token's first part is base64url of a JSON object with an algorithm."""
    part = m[1]
    try:
        return "alg" in json.loads(base64.urlsafe_b64decode(part + "=" * (-len(part) % 4)))
    except (ValueError, binascii.Error, TypeError):
        return False


# Published token prefixes, with the expression that must match at the keyword and its check.
EXTRA: dict[str, tuple[tuple[str, ...], re.Pattern, object]] = {
    "crc_token": (("ghp_", "gho_", "ghu_", "ghs_", "ghr_", "npm_"), re.compile(r"(?:gh[pousr]|npm)_([A-Za-z0-9]{30})([A-Za-z0-9]{6})(?![A-Za-z0-9])"), _crc_token),
    "signed_token": (("eyJ",), re.compile(r"(eyJ[A-Za-z0-9_-]+)\.[A-Za-z0-9_-]+\.[A-Za-z0-9_-]+"), _json_header),
    "private_key": (("-----BEGIN ",), re.compile(r"-----BEGIN ([A-Z ]{0,30})PRIVATE KEY-----[A-Za-z0-9+/=\s]+-----END \1PRIVATE KEY-----"), None),
    "chat_token": (("xoxb-", "xoxp-", "xoxa-", "xoxr-", "xoxs-"), re.compile(r"xox[bpars]-[0-9]{8,14}-[A-Za-z0-9-]{10,}"), None),
}

def automaton() -> ahocorasick.Automaton:
    a = ahocorasick.Automaton()
    for kind, (words, _, _) in EXTRA.items():
        for w in words:
            a.add_word(w.lower(), (kind, len(w)))
    for w in ASSIGN_WORDS:
        a.add_word(w, ("assign", len(w)))
    a.add_word("akia", ("access", 4))
    a.make_automaton()
    return a


def _leftmost(text: str, starts: list[int], pattern: re.Pattern) -> list[re.Match]:
    """What finditer would give if a match can only start at one of these places."""
    out, free = [], 0
    for s in starts:
        if s >= free and (m := pattern.match(text, s)):
            out.append(m)
            free = m.end()
    return out


def scan(text: str, machine: ahocorasick.Automaton) -> tuple[list[tuple[int, int, str]], list[tuple[int, int, str]]]:
    """(base spans, spans that the method adds), each (start, end, kind) in code points, end exclusive."""
    near: dict[str, list[int]] = {}
    for end, (kind, n) in machine.iter(text.lower() if text.isascii() else text.encode().lower().decode()):
        near.setdefault(kind, []).append(end - n + 1)
    base = [(*m.span(), "assign") for m in _leftmost(text, sorted(near.pop("assign", ())), ASSIGN) if len(m[2]) >= 6]
    base += [(*m.span(), "access") for m in _leftmost(text, near.pop("access", ()), ACCESS) if len(m[0]) >= 20]
    base += [(*m.span(), "hex") for m in HEX.finditer(text)]
    more = [(*m.span(), kind) for kind, starts in near.items() for m in _leftmost(text, sorted(starts), EXTRA[kind][1]) if EXTRA[kind][2] is None or EXTRA[kind][2](m)]
    return base, more


def brute_force(text: str) -> list[tuple[int, int, str]]:
    """Base spans by the plain expressions over the whole text: what scan() is held against."""
    out = [(*m.span(), "assign") for m in ASSIGN.finditer(text) if len(m[2]) >= 6]
    out += [(*m.span(), "access") for m in ACCESS.finditer(text) if len(m[0]) >= 20]
    return out + [(*m.span(), "hex") for m in re.finditer(r"[0-9a-f]+", text) if len(m[0]) >= 24]


def joined(spans: list[tuple[int, int, str]], order: tuple[str, ...]) -> str:
    rank = {k: i for i, k in enumerate(order)}
    return ",".join(f"{k}:{s}:{e}" for s, e, k in sorted(spans, key=lambda x: (x[0], rank[x[2]], x[1])))


ORDER = BASE_KINDS + tuple(EXTRA)


def find_secrets(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """Per row: counts of base kinds, digest of base spans, all spans.

    A null text counts as empty (no spans, digest of the empty string). Rows with equal or null ids each
    keep their row. Other columns are ignored. Texts of any length are scanned whole.
    """
    ids = docs.schema[doc_id].dataType.simpleString()
    schema = f"doc_id {ids}, n_assign long, n_access long, n_hex long, base_sha256 string, spans string"

    def make():
        machine = automaton()

        def run(batch: pa.RecordBatch) -> pa.RecordBatch:
            rows = []
            for t in strings(batch.column(1)):
                base, more = scan(t, machine)
                n = [sum(k == kind for _, _, k in base) for kind in BASE_KINDS]
                rows.append((*n, hashlib.sha256(joined(base, ORDER).encode()).hexdigest(), joined(base + more, ORDER)))
            return batch_of(pa.schema([("doc_id", batch.column(0).type), ("n_assign", pa.int64()), ("n_access", pa.int64()), ("n_hex", pa.int64()), ("base_sha256", pa.string()), ("spans", pa.string())]), batch.column(0), *(list(c) for c in zip(*rows)))

        return run

    return arrow_map(docs.select(docs[doc_id], docs[text].cast("string")), make, schema)


def redact(docs: DataFrame, text: str = "text", mark: str = "[{kind}]") -> DataFrame:
    """All columns of docs, with each secret in `text` replaced by its mark; overlapping spans become one mark.

    Null and empty texts stay as they are. Repeated rows stay, equal texts get equal results, texts are read whole, and
    an empty table gives no rows. If there is an n_chars column it is counted anew for changed texts.
    """
    names = docs.columns
    at = names.index(text)
    length = names.index("n_chars") if "n_chars" in names else None

    def make():
        machine = automaton()

        def run(batch: pa.RecordBatch) -> pa.RecordBatch:
            texts = batch.column(at).to_pylist()
            sizes = batch.column(length).to_pylist() if length is not None else []
            for i, t in enumerate(texts):
                if not t:
                    continue
                base, more = scan(t, machine)
                if not (base or more):
                    continue
                out, free = [], 0
                for s, e, kind in sorted(base + more, key=lambda x: (x[0], -x[1])):
                    if s >= free:
                        out += [t[free:s], mark.format(kind=kind)]
                    free = max(free, e)
                texts[i] = "".join([*out, t[free:]])
                if length is not None:
                    sizes[i] = len(texts[i])
            columns = list(batch.columns)
            columns[at] = pa.array(texts, pa.string())
            if length is not None:
                columns[length] = pa.array(sizes, batch.column(length).type)
            return pa.RecordBatch.from_arrays(columns, names=batch.schema.names)

        return run

    return arrow_map(docs, make, docs.schema)
