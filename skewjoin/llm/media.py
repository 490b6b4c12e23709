"""Media columns: store a payload losslessly, sniff stored bytes by signature, read back, carve what is embedded.

One Aho-Corasick automaton holds the magic bytes of all known formats. A hit is a candidate only: the format's
validator must confirm structure and lengths, which gives the true end of the object. The declared type is then
corrected, and objects inside a payload are carved out with their extents.
"""

from __future__ import annotations

import bisect
import functools
import hashlib
import json
import re
import struct
import zlib

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from skewjoin.llm.common import arrow_map, batch_of, strings

UNIT = 192
PAD = 32


def payload_of(text: str | None) -> tuple[bytes, int]:
    """UTF-8 bytes of a text, padded with byte 32 to a positive multiple of 192, and their count before."""
    raw = (text or "").encode()
    size = max(1, -(-len(raw) // UNIT)) * UNIT
    return raw.ljust(size, bytes([PAD])), len(raw)


def store_wave(payload: bytes, rate: int = 8000) -> bytes:
    """One channel of unsigned 8-bit samples; sizes over 4 GiB do not fit this container and raise."""
    body = payload + b"\0" * (len(payload) % 2)
    return b"".join((b"RIFF", struct.pack("<I", 36 + len(body)), b"WAVEfmt ", struct.pack("<IHHIIHH", 16, 1, 1, rate, rate, 1, 8), b"data", struct.pack("<I", len(payload)), body))


def check_wave(b: bytes, at: int) -> tuple[int, tuple[int, int]] | None:
    """End of a RIFF/WAVE object at `at`, and extent of its samples."""
    if b[at : at + 4] != b"RIFF" or b[at + 8 : at + 12] != b"WAVE":
        return None
    end = at + 8 + struct.unpack_from("<I", b, at + 4)[0]
    if end > len(b):
        return None
    p, samples, fmt = at + 12, None, False
    while p + 8 <= end:
        name, n = b[p : p + 4], struct.unpack_from("<I", b, p + 4)[0]
        if p + 8 + n > end:
            return None
        fmt |= name == b"fmt " and n >= 16
        if name == b"data":
            samples = (p + 8, p + 8 + n)
        p += 8 + n + n % 2
    return (end, samples) if fmt and samples else None


def check_png(b: bytes, at: int) -> tuple[int, None] | None:
    """Chunks with right lengths and CRCs from IHDR to IEND."""
    p, first = at + 8, True
    while p + 12 <= len(b):
        n = struct.unpack_from(">I", b, p)[0]
        if p + 12 + n > len(b) or first and b[p + 4 : p + 8] != b"IHDR" or zlib.crc32(b[p + 4 : p + 8 + n]) != struct.unpack_from(">I", b, p + 8 + n)[0]:
            return None
        if b[p + 4 : p + 8] == b"IEND":
            return p + 12, None
        p, first = p + 12 + n, False
    return None


def check_gif(b: bytes, at: int) -> tuple[int, None] | None:
    """Blocks up to the trailer."""
    if at + 13 > len(b):
        return None
    flags = b[at + 10]
    p = at + 13 + (3 * 2 ** ((flags & 7) + 1) if flags & 128 else 0)

    def blocks(p: int) -> int | None:
        while p < len(b):
            if b[p] == 0:
                return p + 1
            p += 1 + b[p]
        return None

    while p < len(b):
        if b[p] == 0x3B:
            return p + 1, None
        if b[p] == 0x21:
            p = blocks(p + 2)
        elif b[p] == 0x2C and p + 10 <= len(b):
            f = b[p + 9]
            p = blocks(p + 11 + (3 * 2 ** ((f & 7) + 1) if f & 128 else 0))
        else:
            return None
        if p is None:
            return None
    return None


def check_jpeg(b: bytes, at: int) -> tuple[int, None] | None:
    """Marker segments, then entropy-coded data up to the end marker."""
    p = at + 2
    while p + 4 <= len(b) and b[p] == 0xFF:
        mark = b[p + 1]
        if mark == 0xD9:
            return p + 2, None
        if mark == 0xDA:
            p += 2 + struct.unpack_from(">H", b, p + 2)[0]
            while (p := b.find(b"\xff", p)) >= 0 and p + 1 < len(b) and (b[p + 1] == 0 or 0xD0 <= b[p + 1] <= 0xD7):
                p += 2
            if p < 0:
                return None
            continue
        p += 2 + struct.unpack_from(">H", b, p + 2)[0]
    return (p + 2, None) if b[p : p + 2] == b"\xff\xd9" else None


def check_gzip(b: bytes, at: int) -> tuple[int, None] | None:
    try:
        d = zlib.decompressobj(31)
        rest = memoryview(b)[at:]
        while rest and not d.eof:
            d.decompress(rest, 1 << 20)
            rest = d.unconsumed_tail or d.unused_data * 0
        return (len(b) - len(d.unused_data), None) if d.eof else None
    except zlib.error:
        return None


class Ends:
    """End marks of one buffer, found in one pass when a validator first asks, however many starts there are."""

    def __init__(self, b: bytes):
        self.b = b

    @functools.cached_property
    def archives(self) -> dict[int, int]:
        """Start of an archive to its end, by the end records' own sizes; the first record after a start counts."""
        out: dict[int, int] = {}
        for m in re.finditer(rb"PK\x05\x06", self.b):
            if m.start() + 22 <= len(self.b):
                size, offset = struct.unpack_from("<II", self.b, m.start() + 12)
                out.setdefault(m.start() - size - offset, m.start() + 22 + struct.unpack_from("<H", self.b, m.start() + 20)[0])
        return out

    @functools.cached_property
    def marks(self) -> tuple[list[int], list[int]]:
        """Places of the end mark and of the cross-reference mark of documents."""
        return [m.start() for m in re.finditer(rb"%%EOF", self.b)], [m.start() for m in re.finditer(rb"startxref", self.b)]


def check_zip(b: bytes, at: int, ends: Ends | None = None) -> tuple[int, None] | None:
    """Up to the end record whose central directory lies where it says."""
    end = (ends or Ends(b)).archives.get(at)
    return (end, None) if end is not None else None


def check_pdf(b: bytes, at: int, ends: Ends | None = None) -> tuple[int, None] | None:
    """Up to the next end mark, if a cross-reference comes before it."""
    stops, references = (ends or Ends(b)).marks
    i, j = bisect.bisect_left(stops, at), bisect.bisect_left(references, at)
    return (stops[i] + 5, None) if i < len(stops) and j < len(references) and references[j] + 9 <= stops[i] else None


def check_bmp(b: bytes, at: int) -> tuple[int, None] | None:
    if at + 26 > len(b):
        return None
    size, zero, offset, header = struct.unpack_from("<IIII", b, at + 2)
    return (at + size, None) if zero == 0 and header in (12, 40, 52, 56, 108, 124) and 14 + header <= offset <= size and at + size <= len(b) else None


# Published magic bytes; name, validator.
FORMATS = {
    b"RIFF": ("wav", check_wave),
    b"\x89PNG\r\n\x1a\n": ("png", check_png),
    b"GIF87a": ("gif", check_gif),
    b"GIF89a": ("gif", check_gif),
    b"\xff\xd8\xff": ("jpeg", check_jpeg),
    b"\x1f\x8b\x08": ("gzip", check_gzip),
    b"PK\x03\x04": ("zip", check_zip),
    b"%PDF-": ("pdf", check_pdf),
    b"BM": ("bmp", check_bmp),
}


def automaton() -> ahocorasick.Automaton:
    """Over bytes read as Latin-1, one character for each byte."""
    a = ahocorasick.Automaton()
    for magic, (name, check) in FORMATS.items():
        a.add_word(magic.decode("latin-1"), (len(magic), name, check))
    a.make_automaton()
    return a


def sniff(stored: bytes, machine: ahocorasick.Automaton) -> list[tuple[int, int, str, tuple[int, int] | None]]:
    """Confirmed objects (start, end, type, extent of samples), outer ones before those inside."""
    found, ends = [], Ends(stored)
    for last, (n, name, check) in machine.iter(stored.decode("latin-1")):
        at = last - n + 1
        if ok := check(stored, at, ends) if check in (check_zip, check_pdf) else check(stored, at):
            found.append((at, ok[0], name, ok[1]))
    return found


def features(samples: np.ndarray) -> str:
    """Length, mean and standard deviation of the samples, sign changes around the mean, and entropy in millibits."""
    n = len(samples)
    counts = np.bincount(samples, minlength=256)
    mean = int(samples.sum(dtype=np.int64)) / n
    var = float((counts * (np.arange(256) - mean) ** 2).sum() / n)
    p = counts[counts > 0] / n
    above = samples > mean
    return f"n={n};mean={mean:.4f};sd={var**0.5:.4f};cross={int((above[1:] != above[:-1]).sum())};bits={int(round(-float((p * np.log2(p)).sum()) * 1000))}"


def media_columns(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", declared: str = "application/octet-stream", with_media: bool = False) -> DataFrame:
    """Stores each text as audio samples and reports on the stored bytes as they are read back.

    Null and empty texts give one unit of 192 padding bytes. Equal texts give equal rows. Long texts stay whole
    (up to 4 GiB). Other columns are ignored. `with_media` adds the stored bytes; `objects` lists what signature
    sniffing confirmed as JSON [type, start, end], the container first, carved objects after it.
    """
    ids = docs.schema[doc_id].dataType.simpleString()
    schema = f"doc_id {ids}, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string, declared_type string, media_type string, objects string" + ", media binary" * with_media
    kinds = [pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.string(), pa.string(), *[pa.binary()] * with_media]

    def make():
        machine = automaton()

        def row(t: str) -> tuple:
            payload, n = payload_of(t)
            stored = store_wave(payload)
            found = sniff(stored, machine)
            outer = next((x for x in found if x[0] == 0), None)
            if outer is None or outer[3] is None:
                raise ValueError("stored bytes do not read back")
            back = stored[outer[3][0] : outer[3][1]]
            return (
                n, len(back), hashlib.sha256(back).hexdigest(), zlib.crc32(back[-16:]), len(stored), hashlib.sha256(stored).hexdigest(),
                features(np.frombuffer(back, np.uint8)), declared, outer[2], json.dumps([[k, s, e] for s, e, k, _ in found]),
                *[stored] * with_media,
            )

        def run(batch: pa.RecordBatch) -> pa.RecordBatch:
            rows = list(zip(*map(row, strings(batch.column(1)))))
            names = ["doc_id", *(x.split()[0] for x in schema.split(", ")[1:])]
            return batch_of(pa.schema(list(zip(names, [batch.column(0).type, *kinds]))), batch.column(0), *map(list, rows))

        return run

    return arrow_map(docs.select(docs[doc_id], docs[text].cast("string")), make, schema)
