from __future__ import annotations

import collections
import struct
import zlib

import helpers
from skewjoin import _tokenizer_assets
from tokenizers import Tokenizer

from skewjoin.llm import packing as K
from skewjoin.llm.common import table


def check(rows, limit=1024):
    held = collections.defaultdict(list)
    for r in rows:
        held[r.sequence_id].append((r.offset, r.length))
    for pieces in held.values():
        at = 0
        for offset, length in sorted(pieces):
            assert offset == at
            at += length
        assert at <= limit
    return len(held)


def test_ids_are_the_tokenizers(spark, sf):
    t = Tokenizer.from_file(_tokenizer_assets.path(K.VOCABULARY))
    e = K.Encoder()
    texts = [r.text for r in table(spark, sf, "documents").limit(60).collect()] + ["", " ", "\n\n x", "<|endoftext|>", "hello <|endoftext|> world<|endoftext|><|endoftext|>!", "<|endoftext", "日本 🙂 á", "it's  two", "x" * 5000]
    for text in texts:
        assert list(struct.unpack(f"<{len(e.ids(text)) // 4}I", e.ids(text))) == t.encode(text, add_special_tokens=False).ids


def test_special_strings_keep_their_ids_in_pieces(spark):
    t = Tokenizer.from_file(_tokenizer_assets.path(K.VOCABULARY))
    text = "hello <|endoftext|> world " * 300
    rows = sorted(K.pack(spark, helpers.documents(spark, [(1, text)]), with_ids=True).collect(), key=lambda r: r.piece)
    assert b"".join(bytes(r.ids) for r in rows) == struct.pack(f"<{len(ids := t.encode(text, add_special_tokens=False).ids) + 1}I", *ids, K.END)


def test_round_trip(spark):
    d = helpers.documents(spark, [(i, helpers.prose(n, i)) for i, n in enumerate((0, 1, 900, 1023, 1024, 1025, 5000))])
    rows = K.pack(spark, d, with_ids=True).collect()
    check(rows)
    e = K.Encoder()
    for doc in d.collect():
        own = sorted((r for r in rows if r.doc_id == doc.doc_id), key=lambda r: r.piece)
        assert b"".join(bytes(r.ids) for r in own) == e.ids(doc.text) + struct.pack("<I", K.END)
        assert [r.start for r in own] == [sum(x.length for x in own[:k]) for k in range(len(own))]
        assert all(zlib.crc32(bytes(r.ids)) == r.ids_crc32 and (r.piece == 0 or r.length == 1024) for r in own)


def test_close_to_the_bound(spark, sf):
    rows = K.pack(spark, table(spark, sf, "documents")).collect()
    assert check(rows) <= -(-sum(r.length for r in rows) // 1024) + 2


def test_plan_holds_the_histogram():
    counts = {1024: 7, 1000: 3, 512: 9, 400: 1000, 300: 2, 24: 50, 3: 5, 1: 100}
    total = collections.Counter()
    for held, n in K.plan(counts):
        assert sum(k * m for k, m in held.items()) <= 1024 and n > 0
        for k, m in held.items():
            total[k] += m * n
    assert total == counts
    uniform = {k: 5000 for k in range(1, 1024)}
    n = sum(r for _, r in K.plan(uniform))
    assert n <= 1.001 * sum(k * c for k, c in uniform.items()) / 1024 + 2
