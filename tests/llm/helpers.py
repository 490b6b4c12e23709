"""Small tables with the awkward cases every operator has to stand: nulls, empties, repeats, long texts, clashing columns."""

from __future__ import annotations

WORDS = "the of red fox runs over green hills and sees blue water near old stones while quiet wind moves".split()


def prose(n: int, seed: int) -> str:
    import random

    r = random.Random(seed)
    return " ".join(r.choice(WORDS) for _ in range(n))


def documents(spark, rows: list[tuple]):
    """(doc_id, text, lang, source, n_chars) from (doc_id, text[, lang, source]); extra columns clash with inner names."""
    full = [(r[0], r[1], *(r[2:] if len(r) > 2 else ("en", "src0"))) for r in rows]
    df = spark.createDataFrame(full, "doc_id long, text string, lang string, source string")
    return df.selectExpr("*", "cast(length(text) as long) AS n_chars")


AWKWARD = [(1, None), (2, ""), (3, "   \n\t "), (4, "x"), (5, prose(40, 1)), (6, prose(40, 1)), (7, prose(40, 2)), (None, prose(40, 3)), (8, "é" * 3000 + " " + prose(3000, 4)), (9, prose(40, 1)), (9, prose(40, 1)), (10, "...!!!")]


def awkward(spark):
    """With columns named like the operators' own results."""
    return documents(spark, AWKWARD).selectExpr("*", "'a' AS score", "'b' AS spans", "'c' AS fp", "1 AS length", "2 AS tokens", "3 AS start", "'d' AS kind")


def empty(spark):
    return documents(spark, [(1, "x")]).where("false")
