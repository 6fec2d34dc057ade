"""Small tables with the awkward rows that every operator has to take."""

from __future__ import annotations

import re

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
LONG = "word salad " * 30_000


def rows() -> list[tuple]:
    prose = "the quick brown fox jumps over the lazy dog and runs away from the old barn near the river bank"
    return [
        (1, prose, "en", "a", 10),
        (2, prose, "en", "a", 10),
        (2, prose, "en", "a", 10),
        (3, "", "en", None, 0),
        (4, None, None, "b", None),
        (None, "no key here but words", None, "b", 3),
        (5, "   \t\n ", "fr", "c", 5),
        (6, LONG, "en", "a", len(LONG)),
        (7, "Ünïcode 日本語 テキスト 🙂 ß", "de", "zz", 5),
        (8, "1234 5678 -- !!", "en", "c", 4),
        (9, prose.upper() + " EXTRA", "en", "b", 1),
    ]


def table(spark, data=None, extra: bool = False):
    df = spark.createDataFrame(rows() if data is None else data, SCHEMA)
    if extra:
        for name in ("size", "target", "fp", "root", "score", "n_hit", "secrets", "n_bytes", "spans", "kept", "n_tokens", "licenses", "fingerprint", "codes", "key", "h", "at"):
            from pyspark.sql import functions as F

            df = df.withColumn(name, F.lit("clash"))
    return df


def words(text: str | None) -> list[str]:
    return re.findall(r"[^\x20\x09-\x0D]+", text or "")
