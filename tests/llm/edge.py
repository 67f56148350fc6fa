"""Small tables with every awkward row: nulls, empty and long texts, ties, repeated rows, clashing columns."""

import random

CLASHING = "h size bucket key g c n pos spans bands runs shard slot w line n_words d t a b pattern lines bits crc uses hits letters held_out kept one v root".split()
COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
_WORDS = [a + b for a in "ba be bi bo bu da de di do du ka ke ki ko ku la le li lo lu".split() for b in "n r s t m l".split()]


def prose(seed: int, n: int) -> str:
    r = random.Random(seed)
    return " ".join(r.choice(_WORDS) + (".\n" if r.random() < 0.1 else "") for _ in range(n))


def edge_rows() -> list[tuple]:
    long = prose(1, 30_000)
    shared = prose(2, 90)
    base = prose(3, 120)
    near = base.split(" ")
    near[5] = "changed"
    rows = [
        (1, None, None, None, None), (2, "", "en", "s1", 0), (3, "   \n\t \n", "en", None, 5), (4, long, "de", "s1", None), (5, shared + "\n" + prose(4, 60), "en", "s2", 1), (6, prose(5, 60) + "\n" + shared, None, "s2", 2),
        (7, base, "fr", "s3", 3), (8, base, "fr", "s3", 3), (8, base, "fr", "s3", 3), (9, " ".join(near), "fr", "s1", 4), (10, base, "fr", None, 3), (11, "one two\nONE TWO  \n one two\nthree", "en", "s1", 6), (11, "Other words with this id\nThe same long line here", "en", "s1", 7),
        (12, "the same LONG line here\nMIT License mit license\nreleased under the GNU General Public License, version 3", "es", "s2", 8), (None, "The same long line here\nwithout an id", "es", "s2", 9), (13, "ä" * 500 + "😀" + "日本語 " * 50, "xx", "ü", 10),
        (14, "x" * 1200, None, "s1", 11), (15, "ab " * 700, "en", "s1", 12), (16, None, "en", "s1", 13), (16, None, "en", "s1", 13), (17, "<|endoftext|> don't we'll 'tis  it's\n\n\n", "en", "s2", 14), (18, "licensed under the Apache License, Version 2.0", "en", "s2", 15),
    ]
    return rows


def table(spark, rows, clash: bool = True):
    from pyspark.sql import functions as F

    df = spark.createDataFrame(rows, SCHEMA)
    return df.select("*", *[F.lit(7).alias(c) for c in CLASHING if c not in COLUMNS]) if clash else df


def empty(spark):
    return table(spark, [])
