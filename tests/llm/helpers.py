"""Documents for the corpus operators' tests, odd cases included."""

from __future__ import annotations

import random

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
WORDS = "river stone market garden winter letter bridge forest silver window morning paper captain island music history kitchen engine summer valley".split()


def prose(seed: int, n: int = 60) -> str:
    rnd = random.Random(seed)
    words = [rnd.choice(WORDS) + rnd.choice(["", "s", "ed", "er"]) if rnd.random() < 0.6 else rnd.choice("the of and to in is that for it as was with".split()) for _ in range(n)]
    return " ".join(words).capitalize() + "."


def odd_rows() -> list[tuple]:
    """Nulls in every column, empty and very long texts, ties, repeated rows."""
    long_text = "\n".join(prose(k, 400) for k in range(400))
    return [
        (1, None, "en", "a", None), (2, "", "en", "a", 0), (3, " \n\t ", None, None, 4), (None, prose(5), "en", "b", 1), (4, "word", "xx", "b", 4),
        (5, prose(1), "en", "a", 9), (5, prose(1), "en", "a", 9), (6, prose(1), "de", "c", 9), (7, long_text, "en", "a", len(long_text)), (8, "é " * 30 + "😀 中文", "fr", "a", 66),
        (9, "x" * 100_000, "en", "a", 100_000),
    ]


def docs(spark, rows):
    return spark.createDataFrame(rows, SCHEMA)


def with_clashes(df):
    """The same rows with extra columns whose names operators use inside."""
    from pyspark.sql import functions as F

    for name in ("fp", "d0_", "t_", "lang_", "shard", "place_", "free", "block_", "row_", "kept_", "words_", "length", "piece"):
        df = df.withColumn(name, F.lit("clash"))
    return df


def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def by_id(df, key: str = "doc_id") -> dict:
    return {r[key]: r for r in df.collect()}
