from __future__ import annotations

import random

import pytest

SF = "/root/testdata/sf0.001"
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, digest string, rep long, kept string, _id long, size int"


def odd_texts() -> list[str | None]:
    """Nulls, nothing, white space, one word, very long words and texts, ties, and odd characters."""
    rng = random.Random(7)
    words = ["alpha", "beta", "gamma", "delta", "Omega", "straße", "éa", "naïve", "x1", "don't"]
    long = " ".join(rng.choice(words) + str(rng.randrange(500)) for _ in range(20_000))
    return [
        None, "", " ", "\n\t \x0b\x0c\r", "word", "two words", "x" * 120_000, long, long + " end", "a b c d e f g h", "a b c d e f g h", "a  b\n\nc \td", "\x1c a\x85b c　d", "日本語 テスト 🙂🙂", "12 34 !! ??",
        "A B C D E F G H", "\x00zero", "<|endoftext|> <|im_start|>", "İſK token", "trail ", " lead",
    ]


@pytest.fixture(scope="session")
def odd_rows():
    rows = [(i, t, "en" if i % 3 else None, f"s{i % 2}" if i % 5 else None, None, "clash", i, "clash", -i, 1) for i, t in enumerate(odd_texts())]
    # a repeated row, and one without an id
    return [*rows, rows[9], (None, "a b c d e f g h", "fr", "s1", 3, None, None, None, None, None)]


@pytest.fixture(scope="session")
def odd_docs(spark, odd_rows):
    return spark.createDataFrame(odd_rows, SCHEMA).repartition(3)


@pytest.fixture(scope="session")
def no_docs(spark):
    return spark.createDataFrame([], SCHEMA)


@pytest.fixture(scope="session")
def small_docs(spark):
    return spark.read.parquet(f"{SF}/documents.parquet")
