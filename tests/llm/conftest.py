import random

import pytest

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, key long, kept string, row long, h long, node long, n_tokens long, redacted string, score double"


def made(spark, rows):
    """documents of (doc_id, text), with extra columns whose names operators use themselves."""
    full = [(i, t, "en" if i is not None and i % 2 else "de", "src0", None if t is None else len(t), 1, "k", 2, 3, 4, 5, "r", 0.5) for i, t in rows]
    return spark.createDataFrame(full, SCHEMA)


@pytest.fixture(scope="session")
def nasty():
    """Nulls, empty and blank texts, repeated rows and ids, ties, odd characters, one long text."""
    rng = random.Random(3)
    word = lambda: "".join(rng.choice("aeinorst") for _ in range(rng.randint(1, 7)))
    long_text = " ".join(word() for _ in range(60_000))
    body = " ".join(word() for _ in range(120))
    return [(0, None), (1, ""), (2, "  \n\t "), (3, body), (3, body), (4, body), (5, body + " more"), (None, "no id here"), (None, None), (6, long_text), (7, "é ß　中文 😀 <|endoftext|> x"), (8, "123 456"), (9, "one"), (9, "another text under one id"), (10, "one"), (11, "\x00\x01 zero byte"), (12, "A" * 3000), (13, "ab " * 900)]


@pytest.fixture
def docs(spark, nasty):
    return made(spark, nasty)


@pytest.fixture
def none(spark):
    return made(spark, []).limit(0)
