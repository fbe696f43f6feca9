import random

import pytest

ODD = [
    "", " ", "  a  b ", "a", "\n\n x\t y z \x1c q", "<|endoftext|>", "x <|endoftext|> y<|endoftext|>", "don't we'll I'M 12 345 ½ ²x", "日本語 と 🙂🙂 é", "▁▁ a ▁b", "<s> hi </s> <unk> <0x0A>",
    "!!!??? --- ...", "ÀÉ ß ŒUVRE", "a" * 3000, "ab " * 500, "​ ﻿   x　y", "  ", "\r\n\r\n a\r\n", "tish.\nIt&&& henter$$$",
]


@pytest.fixture(scope="session")
def odd_texts():
    rng = random.Random(7)
    letters = "abc  éß日\n\t's12!?<>|🙂 ▁"
    return ODD + ["".join(rng.choice(letters) for _ in range(rng.randrange(40))) for _ in range(400)]


@pytest.fixture(scope="session")
def odd_docs(spark, odd_texts):
    rows = [(i * 3, t, "x") for i, t in enumerate(odd_texts)] + [(5000, None, None), (3, odd_texts[1], "x"), (3, odd_texts[1], "x"), (None, "no id", "y")]
    return spark.createDataFrame(rows, "doc_id long, text string, n_tokens string").repartition(5)


@pytest.fixture(scope="session")
def no_docs(spark):
    return spark.createDataFrame([], "doc_id long, text string, lang string, source string, n_chars long")
