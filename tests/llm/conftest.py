"""A small corpus with every awkward row, and brute-force helpers."""

import random

import pytest

DOC = "doc_id long, text string, lang string, source string, n_chars long, doc string, tag int, kept string, score string, n int, row string, bucket string"


def _prose(rng, n):
    return " ".join("".join(rng.choice(["th", "er", "on", "an", "re", "ti", "é", "ß"]) for _ in range(rng.randint(1, 4))) for _ in range(n))


@pytest.fixture(scope="session")
def corpus():
    """(doc_id, text, lang, source): nulls everywhere, empty and long texts, copies, near copies, shared passages."""
    rng = random.Random(4)
    base, passage = _prose(rng, 120), _prose(rng, 60)
    words = base.split()
    texts = [base] * 5 + [" ".join(words[:k] + ["changed"] + words[k + 1 :]) for k in (3, 50, 119)] + [base.upper()]
    texts += [f"{_prose(rng, 20)}\n{passage}\n{_prose(rng, 30)}" for _ in range(6)]
    texts += [None, "", " ", "\n\t ", "a", "ab cd", "x" * 450, "ab" * 300, "é" * 260, "日本語 テキスト 😀 " * 30, _prose(rng, 6000), "1234 !! ??", "word " * 200]
    texts += [_prose(rng, rng.randint(1, 90)) for _ in range(12)]
    rows = [(i * 3, t, ("en", "de", None)[i % 3], ("hot", "hot", None, "b")[i % 4]) for i, t in enumerate(texts)]
    rng.shuffle(rows)
    return rows


def frame(spark, rows):
    """Documents with clashing extra columns."""
    return spark.createDataFrame([(i, t, lang, source, None if t is None else len(t), "d", 7, "k", "s", 1, "r", None) for i, t, lang, source in rows], DOC)


@pytest.fixture(scope="session")
def docs(spark, corpus):
    return frame(spark, corpus).repartition(3).cache()


@pytest.fixture(scope="session")
def odd_docs(spark, corpus):
    """The corpus with a row given twice, an id given two texts, and rows without an id."""
    first = corpus[0]
    return frame(spark, [*corpus, first, (first[0], "another text of the same id", "en", "b"), (None, "text without an id", "en", None), (None, None, None, None), (None, "text without an id", "en", None)]).repartition(3).cache()


@pytest.fixture(scope="session")
def no_docs(spark):
    return frame(spark, [])
