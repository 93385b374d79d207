import random

import pytest

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, k long, gone string, n_lines string, h long, fp string"


def rows(texts, ids=None, lang="en"):
    ids = range(len(texts)) if ids is None else ids
    return [(i, t, lang, "src", len(t) if t is not None else None, 7, "g", "x", 1, "f") for i, t in zip(ids, texts, strict=True)]


@pytest.fixture(scope="session")
def make(spark):
    """Documents from texts, with further columns whose names clash with the operators' own."""
    return lambda texts, ids=None, **k: spark.createDataFrame(rows(texts, ids, **k), SCHEMA).repartition(3)


@pytest.fixture(scope="session")
def odd():
    """Null, empty, blank, repeated and very long texts."""
    rnd = random.Random(4)
    words = ["the", "Of", "and", "éa", "x1", "zeta", "mu,", "Ω", "end."]
    texts = [" ".join(rnd.choice(words) for _ in range(rnd.randint(1, 60))) for _ in range(25)]
    texts[7] = texts[3] + "\n" + texts[4] + "\n\n" + texts[5]
    return [*texts, None, "", "   \n\t ", "12 34", texts[0], texts[0], "a" * 5000, " ".join(texts) * 8, "line\n" * 50, "\x85nb\xa0sp \x0b tab"]
