import random

import pytest

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


def words(rng, n):
    return " ".join("".join(rng.choice("abcdefghijklmnopqrstuvwxyzé") for _ in range(rng.randint(1, 8))) for _ in range(n))


@pytest.fixture(scope="session")
def corpus():
    """Copies, near copies, shared passages, periodic lines, empty, null and short texts, ties and repeated rows."""
    rng = random.Random(3)
    passage = words(rng, 60)
    texts = [None, "", " \t\n", "one two", "One  TWO", "a b c d e", "x" * 5000]
    base = [words(rng, rng.randint(5, 300)) for _ in range(40)]
    texts += base
    texts += [base[0]] * 6 + [base[1].upper()]
    for i in range(12):
        w = base[2].split(" ")
        w[rng.randrange(len(w))] = "edit"
        texts.append(" ".join(w))
    for i in range(14):
        w = base[3].split(" ")
        for _ in range(i):
            w[rng.randrange(len(w))] = f"e{i}"
        texts.append(" ".join(w))
    texts += [words(rng, 20) + " " + passage + " " + words(rng, 30) for _ in range(10)]
    texts += ["Shti " * 300, words(rng, 10) + " Te" * 200, "é" * 400 + words(rng, 5) + "é" * 300]
    rows = [(i, t, ("en", "de", None)[i % 3], (None, "b", "a", "ü")[i % 4], None if i % 7 == 0 else len(t or "")) for i, t in enumerate(texts)]
    return rows


@pytest.fixture(scope="session")
def docs(spark, corpus):
    return spark.createDataFrame(corpus, SCHEMA).repartition(5)


@pytest.fixture(scope="session")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)
