import random

import pytest

SCHEMA = "doc_id bigint, text string, lang string, source string, n_chars bigint, n_words bigint, score double, size bigint, h string"


def make_rows(seed=3):
    """Documents with nulls, empty and long texts, copies, near copies, shared passages, repeated rows."""
    rng = random.Random(seed)
    vocab = ["".join(rng.choice("abcdeghilmnorstuvé") for _ in range(rng.randint(2, 7))) for _ in range(400)]
    words = lambda n: [rng.choice(vocab) for _ in range(n)]
    passage = words(60)
    texts = []
    for k in range(60):
        w = words(rng.choice([3, 12, 40, 120, 300]))
        if k % 7 == 0:
            w = w[: len(w) // 2] + passage + w[len(w) // 2 :]
        texts.append(" ".join(w))
    base = words(200)
    for k in range(8):  # near copies
        w = list(base)
        for _ in range(k):
            w[rng.randrange(200)] = "edit" + str(rng.randrange(99))
        texts.append(" ".join(w))
    texts += [texts[4], texts[4], texts[9], None, "", " \n\t ", "one", "x " * 3000, "The Same LINE\nThe Same LINE\nother"]
    texts.append(" ".join(words(5000)))
    rows = [(i, t, "en", None if i % 11 == 0 else f"s{i % 4}", 0, 1, 0.5, 9, "z") for i, t in enumerate(texts)]
    return rows + [rows[5], rows[5]]  # repeated rows


@pytest.fixture(scope="session")
def rows():
    return make_rows()


@pytest.fixture(scope="session")
def docs(spark, rows):
    return spark.createDataFrame(rows, SCHEMA).repartition(3).cache()


@pytest.fixture(scope="session")
def no_docs(spark):
    return spark.createDataFrame([], SCHEMA)
