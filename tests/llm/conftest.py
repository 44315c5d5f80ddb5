import random

import pytest

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, kept string, n_words long"


def words(rng, n, vocabulary=400):
    return [f"w{int(rng.random() ** 2 * vocabulary)}" for _ in range(n)]


def corpus(seed=1, n=60):
    """Documents with exact copies, near copies, shared passages, very short, empty, null and long texts."""
    rng = random.Random(seed)
    passage = " ".join(words(rng, 90))
    out = []
    for i in range(n):
        text = " ".join(words(rng, rng.choice([3, 30, 120, 200])))
        if i % 7 == 3:
            text = out[i - 3] or ""
        elif i % 7 == 5:
            w = (out[i - 5] or "x").split()
            w[rng.randrange(len(w))] = "changed"
            text = " ".join(w)
        elif i % 11 == 4:
            text = text + "\n" + passage + "\t" + " ".join(words(rng, 20))
        out.append(text)
    out[5], out[6], out[12] = None, "", "  \n "
    out[20] = " ".join(words(rng, 4000))
    out[21] = "é" * 300 + " ñandú " + "é" * 300
    out[22] = "é" * 280
    return out


@pytest.fixture(scope="session")
def texts():
    return dict(enumerate(corpus()))


@pytest.fixture(scope="session")
def docs(spark, texts):
    rows = [(i, t, ["en", "fr"][i % 2], "s", None, "clash", 7) for i, t in texts.items()]
    return spark.createDataFrame(rows, SCHEMA).repartition(3).persist()


@pytest.fixture(scope="session")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)
