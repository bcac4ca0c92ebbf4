import random

import pytest


@pytest.fixture(scope="session")
def texts():
    """A small corpus with copies, near copies, shared passages, hot lines and odd texts."""
    rng = random.Random(4)
    words = [f"w{i:03d}" for i in range(400)]
    pick = lambda n: [rng.choice(words) for _ in range(n)]
    passage, line = " ".join(pick(70)), "One common line of seven words."
    out = {}
    for i in range(60):
        out[i] = "\n".join([" ".join(pick(rng.randint(5, 60))) for _ in range(rng.randint(1, 6))])
    for i in range(60, 75):
        out[i] = out[i - 60]
    for i in range(75, 95):
        w = out[5].split(" ")
        for _ in range(rng.randint(0, 6)):
            w[rng.randrange(len(w))] = rng.choice(words)
        out[i] = " ".join(w)
    for i in range(95, 110):
        out[i] = " ".join(pick(30)) + "\n" + passage + "\n" + " ".join(pick(rng.randint(1, 90)))
    for i in range(110, 125):
        out[i] = line + "\n" + " ".join(pick(40)) + "\n" + line
    odd = [None, "", " \t\n", "one", "Two words", "\n\n\n", "é à \x0b ü", "A" * 3000, " ".join(["same"] * 500), "x\r\ny\r\nz", "<|endoftext|> literal <|startoftext|>x", "İstanbul ﬁ é  nbsp"]
    for i, t in enumerate(odd):
        out[130 + i] = t
    return out


@pytest.fixture(scope="session")
def docs(spark, texts):
    rows = [(i, t, "src0" if i % 3 else "src1", "en", -1, "clash") for i, t in texts.items()]
    return spark.createDataFrame(rows, "doc_id long, text string, source string, lang string, n_words int, __extra string").repartition(5)


@pytest.fixture(scope="session")
def nothing(docs):
    return docs.limit(0)
