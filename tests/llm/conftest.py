import random

import pytest


def prose(rnd, n, letters="aeiou"):
    return " ".join("".join(rnd.choice("bcdfglmnprst") + rnd.choice(letters) for _ in range(rnd.randint(1, 4))) for _ in range(n))


@pytest.fixture(scope="session")
def texts():
    """Texts with copies, near copies, shared passages, blanks of all kinds, special strings, and long and empty ones."""
    rnd = random.Random(11)
    out = [prose(rnd, rnd.randint(30, 220)) for _ in range(40)]
    shared = prose(rnd, 70)
    out += [prose(rnd, 60) + " " + shared + " " + prose(rnd, 40) for _ in range(6)]
    out += [out[0], out[0], out[1] + " more", out[2].replace(" ", "  ", 3), shared + " " + shared, "ab " * 200, "x" * 700]
    words = out[3].split()
    words[50 % len(words)] = "changed"
    out += [" ".join(words), None, "", " ", "one", "two words", "\n\t ", "<|endoftext|> a<|endoftext|>b  c", "it's 12% ½ ñandú 日本語 \x85\xa0z", "é" * 60 + shared[:150]]
    return out


@pytest.fixture(scope="session")
def docs(spark, texts):
    """The texts as documents, with columns whose names operators use themselves."""
    rows = [(i, t, "ab"[i % 2], "s", None, 1, "k") for i, t in enumerate(texts)]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, n long, node string").repartition(3).cache()


@pytest.fixture(scope="session")
def empty(docs):
    return docs.where("false")
