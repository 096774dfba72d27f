import random

import pytest

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


def sentence(rng, n):
    return " ".join("".join(rng.choice("abcdeé") for _ in range(rng.randint(2, 7))) for _ in range(n))


@pytest.fixture(scope="session")
def texts():
    """Texts with copies, near copies, shared passages, repeated lines, and odd cases."""
    rng = random.Random(7)
    base = [sentence(rng, rng.randint(30, 120)) for _ in range(12)]
    passage, lines = sentence(rng, 60), "\n".join(sentence(rng, 8) for _ in range(12))
    out = [*base, base[0], base[0], base[1].upper()]
    for i in range(8):  # near copies, linked in chains
        w = base[2].split()
        for _ in range(i % 4 + 1):
            w[rng.randrange(len(w))] = f"x{i}"
        out.append(" ".join(w))
    out += [f"{sentence(rng, 20)} {passage} {sentence(rng, 20)}" for _ in range(4)]
    out += [f"{sentence(rng, 6)}\n{lines}\n{sentence(rng, 6)}" for _ in range(4)]
    out += ["a b " * 60, "\n".join(["same line here"] * 40), " ".join(["###"] * 80), "", " \n\t ", None, "one", "one two", "ONE TWO", "日本語 テキスト　ここ ▁ <|endoftext|> x  y"]
    out += [" ".join(sentence(rng, 1) for _ in range(4000))]
    return out


@pytest.fixture(scope="session")
def docs(spark, texts):
    rows = [(i, t, "en", "s", len(t) if t is not None else None) for i, t in enumerate(texts)]
    return spark.createDataFrame(rows, SCHEMA).repartition(3)


@pytest.fixture(scope="session")
def odd(spark, texts):
    """Null ids, repeated rows, and columns whose names operators use themselves."""
    rows = [(i if i % 5 else None, t, "q", i, None, "row") for i, t in enumerate(texts)] + [(3, texts[3], "q", 3, None, "row")] * 2
    return spark.createDataFrame(rows, "doc_id long, text string, q_n_words string, spans int, h long, k_id string").repartition(2)


@pytest.fixture(scope="session")
def none(spark):
    return spark.createDataFrame([], SCHEMA)
