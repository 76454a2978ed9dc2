import random

import pytest

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


def corpus(seed: int = 0) -> list[tuple]:
    """Texts with copies, near copies, shared passages, nulls, blanks, a long text and repeated rows."""
    rng = random.Random(seed)
    vocab = ["the", "of", "and", "to", "in", "is"] + ["".join(rng.choice("abcdefgé") for _ in range(rng.randint(2, 8))) for _ in range(300)]
    line = lambda n: " ".join(rng.choice(vocab) for _ in range(n))
    text = lambda k: "\n".join(line(rng.randint(5, 14)) for _ in range(k))
    passage = text(6)
    base = [text(rng.randint(2, 14)) for _ in range(14)]
    out = base + base[:3]  # exact copies
    for b in base[3:7]:  # near copies: a word changed
        words = b.split(" ")
        words[len(words) // 2] = "zzz"
        out.append(" ".join(words))
    out += [text(3) + "\n" + passage + "\n" + text(2), passage, text(2) + "\n" + passage]
    out += [None, "", " \t\n ", "one", "two words", "x " * 60, "\n".join(["same line here"] * 8), text(250), "#" * 50 + " ### " * 80, "A\x0bB\x0cC\rD\xa0E F"]
    rows = [(i, t, "en", f"s{i % 3}" if i % 7 else None, None if t is None else len(t)) for i, t in enumerate(out)]
    return rows + [rows[2], (None, base[0], None, "s1", 5), (None, text(5), None, None, None)]


@pytest.fixture(scope="session")
def docs(spark):
    return spark.createDataFrame(corpus(), SCHEMA).repartition(3)


@pytest.fixture(scope="session")
def clash(docs):
    """The corpus with extra columns whose names the operators would like to use."""
    from pyspark.sql import functions as F

    names = ["n_words", "tokens", "kept", "_th", "copies", "N_LINES", "_mix_size", "body", "th", "node", "size"]
    return docs.withColumns({n: F.lit(7) for n in names})


@pytest.fixture(scope="session")
def none(spark):
    return spark.createDataFrame([], SCHEMA)
