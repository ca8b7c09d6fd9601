import sys
from pathlib import Path

import pytest

sys.path.insert(0, str(Path(__file__).parents[2]))

WORDS = "the of and to in is that for with was tree stone river cloud light house garden mountain window paper silver orange purple yellow table chair road bridge winter summer".split()
DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def sentence(rng, n):
    return " ".join(rng.choice(WORDS) + rng.choice(["", "", "", ",", "."]) for _ in range(n))


@pytest.fixture
def docs(spark):
    """Copies, near copies, shared passages, ties, nulls, empty and very long texts."""
    import random

    rng = random.Random(7)
    base = [sentence(rng, rng.randrange(30, 200)) for _ in range(25)]
    texts = list(base)
    texts += [base[0]] * 4 + [base[1].upper().lower()] + [base[0] + " end."]
    for t in base[:6]:
        w = t.split()
        w[len(w) // 2] = "changed"
        texts.append(" ".join(w))
        texts.append("intro words here " + t + "\nlast line")
    passage = sentence(rng, 60)
    texts += [sentence(rng, 20) + "\n" + passage + "\n" + sentence(rng, 15) for _ in range(6)]
    texts += [None, "", "   \n\t ", "one", "two words", "Ünï çödé ßtraße 漢字 test " * 3, "same same same " * 40, sentence(rng, 9000), "a\x0bb\x0cc\xa0d  e", "x<|endoftext|>y <|startoftext|> z"]
    rows = [(i * 3, t, "en", f"s{i % 3}", len(t or "")) for i, t in enumerate(texts)]
    rows.append(rows[2])
    return spark.createDataFrame(rows, DOCS).repartition(5)


@pytest.fixture
def no_docs(spark):
    return spark.createDataFrame([], DOCS)
