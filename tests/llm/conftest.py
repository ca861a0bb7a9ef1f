import random

import pytest

WORDS = [a + b for a in ("ka", "lo", "mi", "nu", "re", "so", "ti", "vu") for b in ("la", "me", "ri", "to", "su", "pe")]


def prose(rng, n):
    return " ".join(rng.choice(WORDS) for _ in range(n))


@pytest.fixture(scope="session")
def corpus():
    """Rows with exact and near copies, shared passages, nulls, empties, blanks, one long text, repeated rows."""
    rng = random.Random(3)
    rows = [(i, prose(rng, rng.randint(1, 60)) + "\n" + prose(rng, rng.randint(3, 40))) for i in range(60)]
    passage = prose(rng, 60) + "\n" + prose(rng, 12) + "\n" + prose(rng, 40)
    rows += [(100 + i, prose(rng, 10) + "\n" + passage + "\n" + prose(rng, 10)) for i in range(5)]
    base = prose(rng, 100).split(" ")
    for i in range(8):
        w = list(base)
        w[10 * i] = "changed"
        rows.append((200 + i, " ".join(w)))
    rows += [(300, rows[3][1]), (301, rows[3][1]), (302, "One Two"), (303, "one two"), (304, "x"), (305, ""), (306, None), (307, "  \n\t "), (308, prose(rng, 5000)), (309, "ümlaut ▁ 日本語🙂 <s> tail"), (310, "a  b \n c")]
    rows += [rows[5], (None, "no id here"), (None, None)]
    return rows


@pytest.fixture(scope="session")
def docs(spark, corpus):
    """With columns whose names the operators use themselves."""
    rows = [(i, t, "en", 1, 2, 3.0, i) for i, t in corpus]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, n long, rep long, score double, component_id long").repartition(3)
