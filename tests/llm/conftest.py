import random

import pytest
from llm_cases import TYPES, frame, prose

@pytest.fixture(scope="session")
def texts():
    """Awkward texts: null, empty, blank, short, very long, repeats, near copies, shared passages, other alphabets."""
    rng = random.Random(5)
    base, passage = prose(rng, 120), prose(rng, 40)
    out = [None, "", "  \n\t ", "one", "one", "a b c d", "a b c d", "A B C D", "a b c d e", base, base, base.upper(), base + " tail"]
    words = base.split()
    for i in range(12):  # near copies
        copy = list(words)
        for _ in range(1 + i // 3):
            copy[rng.randrange(len(copy))] = f"changed{i}"
        out.append(" ".join(copy))
    for i in range(8):  # documents that share a passage
        out.append(prose(rng, 30 + i) + " " + passage + " " + prose(rng, 20))
    out += ["ab " * 300, "x" * 900, "x" * 450, "éà ü ß — 中文 " * 40, "éà ü ß — 中文 " * 41, prose(rng, 4000), passage * 3]
    out += [prose(rng, rng.randrange(5, 80)) for _ in range(25)]
    return out


@pytest.fixture(scope="session")
def docs(spark, texts):
    return frame(spark, texts).repartition(3).cache()


@pytest.fixture(scope="session")
def empty(spark):
    return spark.createDataFrame([], TYPES)


@pytest.fixture(scope="session")
def null_ids(spark):
    """Rows without an id, and rows that repeat."""
    rng = random.Random(9)
    base = prose(rng, 60)
    return frame(spark, [base, base, base, None, base], [None, 3, 3, None, 4])
