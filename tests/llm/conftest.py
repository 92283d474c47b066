import random
import sys
from pathlib import Path

import pytest

sys.path.insert(0, str(Path(__file__).parent))
sys.path.insert(0, str(Path(__file__).parents[2]))

SCHEMA = "doc_id long, text string, lang string, sets string, k long"


@pytest.fixture(scope="session")
def make(spark):
    """Documents with columns whose names clash with those that operators use."""

    def of(rows):
        return spark.createDataFrame([(i, t, "en", "x", 7) for i, t in rows], SCHEMA)

    return of


@pytest.fixture(scope="session")
def corpus():
    """Small texts: copies, near copies, long repeats, periodic and empty ones, nulls, shared passages."""
    rng = random.Random(4)
    words = ["".join(rng.choice("abcdefgh") for _ in range(rng.randint(1, 7))) for _ in range(300)]
    text = lambda n: " ".join(rng.choice(words) + ("\n" if rng.random() < 0.08 else "") for _ in range(n))
    base, passage = text(220), text(90)
    rows = [(0, base), (1, base), (2, base.replace(" ", " x", 3)), (3, ""), (4, None), (5, "a" * 1000), (6, "ab " * 300), (7, "one two"), (8, "One TWO"), (9, "   \n\t ")]
    rows += [(10 + k, text(80) + " " + passage + " " + text(60)) for k in range(6)]
    rows += [(30 + k, text(rng.randint(1, 300))) for k in range(20)]
    edited = base.split(" ")
    for k in range(8):
        edited[rng.randrange(len(edited))] = f"new{k}"
        rows.append((60 + k, " ".join(edited)))
    rows += [(80, "é" * 500 + passage), (81, "Straße +1 (555) 123-4567 x" * 30), (82, base[:410]), (83, passage), (84, passage + "!")]
    return rows
