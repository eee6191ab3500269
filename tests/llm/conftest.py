import random
import sys
from pathlib import Path

import pytest

sys.path.insert(0, str(Path(__file__).resolve().parent))

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


def prose(rng, n):
    return " ".join("".join(rng.choice(["an", "be", "the", "in", "ou", "ti", "er"]) for _ in range(rng.randint(1, 4))) for _ in range(n))


@pytest.fixture(scope="session")
def odd_rows():
    """Nulls in every column, empty and very long texts, copies, near copies, repeated rows, shared passages, clashing words."""
    rng = random.Random(3)
    passage, base = prose(rng, 70), prose(rng, 300)
    near = base.split()
    near[150] = "changed"
    rows = [
        (1, base, "en", "a", 1), (2, base, "en", "a", 1), (3, " ".join(near), "de", None, None), (4, None, "en", "b", None), (5, "", None, "b", 0),
        (6, " \n\t ", "en", "b", 3), (7, prose(rng, 30) + "\n" + passage + " " + prose(rng, 40), "de", "b", 9), (8, prose(rng, 60) + " " + passage.replace(" ", "\n") + " " + prose(rng, 3), "en", "c", 9),
        (9, prose(rng, 49), "en", "c", 5), (10, "one two", "en", "c", 5), (11, "One  TWO", "en", "c", 5), (12, "a " * 400, "en", "c", 5), (13, "a " * 450, "en", "c", 5),
        (14, "x" * 5000 + " é日本 😀", "fr", "d", 5), (15, prose(rng, 260_000), "en", "d", 5), (16, "12 34 -- | =", "en", "d", 5), (17, "It's the MIT 'll <|endoftext|> don't", "en", None, 5),
        (None, base, "en", "a", 1), (None, None, None, None, None), (18, "released under the MIT License. SPDX-License-Identifier: (MIT OR Apache-2.0)", "en", "d", 1),
    ]
    big = rows[14][1].split()
    rows.append((19, " ".join(prose(rng, 10).split() + big[100_000:240_000]), "en", "d", 5))
    return rows + [rows[7], rows[0]]


@pytest.fixture(scope="session")
def odd(spark, odd_rows):
    from pyspark.sql import functions as F

    extra = {c: F.lit(7) for c in ("size", "row", "doc", "node", "kept", "score", "n_words", "block", "copies", "pick", "h", "ids_", "lang_pred", "taken")}
    return spark.createDataFrame(odd_rows, SCHEMA).withColumns(extra)


@pytest.fixture(scope="session")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)
