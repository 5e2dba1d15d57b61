import os
import sys

sys.path.insert(0, os.path.dirname(os.path.dirname(os.path.abspath(__file__))))

import pytest  # noqa: E402

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, shard string, value string, label string, node string, score string, kept string"


def words(n: int, seed: int) -> str:
    out, x = [], seed * 7919 + 13
    for _ in range(n):
        x = (x * 1103515245 + 12345) % 2**31
        out.append("".join("abcdefghij"[(x >> k) % 10] for k in (3, 7, 11, 15)))
    return " ".join(out)


SHARED = words(30, 99)
ROWS = [
    (1, words(40, 1)), (2, words(40, 1)), (3, words(20, 2) + "\n" + SHARED + " " + words(9, 3)), (4, SHARED + "\t" + words(25, 4)),
    (5, None), (6, ""), (7, " \n\t "), (8, "one"), (9, "one two"), (10, "Ünïcode ünïcode " * 30), (11, words(6000, 5)),
    (12, words(6000, 5).replace("a", "A", 1)), (13, words(39, 1) + " x"), (14, "the " * 200), (15, words(12, 6)), (15, words(12, 7)), (16, words(12, 8)), (16, words(12, 8)),
    (None, words(15, 9)), (None, None), (-5, SHARED), (17, words(40, 1).upper()),
]


@pytest.fixture(scope="session")
def make(spark):
    def docs(rows):
        return spark.createDataFrame([(i, t, None, None, None, "s", "v", "l", "n", "c", "k") for i, t in rows], SCHEMA)

    return docs


@pytest.fixture(scope="session")
def rows():
    return ROWS
