import random

import pytest
from folders import SMALL

ODD_COLUMNS = {"digest": "x", "h1": 1, "pos": 2, "rank": 3, "row": 4, "hub": 5, "__score": 0.5, "__tie": 1, "sequence_id": 9, "taken": 3, "component_id": 7, "grp": 1}
DDL = "doc_id long, text string, lang string, source string, n_chars long"


def docs_of(spark, texts, **more):
    """A documents table from texts (or (doc_id, text) or (doc_id, text, lang, source))."""
    rows = []
    for i, t in enumerate(texts):
        t = t if isinstance(t, tuple) else (i, t)
        doc, text, lang, source = (*t, *("en", "s0")[len(t) - 2 :])[:4] if len(t) < 4 else t
        rows.append((doc, text, lang, source, None if text is None else len(text)))
    return spark.createDataFrame(rows, DDL)


@pytest.fixture(scope="session")
def make(spark):
    return lambda texts: docs_of(spark, texts)


@pytest.fixture(scope="session")
def odd(spark):
    """Nulls everywhere, empty and very long texts, ties, repeated rows, columns with clashing names."""
    from pyspark.sql import functions as F

    r = random.Random(4)
    word = lambda: "".join(r.choice("abcdefgh") for _ in range(r.randint(1, 9)))
    long = " ".join(word() for _ in range(40_000))
    same = "the same line that is long enough to count as a long one here\nshort"
    rows = [(1, None, None, None), (2, "", "en", "a"), (3, " \t\n ", "en", "a"), (4, long, "de", "b"), (5, same, "en", None), (6, same, None, "b"), (6, same, None, "b"), (None, same, "en", "a"), (None, "only me", None, None), (7, "one", "en", "a"), (8, "tie tie tie", "en", "a"), (9, "tie tie tie", "en", "a"), (10, "é́ß İ 日本 😀   \x85 end\x00", "xx", "日本"), (11, same + "\n" + same, "en", "a"), (12, same + "\r", "en", "a"), (13, same.upper(), "en", "a")]
    df = docs_of(spark, rows)
    return df.withColumns({k: F.lit(v) for k, v in ODD_COLUMNS.items()})


@pytest.fixture(scope="session")
def empty(odd):
    return odd.limit(0)


@pytest.fixture(scope="session")
def small_docs(spark):
    return spark.read.parquet(f"{SMALL}/documents.parquet")


@pytest.fixture(scope="session")
def labels(spark):
    return spark.read.parquet(f"{SMALL}/labels.parquet")
