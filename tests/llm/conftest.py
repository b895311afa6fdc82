from __future__ import annotations

import pytest

SCHEMA = "doc_id bigint, text string, lang string, source string, n_chars bigint"
SECRET = 'é😀 token=token:abcdefg password = "x" AKIA' + "A" * 16 + " " + "a" * 24 + " token: abcdefgh"
PRIVATE = "é😀 a@b.c.@d.ee x@y 1.2.3.4.5.6.7.8 999.1.1.1 000.01.1.255 4111 1111 1111 1111 card 4111-1111-1111-1112 +49 (30) 12.34-56 +1 2 call (555) 123-4567 now"


@pytest.fixture(scope="session")
def docs(spark):
    """The smallest table and rows that are odd in every way."""
    import os

    d = spark.read.parquet(os.environ.get("TEST_SF_DIR", "/root/testdata/sf0.001") + "/documents.parquet")
    long = "word%d "
    odd = [
        (1000, None, None, None, None),
        (1001, "", "en", "s", 0),
        (1002, " \t\n", "en", "s", 3),
        (1003, SECRET, "en", "s", 1),
        (1004, PRIVATE, "en", None, 1),
        (1005, "A b", "en", "s", 3),
        (1005, "A b", "en", "s", 3),
        (1005, "A b", "en", "s", 3),
        (None, "no id here", "en", "s", 3),
        (None, None, None, None, None),
        (1006, "".join(long % (i % 977) for i in range(40000)), "en", "s", 1),
        (1007, "x" * 200_000, "en", "s", 1),
        (1008, "a" * 30000 + "@" + "b." * 20000 + "c " + "1" * 30000 + " " + "1." * 20000, "en", "s", 1),
        (1009, 'q\n\nq\n' + "one two three four five six seven eight nine ten " * 5, "en", "s", 1),
    ]
    return d.unionByName(spark.createDataFrame(odd, SCHEMA)).cache()


@pytest.fixture(scope="session")
def texts(docs):
    return [(r.doc_id, r.text) for r in docs.collect()]


@pytest.fixture(scope="session")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)
