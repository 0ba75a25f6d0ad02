import pytest

SF = "/root/testdata/sf0.001"
LONG = "Loremip dolor sit amet " * 4000


@pytest.fixture(scope="session")
def docs(spark):
    return spark.read.parquet(f"{SF}/documents.parquet")


@pytest.fixture(scope="session")
def texts(docs):
    return {r.doc_id: r.text for r in docs.collect()}


@pytest.fixture(scope="session")
def odd(spark):
    """Nulls, empty and very long texts, repeated rows and ids, and columns whose names operators use inside."""
    rows = [
        (1, None, "en", None, None),
        (2, "", None, "a", 0),
        (3, "Short one.", "en", "a", 10),
        (3, "Short one.", "en", "a", 10),
        (3, "another text of the same id, with a few words more than before", "en", "a", 1),
        (None, "A row without an id has words, too.", "en", None, 5),
        (None, None, None, None, None),
        (4, LONG, "en", "b", len(LONG)),
        (5, "Ünïcode 🙂 words é́ \x00 and \t tabs\r\n under the MIT license, password=abcdefgh1 a.b@c.de", "fr", "b", 9),
        (6, "    ﻿", "fr", "b", 9),
    ]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    return df.selectExpr("*", "1 AS _t", "'x' AS key", "2 AS n", "3 AS h", "4 AS name", "array(1) AS _w", "5 AS pos", "6 AS label", "7 AS token", "8 AS _row", "9 AS host", "10 AS path", "11 AS _hit", "12 AS _gone", "13 AS _id", "14 AS evidence", "15 AS a", "16 AS b", "17 AS to")


@pytest.fixture(scope="session")
def none(docs):
    return docs.limit(0)


@pytest.fixture(scope="session")
def labels(spark):
    return spark.read.parquet(f"{SF}/labels.parquet")


@pytest.fixture(scope="session")
def benchmark(spark):
    return spark.read.parquet(f"{SF}/benchmark.parquet")
