import hashlib
import re

import pytest

SPACE = re.compile("[^\x20\x09-\x0d]+")


@pytest.fixture(scope="session")
def docs(spark, sf):
    return {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}


@pytest.fixture(scope="session")
def words():
    return lambda text: SPACE.findall(text or "")


@pytest.fixture(scope="session")
def sha():
    return lambda text: hashlib.sha256(text.encode()).hexdigest()


@pytest.fixture(scope="session")
def odd(spark):
    """Nulls, empties, repeated rows, ties, a long text, odd characters, and extra columns with clashing names."""
    long = " ".join(f"w{i % 977}x{i % 13}" for i in range(60_000))
    rows = [
        (1, "a b c d e f g h i j k l m n o p q r s t u v w x y z", 0), (1, "a b c d e f g h i j k l m n o p q r s t u v w x y z", 0), (2, None, 1), (3, "", 2), (None, "lonely text here", 3),
        (4, "  \n\t ", 4), (5, long, 5), (6, "a b c d e f g h i j k l m n o p q r s t u v w x y z", 6), (7, "ÀÉ ß 日本語 🎉 \x85 \x1c don't", 7), (8, "one", 8), (9, "ONE", 8), (None, None, 9),
    ]
    return spark.createDataFrame([(i, t, k, 1, 2, 3) for i, t, k in rows], "doc_id long, text string, n_chars long, id int, h int, _id int")


@pytest.fixture(scope="session")
def empty(spark):
    return spark.createDataFrame([], "doc_id long, text string, n_chars long")
