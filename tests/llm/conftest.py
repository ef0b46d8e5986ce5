import random

import pytest
from pyspark.sql import functions as F

from made_texts import prose


@pytest.fixture(scope="session")
def odd_texts():
    """(doc_id, text): nulls, empty, blank, non-ASCII, ties, repeats, shared passages, a very long text."""
    rnd = random.Random(8)
    shared = prose(rnd, 60)
    base = prose(rnd, 120)
    rows = [
        (1, None), (2, ""), (3, " \t\n "), (4, "one"), (5, "Élan ça\u00a0va\u2003bien 你好 \U0001f600"), (6, base), (7, base), (8, base + " end"), (9, prose(rnd, 30) + " " + shared + "\n" + prose(rnd, 30)),
        (10, shared), (11, prose(rnd, 5000)), (12, "UPPER lower UPPER"), (12, "another text of the same id " + prose(rnd, 50)), (None, prose(rnd, 40)), (None, None), (6, base), (13, "x " * 400), (14, prose(rnd, 45)),
    ]
    return rows


@pytest.fixture(scope="session")
def odd_docs(spark, odd_texts):
    """The rows as a documents table with extra columns whose names operators use themselves."""
    df = spark.createDataFrame([(i, t, "en", None, len(t or "")) for i, t in odd_texts], "doc_id long, text string, lang string, source string, n_chars long")
    extra = ["text_", "fingerprint", "score_", "ids_", "block_", "spans_", "print_", "id_", "s_upper", "component_id", "key", "rank"]
    return df.select("*", *[F.lit(7).alias(c) for c in extra]).repartition(3)


@pytest.fixture(scope="session")
def no_docs(odd_docs):
    return odd_docs.limit(0)
