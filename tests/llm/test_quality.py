import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from pairbits.llm import quality
from made_texts import prose


@pytest.fixture(scope="module")
def labelled(spark):
    rnd = random.Random(9)
    rows, labels = [], []
    for i in range(600):
        t, good = prose(rnd, rnd.randrange(5, 120)), 1
        if i % 5 == 0:
            kind = rnd.randrange(3)
            t, good = (t.upper() + "!!" if kind == 0 else t.replace(" ", "### ") if kind == 1 else " ".join([w for w in t.split()[:6] for _ in range(30)])), 0
        rows.append((i, t))
        labels.append((i, good))
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    return docs, spark.createDataFrame(labels, "doc_id long, quality int")


def test_held_out_accuracy(labelled):
    docs, labels = labelled
    held = F.col("doc_id") % 4 == 2
    model = quality.fit(docs, labels, learn_from=~held)
    got = quality.score(docs, model).join(labels, "doc_id").where(held).select((F.col("score") >= 0.5).cast("int").alias("p"), "quality").toPandas()
    assert (got["p"] == got["quality"]).mean() > 0.97
    assert 0 < len(model.rules) < 200 and all(len(r) <= 3 for r in model.rules)


def test_columns_equal_arithmetic(labelled, odd_docs, odd_texts, no_docs):
    docs, labels = labelled
    model = quality.fit(docs, labels)
    stats = quality.statistics(F.col("text"))
    x = docs.select("doc_id", *[c.alias(n) for n, c in stats.items()]).orderBy("doc_id").toPandas()
    mine = model.score(x[model.names].to_numpy(float))
    got = quality.score(docs, model).orderBy("doc_id").toPandas()["score"].to_numpy()
    assert np.allclose(mine, got, atol=1e-12)
    odd = quality.score(odd_docs, model)
    assert set(odd.columns) == {*odd_docs.columns, "score"} and odd.where("score BETWEEN 0 AND 1").count() == len(odd_texts)
    assert quality.score(no_docs, model).count() == 0


def test_few_labels(spark, odd_docs):
    none = spark.createDataFrame([], "doc_id long, quality int")
    assert quality.score(odd_docs, quality.fit(odd_docs, none)).agg(F.avg("score")).first()[0] == pytest.approx(0.5)
    one = spark.createDataFrame([(1, 1), (2, None), (None, 0)], "doc_id long, quality int")
    assert quality.score(odd_docs, quality.fit(odd_docs, one)).agg(F.min("score")).first()[0] > 0.9


def test_statistics(spark):
    df = spark.createDataFrame([("AB cd! | 12\nx x y.",), ("",), (None,)], "text string")
    r = df.select(*[c.alias(n) for n, c in quality.statistics(F.col("text")).items()]).collect()
    assert r[0]["s_upper"] == pytest.approx(2 / 18) and r[0]["s_bar"] == pytest.approx(1 / 18) and r[0]["s_digit"] == pytest.approx(2 / 18)
    assert r[0]["s_again"] == pytest.approx(1 / 18)
    assert all(v == 0 for row in r[1:] for v in row)
