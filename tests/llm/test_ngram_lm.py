import math
import os
import random
import re
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from pairbits.llm import ngram_lm as lm
from pairbits.llm import support


def tokens(t):
    return re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or "")) + ["</s>"]


class Brute:
    def __init__(self, texts, order):
        self.order = order
        self.c = Counter(w for t in texts for w in tokens(t))
        self.n, self.v = sum(self.c.values()), len(self.c)
        grams = {order: Counter()}
        for t in texts:
            p = ["<s>"] * (order - 1) + tokens(t)
            grams[order].update(tuple(p[i : i + order]) for i in range(len(p) - order + 1))
        for k in range(order - 1, 0, -1):
            grams[k] = Counter(g[1:] for g in grams[k + 1])
        self.grams = grams
        self.d = {k: lm.Discounts([sum(v == i for v in g.values()) for i in (1, 2, 3, 4)]).d for k, g in grams.items()}
        self.ctx = {k: defaultdict(lambda: [0, 0, 0, 0]) for k in grams}
        for k, g in grams.items():
            for x, v in g.items():
                s = self.ctx[k][x[:-1]]
                s[0] += v
                s[min(v, 3)] += 1

    def p(self, gram):
        if not gram:
            return 1 / (self.v + 1)
        k, s = len(gram), self.ctx[len(gram)].get(gram[:-1])
        if not s:
            return self.p(gram[1:])
        v = self.grams[k].get(gram, 0)
        return max(v - self.d[k][min(v, 3)], 0) / s[0] + sum(self.d[k][i] * s[i] for i in (1, 2, 3)) / s[0] * self.p(gram[1:])

    def score(self, t):
        p = ["<s>"] * (self.order - 1) + tokens(t)
        return sum(math.log10(self.p(tuple(p[i : i + self.order]))) for i in range(len(p) - self.order + 1))

    def base(self, t):
        return sum(math.log10((self.c[w] + 0.1) / (self.n + 0.1 * (self.v + 1))) for w in tokens(t))


@pytest.mark.parametrize("order,shard", [(1, 10**9), (2, 400), (2, 10**9), (3, 900)])
def test_equals_brute_force(spark, odd_docs, odd_texts, order, shard):
    held = F.coalesce(F.col("doc_id") % 4 == 1, F.lit(False))
    brute = Brute([t for i, t in odd_texts if not (i is not None and i % 4 == 1)], order)
    out = lm.train_test(odd_docs, held, order=order, shard_tokens=shard).collect()
    got = sorted((r["doc_id"] or -1, r["held_out"], r["n_tokens"], r["n_known"], r["train_tokens"], round(r["base_score"], 5), round(r["score"], 5)) for r in out)
    want = sorted((i or -1, i is not None and i % 4 == 1, len(tokens(t)), sum(brute.c[w] > 0 for w in tokens(t)), brute.n, round(brute.base(t), 5), round(brute.score(t), 5)) for i, t in odd_texts)
    for a, b in zip(got, want):
        assert a[:5] == b[:5] and a[5:] == pytest.approx(b[5:], rel=1e-6, abs=2e-5)


def test_probabilities_sum_to_one():
    rnd = random.Random(1)
    texts = [" ".join(rnd.choice("abcde") for _ in range(rnd.randrange(12))) for _ in range(30)]
    b = Brute(texts, 2)
    for ctx in ("<s>", "a", "never"):
        assert sum(b.p((ctx, w)) for w in b.c) + b.p((ctx, "unseen")) == pytest.approx(1)


def test_frequent_words_are_counted_whole(spark):
    """Hundreds of large counts: past the one-byte form, and spread over shards."""
    rows = [(i, "the " * 300 + f"w{i % 7} the x") for i in range(40)]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(4)
    b = Brute([t for _, t in rows], 2)
    out = lm.score(df, lm.fit(df, shard_tokens=500)).collect()
    for r in out:
        assert r["score"] == pytest.approx(b.score(dict(rows)[r["doc_id"]]), rel=1e-6)


def test_empty_training(spark, odd_docs, no_docs):
    model = lm.fit(no_docs)
    out = lm.score(odd_docs, model)
    assert out.where("n_known = 0 AND train_tokens = 0 AND score = 0").count() == out.count()
    assert lm.score(no_docs, model).count() == 0


def test_blobs():
    rng = np.random.default_rng(1)
    cols = [np.sort(rng.integers(0, 1 << 48, 500, dtype=np.uint64)), rng.integers(0, 1 << 48, 500, dtype=np.uint64)]
    n = rng.integers(1, 1 << 33, 500)
    back, m = lm.unpack(lm.pack(cols, n))
    assert all((a == b).all() for a, b in zip(cols, back)) and (m == n).all()


def test_files_do_not_grow_with_the_shards(spark):
    """Hundreds of shards: scoring looks up every batch in all files, so 64 shards share one."""
    rows = [(i, " ".join(f"w{(i * 31 + j * j) % 97}" for j in range(40))) for i in range(60)]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(4)
    model = lm.fit(df, order=3, shard_tokens=10)
    assert model.bits == 8
    b = Brute([t for _, t in rows], 3)
    for r in lm.score(df, model).collect():
        assert r["score"] == pytest.approx(b.score(dict(rows)[r["doc_id"]]), rel=1e-6)
    for k in (1, 2, 3):
        assert 1 << model.grams[k].bits == len(model.grams[k].parts) == 4
        assert not any(f.endswith(".npy") for f in os.listdir(os.path.dirname(model.grams[k].folder)))


def test_orders_of_keys():
    rng = np.random.default_rng(2)
    for keys in (rng.integers(0, 1 << 63, 5000, dtype=np.uint64) * np.uint64(2), rng.integers(0, 40, 5000, dtype=np.uint64), np.repeat(rng.integers(1 << 62, (1 << 62) + 9000, 900, dtype=np.uint64), 7),
                 np.concatenate((rng.integers(0, 300, 3000, dtype=np.uint64), np.array([0, (1 << 64) - 1], np.uint64))), np.zeros(0, np.uint64), np.full(9, 5, np.uint64)):
        assert (support.order_of(keys) == np.argsort(keys, kind="stable")).all()
        assert all((a == b).all() for a, b in zip(support.distinct(keys), np.unique(keys, return_inverse=True)))
