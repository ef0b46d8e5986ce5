import hashlib
import random
import re
from collections import Counter

import numpy as np
from hypothesis import given, settings
from hypothesis import strategies as st

from pairbits.llm import substring_dedup as sd


def words(t):
    return re.findall(r"[^\x20\x09-\x0D]+", t or "")


def brute(texts, window):
    every = [words(t) for t in texts]
    seen = Counter(tuple(w[i : i + window]) for w in every for i in range(len(w) - window + 1))
    out = []
    for w in every:
        keep = [True] * len(w)
        for i in range(len(w) - window + 1):
            if seen[tuple(w[i : i + window])] > 1:
                keep[i : i + window] = [False] * window
        out.append([x for x, k in zip(w, keep) if k])
    return out


def check(df, rows, **options):
    want = sorted((i if i is not None else -1, len(words(t)), len(words(t)) - len(k), hashlib.sha256(" ".join(k).encode()).hexdigest()) for (i, t), k in zip(rows, brute([t for _, t in rows], options.get("window", sd.WINDOW))))
    got = sorted((r["doc_id"] if r["doc_id"] is not None else -1, r["n_words"], r["n_removed"], r["kept_sha256"]) for r in sd.digest(df, **options).collect())
    assert got == want


def test_odd_rows(odd_docs, odd_texts, no_docs):
    check(odd_docs, odd_texts)
    assert sd.digest(no_docs).count() == 0


def test_small_windows_and_many_shards(spark):
    rnd = random.Random(4)
    rows = [(i, " ".join(rnd.choice("abc") for _ in range(rnd.randrange(40)))) for i in range(40)]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(4)
    check(df, rows, window=6, anchor=3, shard_windows=7)
    check(df, rows, window=5, anchor=5, shard_windows=1000)


def test_copies_without_ids(spark, monkeypatch):
    """Rows that no id tells apart, and shards so popular that they are salted further."""
    rnd = random.Random(7)
    texts = [" ".join(rnd.choice("abcdefgh") for _ in range(60)) for _ in range(3)]
    rows = [(None, texts[k % 3]) for k in range(50)] + [(5, texts[0])] * 20 + [(6, texts[1] + " x " + texts[2])]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(6)
    monkeypatch.setattr(sd, "SALT_WINDOWS", 20)
    monkeypatch.setattr(sd, "SEEN", 2)
    check(df, rows, shard_windows=9)


def test_remove_keeps_columns(odd_docs, odd_texts):
    out = sd.remove(odd_docs)
    assert out.columns == odd_docs.columns
    kept = brute([t for _, t in odd_texts], sd.WINDOW)
    want = sorted(repr(t) if len(k) == len(words(t)) else repr(" ".join(k)) for (_, t), k in zip(odd_texts, kept))
    assert sorted(repr(r["text"]) for r in out.collect()) == want


@settings(max_examples=80, deadline=None)
@given(st.lists(st.text("ab", min_size=1, max_size=9), min_size=1, max_size=4), st.text("abc", max_size=12))
def test_automaton_matching_statistics(passages, text):
    code = lambda s: np.array([ord(c) for c in s], np.uint64)
    a = sd.Automaton.build([code(p) for p in passages])
    got = a.matches(code(text + "c" + text), np.array([0, len(text) + 1]), np.array([len(text), len(text)]))
    want = [max(n for n in range(i + 2) if any(text[i + 1 - n : i + 1] in p for p in passages)) for i in range(len(text))]
    assert got[: len(text)].tolist() == want and got[len(text) + 1 :].tolist() == want
