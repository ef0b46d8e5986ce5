import random

import numpy as np
import pyarrow as pa
from hypothesis import given, settings
from hypothesis import strategies as st

from pairbits.llm import decontamination as dc

from made_texts import prose


def semi_global(a, b):
    row = [0] * (len(b) + 1)
    for i, x in enumerate(a, 1):
        now = [i]
        for j, y in enumerate(b, 1):
            now.append(min(row[j] + 1, now[-1] + 1, row[j - 1] + (x != y)))
        row = now
    return min(row)


@settings(max_examples=150, deadline=None)
@given(st.lists(st.integers(0, 3), min_size=1, max_size=9), st.lists(st.integers(0, 3), max_size=14))
def test_distance(a, b):
    best = semi_global(a, b)
    got = dc.distance_within(np.array(a, np.uint64), np.array(b, np.uint64), 99)
    if best < len(a):
        assert got[0] == best
    else:
        assert got is None or got[0] == best


def edited(rnd, item, n):
    w = item.split()
    for _ in range(n):
        i, kind = rnd.randrange(len(w)), rnd.randrange(3)
        if kind == 0:
            w[i] = f"new{rnd.randrange(10**6)}"
        elif kind == 1:
            del w[i]
        else:
            w.insert(i, f"more{rnd.randrange(10**6)}")
    return " ".join(w)


def test_recall_on_edited_items():
    rnd = random.Random(6)
    items = [prose(rnd, n) for n in (8, 12, 20, 35, 60)] * 4
    items = [f"{t} item{k}" for k, t in enumerate(items)]
    index = dc.ItemIndex(list(range(len(items))), items)
    texts, want = [], set()
    for k in range(200):
        i = rnd.randrange(len(items))
        limit = int(0.2 * len(items[i].split()))
        texts.append(f"{prose(rnd, 50)} {edited(rnd, items[i], rnd.randrange(limit + 1)).upper()}, {prose(rnd, 50)}")
        want.add((k, i))
    found = {(r, i) for r, i, *_ in index.search(pa.array(texts))}
    assert len(want & found) / len(want) >= 0.98
    # whatever is reported is within the limit
    for r, i, d, _ in index.search(pa.array(texts)):
        assert d <= int(0.2 * len(items[i].split()))
    assert index.search(pa.array([prose(rnd, 3000), "", None])) == []


def test_find_and_clean(spark, odd_docs, odd_texts, no_docs):
    item = " ".join(odd_texts[9][1].split()[10:40])
    bench = spark.createDataFrame([(70, item), (71, "too short"), (72, None), (None, odd_texts[13][1])], "item_id long, text string")
    found = sorted((r["doc_id"] if r["doc_id"] is not None else -1, r["item_id"] or -1) for r in dc.find(odd_docs, bench).collect())
    assert found == [(-1, -1), (9, 70), (10, 70)]
    assert sorted((r["doc_id"] or -1) for r in dc.find(odd_docs, bench, block_chars=100).collect()) == [-1, 9, 10]
    kept = dc.clean(odd_docs, bench)
    assert kept.columns == odd_docs.columns and kept.count() == len(odd_texts) - 3
    assert dc.find(no_docs, bench).count() == 0 and dc.find(odd_docs, bench.limit(0)).count() == 0 and dc.clean(odd_docs, bench.limit(0)).count() == len(odd_texts)


def test_repetitions_find_the_edited_item_itself():
    """Items of one length over frequent words: a key shared with another item is no find."""
    rnd = random.Random(3)
    words = [f"w{k}" for k in range(3000)]
    items = [" ".join(rnd.choices(words, [1 / (k + 1) for k in range(3000)], k=20)) for _ in range(1000)]
    index = dc.ItemIndex(list(range(1000)), items)
    own = np.array([rnd.randrange(1000) for _ in range(2000)])
    texts = [(edited(rnd, items[i], 4) + " " + " ".join(f"pad{rnd.randrange(10**6)}" for _ in range(20))).split()[:20] for i in own]
    words, first = dc.word_hashes(pa.array([" ".join(t) for t in texts]))
    assert (np.diff(first) == 20).all()
    words, at, found = np.append(words, np.uint64(0)), first[:-1], np.zeros(2000, bool)
    for r, (steps, tables) in enumerate(index.plans[20]):
        for table, keys in zip(tables, dc.cgk_keys(words, at, at + 20, r, steps)):
            found |= [i in table.get(k, ()) for i, k in zip(own, keys.tolist())]
    assert found.mean() >= 0.98


def test_target_out_of_reach_is_an_error(monkeypatch):
    monkeypatch.setattr(dc, "REPEATS", 1, raising=False)
    rnd = random.Random(3)
    try:
        dc.ItemIndex([1], [prose(rnd, 60)])
    except ValueError as e:
        assert "recall" in str(e)
    else:
        raise AssertionError("no error")


def test_find_equals_exhaustive_alignment(spark, monkeypatch):
    """Every (document, item) pair of a small table, aligned in full."""
    rnd = random.Random(12)
    items = [prose(rnd, n) for n in (8, 9, 10, 15, 15, 22, 30)] + ["kappa1 mu2", "nu3 xi4 pi5 rho6", "", "zeta9"]
    texts = [prose(rnd, 25) for _ in range(20)]
    for k in range(90):
        i = rnd.randrange(len(items))
        n = len(items[i].split())
        texts.append(f"{prose(rnd, rnd.randrange(9))}. {edited(rnd, items[i], rnd.randrange(int(0.2 * n) + 2)) if n else ''}; {prose(rnd, rnd.randrange(9))}")
    split = lambda t: dc.word_hashes(pa.array([t]))[0].tolist()
    want = {}
    for d, t in enumerate(texts):
        for i, x in enumerate(items):
            a = split(x)
            limit = int(0.2 * len(a)) if len(a) >= 8 else 0
            if a and (best := semi_global(a, split(t))) <= limit:
                want[d, i] = best
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(3)
    bench = spark.createDataFrame(list(enumerate(items)), "item_id long, text string")
    for entries in (dc.ENTRIES, 40):
        monkeypatch.setattr(dc, "ENTRIES", entries)
        got = {(r["doc_id"], r["item_id"]): r["distance"] for r in dc.find(docs, bench).collect()}
        assert got.items() <= want.items() and len(got) >= 0.98 * len(want), entries
        assert {k for k, v in want.items() if not v} <= got.keys()
    assert len(want) > 60
