import random
import re

import numpy as np
import pyarrow as pa
import xxhash

from pairbits.llm import simhash as sh


def brute_print(t, shingle=4, seed=42):
    t = re.sub("[A-Z]", lambda m: m[0].lower(), t or "")
    w = [x.encode() for x in re.findall(r"[^\x20\x09-\x0D]+", t)]
    h = [xxhash.xxh64_intdigest(b" ".join(w[i : i + shingle]), seed) for i in range(max(1, len(w) - shingle + 1))] if w else []
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def brute_components(prints, limit):
    """id -> smallest reachable id; prints: (id, print) pairs."""
    ids = list(range(len(prints)))
    root = ids[:]

    def top(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in ids:
        for j in range(i):
            if (prints[i][1] ^ prints[j][1]).bit_count() <= limit:
                root[max(top(i), top(j))] = min(top(i), top(j))
    return [top(i) for i in ids]


def test_fingerprints(odd_texts):
    got = sh.fingerprints_of(pa.array([t for _, t in odd_texts])).tolist()
    assert got == [brute_print(t) for _, t in odd_texts]


def near(rnd, base, n, flips):
    return [base ^ sum(1 << b for b in rnd.sample(range(64), rnd.randrange(flips + 1))) for _ in range(n)]


def test_links_lose_nothing(spark):
    rnd = random.Random(5)
    prints = sorted({p for _ in range(12) for p in near(rnd, rnd.getrandbits(64), 25, 6)} | {rnd.getrandbits(64) for _ in range(200)} | {0, (1 << 64) - 1, 1})
    want = brute_components(list(enumerate(prints)), 4)
    signed = [p - (1 << 64) if p >> 63 else p for p in prints]
    df = spark.createDataFrame([(i, p) for i, p in enumerate(signed)], "doc_id long, fingerprint long")
    for tile, segments in ((4096, None), (7, 6), (5, 8), (3, 5)):
        got = {r["doc_id"]: r["component_id"] for r in sh.group_prints(df, 4, tile, segments).collect()}
        assert [got[i] for i in range(len(prints))] == want, (tile, segments)


def test_ring_filter_is_safe():
    rnd = np.random.default_rng(1)
    x = np.array([sum(1 << int(b) for b in rnd.choice(64, size=rnd.integers(0, 5), replace=False)) for _ in range(3000)], np.uint64)
    for m in (5, 6, 7, 8):
        for depth in (1, 2, 3, m):
            assert sh.ring_viable(x, sh.segment_masks(m), 4, depth).all()
    far = rnd.integers(0, 1 << 63, 3000, dtype=np.uint64)
    assert sh.ring_viable(far, sh.segment_masks(6), 4, 3).mean() < 0.2


def test_hot_fingerprint(spark):
    """Most rows share one fingerprint; some rows have no id."""
    rows = [(i, 7) for i in range(50, 400)] + [(3, 6), (None, 6), (None, 1 << 40), (9, (1 << 63) - 1)]
    df = spark.createDataFrame(rows, "doc_id int, fingerprint long").repartition(5)
    got = sh.group_prints(df, 4).collect()
    assert len(got) == len(rows)
    assert all(r["component_id"] == (9 if r["doc_id"] == 9 else 3) for r in got)
    alone = spark.createDataFrame([(None, 5), (None, 5)], "doc_id long, fingerprint long")
    assert [r["component_id"] for r in sh.group_prints(alone).collect()] == [None, None]


def test_components_of_chains(spark):
    rows = [(i, i + 1) for i in range(0, 60)] + [(100, 200), (300, 200), (7, 7)]
    random.Random(2).shuffle(rows)
    got = {r["node"]: r["root"] for r in sh.components(spark.createDataFrame(rows, "a long, b long")).collect()}
    assert all(got[i] == 0 for i in range(1, 61)) and got[200] == got[300] == 100
    assert sh.components(spark.createDataFrame([], "a long, b long")).count() == 0


def test_group_and_filter(odd_docs, odd_texts, no_docs):
    rows = sorted(odd_texts, key=lambda r: (r[0] is None, r[0] or 0))
    want = brute_components([(i, brute_print(t)) for i, t in rows], 4)
    group = lambda k: rows[want[k]][0]
    got = sorted((r["doc_id"] or -1, r["component_id"] or -1) for r in sh.group(odd_docs).collect())
    assert got == sorted((i or -1, group(k) or -1) for k, (i, _) in enumerate(rows))
    kept = sh.one_of_each(odd_docs)
    assert kept.columns == odd_docs.columns and kept.count() == len(set(want))
    assert sh.group(no_docs).count() == 0 and sh.one_of_each(no_docs).count() == 0
