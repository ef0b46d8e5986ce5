import hashlib
import random

import numpy as np
import pyarrow as pa
import re

from pairbits.llm import fingerprints as fp
from pairbits.llm import wordscan


def words(t):
    return re.findall(r"[^\x20\x09-\x0D]+", t or "")


def test_words_and_hashes(odd_texts):
    texts = [t for _, t in odd_texts]
    raw, offsets = wordscan.text_buffers(pa.array(texts))
    starts, ends, first = wordscan.scan_words(raw, offsets)
    found = [raw[s:e].tobytes().decode() for s, e in zip(starts, ends)]
    assert found == [w for t in texts for w in words(t)]
    assert np.diff(first).tolist() == [len(words(t)) for t in texts]
    h = wordscan.hash_words(raw, starts, ends, block=64)
    assert (h == wordscan.hash_words(raw, starts, ends)).all()
    assert len(set(h.tolist())) == len(set(found))
    ok = wordscan.inside(first, 3)
    assert int(ok.sum()) == sum(max(0, len(words(t)) - 2) for t in texts)


def jaccard(a, b):
    def shingles(t):
        w = words(t)
        return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()

    x, y = shingles(a), shingles(b)
    return len(x & y) / len(x | y) if x | y else 1.0


def test_likeness_is_close():
    rnd = random.Random(3)
    hasher = fp.MinHasher()
    vocab = [f"w{i}" for i in range(5000)]
    errors = []
    for _ in range(60):
        a = [rnd.choice(vocab) for _ in range(rnd.choice([3, 8, 40, 300, 2000]))]
        b = a[: rnd.randrange(len(a) + 1)] + [rnd.choice(vocab) for _ in range(rnd.randrange(1, 300))]
        x, y = " ".join(a), " ".join(b)
        p, q = hasher.pack(pa.array([x, y]))
        errors.append(hasher.likeness(p, q) - jaccard(x, y))
    assert abs(np.mean(errors)) < 0.02 and np.max(np.abs(errors)) < 0.12
    assert all(hasher.likeness(*hasher.pack(pa.array([x, x]))) == 1 for x in ("", "a", "a b c d e f g"))


def test_edited_neighbours(spark, odd_docs, odd_texts, no_docs):
    assert fp.edit_probe(no_docs).count() == 0
    rows = sorted(odd_texts, key=lambda r: (r[0] is not None, r[0] or 0, r[1] is not None, r[1] or ""))
    want = []
    for i, (doc, t) in enumerate(rows):
        t, nxt = t or "", rows[(i + 1) % len(rows)][1] or ""
        half = len(t) // 2
        edited = t[: len(t) - half] + nxt[:half]
        want.append((doc, len(t), hashlib.sha256(edited.encode()).hexdigest()))
    got = fp.edit_probe(odd_docs).collect()
    key = lambda x: (x[0] is not None, x[0] or 0, *x[1:])
    assert sorted([(r["doc_id"], r["n_chars"], r["edited_sha256"]) for r in got], key=key) == sorted(want, key=key)
    assert all(0 <= r["near_edited"] <= 1 and 0 <= r["near_next"] <= 1 for r in got)
    one = spark.createDataFrame([(5, "a b c d")], "doc_id long, text string")
    assert fp.edit_probe(one).first()["edited_sha256"] == hashlib.sha256(b"a b a b").hexdigest()


def test_fingerprint_column(odd_docs, no_docs):
    out = fp.fingerprint(odd_docs)
    assert set(out.columns) == set(odd_docs.columns) and fp.fingerprint(no_docs).count() == 0
    by = {}
    for r in out.collect():
        by.setdefault(r["text"] or "", set()).add(r["fingerprint"])
    assert all(len(v) == 1 for v in by.values()) and by[""] == {""}
