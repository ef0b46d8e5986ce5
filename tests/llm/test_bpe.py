import hashlib

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from tokenizers import Tokenizer

from pairbits.llm import bpe, queries


@pytest.fixture(scope="module")
def both():
    path = queries.tokenizer_path()
    return bpe.PairIndexBPE(path), Tokenizer.from_file(path)


TEXT = st.text(st.one_of(st.sampled_from("abcdefghe  \n\t.'stlve0123ABC!|$é"), st.characters(exclude_categories=["Cs"])), max_size=60)


@settings(max_examples=300, deadline=None)
@given(st.lists(TEXT, max_size=4))
def test_equals_tokenizers(both, texts):
    mine, theirs = both
    for t, ids in zip(texts, mine.encode(texts)):
        want = theirs.encode(t, add_special_tokens=False).ids
        assert np.frombuffer(ids, "<u4").tolist() == want
        assert mine.decode(ids) == theirs.decode(want, skip_special_tokens=False) == t


def test_special_and_repetitive(both):
    mine, theirs = both
    texts = ["a<|endoftext|>b <|endoftext|><|endoftext|>", "<|endoftext", "aaaaaaaaaaaaaaaaaaaaaaaaaaaa " * 5, "\x1c\x1d a\x85b\u3000c \u2028", "hello'll've'S", "=" * 500, "é" * 300]
    for t, ids in zip(texts, mine.encode(texts)):
        want = theirs.encode(t, add_special_tokens=False).ids
        assert np.frombuffer(ids, "<u4").tolist() == want and mine.decode(ids) == t


def test_frames(spark, odd_docs, odd_texts, no_docs, both):
    path = queries.tokenizer_path()
    got = sorted((r["doc_id"] or -1, r["n_tokens"], r["ids_sha256"], r["decoded_sha256"]) for r in bpe.digest(odd_docs, path).collect())
    want = []
    for i, t in odd_texts:
        ids = both[1].encode(t or "", add_special_tokens=False).ids
        want.append((i or -1, len(ids), hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest(), hashlib.sha256((t or "").encode()).hexdigest()))
    assert got == sorted(want)
    round_trip = bpe.decode(bpe.encode(odd_docs, path).drop("text"), path)
    assert sorted(r["text"] for r in round_trip.collect()) == sorted(t or "" for _, t in odd_texts)
    assert bpe.digest(no_docs, path).count() == 0
    checked = bpe.encode_checked(odd_docs, path)
    assert checked.where("round_trip").count() == len(odd_texts) and "text" not in checked.columns


def test_merging_takes_no_python_call_a_symbol():
    """The occurrences of a pair are merged together: calls grow with the pairs, not with the symbols."""
    import cProfile
    import pstats
    import random

    mine, draw = bpe.PairIndexBPE(queries.tokenizer_path()), random.Random(7)
    words = list({"".join(draw.choices("abcdefghijkl", k=12)) for _ in range(30_000)})
    profile = cProfile.Profile()
    profile.enable()
    mine._encode_new(words)
    profile.disable()
    theirs = Tokenizer.from_file(queries.tokenizer_path())
    for w in words[:500]:
        assert np.frombuffer(mine._known[w], "<u4").tolist() == theirs.encode(w, add_special_tokens=False).ids
    # one call to encode each word, one look at its ids; the rest belongs to pairs
    assert pstats.Stats(profile).total_calls < 0.5 * sum(map(len, words))
