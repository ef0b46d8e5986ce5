"""Maintained state: signed plans, restarts, slots, nested nulls."""

import random

import pytest
from pyspark.sql import functions as F

from pairbits.operators import dependencies, multiset
from pairbits.operators.relation import RelationSpec
from pairbits.plans import planner
from pairbits.sources import state


def texts(ev, m):
    return {r["mask"]: r["occ"] for r in multiset.as_text(ev, m).collect()}


@pytest.mark.parametrize("nulls", ["equal", "distinct"])
def test_mixed_batches_over_slots(spark, monkeypatch, nulls):
    """Deletes and inserts in one batch, indexes cut into slots, nested nulls, and a restart."""
    monkeypatch.setattr(state, "SLOT_CELLS", 20)
    rnd = random.Random(4)
    row = lambda i: (i, rnd.choice([None, "x", "it's"]), rnd.choice([None, [1], [None]]), rnd.choice([None, {"k": 1}]), rnd.randrange(4))
    kinds = "rid long, a string, b array<int>, c map<string,int>, d int"
    rows = [row(i + 1) for i in range(24)]
    df = spark.createDataFrame(rows, kinds)
    spec = RelationSpec("t", ("a", "b", "c", "d"), ("rid",), nulls)
    s = state.create(df.where("rid <= 18"), spec)
    assert s.slots > 1
    s = state.apply_batch(s, df.where("rid IN (2, 5, 18)").select("rid"), df.where("rid > 18"), mode="maintain")
    left = df.where("rid NOT IN (2, 5, 18)")
    want = texts(planner.build(left, spec, "pairs"), 4)
    assert texts(s.evidence, 4) == want and s.n == 21
    again = state.load(spark, s.folder)
    assert (again.n, again.top, again.version, again.next_code) == (s.n, s.top, s.version, s.next_code)
    assert state.apply_batch(again, None, df, version=1) is again  # a replay
    u = state.apply_batch(again, df.where("rid = 1").drop("rid"), None, mode="maintain")
    assert u.n == 20 and sum(r["freq"] for r in u.words.where("attr = 3").collect()) == 20


def test_covers_are_lazy_and_limited():
    edges = [0b11 << 2 * k for k in range(30)]  # 2^30 covers
    some = dependencies.covers(edges)
    assert all(bin(next(some)).count("1") == 30 for _ in range(5))
    with pytest.raises(ValueError):
        dependencies.transversals(edges, limit=100)


def test_maximal_of_many_sets():
    rnd = random.Random(1)
    sets = {rnd.getrandbits(70) & rnd.getrandbits(70) for _ in range(300)} | {rnd.getrandbits(9) for _ in range(100)}
    want = {s for s in sets if not any(s != k and s & k == s for k in sets)}
    assert set(dependencies.maximal(sets)) == want
    assert set(dependencies.minimal(sets)) == {s for s in sets if not any(s != k and s & k == k for k in sets)}


def test_planner_weighs_batches():
    assert planner.maintain_or_rebuild(100_000, 0, 50, 10) == "maintain"
    assert planner.maintain_or_rebuild(10_000, 0, 900_000, 10) == "rebuild"
