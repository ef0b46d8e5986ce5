"""Algebra, edge cases and cross-checks on random small relations."""

import random

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from pairbits.functions import masks
from pairbits.operators import delta, dependencies, errors, evidence, lattice, multiset, tree, vectors
from pairbits.operators.relation import RelationSpec, with_positions, unordered_pairs
from pairbits.plans import planner, products
from pairbits.sources import state


def brute(rows, nulls="equal"):
    out = {}
    for i in range(len(rows)):
        for j in range(i):
            t = "".join("1" if (a == b or (a != a and b != b)) and not (nulls == "distinct" and a is None) else "0" for a, b in zip(rows[i], rows[j]))
            if "1" in t:
                out[t] = out.get(t, 0) + 1
    return out


def frame(spark, rows, kinds=None):
    m = len(rows[0]) if rows else 3
    kinds = kinds or ["int"] * m
    df = spark.createDataFrame([(i + 1, *r) for i, r in enumerate(rows)], "rid long, " + ", ".join(f"a{k} {t}" for k, t in enumerate(kinds)))
    return df, RelationSpec.infer(df, "t", ["rid"])


def texts(ev, m):
    return {r["mask"]: r["occ"] for r in multiset.as_text(ev, m).collect()}


def random_rows(n, m, values, seed, nulls=0.0):
    rnd = random.Random(seed)
    return [tuple(None if rnd.random() < nulls else rnd.randrange(values) for _ in range(m)) for _ in range(n)]


ALL = ["pairs", "collisions", "weighted", "tiles", "cube", "levelwise", "classes"]


@pytest.mark.parametrize("how", ALL)
@pytest.mark.parametrize("nulls", ["equal", "distinct"])
def test_nulls_and_duplicates(spark, how, nulls):
    rows = random_rows(14, 3, 2, 5, 0.3)
    df, spec = frame(spark, rows)
    spec = RelationSpec("t", spec.attrs, ("rid",), nulls)
    assert texts(planner.build(df, spec, how), 3) == brute(rows, nulls)


def test_floats(spark):
    rows = [(float("nan"), 0.0), (float("nan"), -0.0), (1.0, 0.0)]
    df, spec = frame(spark, rows, ["double", "double"])
    for how in ALL:
        assert texts(planner.build(df, spec, how), 2) == {"11": 1, "01": 2}, how


@pytest.mark.parametrize("rows", [[], [(1, 2, 3)], [(1, 2, 3)] * 2, [(1, 1, 1)] * 4, [(i, i, i) for i in range(4)], [(1, i, 2) for i in range(4)]])
def test_small_relations(spark, rows):
    df, spec = frame(spark, rows)
    for how in ("pairs", "tiles", "cube", "classes", "weighted"):
        assert texts(planner.build(df, spec, how), 3) == brute(rows), how
    ev = evidence.evidence_cube(df, spec)
    n = len(rows)
    assert multiset.empty_occ(ev, n).first()[0] == n * (n - 1) // 2 - sum(brute(rows).values())


@pytest.mark.parametrize("m", [63, 64, 65, 130])
def test_wide_masks(spark, m):
    rows = random_rows(9, m, 2, m)
    df, spec = frame(spark, rows)
    want = brute(rows)
    ev = evidence.evidence_tiles(df, spec, 2)
    assert texts(ev, m) == want
    coded = evidence.coded_relation(df, spec)
    rest, part = coded.where("rid <= 6"), coded.where("rid > 6")
    base = texts(evidence.evidence_tiles(None, spec, coded=rest), m)
    for strategy in ("greedy", "suffix"):
        more = texts(delta.delta_by_index(rest, part, spec, strategy, dense_min=3), m)
        assert {k: base.get(k, 0) + more.get(k, 0) for k in {*base, *more}} == want
    x = int(next(iter(want)), 2)
    assert {r["mask"] for r in multiset.as_text(tree.supersets(ev, x, m), m).collect()} == {t for t in want if int(t, 2) & x == x}
    if m == 65:
        nodes = tree.tree_build(ev, m)
        prefixes = {t[:k] + "0" * (m - k) for t in want for k in range(m + 1)}
        assert {r[0] for r in nodes.select(masks.text(F.col("node_mask"), m)).collect()} == prefixes
        parent = {r[0]: r[1] for r in nodes.select(masks.text(F.col("node_mask"), m), masks.text(F.col("parent_mask"), m)).collect()}
        assert all(p is None if "1" not in t else p == t[: t.rindex("1")] + "0" * (m - t.rindex("1")) for t, p in parent.items())


def test_positions_across_chunks(spark):
    df = spark.range(1, 4).select(F.when(F.col("id") == 1, 32768).when(F.col("id") == 2, 32769).otherwise(70000).cast("long").alias("rid"), F.lit(1).alias("a0"), F.col("id").alias("a1"))
    spec = RelationSpec.infer(df, "t", ["rid"])
    coded = evidence.coded_relation(df, spec)
    assert vectors.value_vectors(coded).where("attr = 0").count() == 3
    got = texts(delta.delta_by_index(coded.where("rid < 70000"), coded.where("rid = 70000"), spec, dense_min=0), 2)
    assert got == {"10": 2}
    assert sorted(r[0] for r in vectors.compact(coded).select("rid").collect()) == [1, 2, 3]
    assert vectors.needs_compaction(coded) and not vectors.needs_compaction(vectors.compact(coded))


def test_with_positions_and_pairs(spark):
    df = spark.range(37).select((F.col("id") % 5).alias("x"), F.col("id").alias("y"))
    placed = with_positions(df, RelationSpec("t", ("x", "y"), ("y",)))
    assert [(r["rid"], r["y"]) for r in placed.orderBy("rid").collect()] == [(i + 1, i) for i in range(37)]
    few = placed.where("rid <= 4")
    assert unordered_pairs(few).count() == 6
    assert unordered_pairs(few, few.where("rid <= 2")).count() == 2 * 2 + 1


def test_random_batches(spark):
    rnd = random.Random(2)
    rows = random_rows(30, 4, 3, 9)
    df, spec = frame(spark, rows)
    s = state.create(df, spec)
    live = {i + 1: r for i, r in enumerate(rows)}
    for step in range(2):
        gone = rnd.sample(sorted(live), 5)
        new = random_rows(6, 4, 5, 100 + step)
        inserts = spark.createDataFrame(new, "a0 int, a1 int, a2 int, a3 int")
        s = state.apply_batch(s, spark.createDataFrame([(g,) for g in gone], "rid long"), inserts, path=["bitmaps", "postings"][step])
        for g in gone:
            del live[g]
        live |= {r["rid"]: tuple(r[f"a{k}"] for k in range(4)) for r in s.rows.collect() if r["rid"] not in live}
        assert texts(s.evidence, 4) == brute(list(live.values())) and s.n == len(live)
    ev, n = s.evidence, s.n
    fds = {tuple(r) for r in dependencies.fds_by_transversals(ev, n, 4).collect()}
    assert fds == {tuple(r) for r in dependencies.fds_by_negative_cover(ev, n, 4).collect()}
    assert fds == {tuple(r) for r in lattice.as_frame(spark, lattice.lattice_init(s.rows, spec)).collect()}
    # deleting what was inserted gives the old evidence back
    t = state.apply_batch(state.apply_batch(s, None, inserts), inserts, None)
    assert texts(t.evidence, 4) == texts(ev, 4)


def test_only_empty_pairs(spark):
    """Without the empty agree-set, constants would be concluded here."""
    df, spec = frame(spark, [(1, 1), (2, 2)])
    ev = evidence.evidence_cube(df, spec)
    assert {tuple(r) for r in dependencies.fds_by_transversals(ev, 2, 2).collect()} == {("01", 0), ("10", 1)}


def test_strict_subtraction(spark):
    x = spark.createDataFrame([(1, 2)], "mask long, occ long")
    y = spark.createDataFrame([(1, 3)], "mask long, occ long")
    assert multiset.ms_subtract(x, y).count() == 0
    with pytest.raises(Exception, match="fewer than 0"):
        multiset.ms_subtract(x, y, strict=True).collect()


@settings(max_examples=60, deadline=None)
@given(st.lists(st.tuples(*[st.integers(0, 2)] * 4), min_size=1, max_size=8))
def test_product_strategies_agree(rows):
    batch = {i: r for i, r in enumerate(rows)}
    rng = np.random.default_rng(0)
    leaves = {(k, c): rng.random(40) < 0.4 for k in range(4) for c in range(3)}
    found = {}
    for s in ("independent", "greedy", "suffix"):
        plan = products.plan_products(batch, s)
        made = products.run_products(plan, leaves, 40, 4)
        found[s] = {t: (made[r][0].tolist(), made[r][1].tolist()) for t, r in plan.roots.items()}
        assert plan.products <= products.plan_products(batch, "independent").products
    assert found["independent"] == found["greedy"] == found["suffix"]


@settings(max_examples=60, deadline=None)
@given(st.lists(st.integers(0, 31), max_size=12))
def test_derivers_agree(negatives):
    """Minimal left sides by three ways, and by trying all."""
    full, rhs = 31, 1
    negatives = [n & ~rhs for n in negatives]
    valid = [x for x in range(32) if not x & rhs and not any(x & n == x for n in negatives)]
    want = {x for x in valid if not any(y != x and y & x == y for y in valid)}
    edges = [full & ~n & ~rhs for n in dependencies.maximal(negatives)]
    assert set(dependencies.transversals(edges)) == want
    assert set(dependencies.cover_from_negatives(negatives, rhs, full)) == want
    assert set(dependencies.cover_depth_first(negatives, rhs, full)) == want


@settings(max_examples=40, deadline=None)
@given(st.dictionaries(st.integers(1, 63), st.integers(1, 9), max_size=20), st.integers(0, 63))
def test_trie_search(held, x):
    trie = tree.Trie(held.items(), 6)
    assert dict(trie.search(x)) == {k: v for k, v in held.items() if k & x == x}
    for k in list(held):
        trie.remove(k)
    assert trie.root == [{}, 0]


def test_errors_are_antitone(spark):
    rows = random_rows(40, 4, 3, 1)
    df, spec = frame(spark, rows)
    ev = evidence.evidence_cube(df, spec)
    asked = [(x, 1) for x in range(0, 16, 2)]
    got = {int(r["lhs_text"], 2): r["violations"] for r in errors.fd_error(ev, 40, errors.candidates(spark, asked, 4), 4).collect()}
    assert all(got[x | y] <= got[x] for x in got for y in got)
    assert {x: v for x, v in got.items()} == {x: v for (x, _), v in errors.fd_error_groups(df, spec, asked).items()}
    assert errors.sampled_error(df, spec, ["a0"], ["a3"], 20)[1] > 0


def test_planner(spark):
    df, spec = frame(spark, random_rows(50, 3, 3, 3))
    p = planner.profile(df, spec)
    assert planner.choose(p) in p.costs() and "->" in planner.explain_choice(p)
    assert planner.maintain_or_rebuild(1000, 10, 10) == "maintain" and planner.maintain_or_rebuild(1000, 750, 0) == "rebuild"
    with pytest.raises(ValueError):
        planner.choose(planner.Profile(10**10, 40, 10**10, {}, 1e20))
