"""The worked example, value by value."""

import pytest
from pyspark.sql import functions as F

from pairbits.functions import masks
from pairbits.operators import delta, dependencies, dictionary, errors, evidence, lattice, multiset, tree, vectors
from pairbits.plans import products
from pairbits.sources import relations, state

CURRENT = {"0010": 2, "0100": 1, "1000": 1, "0011": 1}
NEXT = {"0010": 2, "0100": 2, "1000": 2, "0011": 2}
FDS = {("0110", 0), ("0101", 0), ("1010", 1), ("1001", 1), ("0001", 2), ("1100", 2), ("1100", 3), ("1010", 3), ("0110", 3)}
KEYS = {"1100", "1010", "1001", "0110", "0101"}


def texts(ev, m=4):
    return {r["mask"]: r["occ"] for r in multiset.as_text(ev, m).collect()}


@pytest.fixture(scope="module")
def emp(spark):
    return {w: relations.emp(spark, w)[0] for w in ("current", "next", "inserts", "deletes")}, relations.emp(spark)[1]


@pytest.mark.parametrize("how", ["pairs", "collisions", "weighted", "tiles", "cube", "levelwise", "classes", "all classes", "collect", "bootstrap"])
def test_evidence(emp, how):
    df, spec = emp
    build = {
        "pairs": evidence.evidence_pairs, "collisions": evidence.evidence_collisions, "weighted": evidence.evidence_weighted, "tiles": lambda d, s: evidence.evidence_tiles(d, s, 3),
        "cube": evidence.evidence_cube, "levelwise": evidence.evidence_levelwise, "classes": evidence.static_class_pairs, "all classes": lambda d, s: evidence.static_class_pairs(d, s, False),
        "collect": lambda d, s: evidence.static_class_pairs(d, s, mask_by="collect"), "bootstrap": lambda d, s: evidence.evidence_bootstrap(d, s, 2),
    }[how]
    assert texts(build(df["current"], spec)) == CURRENT
    assert texts(build(df["next"], spec)) == NEXT


def test_empty_pairs(emp):
    df, spec = emp
    assert multiset.empty_occ(evidence.evidence_pairs(df["current"], spec), 4).first()[0] == 1
    assert texts(multiset.with_empty(evidence.evidence_cube(df["next"], spec), 5, 4)) == NEXT | {"0000": 2}
    assert {r[0] for r in evidence.evidence_set(df["current"], spec).select(masks.text(F.col("mask"), 4)).collect()} == {*CURRENT, "0000"}


def test_deltas(emp):
    df, spec = emp
    minus = delta.delete_delta_pairs(df["current"], df["deletes"], spec)
    assert texts(minus) == {"0010": 1, "0011": 1}
    rest = df["current"].where("rid <> 4")
    plus = delta.insert_delta_pairs(rest, df["inserts"], spec)
    assert texts(plus) == {"1000": 1, "0100": 1, "0011": 2, "0010": 1}
    assert texts(multiset.merge_evidence(evidence.evidence_pairs(df["current"], spec), plus, minus)) == NEXT
    # with sets alone {P} would be lost although another pair still has it
    assert "0010" in texts(multiset.ms_subtract(evidence.evidence_pairs(df["current"], spec), minus))
    assert delta.compares_plus(4, 1, 2, 4) == 40 and delta.compares_minus(4, 1, 4) == 16
    assert delta.exact_pairs(3, 2) == 7 and delta.exact_pairs(3, 1) == 3


@pytest.mark.parametrize("path", ["bitmaps", "postings"])
@pytest.mark.parametrize("strategy", ["greedy", "suffix", "independent", "exhaustive"])
def test_index_deltas(spark, emp, path, strategy):
    df, spec = emp
    every = df["current"].unionByName(df["inserts"])
    coded = evidence.coded_relation(every, spec)
    rest, new, gone = coded.where("rid < 4"), coded.where("rid > 4"), coded.where("rid = 4")
    for dense_min in (0, 2):
        assert texts(delta.delta_by_index(rest, new, spec, strategy, path, dense_min)) == {"1000": 1, "0100": 1, "0011": 2, "0010": 1}
        assert texts(delta.delta_by_index(rest, gone, spec, strategy, path, dense_min)) == {"0010": 1, "0011": 1}


def test_vectors(emp):
    df, spec = emp
    words = dictionary.build_dictionary(df["current"], spec)
    assert {(r["attr"], r["value"]): r["code"] for r in words.collect()}[3, "2500"] in (0, 1, 2)
    assert words.count() == 11
    assert {r["attr"]: r["vectors"] for r in vectors.count_value_vectors(df["current"], spec).collect()} == {"FN": 3, "LN": 3, "P": 2, "S": 3}
    coded = evidence.coded_relation(df["current"], spec)
    dense = vectors.value_vectors(coded)
    names = {(r["attr"], r["code"]): r["value"] for r in words.collect()}
    bits = {names[r["attr"], r["code"]]: "".join(str(r["bits"][0] >> i & 1) for i in range(4)) for r in dense.collect() if r["attr"] != 3} | {names[r["attr"], r["code"]]: "".join(str(r["bits"][0] >> i & 1) for i in range(4)) for r in dense.collect() if r["attr"] == 3}
    assert (bits["John"], bits["Marie"], bits["Bond"], bits["Manager"], bits["3000"]) == ("1000", "0110", "1010", "1101", "0101")
    ev = delta.tuple_vectors(dense, delta.batch_codes(coded), spec).where("rid <= 4")
    got = {}
    for r in ev.select("t", "rid", masks.text(F.col("mask"), 4).alias("mask")).collect():
        got[r["t"], r["rid"]] = r["mask"]
    want = {1: "1111 0010 0100 0010", 2: "0010 1111 1000 0011", 3: "0100 1000 1111 0000", 4: "0010 0011 0000 1111"}
    assert got == {(t, i + 1): x for t, row in want.items() for i, x in enumerate(row.split())}
    own = {(r["t"], r["mask"]): r["occ"] for r in multiset.as_text(delta.vector_to_multiset(ev, 4), 4).collect()}
    by_def = {(r["t"], r["mask"]): r["occ"] for r in multiset.as_text(delta.tuple_evidence_pairs(df["current"], df["current"], spec), 4).collect()}
    assert own == by_def and own[1, "0010"] == 2 and own[1, "0100"] == 1


def test_products():
    batch = {1: (11, 12, 13, 14), 2: (21, 12, 13, 14), 3: (31, 32, 13, 14), 4: (41, 42, 13, 14)}
    count = {s: products.plan_products(batch, s).products for s in ("independent", "greedy", "suffix")}
    assert count == {"independent": 12, "greedy": 8, "suffix": 8}
    picks = products.plan_products(batch).picks
    assert [p[2] for p in picks[:2]] == [4, 2] and {p[2] for p in picks[2:]} == {1}
    pairs = products.pair_tuples_map(batch)
    assert len(pairs) == 8 and len(pairs[(2, 13), (3, 14)]) == 4 and len(pairs[(1, 12), (2, 13)]) == 2
    assert len(products.tuple_vectors_map(batch)[1]) == 4
    assert products.plan_products({1: (5,)}).products == 0


@pytest.mark.parametrize("deriver", [dependencies.fds_by_transversals, dependencies.fds_by_negative_cover, dependencies.fds_by_difference_sets])
def test_fds(emp, deriver):
    df, spec = emp
    for which, n in (("current", 4), ("next", 5)):
        ev = evidence.evidence_pairs(df[which], spec)
        assert {tuple(r) for r in deriver(ev, n, 4).collect()} == FDS
        assert {r[0] for r in dependencies.minimal_keys(ev, n, 4).collect()} == KEYS
    top = {(r["rhs"], r["mask"]) for r in dependencies.maximal_sets(evidence.evidence_pairs(df["current"], spec), 4, 4).collect()}
    assert {x for a, x in top if a == 0} == {"0100", "0011"}
    assert {tuple(r) for r in dependencies.complement_edges(dependencies.maximal_sets(evidence.evidence_pairs(df["current"], spec), 4, 4, [0]), 4).collect()} == {(0, "0011"), (0, "0100")}


def test_lattice(spark, emp):
    df, spec = emp
    s = lattice.lattice_init(df["current"], spec)
    assert {tuple(r) for r in lattice.as_frame(spark, s).collect()} == FDS
    rest = df["current"].where("rid <> 4")
    for direction in ("down", "up"):
        t = lattice.lattice_insert(lattice.lattice_delete(s, rest, direction), df["next"])
        assert {tuple(r) for r in lattice.as_frame(spark, t).collect()} == FDS
    assert lattice.fd_valid_by_partitions(df["current"], spec, ["S"], "P").first()[0]
    assert not lattice.fd_valid_by_partitions(df["current"], spec, ["P"], "S").first()[0]


def test_tree(emp):
    df, spec = emp
    ev = evidence.evidence_pairs(df["next"], spec)
    nodes = tree.tree_build(ev, 4)
    assert {(r[0], r[1]) for r in nodes.select(masks.text(F.col("node_mask"), 4), "held").collect()} == {("0000", False), ("1000", True), ("0100", True), ("0010", True), ("0011", True)}
    for x in range(16):
        want = {r[0] for r in tree.supersets(ev, x, 4).select("mask").collect()}
        assert {r[0] for r in tree.tree_supersets(nodes, x, 4).collect()} == want
    gone = ev.where("mask = 3")
    assert tree.tree_remove(nodes, gone, 4).count() == 4 and tree.tree_remove(nodes, gone, 4, "lazy").count() == 5
    assert tree.tree_contains(nodes, 3, 4).first()[0] and not tree.tree_contains(nodes, 12, 4).first()[0]
    sums = {r["query"]: r["occ"] for r in tree.batch_supersets(ev, [2, 3, 15], 4).collect()}
    assert sums == {"0010": 4, "0011": 2, "1111": 0}


def test_errors(spark, emp):
    df, spec = emp
    asked = [(4, 2), (2, 1), (1, 2), (8, 4)]
    for which, n, want in (("current", 4, [1 / 6, 1 / 3, 0, 1 / 6]), ("next", 5, [0.2, 0.2, 0, 0.2])):
        ev = evidence.evidence_pairs(df[which], spec)
        got = {(r["lhs_text"], r["rhs_text"]): r["error"] for r in errors.fd_error(ev, n, errors.candidates(spark, asked, 4), 4).collect()}
        assert [got[format(x, "04b"), format(a, "04b")] for x, a in asked] == pytest.approx(want)
        assert errors.fd_error_pairs(df[which], spec, ["LN"], ["P"]).first()["error"] == pytest.approx(want[0])
    ev = evidence.evidence_pairs(df["current"], spec)
    assert [errors.key_error(ev, 4, x, 4).first()["error"] for x in (8, 4, 2, 1)] == pytest.approx([1 / 6, 1 / 6, 1 / 2, 1 / 6])
    assert errors.fd_error_groups(df["current"], spec, asked) == {(4, 2): 1, (2, 1): 2, (1, 2): 0, (8, 4): 1}


def test_state(spark, emp):
    df, spec = emp
    s = state.create(df["current"], spec)
    assert texts(s.evidence) == CURRENT and s.n == 4
    for order in ("delete_first", "insert_first"):
        t = state.apply_batch(s, df["deletes"], df["inserts"].drop("rid"), order=order)
        assert texts(t.evidence) == NEXT and t.n == 5
    assert state.apply_batch(t, None, df["inserts"].drop("rid"), version=t.version) is t
    assert {(r[0], r[1]) for r in state.delta_agree_sets(t, 0).select(masks.text(F.col("mask"), 4), "change").collect()} == {("0100", 1), ("1000", 1), ("0011", 1)}
    u = state.compacted(t)
    assert sorted(r[0] for r in u.rows.select("rid").collect()) == [1, 2, 3, 4, 5]
    with pytest.raises(ValueError):
        state.apply_batch(t, df["deletes"].drop("rid"), None)
