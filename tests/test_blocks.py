"""Builders on relations of many pairs: blocks, classes and batches against pairs counted in Python."""

import math
import random
import time
from collections import Counter
from datetime import datetime, timedelta

import numpy as np
import pytest
from pyspark.sql import functions as F

from pairbits.functions import masks
from pairbits.operators import evidence, multiset
from pairbits.operators.relation import RelationSpec

KINDS = "rid long, a int, b string, c double, d timestamp, e array<int>, f boolean"


def rows(n: int = 60):
    rnd = random.Random(3)
    day = datetime(2020, 1, 1)
    pick = [
        lambda: rnd.choice([None, 1, 2, 3]), lambda: rnd.choice([None, "", "x", "y"]), lambda: rnd.choice([None, 0.0, -0.0, math.nan, 1.5]), lambda: day + timedelta(days=rnd.randrange(20)),
        lambda: rnd.choice([None, [], [1], [1, 2]]), lambda: rnd.choice([None, True, False]),
    ]
    out = [tuple(p() for p in pick) for _ in range(n)]
    return [(i + 1, *r) for i, r in enumerate(out + out[:5])]


def same(x, y, nulls):
    if x is None or y is None:
        return x is y and nulls == "equal"
    return x == y or (x != x and y != y)


def counted(data, nulls):
    out = Counter()
    for i, x in enumerate(data):
        for y in data[:i]:
            out["".join("01"[same(p, q, nulls)] for p, q in zip(x[1:], y[1:]))] += 1
    out.pop("0" * (len(data[0]) - 1), None)
    return dict(out)


def texts(ev, m):
    return {r["mask"]: r["occ"] for r in multiset.as_text(ev, m).collect()}


def plan_of(df):
    return df._jdf.queryExecution().optimizedPlan().toString()


def relation(spark, data, nulls="equal"):
    df = spark.createDataFrame(data, KINDS)
    spec = RelationSpec.infer(df, "t", ["rid"])
    return df, RelationSpec("t", spec.attrs, ("rid",), nulls, spec.schema)


def one_class(spark, n):
    """One class of all rows, and one of its half."""
    df = spark.range(1, n + 1).select(F.col("id").alias("rid"), F.lit("x").alias("a"), (F.col("id") % 2).alias("b"), F.col("id").alias("c"))
    return df, RelationSpec.infer(df, "one", ["rid"]), {"110": 2 * math.comb(n // 2, 2), "100": (n // 2) ** 2}


BUILD = {
    "all classes": lambda d, s: evidence.static_class_pairs(d, s, False),
    "classes": evidence.static_class_pairs,
    "collisions": evidence.evidence_collisions,
    "pairs": evidence.evidence_pairs,
    "bootstrap": lambda d, s: evidence.evidence_bootstrap(d, s, 7),
    "tiles": evidence.evidence_tiles,
}


def _against_python(spark, how, monkeypatch):
    """Blocks of 8 rows, so that classes, pairs of blocks and runs of batches are all cut."""
    monkeypatch.setattr(evidence, "BLOCK_ROWS", 8)
    data = rows()
    for nulls in ("equal", "distinct"):
        df, spec = relation(spark, data, nulls)
        assert texts(BUILD[how](df, spec), spec.m) == counted(data, nulls), nulls


def _in_time(spark, how, n=20_000):
    """Over 10^8 pairs in a class: joined, made distinct or grouped as rows they took minutes."""
    df, spec, want = one_class(spark, n)
    began = time.time()
    assert texts(BUILD[how](df, spec), 3) == want
    assert time.time() - began < 60


def test_histogram_passes_over_seen_pairs():
    rnd = np.random.default_rng(1)
    for m in (3, 9, 17, 70):
        a, b = rnd.integers(-2, 4, (15, m)), rnd.integers(-2, 4, (9, m))
        u, v, big = rnd.integers(-2, 4, (15, 2)), rnd.integers(-2, 4, (9, 2)), 1 << 27
        w, x = rnd.integers(1, 4, 15) * big, rnd.integers(1, 4, 9) * big
        want = Counter()
        for i in range(15):
            for j in range(9):
                agree = (a[i] == b[j]) & (a[i] >= 0)
                if agree.any() and not ((u[i] == v[j]) & (u[i] >= 0)).any():
                    want[masks.pack_rows(agree[None])[0].tobytes()] += int(w[i]) * int(x[j])
        found, counts = masks.pair_histogram(a, b, w, x, seen=(u, v))
        assert {r.tobytes(): int(c) for r, c in zip(found, counts)} == dict(want)


def test_all_classes(spark, monkeypatch):
    _against_python(spark, "all classes", monkeypatch)


def test_all_classes_in_time(spark):
    _in_time(spark, "all classes")


def test_maximal_classes(spark, monkeypatch):
    _against_python(spark, "classes", monkeypatch)


def test_maximal_classes_in_time(spark):
    _in_time(spark, "classes")


def test_classes_inside_each_other(spark):
    """Six attributes, whose classes lie inside one another, are equal, or overlap."""
    df = spark.range(1, 8001).select(F.col("id").alias("rid"), F.lit(1).alias("a"), F.lit("x").alias("b"), *[(F.col("id") % k).alias(f"m{k}") for k in (2, 4, 3)], F.col("id").alias("c"))
    spec = RelationSpec.infer(df, "six", ["rid"])
    began = time.time()
    assert texts(evidence.static_class_pairs(df, spec), 6) == texts(evidence.evidence_cube(df, spec), 6)
    assert time.time() - began < 60


def test_maximal_classes_list_no_pairs(spark):
    """2 * 10^11 pairs, a thousand times those of the test above."""
    df, spec, want = one_class(spark, 600_000)
    began = time.time()
    assert texts(evidence.static_class_pairs(df, spec), 3) == want
    assert time.time() - began < 60


def test_maximal_classes_of_more_attributes(spark, monkeypatch):
    """Beyond CLASS_CUBE attributes classes are compared block by block."""
    monkeypatch.setattr(evidence, "CLASS_CUBE", 5)
    _against_python(spark, "classes", monkeypatch)


def test_classes_of_any_sizes(spark):
    """Eight attributes of few values: classes of a row are larger, smaller, equal or of one row; no
    task may list pairs, so no matrix of blocks is made."""
    rnd = random.Random(5)
    data = []
    for i in range(150):
        x, y, z = rnd.randrange(40), rnd.choice([None, 1, 2, 3]), rnd.randrange(150)
        data.append((i + 1, x, x // 2 if rnd.random() < 0.9 else None, x // 8, y, y if rnd.random() < 0.8 else 7, z, rnd.randrange(2), 1 if i else None))
    df = spark.createDataFrame(data, "rid long, " + ", ".join(f"v{k} int" for k in range(8)))
    inferred = RelationSpec.infer(df, "any", ["rid"])
    for nulls in ("equal", "distinct"):
        spec = RelationSpec("any", inferred.attrs, ("rid",), nulls, inferred.schema)
        ev = evidence.static_class_pairs(df, spec)
        assert texts(ev, 8) == counted(data, nulls), nulls
        assert "Join" not in plan_of(ev) and "Generate explode(transform" not in plan_of(ev)


def test_maximal_classes_deal_merged_rows(spark, monkeypatch):
    """Every cell was dealt out by its value, by its row and by its class: 60,000 cells each time."""
    n, dealt = 20_000, []
    df = spark.range(1, n + 1).select(F.col("id").alias("rid"), (F.col("id") % 2).alias("a"), (F.col("id") % 6).alias("b"), F.col("id").alias("c"))
    spec = RelationSpec.infer(df, "six", ["rid"])
    want = texts(evidence.evidence_cube(df, spec), 3)
    frame = type(df)
    deal = frame.repartition
    monkeypatch.setattr(frame, "repartition", lambda self, k, *keys: dealt.append(self.count()) or deal(self, k, *keys))
    for cells in (1 << 20, 0):
        monkeypatch.setattr(evidence, "LOCAL_CELLS", cells, raising=False)
        assert texts(evidence.static_class_pairs(df, spec), 3) == want
    assert sum(dealt) < 1000


@pytest.mark.parametrize("cells, most, longest", [(1 << 20, 1 << 17, 0), (0, 1 << 17, 64), (0, 1, 64), (0, 1 << 17, 0)])
def test_maximal_classes_listed_or_not(spark, monkeypatch, cells, most, longest):
    """Counted in tasks; too many classes, or too long values, for a list."""
    for name, value in (("LOCAL_CELLS", cells), ("MAX_CLASSES", most), ("LONGEST", longest), ("HELD_ROWS", 20)):
        monkeypatch.setattr(evidence, name, value)
    _against_python(spark, "classes", monkeypatch)


def test_maximal_classes_of_long_values(spark, monkeypatch):
    """Texts alike up to where they are cut are of one class only if they are equal."""
    x = "x" * evidence.LONGEST
    for values in ([x, x, x + "y", x[1:], None, None], [x + "y", x + "yy", x + "yz", x, x, None], [x + "y", x + "y", x + "yz", x, "", None]):
        data = [(i + 1, i // 3, v) for i, v in enumerate(values * 2)]
        df = spark.createDataFrame(data, "rid long, a int, b string")
        inferred = RelationSpec.infer(df, "long", ["rid"])
        for nulls in ("equal", "distinct"):
            spec = RelationSpec("long", inferred.attrs, ("rid",), nulls, inferred.schema)
            for cells in (1 << 20, 0):
                monkeypatch.setattr(evidence, "LOCAL_CELLS", cells)
                assert texts(evidence.static_class_pairs(df, spec), 2) == counted(data, nulls), (values, nulls, cells)


def test_maximal_classes_of_no_rows(spark, monkeypatch):
    df, spec = relation(spark, [])
    for cells in (1 << 20, -1):
        monkeypatch.setattr(evidence, "LOCAL_CELLS", cells)
        assert texts(evidence.static_class_pairs(df, spec), spec.m) == {}


def test_collisions(spark, monkeypatch):
    _against_python(spark, "collisions", monkeypatch)


def test_collisions_of_a_value_of_most_rows(spark):
    _in_time(spark, "collisions")


def test_pairs(spark, monkeypatch):
    _against_python(spark, "pairs", monkeypatch)


def test_pairs_are_dealt_out(spark):
    df, spec, want = one_class(spark, 20_000)
    ev = evidence.evidence_pairs(df, spec, keep_empty=True)
    assert texts(ev, 3) == want
    assert "rida" not in plan_of(ev)  # no nested-loop join, whose streamed side was one task


def test_bootstrap(spark, monkeypatch):
    _against_python(spark, "bootstrap", monkeypatch)


def test_bootstrap_of_many_batches(spark):
    """The plan had two joins a batch, each with a broadcast."""
    df, spec, want = one_class(spark, 400)
    few, many = (evidence.evidence_bootstrap(df, spec, b) for b in (200, 2))
    assert texts(many, 3) == texts(few, 3) == want
    assert plan_of(many).count("Join") == plan_of(few).count("Join")


def test_value_blocks(spark, monkeypatch):
    monkeypatch.setattr(evidence, "PART_ROWS", 20)
    _against_python(spark, "tiles", monkeypatch)
    data = rows(0)
    df, spec = relation(spark, data)
    assert texts(evidence.evidence_tiles(df, spec), spec.m) == {}


def test_tiles_do_not_copy_rows(spark, monkeypatch):
    """Rows were exploded once per block: the disk that took grew with the square of the rows."""
    n, made = 30_000, []
    df = spark.range(n).select(F.col("id").alias("rid"), *[(F.col("id") % k).alias(f"v{k}") for k in (9973, 50, 11, 7, 3)])
    spec = RelationSpec.infer(df, "many", ["rid"])
    fold = evidence.fold_words
    monkeypatch.setattr(evidence, "fold_words", lambda partial, m, *keys: made.append(plan_of(partial)) or fold(partial, m, *keys))
    assert texts(evidence.evidence_tiles(df, spec), 5) == texts(evidence.evidence_cube(df, spec), 5)
    assert not any("explode" in p for p in made)


def test_tiles_in_time(spark):
    """2 * 10^10 pairs."""
    df, spec, want = one_class(spark, 200_000)
    began = time.time()
    assert texts(evidence.evidence_tiles(df, spec), 3) == want
    assert time.time() - began < 60


def test_tiles_deal_few_rows_to_few_tasks(spark, monkeypatch):
    """Each attribute's blocks were dealt to as many tasks as the session has partitions; times without
    zone were shuffled as texts."""
    day = datetime(2020, 1, 1)
    data = [(i + 1, i % 97, i % 5 or None, day + timedelta(hours=i % 31)) for i in range(300)]
    df = spark.createDataFrame(data, "rid long, a int, b int, c timestamp_ntz")
    spec = RelationSpec.infer(df, "few", ["rid"])
    assert "CAST" not in str(evidence._plain(F.col("c"), df.schema["c"].dataType)).upper()
    frame, dealt = type(df), []
    deal = frame.repartition
    monkeypatch.setattr(frame, "repartition", lambda self, n, *keys: dealt.append(n) or deal(self, n, *keys))
    before = spark.conf.get("spark.sql.shuffle.partitions")
    spark.conf.set("spark.sql.shuffle.partitions", "300")
    try:
        for build in (evidence.evidence_tiles, evidence.static_class_pairs):
            assert texts(build(df, spec), 3) == counted(data, "equal")
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", before)
    assert dealt and max(dealt) <= 2 * spark.sparkContext.defaultParallelism
