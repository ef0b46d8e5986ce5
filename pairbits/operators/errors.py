"""Errors of approximate dependencies and keys, from pairs, from groups, and from the evidence."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import masks
from . import evidence
from .relation import RelationSpec


def pair_total(n: int) -> int:
    return n * (n - 1) // 2


def _error(violations, n: int):
    return F.lit(0.0) if n < 2 else violations.cast("double") / F.lit(float(pair_total(n)))


def candidates(spark, pairs: list[tuple[int, int]], m: int) -> DataFrame:
    """(lhs, rhs, lhs_text, rhs_text): attribute sets as masks; rhs may have several attributes."""
    rows = [(format(x, f"0{m}b"), format(a, f"0{m}b"), *([x, a] if not masks.is_wide(m) else [masks.words_of(x, m), masks.words_of(a, m)])) for x, a in pairs]
    kind = "array<long>" if masks.is_wide(m) else "long"
    return spark.createDataFrame(rows, f"lhs_text string, rhs_text string, lhs {kind}, rhs {kind}")


def fd_error(ev: DataFrame, n: int, wanted: DataFrame, m: int) -> DataFrame:
    """(lhs_text, rhs_text, violations, error): pairs whose agree-set has lhs but not all of rhs, over
    all pairs. wanted comes from candidates(): driver parameters, so it is broadcast. A pair agreeing
    on nothing violates an empty lhs only; those come from n."""
    c = F.broadcast(wanted)
    hit = ev.join(c, ~masks.satisfies(F.col("mask"), F.col("lhs"), F.col("rhs"), m)).groupBy("lhs_text", "rhs_text").agg(F.sum("occ").alias("v"))
    none = ev.agg((F.lit(pair_total(n)) - F.coalesce(F.sum("occ"), F.lit(0))).alias("none"))
    out = wanted.select("lhs_text", "rhs_text").join(hit, ["lhs_text", "rhs_text"], "left").crossJoin(F.broadcast(none))
    empty_lhs = ~F.contains(F.col("lhs_text"), F.lit("1")) & F.contains(F.col("rhs_text"), F.lit("1"))
    violations = F.coalesce("v", F.lit(0)) + F.when(empty_lhs, F.col("none")).otherwise(0)
    return out.select("lhs_text", "rhs_text", violations.cast("long").alias("violations"), _error(violations, n).alias("error"))


def fd_error_pairs(df: DataFrame, spec: RelationSpec, lhs, rhs) -> DataFrame:
    """By definition over row pairs: equal on lhs, different on at least one attribute of rhs."""
    ev = evidence.evidence_pairs(df, spec, keep_empty=True)
    m, x, a = spec.m, spec.mask(lhs), spec.mask(rhs)
    n = df.count()
    bad = ~masks.satisfies(F.col("mask"), masks.literal(x, m), masks.literal(a, m), m)
    return ev.agg(F.coalesce(F.sum(F.when(bad, F.col("occ"))), F.lit(0)).alias("violations")).select("violations", _error(F.col("violations"), n).alias("error"))


def fd_error_groups(df: DataFrame, spec: RelationSpec, pairs: list[tuple[int, int]]) -> dict[tuple[int, int], int]:
    """Violating pairs from group sizes: pairs equal on lhs less pairs equal on lhs and rhs. Linear."""
    sets = sorted({x for x, _ in pairs} | {x | a for x, a in pairs} - {0})
    counts = evidence.superset_counts(df, spec, [s for s in sets if s])
    counts[0] = pair_total(df.count())
    return {(x, a): counts[x] - counts[x | a] for x, a in pairs}


def key_error(ev: DataFrame, n: int, x: int, m: int) -> DataFrame:
    """One row (pairs, error): pairs that agree on all of x, over all pairs."""
    from .tree import supersets

    if x == 0:
        return ev.limit(0).agg(F.lit(pair_total(n)).cast("long").alias("pairs")).select("pairs", _error(F.col("pairs"), n).alias("error"))
    return supersets(ev, x, m).agg(F.coalesce(F.sum("occ"), F.lit(0)).alias("pairs")).select("pairs", _error(F.col("pairs"), n).alias("error"))


def _superset_occ(ev: DataFrame, sets: list[int], m: int) -> dict[int, int]:
    from .tree import batch_supersets

    rows = batch_supersets(ev, sets, m).collect()  # one row per asked set
    return {int(r["query"], 2): int(r["occ"]) for r in rows}


def approximate_fds(ev: DataFrame, n: int, m: int, eps: float, max_lhs: int | None = None) -> list[tuple[int, int, float]]:
    """Minimal (lhs, rhs, error) with error <= eps (of at most max_lhs attributes, if given): error falls as lhs
    grows, so a level holds only extensions of sets that are still too wrong. One job per level."""
    total = pair_total(n)
    full = (1 << m) - 1
    out: list[tuple[int, int, float]] = []
    open_: dict[int, set[int]] = {1 << k: {0} for k in range(m)}
    known = {0: total}
    while any(open_.values()):
        asked = {x for xs in open_.values() for x in xs} | {x | a for a, xs in open_.items() for x in xs}
        asked -= known.keys()
        if asked:
            known |= _superset_occ(ev, sorted(asked), m)
        nxt: dict[int, set[int]] = {}
        for a, xs in open_.items():
            fail = set()
            for x in xs:
                e = (known[x] - known[x | a]) / total if total else 0.0
                if e <= eps:
                    out.append((x, a, e))
                else:
                    fail.add(x)
            done = [x for x, b, _ in out if b == a]
            grown = {x | 1 << k for x in fail if x.bit_count() < (m if max_lhs is None else max_lhs) for k in range(m) if not (x | a) >> k & 1}
            nxt[a] = {x for x in grown if not any(d & x == d for d in done)}
        open_ = nxt
    return sorted(out, key=lambda r: (r[1], r[0].bit_count(), r[0] ^ full))


def approximate_keys(ev: DataFrame, n: int, m: int, eps: float, max_size: int | None = None) -> list[tuple[int, float]]:
    """Minimal attribute sets on which at most eps of all pairs agree."""
    total = pair_total(n)
    out: list[tuple[int, float]] = []
    level = {0}
    while level:
        occ = {0: total} | (_superset_occ(ev, sorted(level - {0}), m) if level - {0} else {})
        fail = set()
        for x in level:
            e = occ[x] / total if total else 0.0
            if e <= eps:
                out.append((x, e))
            else:
                fail.add(x)
        grown = {x | 1 << k for x in fail if x.bit_count() < (m if max_size is None else max_size) for k in range(m) if not x >> k & 1}
        level = {x for x in grown if not any(d & x == d for d, _ in out)}
    return sorted(out)


def sampled_error(df: DataFrame, spec: RelationSpec, lhs, rhs, pairs: int, confidence: float = 0.95, seed: int = 1) -> tuple[float, float]:
    """An estimate from random pairs (approximate, unlike all else here) and its Hoeffding half-width."""
    import math

    half = df.orderBy(F.rand(seed)).limit(pairs).withColumn("p_", F.row_number().over(_order(seed)))
    other = df.orderBy(F.rand(seed + 1)).limit(pairs).withColumn("p_", F.row_number().over(_order(seed + 1)))
    a = half.select("p_", F.col("rid").alias("rida"), *[F.col(f"`{c}`").alias(f"a{k}") for k, c in enumerate(spec.attrs)])
    b = other.select("p_", F.col("rid").alias("ridb"), *[F.col(f"`{c}`").alias(f"b{k}") for k, c in enumerate(spec.attrs)])
    x, y = masks.literal(spec.mask(lhs), spec.m), masks.literal(spec.mask(rhs), spec.m)
    got = a.join(b, "p_").where("rida <> ridb").select((~masks.satisfies(evidence.pair_mask(spec), x, y, spec.m)).cast("double").alias("bad")).agg(F.avg("bad"), F.count(F.lit(1))).first()
    n = max(1, got[1])
    return float(got[0] or 0.0), math.sqrt(math.log(2 / (1 - confidence)) / (2 * n))


def _order(seed: int):
    from pyspark.sql import Window

    return Window.orderBy(F.xxhash64("rid", F.lit(seed)))
