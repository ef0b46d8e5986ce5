"""Functional dependencies and keys from agree-sets.

Three derivers of minimal FDs (transversals of complements, negative cover, difference sets searched
depth-first), keys from maximal non-keys, incremental refresh, and monitoring over time.

All take the evidence (mask, occ) and the number of rows n, which tells whether some pair agrees on
nothing.  Per right-hand side the work runs in its own group; groups hold maximal agree-sets only,
which tasks reduce before the shuffle.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import masks
from .errors import pair_total


def _bitsets(sets) -> tuple[list[int], np.ndarray]:
    """Distinct sets, largest first, and the same as rows of 64-bit words."""
    every = sorted(set(sets), key=lambda v: (-v.bit_count(), v))
    words = max(1, -(-max((v.bit_length() for v in every), default=1) // 64))
    data = b"".join(v.to_bytes(8 * words, "little") for v in every)
    return every, np.frombuffer(data, "<u8").reshape(len(every), words)


def maximal(sets) -> list[int]:
    """The members of sets that no other one contains, largest first. Sets of one size cannot contain
    one another, so each size is compared, vectorised, with the larger ones that were kept."""
    every, rows = _bitsets(sets)
    if len(every) < 64:
        out: list[int] = []
        for s in every:
            if not any(s & k == s for k in out):
                out.append(s)
        return out
    sizes = np.array([v.bit_count() for v in every])
    kept = np.empty((0, rows.shape[1]), np.uint64)
    out = []
    for size in np.unique(sizes)[::-1]:
        at = np.flatnonzero(sizes == size)
        inside = np.zeros(len(at), np.bool_)
        step = max(1, 4_000_000 // max(1, kept.size))
        for lo in range(0, len(at), step):
            part = rows[at[lo : lo + step]]
            inside[lo : lo + step] = ((part[:, None, :] & ~kept[None, :, :]) == 0).all(axis=2).any(axis=1)
        kept = np.concatenate((kept, rows[at[~inside]]))
        out += [every[i] for i in at[~inside].tolist()]
    return out


def minimal(sets) -> list[int]:
    """The members of sets that contain no other one, smallest first."""
    sets = set(sets)
    full = (1 << max((v.bit_length() for v in sets), default=0)) - 1
    return [full & ~v for v in maximal(full & ~v for v in sets)]


def covers(edges, limit: int | None = None):
    """Minimal sets that meet every edge, one by one: depth first, each vertex of the set keeping an
    edge that it alone meets (so no set is made twice and none has to be compared with others). Memory
    is bounded by the depth, whatever their number; more than `limit` sets raise."""
    edges = sorted(minimal(edges), key=lambda e: e.bit_count())
    if edges and not edges[0]:
        return
    hits: dict[int, int] = {}
    for i, e in enumerate(edges):
        while e:
            v = e & -e
            e ^= v
            hits[v] = hits.get(v, 0) | 1 << i
    made = 0
    every = 0
    for v in hits:
        every |= v
    stack = [(0, every, (1 << len(edges)) - 1, ())]
    while stack:
        chosen, free, left, alone = stack.pop()
        if not left:
            made += 1
            if limit and made > limit:
                raise ValueError(f"more than {limit} covers")
            yield chosen
            continue
        edge = edges[(left & -left).bit_length() - 1] & free
        rest = free & ~edge
        while edge:
            v = edge & -edge
            edge ^= v
            hit = hits[v]
            kept = tuple(x & ~hit for x in alone)
            if all(kept):
                stack.append((chosen | v, rest, left & ~hit, (*kept, left & hit)))
            rest |= v


def transversals(edges, limit: int | None = None) -> list[int]:
    """Minimal sets that meet every edge. No edge: the empty set; an empty edge: none. More than `limit`
    sets raise."""
    return list(covers(edges, limit))


def cover_from_negatives(negatives, rhs: int, full: int, limit: int | None = None) -> list[int]:
    """Minimal left sides by specialising a positive cover against each maximal non-dependency."""
    cover = [0]
    for n in maximal(negatives):
        broken = [x for x in cover if x & n == x]
        kept = [x for x in cover if x & n != x]
        rest = full & ~n & ~rhs
        for x in broken:
            r = rest
            while r:
                v = r & -r
                r ^= v
                y = x | v
                if not any(k & y == k for k in kept):
                    kept.append(y)
        cover = minimal(kept)
        if limit and len(cover) > limit:
            raise ValueError(f"more than {limit} covers")
    return cover


def cover_depth_first(negatives, rhs: int, full: int, limit: int | None = None) -> list[int]:
    """Minimal left sides as minimal covers of the difference sets, searched depth-first with the
    attribute that covers most of the rest first."""
    diffs = minimal(full & ~n & ~rhs for n in negatives)
    if any(d == 0 for d in diffs):
        return []
    out: list[int] = []

    def needed(x):
        """Every attribute of x is the only one of x in some difference set."""
        r = x
        while r:
            v = r & -r
            r ^= v
            if not any(d & x == v for d in diffs):
                return False
        return True

    def search(x, left, allowed):
        if not left:
            if needed(x):
                out.append(x)
                if limit and len(out) > limit:
                    raise ValueError(f"more than {limit} covers")
            return
        counts: dict[int, int] = {}
        for d in left:
            r = d & allowed
            while r:
                v = r & -r
                r ^= v
                counts[v] = counts.get(v, 0) + 1
        rest = allowed
        for v in sorted(counts, key=lambda v: (-counts[v], v)):
            rest &= ~v
            search(x | v, [d for d in left if not d & v], rest)

    search(0, diffs, full & ~rhs)
    return minimal(out)


# --- frames ---------------------------------------------------------------------------------------


def _texts(ev: DataFrame, n: int, m: int) -> DataFrame:
    """(mask as text), the empty agree-set included where it occurs."""
    held = ev.where("occ > 0").select(masks.text(F.col("mask"), m).alias("mask"))
    none = ev.agg(F.coalesce(F.sum("occ"), F.lit(0)).alias("s")).where(F.lit(pair_total(n)) > F.col("s")).select(F.lit("0" * m).alias("mask"))
    return held.unionByName(none)


def maximal_sets(ev: DataFrame, n: int, m: int, rhs: list[int] | None = None) -> DataFrame:
    """(rhs INT, mask text): for each attribute, the maximal agree-sets that lack it; reduced inside
    tasks first, then per attribute."""
    wanted = list(range(m)) if rhs is None else list(rhs)

    def inside(batches):
        held: dict[int, list[int]] = {}
        for b in batches:
            values = [int(x, 2) for x in b["mask"]]
            for a in wanted:
                bit = 1 << (m - 1 - a)
                held[a] = maximal([*held.get(a, []), *(v for v in values if not v & bit)])
        yield pd.DataFrame([(a, format(v, f"0{m}b")) for a, vs in held.items() for v in vs], columns=["rhs", "mask"])

    def across(pdf):
        a = int(pdf["rhs"].iloc[0])
        return pd.DataFrame([(a, format(v, f"0{m}b")) for v in maximal(int(x, 2) for x in pdf["mask"])], columns=["rhs", "mask"])

    return _texts(ev, n, m).mapInPandas(inside, "rhs int, mask string").groupBy("rhs").applyInPandas(across, "rhs int, mask string")


def complement_edges(maximal_: DataFrame, m: int) -> DataFrame:
    """(rhs, edge text): attributes outside the maximal set and the right side."""
    cut = F.expr("concat(substring(translate(mask, '01', '10'), 1, rhs), '0', substring(translate(mask, '01', '10'), rhs + 2))")
    return maximal_.select("rhs", cut.alias("edge"))


def minimal_transversals(edges: DataFrame, m: int, limit: int | None = None) -> DataFrame:
    """(rhs, lhs text) of (rhs, edge) frames, one group per right side."""

    def run(pdf):
        a = int(pdf["rhs"].iloc[0])
        return pd.DataFrame([(a, format(x, f"0{m}b")) for x in transversals((int(e, 2) for e in pdf["edge"]), limit)], columns=["rhs", "lhs"])

    return edges.groupBy("rhs").applyInPandas(run, "rhs int, lhs string")


def _with_constants(found: DataFrame, maximal_: DataFrame, m: int, rhs=None) -> DataFrame:
    """Attributes that no agree-set lacks are constant: the empty left side determines them."""
    spark = found.sparkSession
    every = spark.createDataFrame([(a,) for a in (range(m) if rhs is None else rhs)], "rhs int")
    constant = every.join(maximal_.select("rhs").distinct(), "rhs", "left_anti").select("rhs", F.lit("0" * m).alias("lhs"))
    return found.unionByName(constant).select("lhs", "rhs")


def fds_by_transversals(ev: DataFrame, n: int, m: int, rhs=None, limit: int | None = None) -> DataFrame:
    """(lhs text, rhs INT): all minimal FDs."""
    top = maximal_sets(ev, n, m, rhs)
    return _with_constants(minimal_transversals(complement_edges(top, m), m, limit), top, m, rhs)


def _by(cover, ev, n, m, rhs, limit):
    top = maximal_sets(ev, n, m, rhs)
    full = (1 << m) - 1

    def run(pdf):
        a = int(pdf["rhs"].iloc[0])
        found = cover([int(x, 2) for x in pdf["mask"]], 1 << (m - 1 - a), full, limit)
        return pd.DataFrame([(a, format(x, f"0{m}b")) for x in found], columns=["rhs", "lhs"])

    return _with_constants(top.groupBy("rhs").applyInPandas(run, "rhs int, lhs string"), top, m, rhs)


def fds_by_negative_cover(ev: DataFrame, n: int, m: int, rhs=None, limit: int | None = None) -> DataFrame:
    return _by(cover_from_negatives, ev, n, m, rhs, limit)


def fds_by_difference_sets(ev: DataFrame, n: int, m: int, rhs=None, limit: int | None = None) -> DataFrame:
    return _by(cover_depth_first, ev, n, m, rhs, limit)


def non_keys(ev: DataFrame, n: int, m: int) -> DataFrame:
    """(mask text): attribute sets on which some pair agrees (the agree-sets themselves)."""
    return _texts(ev, n, m)


def maximal_non_keys(ev: DataFrame, n: int, m: int) -> DataFrame:
    def inside(batches):
        held: list[int] = []
        for b in batches:
            held = maximal([*held, *(int(x, 2) for x in b["mask"])])
        yield pd.DataFrame([(format(v, f"0{m}b"),) for v in held], columns=["mask"])

    first = _texts(ev, n, m).mapInPandas(inside, "mask string").withColumn("g", F.lit(0))
    return first.groupBy("g").applyInPandas(lambda pdf: pd.DataFrame([(format(v, f"0{m}b"),) for v in maximal(int(x, 2) for x in pdf["mask"])], columns=["mask"]), "mask string")


def minimal_keys(ev: DataFrame, n: int, m: int, limit: int | None = None) -> DataFrame:
    """(key text). Duplicate rows: no key. Fewer than two rows: the empty key."""
    full = (1 << m) - 1
    if n < 2:
        return ev.sparkSession.createDataFrame([("0" * m,)], "key string")

    def run(pdf):
        found = transversals((full & ~int(x, 2) for x in pdf["mask"]), limit)
        return pd.DataFrame([(format(x, f"0{m}b"),) for x in found], columns=["key"])

    return maximal_non_keys(ev, n, m).withColumn("g", F.lit(0)).groupBy("g").applyInPandas(run, "key string")


def affected_rhs(changes: DataFrame, m: int) -> list[int]:
    """Right sides that an appeared or vanished mask concerns: those it lacks. At most m numbers."""
    text = masks.text(F.col("mask"), m)
    hit = changes.select(F.explode(F.sequence(F.lit(0), F.lit(m - 1))).alias("a"), text.alias("t")).where("substring(t, a + 1, 1) = '0'")
    return sorted(r[0] for r in hit.select("a").distinct().collect())


def refresh_fds(fds: DataFrame, changes: DataFrame, ev: DataFrame, n: int, m: int, deriver=fds_by_negative_cover, empty_changed: bool = True) -> DataFrame:
    """FDs after a batch: only right sides that the support change concerns are derived again.
    empty_changed: pairs that agree on nothing appeared or vanished, which concerns all of them."""
    redo = list(range(m)) if empty_changed else affected_rhs(changes, m)
    if not redo:
        return fds
    kept = fds.where(~F.col("rhs").isin(redo))
    return kept.unionByName(deriver(ev, n, m, redo))


def holds_fd(ev: DataFrame, n: int, lhs: int, rhs: int, m: int) -> DataFrame:
    """One row (holds)."""
    from .errors import candidates, fd_error

    return fd_error(ev, n, candidates(ev.sparkSession, [(lhs, rhs)], m), m).select((F.col("violations") == 0).alias("holds"))


def is_key(ev: DataFrame, n: int, x: int, m: int) -> DataFrame:
    from .errors import key_error

    return key_error(ev, n, x, m).select((F.col("pairs") == 0).alias("holds"))


def with_names(fds: DataFrame, attrs) -> DataFrame:
    """(lhs ARRAY<STRING>, rhs STRING)."""
    names = F.array(*[F.lit(a) for a in attrs])
    lhs = F.filter(F.transform(F.sequence(F.lit(0), F.lit(len(attrs) - 1)), lambda i: F.when(F.substring(F.col("lhs"), i + 1, 1) == "1", F.element_at(names, i + 1))), lambda x: x.isNotNull())
    return fds.select(lhs.alias("lhs"), F.element_at(names, F.col("rhs") + 1).alias("rhs"))


# --- monitoring -----------------------------------------------------------------------------------


def dependency_timeline(history: DataFrame) -> DataFrame:
    """history: (step, dependency, holds). Adds change: 'regained', 'broken', 'kept', 'new' or
    'absent', and run, the steps for which it has held without a break."""
    w = Window.partitionBy("dependency").orderBy("step")
    out = history.withColumn("was", F.lag("holds").over(w))
    change = F.when(F.col("was").isNull(), F.when(F.col("holds"), "new").otherwise("absent")).when(F.col("holds") & ~F.col("was"), "regained").when(~F.col("holds") & F.col("was"), "broken").when(F.col("holds"), "kept").otherwise("absent")
    out = out.withColumn("change", change).withColumn("breaks", F.sum((~F.col("holds")).cast("int")).over(w))
    run = F.sum(F.col("holds").cast("int")).over(Window.partitionBy("dependency", "breaks").orderBy("step"))
    return out.withColumn("run", run).select("step", "dependency", "holds", "change", "run")


def resilience(history: DataFrame) -> DataFrame:
    """(dependency, steps, held, resilient): how many steps each dependency held."""
    return history.groupBy("dependency").agg(F.count(F.lit(1)).alias("steps"), F.sum(F.col("holds").cast("long")).alias("held")).withColumn("resilient", F.col("held") == F.col("steps"))


def drift_alarms(errors: DataFrame, jump: float) -> DataFrame:
    """errors: (step, dependency, error). Steps at which the error rises by more than jump."""
    w = Window.partitionBy("dependency").orderBy("step")
    return errors.withColumn("rise", F.col("error") - F.lag("error").over(w)).where(F.col("rise") > jump)


def source_impact(df: DataFrame, source_col: str, lhs: list[str], rhs: str) -> DataFrame:
    """(source, violations_all, violations_without): pairs that violate lhs -> rhs in all rows, and
    in all rows but the source's own. Linear: group sizes with and without each source."""
    left = F.struct(*[F.col(c) for c in lhs])
    both = F.struct(*[F.col(c) for c in [*lhs, rhs]])

    def pairs(key):
        per = df.groupBy(key.alias("k"), F.col(source_col).alias("s")).agg(F.count(F.lit(1)).alias("c"))
        sizes = per.groupBy("k").agg(F.sum("c").alias("g"))
        whole = sizes.agg(F.sum(F.expr("g * (g - 1) div 2")).alias("p"))
        # leaving a source out changes only the groups it is in
        lost = per.join(sizes, "k").groupBy("s").agg(F.sum(F.expr("g * (g - 1) div 2 - (g - c) * (g - c - 1) div 2")).alias("lost"))
        return whole, lost

    (x, xl), (y, yl) = pairs(left), pairs(both)
    total = x.select(F.col("p").alias("px")).crossJoin(y.select(F.col("p").alias("py")))  # one row each
    out = xl.select("s", F.col("lost").alias("lx")).join(yl.select("s", F.col("lost").alias("ly")), "s").crossJoin(F.broadcast(total))
    return out.select(F.col("s").alias("source"), (F.col("px") - F.col("py")).alias("violations_all"), (F.col("px") - F.col("lx") - F.col("py") + F.col("ly")).alias("violations_without"))
