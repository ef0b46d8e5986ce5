"""Dynamic lattice baseline: minimal FDs and maximal non-FDs kept under inserts and deletes.

Inserts can only break FDs: minimal ones are checked, and broken ones are specialised upwards.  Deletes
can only repair non-FDs: maximal ones are checked, and repaired ones are generalised downwards.
Checks compare counts of distinct values, many attribute sets in one job.  The two covers are small
driver state; rows are never collected.
"""

from __future__ import annotations

import time
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .dependencies import maximal, minimal
from .relation import RelationSpec, canonical

SETS_PER_JOB = 32


class TimeLimit(RuntimeError):
    pass


@dataclass
class Checker:
    """Distinct-count checks of one state of the relation, cached per attribute set."""

    rows: DataFrame
    spec: RelationSpec
    deadline: float | None = None
    counts: dict[int, int] = field(default_factory=dict)
    validations: int = 0

    def distinct(self, sets) -> None:
        todo = sorted(set(sets) - self.counts.keys())
        m = self.spec.m
        cols = [F.coalesce(F.concat(F.lit("v"), canonical(F.col(f"`{a}`"), self.rows.schema[a].dataType)), F.lit("n")) for a in self.spec.attrs]
        jobs: list[list[int]] = []
        union = 0
        for t in todo:  # grouping ids have 64 bits: the sets of a job share at most 60 columns
            if not jobs or len(jobs[-1]) >= SETS_PER_JOB or (union | t).bit_count() > 60:
                jobs.append([])
                union = 0
            jobs[-1].append(t)
            union |= t
        full = (1 << m) - 1
        for part in jobs:
            if self.deadline and time.time() > self.deadline:
                raise TimeLimit
            used = [k for k in range(m) if any(s >> (m - 1 - k) & 1 for s in part)]
            if len(used) > 60:  # one set of very many columns
                got = {part[0]: self.rows.select(*[cols[k].alias(f"v{k}") for k in used]).distinct().count()}
            elif used:
                base = self.rows.select(*[cols[k].alias(f"v{k}") for k in used])
                groups = base.groupingSets([[F.col(f"v{k}") for k in used if s >> (m - 1 - k) & 1] for s in part if s], *[F.col(f"v{k}") for k in used]).agg(F.grouping_id().alias("gid"))
                got = {}
                for gid, n in groups.groupBy("gid").count().collect():
                    got[sum(1 << (m - 1 - k) for i, k in enumerate(used) if not gid >> (len(used) - 1 - i) & 1) & full] = n
            else:
                got = {}
            for s in part:
                self.counts[s] = got.get(s, 0) if s else 1
        self.validations += len(todo)

    def valid(self, candidates: list[tuple[int, int]]) -> dict[tuple[int, int], bool]:
        """For (lhs, rhs bit): whether lhs determines rhs."""
        self.distinct([x for x, _ in candidates] + [x | a for x, a in candidates])
        out = {}
        for x, a in candidates:
            left = self.counts[x]
            out[x, a] = left == self.counts[x | a] or self.counts[x | a] <= 1
        return out


@dataclass
class LatticeState:
    spec: RelationSpec
    fds: dict[int, list[int]]  # rhs bit -> minimal lhs
    non_fds: dict[int, list[int]]  # rhs bit -> maximal lhs
    validations: int = 0

    def as_set(self) -> set[tuple[int, int]]:
        return {(x, a) for a, xs in self.fds.items() for x in xs}


def _specialise(check: Checker, a: int, seeds, known_fds, known_non, full):
    """Upwards from broken sets: their extensions by one attribute, unless an FD lies below."""
    fds, non = minimal(known_fds), list(known_non)
    level = set()
    for x in seeds:
        non.append(x)
        level |= {x | 1 << k for k in range(full.bit_length()) if not (x | a) >> k & 1}
    while level:
        level = {x for x in level if not any(f & x == f for f in fds)}
        known_bad = {x for x in level if any(x & n == x for n in non)}
        got = check.valid([(x, a) for x in sorted(level - known_bad)])
        bad = set(known_bad)
        for (x, _), ok in got.items():
            if ok:
                fds.append(x)
            else:
                bad.add(x)
                non.append(x)
        level = {x | 1 << k for x in bad for k in range(full.bit_length()) if not (x | a) >> k & 1}
    return minimal(fds), maximal(non)


def lattice_init(rows: DataFrame, spec: RelationSpec, seconds: float | None = None) -> LatticeState:
    """All minimal FDs and maximal non-FDs, level by level from below."""
    check = Checker(rows, spec, time.time() + seconds if seconds else None)
    full, fds, non = (1 << spec.m) - 1, {}, {}
    for k in range(spec.m):
        a = 1 << k
        if check.valid([(0, a)])[0, a]:
            fds[a], non[a] = [0], []
        else:
            fds[a], non[a] = _specialise(check, a, [0], [], [], full)
    return LatticeState(spec, fds, non, check.validations)


def lattice_insert(state: LatticeState, rows: DataFrame, seconds: float | None = None) -> LatticeState:
    """State after inserts; rows is the relation with them."""
    check = Checker(rows, state.spec, time.time() + seconds if seconds else None)
    full = (1 << state.spec.m) - 1
    got = check.valid([(x, a) for a, xs in state.fds.items() for x in xs])
    fds, non = {}, {}
    for a, xs in state.fds.items():
        broken = [x for x in xs if not got[x, a]]
        kept = [x for x in xs if got[x, a]]
        fds[a], non[a] = _specialise(check, a, broken, kept, state.non_fds[a], full) if broken else (kept, state.non_fds[a])
    return LatticeState(state.spec, fds, non, check.validations)


def lattice_delete(state: LatticeState, rows: DataFrame, direction: str = "down", seconds: float | None = None) -> LatticeState:
    """State after deletes; rows is the relation without them. 'down': repaired maximal non-FDs are
    generalised while they stay valid. 'up': where one was repaired, sets are tried from below again."""
    check = Checker(rows, state.spec, time.time() + seconds if seconds else None)
    full = (1 << state.spec.m) - 1
    got = check.valid([(x, a) for a, xs in state.non_fds.items() for x in xs])
    fds, non = {}, {}
    for a, xs in state.non_fds.items():
        repaired = [x for x in xs if got[x, a]]
        if not repaired:
            fds[a], non[a] = state.fds[a], xs
            continue
        still = [x for x in xs if not got[x, a]]
        if direction == "up":
            if check.valid([(0, a)])[0, a]:
                fds[a], non[a] = [0], []
            else:
                fds[a], non[a] = _specialise(check, a, [0], [], still, full)
            continue
        good, bad, level = list(state.fds[a]) + repaired, list(still), set(repaired)
        while level:
            below = {x & ~(1 << k) for x in level for k in range(full.bit_length()) if x >> k & 1}
            below = {x for x in below if not any(x & b == x for b in bad)}
            now = check.valid([(x, a) for x in sorted(below)])
            level = {x for (x, _), ok in now.items() if ok}
            good += level
            bad += [x for (x, _), ok in now.items() if not ok]
        fds[a], non[a] = minimal(good), maximal(bad)
    return LatticeState(state.spec, fds, non, check.validations)


def lattice_apply(state: LatticeState, after_deletes: DataFrame | None, after_inserts: DataFrame | None, seconds: float | None = None) -> LatticeState:
    """Deletes, then inserts; the frames are the relation after each step."""
    spent = 0
    if after_deletes is not None:
        state = lattice_delete(state, after_deletes, seconds=seconds)
        spent = state.validations
    if after_inserts is not None:
        state = lattice_insert(state, after_inserts, seconds=seconds)
    state.validations += spent if after_inserts is not None else 0
    return state


lattice_insert_only = lattice_insert
lattice_delete_only = lattice_delete


def fd_valid_by_partitions(rows: DataFrame, spec: RelationSpec, lhs, rhs: str) -> DataFrame:
    """One row (holds): equal numbers of classes of lhs and of lhs with rhs."""
    cols = {a: F.coalesce(F.concat(F.lit("v"), canonical(F.col(f"`{a}`"), rows.schema[a].dataType)), F.lit("n")) for a in spec.attrs}
    left = F.count_distinct(F.struct(*[cols[a] for a in lhs])) if lhs else F.least(F.count(F.lit(1)), F.lit(1))
    both = F.count_distinct(F.struct(*[cols[a] for a in [*lhs, rhs]]))
    return rows.agg(left.alias("l"), both.alias("b")).select((F.col("l") == F.col("b")).alias("holds"))


def as_frame(spark, state: LatticeState) -> DataFrame:
    """(lhs text, rhs INT)."""
    m = state.spec.m
    return spark.createDataFrame([(format(x, f"0{m}b"), m - a.bit_length()) for x, a in sorted(state.as_set())], "lhs string, rhs int")
