"""Which way to build evidence, and whether to maintain or rebuild it."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import evidence
from ..operators.relation import RelationSpec, canonical

#: Steps below which a batch is not worth a rebuild.
SMALL_STEPS = 1e9
#: Pairs x attributes above which a full exact build by pairs is refused.
PAIR_LIMIT = 10**14

@dataclass
class Profile:
    n: int
    m: int
    distinct_rows: int
    distinct: dict[str, int]
    collisions: float

    def costs(self) -> dict[str, float]:
        out = {
            "pairs": self.n * (self.n - 1) / 2 * self.m * 4,
            "tiles": self.distinct_rows**2 / 2 * self.m,
            "collisions": self.collisions * 60,
            "weighted": self.distinct_rows**2 / 2 * self.m * 4,
        }
        if self.m <= 12:
            out["cube"] = self.n * 2.0**self.m * 20 + 2.0**self.m * 4e6  # jobs of some grouping sets each
        return out


def profile(rows: DataFrame, spec: RelationSpec) -> Profile:
    """Row and distinct counts (approximate ones for attributes) in one pass; even frequencies are
    assumed in each attribute for the number of colliding pairs."""
    cols = {a: canonical(F.col(f"`{a}`"), rows.schema[a].dataType) for a in spec.attrs}
    every = F.xxhash64(*[F.struct(c) for c in cols.values()])
    got = rows.agg(F.count(F.lit(1)), F.approx_count_distinct(every), *[F.approx_count_distinct(F.xxhash64(F.struct(c))) for c in cols.values()]).first()
    n, distinct = got[0], dict(zip(spec.attrs, got[2:]))
    return Profile(n, spec.m, min(n, got[1]), distinct, sum(n * max(0.0, n / max(1, d) - 1) / 2 for d in distinct.values()))


def choose(p: Profile) -> str:
    costs = p.costs()
    best = min(costs, key=costs.get)
    if best != "cube" and min(costs.values()) > PAIR_LIMIT:
        raise ValueError(f"{p.n} rows x {p.m} attributes: an exact build would need {costs[best]:.1e} steps; project to fewer attributes (cube) or maintain increments")
    return best


def explain_choice(p: Profile) -> str:
    costs = sorted(p.costs().items(), key=lambda x: x[1])
    return f"n={p.n} m={p.m} distinct rows={p.distinct_rows}: " + ", ".join(f"{k} {c:.2e}" for k, c in costs) + f" -> {choose(p)}"


def build(rows: DataFrame, spec: RelationSpec, method: str | None = None, coded: DataFrame | None = None) -> DataFrame:
    """Evidence by the cheapest (or a named) method."""
    method = method or choose(profile(rows, spec))
    if method == "tiles":
        return evidence.evidence_tiles(rows, spec, coded=coded)
    return {"pairs": evidence.evidence_pairs, "weighted": evidence.evidence_weighted, "collisions": evidence.evidence_collisions, "cube": evidence.evidence_cube, "levelwise": evidence.evidence_levelwise, "classes": evidence.static_class_pairs}[method](rows, spec)


def maintain_or_rebuild(n: int, deleted: int, inserted: int, m: int | None = None) -> str:
    """'maintain' while a batch costs less than the relation after it. Without m both are counted in
    pairs; with m the rebuild is the cheaper of tiles and (for narrow relations) the cube, in the steps
    of `Profile.costs`, and a batch row takes about a step per attribute and two positions."""
    rest = n - deleted
    after = rest + inserted
    inner = deleted * (deleted - 1) // 2 + inserted * (inserted - 1) // 2
    if m is None:
        return "maintain" if (deleted + inserted) * rest + inner < after * (after - 1) // 2 else "rebuild"
    anew = min(Profile(after, m, after, {}, float("inf")).costs().values())
    return "maintain" if (deleted + inserted) * rest * m / 2 + inner * m <= max(anew, SMALL_STEPS) else "rebuild"


def droppable(spec: RelationSpec, dictionary: DataFrame, n: int) -> dict[str, str]:
    """Attributes whose bit needs no vectors: 'unique' (never agrees), 'constant' (always agrees)."""
    got = dictionary.groupBy("attr").agg(F.max("freq").alias("most"), F.count(F.lit(1)).alias("values")).collect()  # one row per attribute
    out = {}
    for attr, most, values in got:
        if most <= 1:
            out[spec.attrs[attr]] = "unique"
        elif values == 1 and most == n:
            out[spec.attrs[attr]] = "constant"
    return out


def equal_columns(coded: DataFrame, spec: RelationSpec) -> list[tuple[str, str]]:
    """Pairs of attributes that partition the rows alike (their bits are always equal): checked by
    distinct counts of single columns and of neighbours in that order."""
    m = spec.m
    single = coded.agg(*[F.count_distinct(F.col("codes")[k]) for k in range(m)]).first()
    by: dict[int, list[int]] = {}
    for k, d in enumerate(single):
        by.setdefault(d, []).append(k)
    todo = [(a, b) for ks in by.values() for a, b in zip(ks, ks[1:])]
    if not todo:
        return []
    both = coded.agg(*[F.count_distinct(F.struct(F.col("codes")[a], F.col("codes")[b])) for a, b in todo]).first()
    return [(spec.attrs[a], spec.attrs[b]) for (a, b), d in zip(todo, both) if d == single[a]]
