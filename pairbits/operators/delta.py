"""Plus- and minus-deltas of a batch, by definition and by index, and index-free counters.

Set form of the tuple-by-tuple maintenance: each unordered pair counts once, so a batch's delta is
(batch x remaining rows) together with the pairs inside the batch.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import masks
from ..plans import products
from . import evidence, multiset, vectors
from .relation import RelationSpec, canonical, cells_of, ship

#: Codes of a batch that one plan handles; larger batches are cut into slices.
PLAN_CODES = 1_000_000
#: Codes up to which the index is read by a filter in place of a join.
FILTER_CODES = 5_000


def _cross(old: DataFrame, new: DataFrame, spec: RelationSpec) -> DataFrame:
    """Masks of all pairs of old with new rows."""
    a, b = evidence._sides(old, spec, "a"), evidence._sides(new, spec, "b")
    return a.join(b, F.col("rida") != F.col("ridb")).select(evidence.pair_mask(spec).alias("mask"))


def _inside(new: DataFrame, spec: RelationSpec) -> DataFrame:
    a, b = evidence._sides(new, spec, "a"), evidence._sides(new, spec, "b")
    return a.join(b, F.col("rida") < F.col("ridb")).select(evidence.pair_mask(spec).alias("mask"))


def insert_delta_pairs(old: DataFrame, new: DataFrame, spec: RelationSpec) -> DataFrame:
    """Plus-delta by definition: new rows with all old ones, and among themselves."""
    return evidence.folded(_cross(old, new, spec).unionByName(_inside(new, spec)), spec.m)


def delete_delta_pairs(current: DataFrame, gone: DataFrame, spec: RelationSpec) -> DataFrame:
    """Minus-delta by definition: deleted rows (part of current) with the rows that stay, and among
    themselves."""
    stay = current.join(gone.select("rid"), "rid", "left_anti")
    return insert_delta_pairs(stay, gone, spec)


def tuple_evidence_pairs(rows: DataFrame, r: DataFrame, spec: RelationSpec) -> DataFrame:
    """(t, mask, occ): tuple-evidence multisets by definition, without self and empty masks."""
    a, b = evidence._sides(r, spec, "a"), evidence._sides(rows, spec, "b")
    pairs = a.join(b, F.col("rida") != F.col("ridb")).select(F.col("ridb").alias("t"), evidence.pair_mask(spec).alias("mask"))
    return pairs.where(~masks.is_empty(F.col("mask"), spec.m)).groupBy("t", "mask").agg(F.count(F.lit(1)).alias("occ"))


# --- index path --------------------------------------------------------------------------------


def batch_codes(coded: DataFrame) -> dict[int, tuple[int, ...]]:
    """Batch rows as codes; the batch is bounded by PLAN_CODES (see slices)."""
    return {r[0]: tuple(-1 if c is None else c for c in r[1]) for r in coded.select("rid", "codes").collect()}


def slices(coded: DataFrame, rows: int, m: int, limit: int = PLAN_CODES):
    """The batch in parts of at most about `limit` codes."""
    n = max(1, -(-rows * m // limit))
    for k in range(n):
        yield coded if n == 1 else coded.where(F.pmod(F.xxhash64("rid"), F.lit(n)) == k)


def touched(dense: DataFrame, sparse: DataFrame | None, plan: products.ProductPlan, alive: DataFrame | None = None, dead: DataFrame | None = None) -> DataFrame:
    """Vectors of a plan's leaves, one or more rows per (attr, code, chunk): bits or a short list of
    rids. Live positions of a chunk are its bitmap with attr -1, deleted ones its lists with attr -2.
    Leaves are batch metadata, bounded by PLAN_CODES."""
    spark = dense.sparkSession
    leaves = sorted((int(a), int(c)) for a, c in plan.leaves if c >= 0)
    if len(leaves) <= FILTER_CODES:  # a filter starts no job of its own, as a broadcast would
        by: dict[int, list[int]] = {}
        for a, c in leaves:
            by.setdefault(a, []).append(c)
        hit = " OR ".join(f"(attr = {a} AND code IN ({', '.join(map(str, codes))}))" for a, codes in by.items()) or "false"
        chosen = lambda df: df.where(hit)
    else:
        wanted = F.broadcast(spark.createDataFrame(leaves, "attr int, code long"))
        chosen = lambda df: df.join(wanted, ["attr", "code"])
    none_bits, none_rids = F.lit(None).cast("binary").alias("bits"), F.lit(None).cast("array<long>").alias("rids")
    out = chosen(dense).select("attr", "code", "chunk", "bits", none_rids)
    if sparse is not None:
        out = out.unionByName(chosen(sparse).select("attr", "code", "chunk", none_bits, "rids"))
    if alive is not None:
        out = out.unionByName(alive.select(F.lit(-1).alias("attr"), F.lit(0).cast("long").alias("code"), "chunk", "bits", none_rids))
    if dead is not None:
        out = out.unionByName(dead.select(F.lit(-2).alias("attr"), F.lit(0).cast("long").alias("code"), "chunk", none_bits, "rids"))
    return out


def _chunk_vectors(table: pa.Table):
    found, marks = {}, {}
    for attr, code, bits, rids in zip(*(table.column(c).to_pylist() for c in ("attr", "code", "bits", "rids"))):
        where, key = (marks, attr) if attr < 0 else (found, (attr, code))
        v = where.get(key)  # parts appended by later batches add their bits
        if bits is not None:
            own = np.unpackbits(np.frombuffer(bits, np.uint8), bitorder="little").astype(np.bool_)
            where[key] = own if v is None else v | own
        else:
            if v is None:
                v = where[key] = np.zeros(vectors.CHUNK, np.bool_)
            v[(np.array(rids, np.int64) - 1) % vectors.CHUNK] = True
    alive = marks.get(-1)
    if -2 in marks:
        alive = ~marks[-2] if alive is None else alive & ~marks[-2]
    return found, alive


def index_delta(dense: DataFrame, sparse: DataFrame | None, batch: dict[int, tuple[int, ...]], spec: RelationSpec, strategy: str = "greedy", alive: DataFrame | None = None, per_tuple: bool = False, dead: DataFrame | None = None, signs: dict[int, int] | None = None) -> DataFrame:
    """Evidence of batch rows against the indexed relation (which holds none of them, or holds them as
    dead): touched vectors meet per chunk, the shared plan runs there, and partial histograms are summed.
    signs: +1 or -1 per batch row, so that deletes and inserts share one plan."""
    m = spec.m
    plan = products.plan_products(batch, strategy)
    ship(dense.sparkSession)
    owners: dict[int, list[int]] = {}
    for t, root in plan.roots.items():
        owners.setdefault(root, []).append(t)
    weight = {root: sum(signs[t] for t in own) if signs else len(own) for root, own in owners.items()}

    def run(table: pa.Table) -> pa.Table:
        found, live = _chunk_vectors(table)
        made = products.run_products(plan, found, vectors.CHUNK, m, live)
        parts = []
        for root, (rows, counts) in made.items():
            if per_tuple:
                parts += [evidence.histogram_batch(rows, counts, m).append_column("t", pa.array(np.full(len(rows), t, np.int64))) for t in owners[root]]
            else:
                parts.append((rows, counts * weight[root]))
        if per_tuple:
            return pa.concat_tables([p.select(["t", "mask_words", "occ"]) for p in parts])
        return evidence.histogram_batch(*masks.unique_rows(np.concatenate([r for r, _ in parts]), np.concatenate([c for _, c in parts])), m)

    schema = ("t long, " if per_tuple else "") + evidence.ROWS
    partial = touched(dense, sparse, plan, alive, dead).groupBy("chunk").applyInArrow(run, schema)
    return evidence.fold_words(partial, m, *(["t"] if per_tuple else []))


def tuple_vectors(dense: DataFrame, batch: dict[int, tuple[int, ...]], spec: RelationSpec, strategy: str = "independent") -> DataFrame:
    """(t, rid, mask): tuple-evidence vectors, self and empty positions included; rid runs over all
    positions of the chunks that some vector touches."""
    m = spec.m
    plan = products.plan_products(batch, strategy)

    def run(table: pa.Table) -> pa.Table:
        found, _ = _chunk_vectors(table)
        chunk = table.column("chunk")[0].as_py()
        base = (chunk - 1) * vectors.CHUNK + 1
        rids = np.arange(base, base + vectors.CHUNK)
        out = []
        for t, codes in batch.items():
            bits = np.stack([found.get((k, c), np.zeros(vectors.CHUNK, np.bool_)) for k, c in enumerate(codes)], axis=1)
            words = masks.rows_to_words(masks.pack_rows(bits), m)
            k = words.shape[1]
            lists = pa.ListArray.from_arrays(pa.array(np.arange(0, len(words) * k + 1, k, dtype=np.int32)), pa.array(words.reshape(-1)))
            out.append(pa.table({"t": pa.array(np.full(len(rids), t, np.int64)), "rid": pa.array(rids), "mask_words": lists}))
        return pa.concat_tables(out)

    rows = touched(dense, None, plan).groupBy("chunk").applyInArrow(run, "t long, rid long, mask_words array<long>")
    mask = F.col("mask_words") if masks.is_wide(m) else F.element_at("mask_words", 1)
    return rows.select("t", "rid", mask.alias("mask"))


def vector_to_multiset(vector: DataFrame, m: int) -> DataFrame:
    """(t, mask, occ) of tuple-evidence vectors: the own position (by row id) and empty masks go."""
    kept = vector.where((F.col("rid") != F.col("t")) & ~masks.is_empty(F.col("mask"), m))
    return kept.groupBy("t", "mask").agg(F.count(F.lit(1)).alias("occ"))


def postings_delta(coded_old: DataFrame, coded_batch: DataFrame, spec: RelationSpec) -> DataFrame:
    """The same against postings, with joins only: colliding (batch row, row) pairs gather their
    attribute bits."""
    size = coded_batch.count()
    if size * spec.m > PLAN_CODES:  # a batch that is no broadcast
        out = None
        for part in slices(coded_batch, size, spec.m):
            one = postings_delta(coded_old, part, spec)
            out = one if out is None else out.unionByName(one)
        return out.groupBy("mask").agg(F.sum("occ").alias("occ"))
    b = cells_of(coded_batch).where("code >= 0").select("attr", "code", F.col("rid").alias("t"))
    pairs = vectors.postings(coded_old).join(F.broadcast(b), ["attr", "code"]).groupBy("t", "rid").agg(evidence._bits(spec, F.col("attr"), F.lit(True)))
    return evidence.folded(pairs, spec.m)


def delta_by_index(coded_rest: DataFrame, coded_batch: DataFrame, spec: RelationSpec, strategy: str = "greedy", path: str = "bitmaps", dense_min: int = 64, dense: DataFrame | None = None, sparse: DataFrame | None = None, alive: DataFrame | None = None, dead: DataFrame | None = None) -> DataFrame:
    """Delta of a batch against the rows that are there without it (inserts: the old relation; deletes:
    the rows that stay). path: 'bitmaps' (rare values as short lists), or 'postings'."""
    size = coded_batch.count()
    inner = evidence.evidence_tiles(None, spec, None, coded_batch)
    if path == "postings":
        return multiset.ms_union(postings_delta(coded_rest, coded_batch, spec), inner)
    if dense is None:
        dense = vectors.value_vectors(coded_rest, dense_min)
        sparse = vectors.sparse_postings(coded_rest, dense_min) if dense_min else None
    out = inner
    for part in slices(coded_batch, size, spec.m):
        codes = batch_codes(part)
        if codes:
            out = out.unionByName(index_delta(dense, sparse, codes, spec, strategy, alive, dead=dead))
    return out.groupBy("mask").agg(F.sum("occ").alias("occ"))


insert_delta_index = delete_delta_index = delta_by_index


def updates_to_ops(updates: DataFrame, attrs, key: str) -> DataFrame:
    """Updates (key, old_<attr>, new_<attr>) as rows (op, key, attrs): a delete and an insert each."""
    old = F.struct(F.lit("-").alias("op"), F.col(key), *[F.col(f"old_{a}").alias(a) for a in attrs])
    new = F.struct(F.lit("+").alias("op"), F.col(key), *[F.col(f"new_{a}").alias(a) for a in attrs])
    return updates.select(F.explode(F.array(old, new)).alias("o")).select("o.*")


# --- superset counters ---------------------------------------------------------------------------


def group_counters(df: DataFrame, spec: RelationSpec, sets: list[int]) -> DataFrame:
    """(set, key, g): rows per value combination of each attribute set."""
    cols = {a: canonical(F.col(f"`{a}`"), df.schema[a].dataType) for a in spec.attrs}
    keys = []
    for s in sets:
        own = masks.attrs_of(s, spec.attrs)
        key = F.to_json(F.array(*[F.coalesce(F.concat(F.lit("v"), cols[a]), F.lit("n")) for a in own]))
        if spec.nulls == "distinct":
            for a in own:
                key = F.when(cols[a].isNull(), F.lit(None)).otherwise(key)
        keys.append(F.struct(F.lit(s).cast("long").alias("set"), key.alias("key")))
    out = df.select(F.explode(F.array(*keys)).alias("k")).select("k.set", "k.key").where("key IS NOT NULL")
    return out.groupBy("set", "key").agg(F.count(F.lit(1)).alias("g"))


def pair_count_delta(counters: DataFrame, batch: DataFrame, spec: RelationSpec, sets: list[int], op: str = "+") -> DataFrame:
    """(set, change): how many pairs agree on at least each set more ('+') or fewer ('-') once the
    batch is in or out: g*k + k(k-1)/2, or g(g-1)/2 - (g-k)(g-k-1)/2."""
    more = group_counters(batch, spec, sets).withColumnRenamed("g", "k")
    both = more.join(counters, ["set", "key"], "left").withColumn("g", F.coalesce("g", F.lit(0)))
    if op == "+":
        change = F.expr("g * k + k * (k - 1) div 2")
    else:
        change = -F.expr("g * (g - 1) div 2 - (g - k) * (g - k - 1) div 2")
    return both.groupBy("set").agg(F.sum(change).alias("change"))


def merge_counters(counters: DataFrame, batch: DataFrame, spec: RelationSpec, sets: list[int], op: str = "+") -> DataFrame:
    sign = F.lit(1 if op == "+" else -1)
    more = group_counters(batch, spec, sets).withColumn("g", F.col("g") * sign)
    return counters.unionByName(more).groupBy("set", "key").agg(F.sum("g").alias("g")).where("g > 0")


# --- cost formulas --------------------------------------------------------------------------------


def compares_plus(n: int, deleted: int, inserted: int, m: int) -> int:
    return (n - deleted + inserted) * inserted * m


def compares_minus(n: int, deleted: int, m: int) -> int:
    return n * deleted * m


def exact_pairs(rest: int, batch: int) -> int:
    """Pairs a delta is about: batch rows with the rest and among themselves."""
    return rest * batch + batch * (batch - 1) // 2
