"""Registered queries of the methods, over whole tables, and their SQL equivalents."""

from __future__ import annotations

from collections.abc import Callable
from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions import masks
from .operators import delta, dependencies, dictionary, errors, evidence, lattice, multiset, tree, vectors
from .plans import planner, products, workloads
from .sources import relations, state
from .streaming import stream

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}

# --- relations in SQL ------------------------------------------------------------------------------

#: relation -> (columns, FROM clause, position)
SQL_RELATIONS = {
    "nation3": (["n_nationkey", "n_name", "n_regionkey"], "nation", "n_nationkey"),
    "region2": (["r_regionkey", "r_name"], "region", "r_regionkey"),
    "supp4": (["s_suppkey", "s_name", "s_nationkey", "s_acctbal"], "supplier", "s_suppkey"),
    "cust5": (["c_custkey", "c_name", "c_nationkey", "c_acctbal", "c_mktsegment"], "customer", "c_custkey"),
    "part6": (["p_partkey", "p_name", "p_brand", "p_type", "p_size", "p_retailprice"], "part", "p_partkey"),
    "orders5": (relations.ORDERS, "orders", "o_orderkey"),
    "event5": (relations.EVENTS, "events", "event_id"),
    "doc4": (["text", "lang", "source", "n_chars"], "documents", "doc_id"),
    "supp13": (
        ["s_suppkey", "s_name", "s_nationkey", "s_acctbal", "n_name", "n_regionkey", "r_name", "CAST(floor(s_acctbal / 1000) AS BIGINT)", "s_acctbal < 0", "s_suppkey % 10", "length(n_name)", "s_nationkey % 2", "substr(r_name, 1, 1)"],
        "supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey", "s_suppkey",
    ),
    "event10": (
        ["user_id", "event_type", "value", "CAST(json_extract_string(props, '$.k') AS INTEGER)", "CAST(ts AS DATE)", "hour(ts)", "minute(ts)", "dayofweek(ts)", "floor(value)", "CAST(json_extract_string(props, '$.k') AS INTEGER) % 10"],
        "events", "event_id",
    ),
}
WHOLE = {"orders5": partial(relations.orders5, limit=None), "event5": partial(relations.event5, limit=None), "line11": partial(relations.line11, limit=None), "event10": partial(relations.event10, limit=None)}


def load(spark: SparkSession, d: str, name: str):
    return (WHOLE.get(name) or relations.RELATIONS[name])(spark, d)


def sql_relation(name: str, where: str = "") -> str:
    cols, source, key = SQL_RELATIONS[name]
    return f"SELECT CAST({key} AS BIGINT) + 1 AS rid, {', '.join(f'{c} AS v{k}' for k, c in enumerate(cols))} FROM {source} {where}"


def sql_mask(m: int, a: str = "a", b: str = "b") -> str:
    return " + ".join(f"CASE WHEN {a}.v{k} IS NOT DISTINCT FROM {b}.v{k} THEN {1 << (m - 1 - k)} ELSE 0 END" for k in range(m))


def sql_evidence(rel: str, m: int, extra: str = "a.rid < b.rid", keep_empty: bool = False) -> str:
    """CTE body (mask, occ) of a relation CTE."""
    return f"SELECT mask, count(*) AS occ FROM (SELECT {sql_mask(m)} AS mask FROM {rel} a JOIN {rel} b ON {extra}) {'' if keep_empty else 'WHERE mask <> 0'} GROUP BY mask"


def sql_text(m: int, col: str = "mask") -> str:
    return f"lpad(bin({col}), {m}, '0')"


def shown(ev: DataFrame, m: int) -> DataFrame:
    return multiset.as_text(ev, m).select("mask", F.col("occ").cast("long").alias("occ"))


def _width(name: str) -> int:
    return len(SQL_RELATIONS[name][0])


# --- worked example -----------------------------------------------------------------------------------

_EMP_SQL = "VALUES " + ", ".join(f"({r[0]}, '{r[1]}', '{r[2]}', '{r[3]}', {r[4]})" for r in relations.EMP + relations.EMP_INSERTS)
_EMP = f"e(rid, v0, v1, v2, v3) AS ({_EMP_SQL})"


def emp_evidence(which: str, spark, d):
    df, spec = relations.emp(spark, which)
    return shown(multiset.with_empty(evidence.evidence_pairs(df, spec), df.count(), 4), 4)


def emp_delta(kind: str, spark, d):
    df, spec = relations.emp(spark)
    if kind == "minus":
        return shown(delta.delete_delta_pairs(df, relations.emp(spark, "deletes")[0], spec), 4)
    return shown(delta.insert_delta_pairs(df.where("rid <> 4"), relations.emp(spark, "inserts")[0], spec), 4)


def emp_value_vectors(spark, d):
    df, spec = relations.emp(spark)
    words = dictionary.build_dictionary(df, spec)
    dense = vectors.value_vectors(evidence.coded_relation(df, spec)).join(words.select("attr", "code", "value"), ["attr", "code"])
    bits = F.concat(*[F.bit_get(F.conv(F.substring(F.hex("bits"), 1, 2), 16, 10).cast("long"), F.lit(i)).cast("string") for i in range(4)])
    return dense.select(F.element_at(F.array(*map(F.lit, spec.attrs)), F.col("attr") + 1).alias("attr"), "value", bits.alias("bits"))


def emp_tuple_vectors(spark, d):
    df, spec = relations.emp(spark)
    coded = evidence.coded_relation(df, spec)
    out = delta.tuple_vectors(vectors.value_vectors(coded), delta.batch_codes(coded), spec)
    return out.join(df.select("rid"), "rid").select("t", "rid", masks.text(F.col("mask"), 4).alias("mask"))


def emp_fds(spark, d):
    df, spec = relations.emp(spark)
    return dependencies.fds_by_transversals(evidence.evidence_pairs(df, spec), 4, 4)


def emp_keys(spark, d):
    df, spec = relations.emp(spark)
    return dependencies.minimal_keys(evidence.evidence_pairs(df, spec), 4, 4)


def sql_fds(ev: str, m: int) -> str:
    """ev: CTE of masks, the empty one included."""
    return f"""
lhs AS (SELECT CAST(range AS BIGINT) AS x FROM range({1 << m})), rhs AS (SELECT CAST(range AS INTEGER) AS k, CAST(1 AS BIGINT) << ({m - 1} - range) AS bit FROM range({m})),
valid AS (SELECT x, k FROM lhs, rhs WHERE (x & bit) = 0 AND NOT EXISTS (SELECT 1 FROM {ev} e WHERE (e.mask & x) = x AND (e.mask & bit) = 0))
SELECT {sql_text(m, 'v.x')} AS lhs, v.k AS rhs FROM valid v WHERE NOT EXISTS (SELECT 1 FROM valid w WHERE w.k = v.k AND w.x <> v.x AND (w.x & v.x) = w.x)"""


def sql_keys(ev: str, m: int) -> str:
    return f"""
lhs AS (SELECT CAST(range AS BIGINT) AS x FROM range({1 << m})),
valid AS (SELECT x FROM lhs WHERE NOT EXISTS (SELECT 1 FROM {ev} e WHERE (e.mask & x) = x))
SELECT {sql_text(m, 'v.x')} AS key FROM valid v WHERE NOT EXISTS (SELECT 1 FROM valid w WHERE w.x <> v.x AND (w.x & v.x) = w.x)"""


_SHOW4 = f"SELECT {sql_text(4)} AS mask, occ FROM ev"
for which, cond in (("current", "WHERE rid <= 4"), ("next", "WHERE rid <> 4")):
    QUERIES[f"emp_evidence_{which}"] = partial(emp_evidence, which)
    ORACLES[f"emp_evidence_{which}"] = f"WITH {_EMP}, r AS (SELECT * FROM e {cond}), ev AS ({sql_evidence('r', 4, keep_empty=True)}) {_SHOW4}"
QUERIES["emp_delta_minus"] = partial(emp_delta, "minus")
ORACLES["emp_delta_minus"] = f"WITH {_EMP}, ev AS ({sql_evidence('e', 4, 'a.rid < 4 AND b.rid = 4')}) {_SHOW4}"
QUERIES["emp_delta_plus"] = partial(emp_delta, "plus")
ORACLES["emp_delta_plus"] = f"WITH {_EMP}, ev AS ({sql_evidence('e', 4, 'a.rid < b.rid AND a.rid <> 4 AND b.rid > 4')}) {_SHOW4}"
QUERIES["emp_value_vectors"] = emp_value_vectors
ORACLES["emp_value_vectors"] = f"""WITH {_EMP}, r AS (SELECT * FROM e WHERE rid <= 4), c AS ({' UNION ALL '.join(f"SELECT '{a}' AS attr, rid, CAST(v{k} AS VARCHAR) AS value FROM r" for k, a in enumerate(relations.EMP_ATTRS))})
SELECT v.attr, v.value, string_agg(CASE WHEN c.value = v.value THEN '1' ELSE '0' END, '' ORDER BY c.rid) AS bits FROM (SELECT DISTINCT attr, value FROM c) v JOIN c ON c.attr = v.attr GROUP BY v.attr, v.value"""
QUERIES["emp_tuple_vectors"] = emp_tuple_vectors
ORACLES["emp_tuple_vectors"] = f"WITH {_EMP}, r AS (SELECT * FROM e WHERE rid <= 4) SELECT CAST(b.rid AS BIGINT) AS t, CAST(a.rid AS BIGINT) AS rid, {sql_text(4, '(' + sql_mask(4) + ')')} AS mask FROM r a, r b"
QUERIES["emp_fds"] = emp_fds
ORACLES["emp_fds"] = f"WITH {_EMP}, r AS (SELECT * FROM e WHERE rid <= 4), ev AS ({sql_evidence('r', 4, keep_empty=True)}), {sql_fds('ev', 4)}"
QUERIES["emp_keys"] = emp_keys
ORACLES["emp_keys"] = f"WITH {_EMP}, r AS (SELECT * FROM e WHERE rid <= 4), ev AS ({sql_evidence('r', 4, keep_empty=True)}), {sql_keys('ev', 4)}"

# --- evidence from scratch ------------------------------------------------------------------------------

BUILDERS = {
    "pairs": evidence.evidence_pairs,
    "collisions": evidence.evidence_collisions,
    "weighted": evidence.evidence_weighted,
    "tiles": evidence.evidence_tiles,
    "cube": evidence.evidence_cube,
    "levelwise": evidence.evidence_levelwise,
    "classes": evidence.static_class_pairs,
    "allclasses": partial(evidence.static_class_pairs, maximal_only=False),
    "bootstrap": partial(evidence.evidence_bootstrap, batch=500),
    "planned": planner.build,
}
BUILT = [
    *[("cust5", b) for b in BUILDERS],
    ("nation3", "pairs"), ("region2", "tiles"), ("supp4", "weighted"), ("part6", "pairs"), ("part6", "cube"), ("part6", "tiles"), ("part6", "classes"), ("orders5", "cube"), ("orders5", "tiles"), ("event5", "cube"), ("event5", "levelwise"),
    ("doc4", "tiles"), ("doc4", "cube"), ("supp13", "tiles"), ("supp13", "pairs"),
]


def evidence_of(rel: str, how: str, spark, d):
    df, spec = load(spark, d, rel)
    return shown(BUILDERS[how](df, spec), spec.m)


for rel, how in BUILT:
    QUERIES[f"evidence_{rel}_{how}"] = partial(evidence_of, rel, how)
    ORACLES[f"evidence_{rel}_{how}"] = f"WITH r AS ({sql_relation(rel)}), ev AS ({sql_evidence('r', _width(rel))}) SELECT {sql_text(_width(rel))} AS mask, occ FROM ev"


def evidence_empty(rel: str, spark, d):
    df, spec = load(spark, d, rel)
    return multiset.empty_occ(evidence.evidence_cube(df, spec), df.count()).select(F.col("occ").cast("long").alias("occ"))


for rel in ("cust5", "region2", "part6"):
    QUERIES[f"evidence_empty_{rel}"] = partial(evidence_empty, rel)
    ORACLES[f"evidence_empty_{rel}"] = f"WITH r AS ({sql_relation(rel)}), ev AS ({sql_evidence('r', _width(rel))}) SELECT CAST((SELECT count(*) * (count(*) - 1) // 2 FROM r) - coalesce((SELECT sum(occ) FROM ev), 0) AS BIGINT) AS occ"


def evidence_set_query(spark, d):
    df, spec = load(spark, d, "cust5")
    return evidence.evidence_set(df, spec).select(masks.text(F.col("mask"), spec.m).alias("mask"))


QUERIES["evidence_set_cust5"] = evidence_set_query
ORACLES["evidence_set_cust5"] = f"WITH r AS ({sql_relation('cust5')}), ev AS ({sql_evidence('r', 5, keep_empty=True)}) SELECT {sql_text(5)} AS mask FROM ev"


def line11_tiles(spark, d):
    """All of lineitem (SQL over all its pairs is too slow; tests compare a small relation)."""
    df, spec = relations.line11_rows(spark, d)
    return shown(evidence.evidence_tiles(df, spec), spec.m)


QUERIES["evidence_line11_tiles"] = line11_tiles


def event10_tiles(spark, d):
    df, spec = load(spark, d, "event10")
    return shown(evidence.evidence_tiles(df, spec), spec.m)


QUERIES["evidence_event10_tiles"] = event10_tiles
ORACLES["evidence_event10_tiles"] = f"WITH r AS ({sql_relation('event10')}), ev AS ({sql_evidence('r', 10)}) SELECT {sql_text(10)} AS mask, occ FROM ev"


def superset_query(spark, d):
    df, spec = load(spark, d, "orders5")
    rows = sorted(evidence.superset_counts(df, spec, list(range(1, 1 << spec.m))).items())
    return spark.createDataFrame([(format(s, f"0{spec.m}b"), c) for s, c in rows], "attrs string, pairs long")


QUERIES["superset_counts_orders5"] = superset_query
ORACLES["superset_counts_orders5"] = f"WITH r AS ({sql_relation('orders5')}) " + " UNION ALL ".join(
    f"SELECT '{s:05b}' AS attrs, CAST(coalesce(sum(g * (g - 1) // 2), 0) AS BIGINT) AS pairs FROM (SELECT count(*) AS g FROM r GROUP BY {', '.join(f'v{k}' for k in range(5) if s >> (4 - k) & 1)})" for s in range(1, 32)
)


def projected(spark, d):
    df, spec = load(spark, d, "part6")
    kept = ["p_size", "p_brand", "p_type"]
    return shown(multiset.project_evidence(evidence.evidence_tiles(df, spec), spec.attrs, kept), 3)


QUERIES["project_evidence_part6"] = projected
ORACLES["project_evidence_part6"] = f"WITH r AS (SELECT p_partkey AS rid, p_size AS v0, p_brand AS v1, p_type AS v2 FROM part), ev AS ({sql_evidence('r', 3)}) SELECT {sql_text(3)} AS mask, occ FROM ev"

# --- dictionary, vectors, postings ---------------------------------------------------------------------------


def dictionary_of(rel: str, spark, d):
    df, spec = load(spark, d, rel)
    words = dictionary.build_dictionary(df, spec)
    out = words.groupBy("attr").agg(F.count(F.lit(1)).alias("n_values"), F.count_distinct("code").alias("n_codes"), F.max("code").alias("max_code"), F.sum("freq").alias("n_rows"), F.max("freq").alias("most"))
    return out.withColumn("attr", F.element_at(F.array(*map(F.lit, spec.attrs)), F.col("attr") + 1))


def vector_counts(rel: str, spark, d):
    df, spec = load(spark, d, rel)
    return vectors.count_value_vectors(df, spec)


def postings_of(rel: str, spark, d):
    df, spec = load(spark, d, rel)
    sets = vectors.inverted_sets(evidence.coded_relation(df, spec))
    out = sets.groupBy("attr").agg(F.count(F.lit(1)).alias("clusters"), F.sum(F.size("rids")).alias("n_rows"), F.max(F.size("rids")).alias("largest"), F.sum(F.col("rids")[0]).alias("firsts"))
    return out.select(F.element_at(F.array(*map(F.lit, spec.attrs)), F.col("attr") + 1).alias("attr"), "clusters", F.col("n_rows").cast("long"), F.col("largest").cast("long"), "firsts")


def bitmaps_of(rel: str, spark, d):
    """Bits set in all bitmaps of each attribute: each row once."""
    df, spec = load(spark, d, rel)
    dense = vectors.value_vectors(evidence.coded_relation(df, spec))
    out = dense.groupBy("attr").agg(F.count_distinct("code").alias("vectors"), F.sum(F.bitmap_count("bits")).alias("bits"))
    return out.withColumn("attr", F.element_at(F.array(*map(F.lit, spec.attrs)), F.col("attr") + 1))


def _per_attr(rel: str, body: Callable[[int, str], str]) -> str:
    cols = SQL_RELATIONS[rel][0]
    return f"WITH r AS ({sql_relation(rel)}) " + " UNION ALL ".join(body(k, c) for k, c in enumerate(cols))


for rel in ("cust5", "part6", "event5", "doc4"):
    QUERIES[f"dictionary_{rel}"] = partial(dictionary_of, rel)
    ORACLES[f"dictionary_{rel}"] = _per_attr(rel, lambda k, c: f"SELECT '{c}' AS attr, count(*) AS n_values, count(*) AS n_codes, count(*) - 1 AS max_code, CAST(sum(g) AS BIGINT) AS n_rows, max(g) AS most FROM (SELECT count(*) AS g FROM r GROUP BY v{k})")
    QUERIES[f"vector_counts_{rel}"] = partial(vector_counts, rel)
    ORACLES[f"vector_counts_{rel}"] = _per_attr(rel, lambda k, c: f"SELECT '{c}' AS attr, count(DISTINCT v{k}) AS vectors FROM r")
for rel in ("cust5", "orders5"):
    QUERIES[f"postings_{rel}"] = partial(postings_of, rel)
    ORACLES[f"postings_{rel}"] = _per_attr(rel, lambda k, c: f"SELECT '{c}' AS attr, count(*) AS clusters, CAST(sum(g) AS BIGINT) AS n_rows, max(g) AS largest, CAST(sum(f) AS BIGINT) AS firsts FROM (SELECT count(*) AS g, min(rid) AS f FROM r GROUP BY v{k})")
    QUERIES[f"value_vectors_{rel}"] = partial(bitmaps_of, rel)
    ORACLES[f"value_vectors_{rel}"] = _per_attr(rel, lambda k, c: f"SELECT '{c}' AS attr, count(DISTINCT v{k}) AS vectors, count(*) AS bits FROM r")

# --- deltas: the last (inserted) or first (deleted) BATCH keys ---------------------------------------------------

BATCH = 50


def _last(df: DataFrame) -> int:
    return df.agg(F.max("rid")).first()[0] - BATCH


def insert_delta(rel: str, how: str, spark, d):
    df, spec = load(spark, d, rel)
    cut = _last(df)
    if how == "pairs":
        return shown(delta.insert_delta_pairs(df.where(F.col("rid") <= cut), df.where(F.col("rid") > cut), spec), spec.m)
    coded = evidence.coded_relation(df, spec)
    path, _, strategy = how.partition("_")
    return shown(delta.insert_delta_index(coded.where(F.col("rid") <= cut), coded.where(F.col("rid") > cut), spec, strategy or "greedy", path), spec.m)


def delete_delta(rel: str, how: str, spark, d):
    df, spec = load(spark, d, rel)
    if how == "pairs":
        return shown(delta.delete_delta_pairs(df, df.where(F.col("rid") <= BATCH), spec), spec.m)
    coded = evidence.coded_relation(df, spec)
    return shown(delta.delete_delta_index(coded.where(F.col("rid") > BATCH), coded.where(F.col("rid") <= BATCH), spec, path=how), spec.m)


_LAST = f"(SELECT max(rid) - {BATCH} FROM r)"
for rel in ("cust5", "part6", "orders5"):
    for how in ("pairs", "bitmaps_greedy", "bitmaps_suffix", "bitmaps_independent", "postings"):
        QUERIES[f"insert_delta_{rel}_{how}"] = partial(insert_delta, rel, how)
        ORACLES[f"insert_delta_{rel}_{how}"] = f"WITH r AS ({sql_relation(rel)}), ev AS ({sql_evidence('r', _width(rel), f'a.rid < b.rid AND b.rid > {_LAST}')}) SELECT {sql_text(_width(rel))} AS mask, occ FROM ev"
    for how in ("pairs", "bitmaps", "postings"):
        QUERIES[f"delete_delta_{rel}_{how}"] = partial(delete_delta, rel, how)
        ORACLES[f"delete_delta_{rel}_{how}"] = f"WITH r AS ({sql_relation(rel)}), ev AS ({sql_evidence('r', _width(rel), f'a.rid < b.rid AND a.rid <= {BATCH}')}) SELECT {sql_text(_width(rel))} AS mask, occ FROM ev"


def tuple_evidence(spark, d):
    """Tuple-evidence multisets of the last rows against the rest."""
    df, spec = load(spark, d, "cust5")
    cut = _last(df)
    coded = evidence.coded_relation(df, spec)
    rest, part = coded.where(F.col("rid") <= cut), coded.where(F.col("rid") > cut)
    out = delta.index_delta(vectors.value_vectors(rest), None, delta.batch_codes(part), spec, per_tuple=True)
    return out.select("t", masks.text(F.col("mask"), spec.m).alias("mask"), "occ")


QUERIES["tuple_evidence_cust5"] = tuple_evidence
ORACLES["tuple_evidence_cust5"] = f"WITH r AS ({sql_relation('cust5')}) SELECT t, {sql_text(5)} AS mask, count(*) AS occ FROM (SELECT b.rid AS t, {sql_mask(5)} AS mask FROM r a JOIN r b ON a.rid <= {_LAST} AND b.rid > {_LAST}) WHERE mask <> 0 GROUP BY t, mask"


def batch_next(order: str, spark, d):
    """State without the last keys; the first keys go, the last ones come."""
    df, spec = load(spark, d, "cust5")
    cut = _last(df)
    s = state.create(df.where(F.col("rid") <= cut), spec)
    s = state.apply_batch(s, df.where(F.col("rid") <= BATCH).select("rid"), df.where(F.col("rid") > cut), order=order)
    return shown(s.evidence, spec.m)


def update_batch(spark, d):
    """c_mktsegment of the keys 100 to 109 becomes MACHINERY: a delete and an insert each."""
    df, spec = load(spark, d, "cust5")
    s = state.create(df, spec)
    old = df.where("c_custkey BETWEEN 100 AND 109")
    new = old.withColumn("c_mktsegment", F.lit("MACHINERY")).drop("rid")
    return shown(state.apply_batch(s, old.select("rid"), new).evidence, spec.m)


def support_delta_query(spark, d):
    df, spec = load(spark, d, "supp13")
    cut = _last(df)
    before, after = evidence.evidence_tiles(df.where(F.col("rid") <= cut), spec), evidence.evidence_tiles(df.where(F.col("rid") > BATCH // 2), spec)
    return multiset.as_text(multiset.support_delta(before, after), spec.m).select("mask", "change")


for order in ("delete_first", "insert_first"):
    QUERIES[f"batch_next_cust5_{order}"] = partial(batch_next, order)
    ORACLES[f"batch_next_cust5_{order}"] = f"WITH r AS ({sql_relation('cust5')}), ev AS ({sql_evidence('r', 5, f'a.rid < b.rid AND a.rid > {BATCH}')}) SELECT {sql_text(5)} AS mask, occ FROM ev"
QUERIES["update_batch_cust5"] = update_batch
ORACLES["update_batch_cust5"] = f"WITH r0 AS ({sql_relation('cust5')}), r AS (SELECT rid, v0, v1, v2, v3, CASE WHEN v0 BETWEEN 100 AND 109 THEN 'MACHINERY' ELSE v4 END AS v4 FROM r0), ev AS ({sql_evidence('r', 5)}) SELECT {sql_text(5)} AS mask, occ FROM ev"
QUERIES["support_delta_supp13"] = support_delta_query
ORACLES["support_delta_supp13"] = f"""WITH r AS ({sql_relation('supp13')}), b AS ({sql_evidence('r', 13, f'a.rid < b.rid AND b.rid <= {_LAST}')}), c AS ({sql_evidence('r', 13, f'a.rid < b.rid AND a.rid > {BATCH // 2}')})
SELECT {sql_text(13)} AS mask, 'vanished' AS change FROM b WHERE mask NOT IN (SELECT mask FROM c) UNION ALL SELECT {sql_text(13)} AS mask, 'appeared' AS change FROM c WHERE mask NOT IN (SELECT mask FROM b)"""


def pair_count_query(op: str, spark, d):
    df, spec = load(spark, d, "orders5")
    sets = [1 << 4, 1 << 3, 1 << 3 | 1, 1]
    if op == "+":
        cut = _last(df)
        rest, part = df.where(F.col("rid") <= cut), df.where(F.col("rid") > cut)
        out = delta.pair_count_delta(delta.group_counters(rest, spec, sets), part, spec, sets)
    else:
        out = delta.pair_count_delta(delta.group_counters(df, spec, sets), df.where(F.col("rid") <= BATCH), spec, sets, "-")
    return out.select(F.lpad(F.bin("set"), 5, "0").alias("attrs"), F.col("change").cast("long").alias("change"))


def _sql_set_pairs(where: str) -> str:
    return " UNION ALL ".join(f"SELECT '{s:05b}' AS attrs, CAST(coalesce(sum(g * (g - 1) // 2), 0) AS BIGINT) AS p FROM (SELECT count(*) AS g FROM r WHERE {where} GROUP BY {', '.join(f'v{k}' for k in range(5) if s >> (4 - k) & 1)})" for s in (16, 8, 9, 1))


for op, a, b in (("+", "true", f"rid <= {_LAST}"), ("-", f"rid > {BATCH}", "true")):
    name = f"pair_count_{'insert' if op == '+' else 'delete'}_orders5"
    QUERIES[name] = partial(pair_count_query, op)
    ORACLES[name] = f"WITH r AS ({sql_relation('orders5')}), x AS ({_sql_set_pairs(a)}), y AS ({_sql_set_pairs(b)}) SELECT attrs, x.p - y.p AS change FROM x JOIN y USING (attrs)"

# --- products --------------------------------------------------------------------------------------------------


def product_plan(strategy: str, spark, d):
    df, spec = load(spark, d, "orders5")
    coded = evidence.coded_relation(df, spec).where(F.col("rid") > _last(df))
    plan = products.plan_products(delta.batch_codes(coded), strategy)
    return spark.createDataFrame([(strategy, plan.products)], "strategy string, products long")


def product_pairs(spark, d):
    """Neighbouring vectors of a batch and how many of its rows have both."""
    df, spec = load(spark, d, "orders5")
    coded = evidence.coded_relation(df, spec).where(F.col("rid") > _last(df))
    pairs = products.pair_tuples_map(delta.batch_codes(coded))
    counts: dict[tuple[int, int], int] = {}
    for (left, _), rows in pairs.items():
        counts[left[0], len(rows)] = counts.get((left[0], len(rows)), 0) + 1
    return spark.createDataFrame([(a, n, c) for (a, n), c in counts.items()], "attr int, n_rows long, pairs long")


_ORD_BATCH = f"WITH r AS ({sql_relation('orders5')}), b AS (SELECT * FROM r WHERE rid > {_LAST})"
for strategy in ("greedy", "suffix", "independent"):
    QUERIES[f"product_plan_{strategy}_orders5"] = partial(product_plan, strategy)
_SUFFIXES = " + ".join(f"(SELECT count(*) FROM (SELECT DISTINCT {', '.join(f'v{j}' for j in range(k, 5))} FROM b))" for k in range(4))
_PREFIXES = " + ".join(f"(SELECT count(*) FROM (SELECT DISTINCT {', '.join(f'v{j}' for j in range(0, k + 1))} FROM b))" for k in range(1, 5))
ORACLES["product_plan_suffix_orders5"] = f"{_ORD_BATCH} SELECT 'suffix' AS strategy, CAST(least({_SUFFIXES}, {_PREFIXES}) AS BIGINT) AS products"
ORACLES["product_plan_independent_orders5"] = f"{_ORD_BATCH} SELECT 'independent' AS strategy, CAST(4 * (SELECT count(*) FROM (SELECT DISTINCT v0, v1, v2, v3, v4 FROM b)) AS BIGINT) AS products"
QUERIES["product_pairs_orders5"] = product_pairs
ORACLES["product_pairs_orders5"] = f"{_ORD_BATCH} SELECT attr, n_rows, count(*) AS pairs FROM (" + " UNION ALL ".join(f"SELECT CAST({k} AS INTEGER) AS attr, count(*) AS n_rows FROM b GROUP BY v{k}, v{k + 1}" for k in range(4)) + ") GROUP BY attr, n_rows"

# --- tree ---------------------------------------------------------------------------------------------------------


def _ev(spark, d, rel):
    df, spec = load(spark, d, rel)
    return state.checkpointed(planner.build(df, spec), "ev"), df, spec


def tree_nodes(rel: str, spark, d):
    ev, _, spec = _ev(spark, d, rel)
    nodes = tree.tree_build(ev, spec.m)
    return nodes.select(masks.text(F.col("node_mask"), spec.m).alias("node"), masks.text(F.col("parent_mask"), spec.m).alias("parent"), F.coalesce("edge_attr", F.lit(-1)).alias("edge_attr"), "depth", "held")


def tree_after(mode: str, spark, d):
    """All masks with the first attribute's neighbour bit vanish; lazily the tree stays as it is."""
    ev, _, spec = _ev(spark, d, "part6")
    nodes = tree.tree_build(ev, spec.m)
    gone = ev.where(F.col("mask").bitwiseAND(F.lit(spec.bit("p_size"))) != 0)
    left = ev.join(gone.select("mask"), "mask", "left_anti")
    after = tree.tree_remove(nodes, gone, spec.m, mode)
    if mode == "lazy":
        after = tree.tree_vacuum(after, left, spec.m)
    return after.select(masks.text(F.col("node_mask"), spec.m).alias("node"), "held")


def tree_supersets(how: str, spark, d):
    """Occurrences of all supersets of each single attribute."""
    ev, _, spec = _ev(spark, d, "part6")
    bits = [1 << k for k in range(spec.m)]
    if how == "trie":
        return tree.batch_supersets(ev, bits, spec.m)
    nodes = state.checkpointed(tree.tree_build(ev, spec.m), "nodes")
    out = None
    for x in bits:
        found = tree.tree_supersets(nodes, x, spec.m).join(ev, "mask").agg(F.lit(format(x, f"0{spec.m}b")).alias("query"), F.coalesce(F.sum("occ"), F.lit(0)).alias("occ"))
        out = found if out is None else out.unionByName(found)
    return out


def _sql_prefixes(m: int, source: str = "ev") -> str:
    return f"paths AS (SELECT DISTINCT (e.mask >> g.range) << g.range AS node FROM {source} e, range({m + 1}) g UNION SELECT 0)"


for rel in ("cust5", "part6"):
    m = _width(rel)
    QUERIES[f"tree_nodes_{rel}"] = partial(tree_nodes, rel)
    ORACLES[f"tree_nodes_{rel}"] = f"""WITH r AS ({sql_relation(rel)}), ev AS ({sql_evidence('r', m)}), {_sql_prefixes(m)}
SELECT {sql_text(m, 'node')} AS node, CASE WHEN node <> 0 THEN {sql_text(m, '(node & (node - 1))')} END AS parent, CASE WHEN node <> 0 THEN CAST({m} - length(bin(node & -node)) AS INTEGER) ELSE -1 END AS edge_attr,
CAST(bit_count(node) AS INTEGER) AS depth, node IN (SELECT mask FROM ev) AS held FROM paths"""
for mode in ("eager", "lazy"):
    QUERIES[f"tree_{mode}_part6"] = partial(tree_after, mode)
    ORACLES[f"tree_{mode}_part6"] = f"WITH r AS ({sql_relation('part6')}), ev0 AS ({sql_evidence('r', 6)}), ev AS (SELECT * FROM ev0 WHERE (mask & 2) = 0), {_sql_prefixes(6)} SELECT {sql_text(6, 'node')} AS node, node IN (SELECT mask FROM ev) AS held FROM paths"
for how in ("trie", "nodes"):
    QUERIES[f"tree_supersets_part6_{how}"] = partial(tree_supersets, how)
    ORACLES[f"tree_supersets_part6_{how}"] = f"WITH r AS ({sql_relation('part6')}), ev AS ({sql_evidence('r', 6)}) SELECT {sql_text(6, '(1 << k.range)')} AS query, CAST(coalesce(sum(occ) FILTER (WHERE (mask & (1 << k.range)) <> 0), 0) AS BIGINT) AS occ FROM range(6) k LEFT JOIN ev ON true GROUP BY k.range"

# --- errors ----------------------------------------------------------------------------------------------------------


def fd_error_query(rel: str, spark, d):
    ev, df, spec = _ev(spark, d, rel)
    asked = [(1 << x, 1 << a) for x in range(spec.m) for a in range(spec.m) if x != a]
    return errors.fd_error(ev, df.count(), errors.candidates(spark, asked, spec.m), spec.m)


def fd_error_sets(spark, d):
    """Right sides of two attributes: violated by a difference on at least one."""
    ev, df, spec = _ev(spark, d, "part6")
    asked = [(1 << x, 1 << a | 1 << b) for x in range(spec.m) for a in range(spec.m) for b in range(a) if x not in (a, b)]
    return errors.fd_error(ev, df.count(), errors.candidates(spark, asked, spec.m), spec.m)


def fd_error_by_groups(spark, d):
    df, spec = load(spark, d, "orders5")
    asked = [(1 << x, 1 << a) for x in range(spec.m) for a in range(spec.m) if x != a]
    return spark.createDataFrame([(format(x, "05b"), format(a, "05b"), v) for (x, a), v in errors.fd_error_groups(df, spec, asked).items()], "lhs_text string, rhs_text string, violations long")


def key_error_query(rel: str, spark, d):
    ev, df, spec = _ev(spark, d, rel)
    n, out = df.count(), None
    for k in range(spec.m):
        one = errors.key_error(ev, n, 1 << k, spec.m).select(F.lit(format(1 << k, f"0{spec.m}b")).alias("key"), F.col("pairs").cast("long").alias("pairs"), "error")
        out = one if out is None else out.unionByName(one)
    return out


def approx_fds_query(spark, d):
    ev, df, spec = _ev(spark, d, "part6")
    found = errors.approximate_fds(ev, df.count(), spec.m, 0.01)
    return spark.createDataFrame([(format(x, "06b"), format(a, "06b")) for x, a, _ in found], "lhs string, rhs string")


def approx_keys_query(spark, d):
    ev, df, spec = _ev(spark, d, "part6")
    return spark.createDataFrame([(format(x, "06b"),) for x, _ in errors.approximate_keys(ev, df.count(), spec.m, 0.01)], "key string")


def _sql_errors(rel: str, rhs: str, cond: str) -> str:
    m = _width(rel)
    return f"""WITH r AS ({sql_relation(rel)}), n AS (SELECT count(*) AS n FROM r), ev AS ({sql_evidence('r', m)}),
x AS (SELECT CAST(1 AS BIGINT) << range AS lhs FROM range({m})), y AS ({rhs}),
v AS (SELECT lhs, rhs, CAST(coalesce(sum(occ) FILTER (WHERE (mask & lhs) = lhs AND (mask & rhs) <> rhs), 0) AS BIGINT) AS violations FROM x JOIN y ON {cond} LEFT JOIN ev ON true GROUP BY lhs, rhs)
SELECT {sql_text(m, 'lhs')} AS lhs_text, {sql_text(m, 'rhs')} AS rhs_text, violations, CAST(violations AS DOUBLE) / CAST(n * (n - 1) // 2 AS DOUBLE) AS error FROM v, n"""


for rel in ("cust5", "part6"):
    QUERIES[f"fd_error_{rel}"] = partial(fd_error_query, rel)
    ORACLES[f"fd_error_{rel}"] = _sql_errors(rel, f"SELECT CAST(1 AS BIGINT) << range AS rhs FROM range({_width(rel)})", "(lhs & rhs) = 0")
    QUERIES[f"key_error_{rel}"] = partial(key_error_query, rel)
    m = _width(rel)
    ORACLES[f"key_error_{rel}"] = f"WITH r AS ({sql_relation(rel)}), n AS (SELECT count(*) AS n FROM r), ev AS ({sql_evidence('r', m)}), k AS (SELECT CAST(1 AS BIGINT) << range AS x FROM range({m})), p AS (SELECT x, CAST(coalesce(sum(occ) FILTER (WHERE (mask & x) <> 0), 0) AS BIGINT) AS pairs FROM k LEFT JOIN ev ON true GROUP BY x) SELECT {sql_text(m, 'x')} AS key, pairs, CAST(pairs AS DOUBLE) / CAST(n * (n - 1) // 2 AS DOUBLE) AS error FROM p, n"
QUERIES["fd_error_sets_part6"] = fd_error_sets
ORACLES["fd_error_sets_part6"] = _sql_errors("part6", "SELECT (CAST(1 AS BIGINT) << a.range) | (CAST(1 AS BIGINT) << b.range) AS rhs FROM range(6) a JOIN range(6) b ON a.range > b.range", "(lhs & rhs) = 0")
QUERIES["fd_error_groups_orders5"] = fd_error_by_groups
ORACLES["fd_error_groups_orders5"] = f"SELECT lhs_text, rhs_text, violations FROM ({_sql_errors('orders5', 'SELECT CAST(1 AS BIGINT) << range AS rhs FROM range(5)', '(lhs & rhs) = 0')})"
_APPROX = f"WITH r AS ({sql_relation('part6')}), n AS (SELECT CAST(count(*) * (count(*) - 1) // 2 AS DOUBLE) AS pairs FROM r), ev AS ({sql_evidence('r', 6)}), x AS (SELECT CAST(range AS BIGINT) AS lhs FROM range(64))"
QUERIES["approx_fds_part6"] = approx_fds_query
ORACLES["approx_fds_part6"] = f"""{_APPROX}, y AS (SELECT CAST(1 AS BIGINT) << range AS rhs FROM range(6)),
e AS (SELECT lhs, rhs, (CASE WHEN lhs = 0 THEN n.pairs - coalesce(sum(occ) FILTER (WHERE (mask & rhs) <> 0), 0) ELSE coalesce(sum(occ) FILTER (WHERE (mask & lhs) = lhs AND (mask & rhs) = 0), 0) END) / n.pairs AS err FROM x JOIN y ON (lhs & rhs) = 0 LEFT JOIN ev ON true CROSS JOIN n GROUP BY lhs, rhs, n.pairs),
ok AS (SELECT lhs, rhs FROM e WHERE err <= 0.01)
SELECT {sql_text(6, 'a.lhs')} AS lhs, {sql_text(6, 'a.rhs')} AS rhs FROM ok a WHERE NOT EXISTS (SELECT 1 FROM ok b WHERE b.rhs = a.rhs AND b.lhs <> a.lhs AND (b.lhs & a.lhs) = b.lhs)"""
QUERIES["approx_keys_part6"] = approx_keys_query
ORACLES["approx_keys_part6"] = f"""{_APPROX}, e AS (SELECT lhs, CASE WHEN lhs = 0 THEN 1.0 ELSE coalesce(sum(occ) FILTER (WHERE (mask & lhs) = lhs), 0) / n.pairs END AS err FROM x LEFT JOIN ev ON true CROSS JOIN n GROUP BY lhs, n.pairs), ok AS (SELECT lhs FROM e WHERE err <= 0.01)
SELECT {sql_text(6, 'a.lhs')} AS key FROM ok a WHERE NOT EXISTS (SELECT 1 FROM ok b WHERE b.lhs <> a.lhs AND (b.lhs & a.lhs) = b.lhs)"""

# --- dependencies and baselines -----------------------------------------------------------------------------------------

DERIVERS = {"transversals": dependencies.fds_by_transversals, "negative_cover": dependencies.fds_by_negative_cover, "difference_sets": dependencies.fds_by_difference_sets}


def fds_query(rel: str, how: str, spark, d):
    ev, df, spec = _ev(spark, d, rel)
    return DERIVERS[how](ev, df.count(), spec.m)


def keys_query(rel: str, spark, d):
    ev, df, spec = _ev(spark, d, rel)
    return dependencies.minimal_keys(ev, df.count(), spec.m)


def lattice_query(kind: str, spark, d):
    df, spec = load(spark, d, "cust5")
    if kind == "init":
        s = lattice.lattice_init(df, spec)
    elif kind == "insert":
        s = lattice.lattice_insert(lattice.lattice_init(df.where(F.col("rid") <= _last(df)), spec), df)
    else:
        wider = df.unionByName(df.where(F.col("rid") <= BATCH).withColumn("rid", -F.col("rid")).withColumn("c_acctbal", F.lit(0.0)))
        s = lattice.lattice_delete(lattice.lattice_init(wider, spec), df, kind)
    return lattice.as_frame(spark, s)


def partition_check(spark, d):
    df, spec = load(spark, d, "part6")
    out = None
    for x in spec.attrs:
        for a in spec.attrs:
            if x != a:
                one = lattice.fd_valid_by_partitions(df, spec, [x], a).select(F.lit(x).alias("lhs"), F.lit(a).alias("rhs"), "holds")
                out = one if out is None else out.unionByName(one)
    return out


def refreshed(spark, d):
    """FDs kept across a batch: only right sides that the support change concerns are derived again."""
    df, spec = load(spark, d, "part6")
    cut = _last(df)
    before, after = evidence.evidence_cube(df.where(F.col("rid") <= cut), spec), state.checkpointed(evidence.evidence_cube(df, spec), "ev")
    n = df.count()
    old = state.checkpointed(dependencies.fds_by_negative_cover(before, n - BATCH, spec.m), "fds")
    return dependencies.refresh_fds(old, multiset.support_delta(before, after), after, n, spec.m, empty_changed=False)


for rel in ("cust5", "part6", "supp4"):
    m = _width(rel)
    for how in DERIVERS:
        QUERIES[f"fds_{rel}_{how}"] = partial(fds_query, rel, how)
        ORACLES[f"fds_{rel}_{how}"] = f"WITH r AS ({sql_relation(rel)}), ev AS ({sql_evidence('r', m, keep_empty=True)}), {sql_fds('ev', m)}"
    QUERIES[f"keys_{rel}"] = partial(keys_query, rel)
    ORACLES[f"keys_{rel}"] = f"WITH r AS ({sql_relation(rel)}), ev AS ({sql_evidence('r', m, keep_empty=True)}), {sql_keys('ev', m)}"
for kind in ("init", "insert", "down", "up"):
    QUERIES[f"lattice_fds_cust5_{kind}"] = partial(lattice_query, kind)
    ORACLES[f"lattice_fds_cust5_{kind}"] = ORACLES["fds_cust5_transversals"]
QUERIES["partition_check_part6"] = partition_check
_P6 = SQL_RELATIONS["part6"][0]
ORACLES["partition_check_part6"] = " UNION ALL ".join(f"SELECT '{x}' AS lhs, '{a}' AS rhs, (SELECT count(DISTINCT {x}) FROM part) = (SELECT count(*) FROM (SELECT DISTINCT {x}, {a} FROM part)) AS holds" for x in _P6 for a in _P6 if x != a)
QUERIES["refresh_fds_part6"] = refreshed
ORACLES["refresh_fds_part6"] = ORACLES["fds_part6_transversals"]

# --- wide relations ---------------------------------------------------------------------------------------------------------


def wide_evidence(rel: str, spark, d):
    """Agree-sets of a relation of over 63 attributes, summed by size: (attributes, sets, pairs)."""
    df, spec = relations.RELATIONS[rel](spark, d)
    ev = evidence.evidence_tiles(df, spec)
    return ev.groupBy(masks.size(F.col("mask"), spec.m).cast("int").alias("attrs")).agg(F.count(F.lit(1)).alias("sets"), F.sum("occ").alias("pairs"))


def _sql_doc222() -> str:
    pairs = relations.letter_pairs(217)
    cols = ["lang", "source", "n_chars", "quality", "toxic"] + [f"CAST((length(lower(text)) - length(replace(lower(text), '{p}', ''))) // 2 AS INTEGER)" for p in pairs]
    rel = f"SELECT d.doc_id AS rid, {', '.join(f'{c} AS v{k}' for k, c in enumerate(cols))} FROM documents d LEFT JOIN labels USING (doc_id)"
    same = " || ".join(f"CASE WHEN a.v{k} IS NOT DISTINCT FROM b.v{k} THEN '1' ELSE '0' END" for k in range(len(cols)))
    return f"""WITH r AS ({rel}), p AS (SELECT {same} AS mask FROM r a JOIN r b ON a.rid < b.rid), ev AS (SELECT mask, count(*) AS occ FROM p GROUP BY mask)
SELECT CAST(length(replace(mask, '0', '')) AS INTEGER) AS attrs, count(*) AS sets, CAST(sum(occ) AS BIGINT) AS pairs FROM ev WHERE contains(mask, '1') GROUP BY 1"""


QUERIES["wide_evidence_doc222"] = partial(wide_evidence, "doc222")
ORACLES["wide_evidence_doc222"] = _sql_doc222()

# --- windows and monitoring ---------------------------------------------------------------------------------------------------


def window_query(kind: str, spark, d):
    df, spec = load(spark, d, "event5")
    kinds = {"tumbling": ("1 hour", None), "sliding": ("1 hour", "15 minutes"), "session": ("10 minutes", None)}
    ev = stream.window_evidence(stream.assign_windows(df, "ts", kind, *kinds[kind]), spec)
    return ev.select(F.date_format("win_start", "yyyy-MM-dd HH:mm:ss").alias("win_start"), masks.text(F.col("mask"), spec.m).alias("mask"), "occ")


_EV_ROWS = f"r AS ({sql_relation('event5')})"
_WINS = {
    "tumbling": "w AS (SELECT *, time_bucket(INTERVAL '1 hour', v0) AS ws FROM r)",
    "sliding": "w AS (SELECT r.*, time_bucket(INTERVAL '15 minutes', v0) - g.range * INTERVAL '15 minutes' AS ws FROM r, range(4) g)",
    "session": "s AS (SELECT *, CASE WHEN v0 - lag(v0) OVER (ORDER BY v0, rid) >= INTERVAL '10 minutes' THEN 1 ELSE 0 END AS cut FROM r), s2 AS (SELECT *, sum(cut) OVER (ORDER BY v0, rid) AS grp FROM s), w AS (SELECT *, min(v0) OVER (PARTITION BY grp) AS ws FROM s2)",
}
for kind, ctes in _WINS.items():
    QUERIES[f"window_evidence_{kind}"] = partial(window_query, kind)
    ORACLES[f"window_evidence_{kind}"] = f"WITH {_EV_ROWS}, {ctes} SELECT strftime(ws, '%Y-%m-%d %H:%M:%S') AS win_start, {sql_text(5)} AS mask, count(*) AS occ FROM (SELECT a.ws, {sql_mask(5)} AS mask FROM w a JOIN w b ON a.ws = b.ws AND a.rid < b.rid) WHERE mask <> 0 GROUP BY ws, mask"


def fd_timeline_events(spark, d):
    """Per day: violations of two dependencies, whether they hold, and how that changes."""
    ev = relations.table(spark, d, "events").withColumn("day", F.date_format("ts", "yyyy-MM-dd"))
    out = None
    for lhs, rhs in (("user_id", "event_type"), ("props", "event_type")):
        def pairs(*keys):
            return ev.groupBy("day", *keys).agg(F.count(F.lit(1)).alias("g")).groupBy("day").agg(F.sum(F.expr("g * (g - 1) div 2")).alias("p"))
        one = pairs(lhs).join(pairs(lhs, rhs).withColumnRenamed("p", "q"), "day").select("day", F.lit(f"{lhs}->{rhs}").alias("dependency"), (F.col("p") - F.col("q")).alias("violations"))
        out = one if out is None else out.unionByName(one)
    history = out.select(F.col("day").alias("step"), "dependency", (F.col("violations") == 0).alias("holds"))
    line = dependencies.dependency_timeline(history).withColumnRenamed("step", "day")
    return out.join(line, ["day", "dependency"]).select("day", "dependency", F.col("violations").cast("long"), "holds", "change", F.col("run").cast("long").alias("run"))


def _sql_day_pairs(keys: str) -> str:
    return f"SELECT day, sum(g * (g - 1) // 2) AS p FROM (SELECT day, count(*) AS g FROM e GROUP BY day, {keys}) GROUP BY day"


QUERIES["fd_timeline_events"] = fd_timeline_events
ORACLES["fd_timeline_events"] = f"""WITH e AS (SELECT *, strftime(ts, '%Y-%m-%d') AS day FROM events),
v AS (""" + " UNION ALL ".join(f"SELECT day, '{x}->event_type' AS dependency, CAST(a.p - b.p AS BIGINT) AS violations FROM ({_sql_day_pairs(x)}) a JOIN ({_sql_day_pairs(x + ', event_type')}) b USING (day)" for x in ("user_id", "props")) + """),
h AS (SELECT *, violations = 0 AS holds, lag(violations = 0) OVER w AS was, sum(CASE WHEN violations = 0 THEN 0 ELSE 1 END) OVER w AS breaks FROM v WINDOW w AS (PARTITION BY dependency ORDER BY day))
SELECT day, dependency, violations, holds, CASE WHEN was IS NULL THEN CASE WHEN holds THEN 'new' ELSE 'absent' END WHEN holds AND NOT was THEN 'regained' WHEN NOT holds AND was THEN 'broken' WHEN holds THEN 'kept' ELSE 'absent' END AS change,
CAST(sum(CASE WHEN holds THEN 1 ELSE 0 END) OVER (PARTITION BY dependency, breaks ORDER BY day) AS BIGINT) AS run FROM h"""


def source_impact_documents(spark, d):
    docs = relations.table(spark, d, "documents")
    out = dependencies.source_impact(docs, "source", ["n_chars"], "lang")
    return out.select("source", F.col("violations_all").cast("long").alias("violations_all"), F.col("violations_without").cast("long").alias("violations_without"))


def _sql_impact(keys: str) -> str:
    return f"coalesce((SELECT sum(g * (g - 1) // 2) FROM (SELECT count(*) AS g FROM documents d WHERE d.source IS DISTINCT FROM s.source GROUP BY {keys})), 0)"


QUERIES["source_impact_documents"] = source_impact_documents
ORACLES["source_impact_documents"] = """WITH s AS (SELECT DISTINCT source FROM documents),
a AS (SELECT s.source, count(*) AS g FROM s JOIN documents d ON d.source IS DISTINCT FROM s.source GROUP BY s.source, n_chars), b AS (SELECT s.source, count(*) AS g FROM s JOIN documents d ON d.source IS DISTINCT FROM s.source GROUP BY s.source, n_chars, lang),
t AS (SELECT (SELECT sum(g * (g - 1) // 2) FROM (SELECT count(*) AS g FROM documents GROUP BY n_chars)) - (SELECT sum(g * (g - 1) // 2) FROM (SELECT count(*) AS g FROM documents GROUP BY n_chars, lang)) AS v)
SELECT s.source, CAST((SELECT v FROM t) AS BIGINT) AS violations_all, CAST(coalesce((SELECT sum(g * (g - 1) // 2) FROM a WHERE a.source = s.source), 0) - coalesce((SELECT sum(g * (g - 1) // 2) FROM b WHERE b.source = s.source), 0) AS BIGINT) AS violations_without FROM s"""


def drift_query(spark, d):
    """Days on which the error of user_id -> event_type rises by over 0.0002."""
    ev = relations.table(spark, d, "events").withColumn("day", F.date_format("ts", "yyyy-MM-dd"))
    n = ev.groupBy("day").agg(F.expr("count(1) * (count(1) - 1) div 2").alias("n"))
    v = fd_timeline_events(spark, d).join(n, "day").select(F.col("day").alias("step"), "dependency", (F.col("violations").cast("double") / F.col("n").cast("double")).alias("error"))
    return dependencies.drift_alarms(v, 0.0002).select("step", "dependency")


QUERIES["drift_alarms_events"] = drift_query
ORACLES["drift_alarms_events"] = f"""WITH e AS (SELECT *, strftime(ts, '%Y-%m-%d') AS day FROM events), n AS (SELECT day, count(*) * (count(*) - 1) // 2 AS n FROM e GROUP BY day),
v AS (""" + " UNION ALL ".join(f"SELECT day, '{x}->event_type' AS dependency, CAST(a.p - b.p AS DOUBLE) / CAST(n.n AS DOUBLE) AS error FROM ({_sql_day_pairs(x)}) a JOIN ({_sql_day_pairs(x + ', event_type')}) b USING (day) JOIN n USING (day)" for x in ("user_id", "props")) + """)
SELECT step, dependency FROM (SELECT day AS step, dependency, error - lag(error) OVER (PARTITION BY dependency ORDER BY day) AS rise FROM v) WHERE rise > CAST(0.0002 AS DOUBLE)"""


def near_pairs_query(spark, d):
    return stream.near_pairs(relations.table(spark, d, "events").select("event_id", "ts"), "ts", "event_id", 60)


def as_of_query(spark, d):
    """The state version of each event: a version is taken when a user is first seen."""
    ev = relations.table(spark, d, "events").select("event_id", "ts", "user_id")
    versions = ev.groupBy("user_id").agg(F.min("ts").alias("at")).groupBy("at").agg(F.max("user_id").alias("version"))
    return stream.as_of(ev.select("event_id", "ts"), versions, "ts").select("event_id", "version")


QUERIES["near_pairs_events"] = near_pairs_query
ORACLES["near_pairs_events"] = "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.event_id < b.event_id AND abs(CAST(floor(epoch(b.ts)) AS BIGINT) - CAST(floor(epoch(a.ts)) AS BIGINT)) <= 60"
QUERIES["as_of_versions_events"] = as_of_query
ORACLES["as_of_versions_events"] = """WITH v AS (SELECT since, max(user_id) AS version FROM (SELECT user_id, min(ts) AS since FROM events GROUP BY user_id) GROUP BY since)
SELECT e.event_id, v.version FROM events e ASOF LEFT JOIN v ON e.ts >= v.since"""

# --- workloads with their seconds (no SQL form; index_queries has what can be checked) ------------------------------------------------

for wid, params in {
    "W00": {}, "W01": {"names": ("cust5", "supp13", "part6")}, "W09": {"names": ("cust5",), "ratios": (0.1,)}, "W11": {}, "W13": {"names": ("cust5",)}, "W15": {"names": ("cust5",)}, "W18": {},
}.items():
    QUERIES[f"workload_{wid}"] = partial(lambda w, p, spark, d: workloads.run_workload(w, spark, d, **p), wid, params)
