"""Registered queries of single operators (index, multiset algebra, tree, checks) and of the workloads,
with their SQL equivalents."""

from __future__ import annotations

from functools import partial

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .functions import masks
from .operators import delta, dependencies, dictionary, errors, evidence, multiset, tree, vectors
from .operators.relation import RelationSpec, unordered_pairs
from .plans import products, workloads
from .queries import _LAST, _P6, BATCH, _last, load, shown, sql_evidence, sql_mask, sql_relation, sql_text
from .sources import relations, state

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def registered(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql is not None:
            ORACLES[name] = sql
        return f

    return add


def _named(df: DataFrame, spec: RelationSpec) -> DataFrame:
    return df.withColumn("attr", F.element_at(F.array(*map(F.lit, spec.attrs)), F.col("attr") + 1))


def _split(spark, d, rel):
    """(relation, spec, last position before the last BATCH keys)."""
    df, spec = load(spark, d, rel)
    return df, spec, _last(df)


def _per_attr(body) -> str:
    return f"WITH r AS ({sql_relation('part6')}) " + " UNION ALL ".join(body(k, c) for k, c in enumerate(_P6))


# --- dictionary and vectors under change -----------------------------------------------------------------


@registered(
    "dictionary_growth_part6",
    _per_attr(lambda k, c: f"SELECT '{c}' AS attr, count(*) AS n_values, count(*) - 1 AS max_code, CAST(sum(g) AS BIGINT) AS n_rows, max(g) AS most, (SELECT count(DISTINCT v{k}) FROM r WHERE rid <= {_LAST}) AS kept FROM (SELECT count(*) AS g FROM r GROUP BY v{k})"),
)
def dictionary_growth(spark, d):
    """A dictionary grown by the last keys: codes that were there stay, new ones follow on."""
    df, spec, cut = _split(spark, d, "part6")
    old = state.checkpointed(dictionary.build_dictionary(df.where(F.col("rid") <= cut), spec), "words")
    grown = state.checkpointed(dictionary.extend_dictionary(old, df.where(F.col("rid") > cut), spec), "words")
    kept = grown.join(old.select("attr", "value", F.col("code").alias("was")), ["attr", "value"], "left").withColumn("same", (F.col("was") == F.col("code")).cast("long"))
    out = kept.groupBy("attr").agg(F.count(F.lit(1)).alias("n_values"), F.max("code").alias("max_code"), F.sum("freq").alias("n_rows"), F.max("freq").alias("most"), F.sum("same").alias("kept"))
    return _named(out, spec)


@registered("dictionary_shrink_part6", _per_attr(lambda k, c: f"SELECT '{c}' AS attr, count(*) AS n_values, CAST(sum(g) AS BIGINT) AS n_rows, max(g) AS most FROM (SELECT count(*) AS g FROM r WHERE rid > {BATCH} GROUP BY v{k})"))
def dictionary_shrink(spark, d):
    """After deleting the first keys: values whose last row left are gone."""
    df, spec = load(spark, d, "part6")
    left = dictionary.shrink_dictionary(dictionary.build_dictionary(df, spec), df.where(F.col("rid") <= BATCH), spec)
    return _named(left.groupBy("attr").agg(F.count(F.lit(1)).alias("n_values"), F.sum("freq").alias("n_rows"), F.max("freq").alias("most")), spec)


def _bits(v: DataFrame, spec: RelationSpec) -> DataFrame:
    return _named(v.groupBy("attr").agg(F.count_distinct("code").alias("vectors"), F.sum(F.bitmap_count("bits")).alias("bits")), spec)


@registered("index_insert_part6", _per_attr(lambda k, c: f"SELECT '{c}' AS attr, count(DISTINCT v{k}) AS vectors, count(*) AS bits FROM r"))
def index_insert(spark, d):
    """The index of the rest, with the last keys' bits appended."""
    df, spec, cut = _split(spark, d, "part6")
    coded = state.checkpointed(evidence.coded_relation(df, spec), "coded")
    return _bits(vectors.apply_inserts(vectors.value_vectors(coded.where(F.col("rid") <= cut)), coded.where(F.col("rid") > cut)), spec)


@registered(
    "index_operations_part6",
    _per_attr(lambda k, c: f"SELECT '{c}' AS attr, count(DISTINCT v{k}) AS vectors, count(*) AS bits FROM r" + (" WHERE v2 <> (SELECT min(v2) FROM r)" if c == "p_brand" else "")) + " UNION ALL SELECT 'fetched' AS attr, 1 AS vectors, count(*) AS bits FROM r WHERE v2 = (SELECT min(v2) FROM r)",
)
def index_operations(spark, d):
    """put, get and drop: the vector of the least brand is fetched and dropped."""
    df, spec, cut = _split(spark, d, "part6")
    words = state.checkpointed(dictionary.build_dictionary(df, spec), "words")
    coded = state.checkpointed(evidence.encode(df, words, spec), "coded")
    at = spec.attrs.index("p_brand")
    code = words.where(F.col("attr") == at).orderBy("value").first()["code"]
    index = vectors.VectorIndex(vectors.value_vectors(coded.where(F.col("rid") <= cut))).put(vectors.value_vectors(coded.where(F.col("rid") > cut)))
    one = index.get(at, code).agg(F.lit("fetched").alias("attr"), F.count_distinct("code").alias("vectors"), F.sum(F.bitmap_count("bits")).alias("bits"))
    return _bits(index.drop(at, code).all(), spec).unionByName(one)


@registered("index_compaction_part6", f"WITH r AS ({sql_relation('part6')}) SELECT count(*) AS n, CAST(1 AS BIGINT) AS low, count(*) AS high, CAST(sum(v0) AS BIGINT) AS weighted FROM r WHERE rid > {BATCH}")
def index_compaction(spark, d):
    """Positions after compacting deletes: dense again, in the old order."""
    df, spec = load(spark, d, "part6")
    coded = evidence.coded_relation(df, spec)
    left, _ = vectors.apply_deletes(coded, coded.where(F.col("rid") <= BATCH), "compact")
    # part6 is in key order, so the new position and the key rise together
    keys = df.where(F.col("rid") > BATCH).agg(F.sum("p_partkey").alias("weighted"))
    return left.agg(F.count(F.lit(1)).alias("n"), F.min("rid").alias("low"), F.max("rid").alias("high")).crossJoin(keys)


# --- multisets, pairs, tuple evidence --------------------------------------------------------------------------

_TWO = f"WITH r AS ({sql_relation('part6')}), a AS ({sql_evidence('r', 6, 'a.rid < b.rid AND b.rid <= 300')}), b AS ({sql_evidence('r', 6, 'a.rid < b.rid AND a.rid > 100')})"


@registered(
    "multiset_algebra_part6",
    f"""{_TWO}, u AS (SELECT mask, CAST(sum(occ) AS BIGINT) AS occ FROM (SELECT * FROM a UNION ALL SELECT * FROM b) GROUP BY mask),
s AS (SELECT mask, occ - coalesce((SELECT occ FROM b WHERE b.mask = a.mask), 0) AS occ FROM a),
t AS (SELECT mask, occ - coalesce((SELECT occ FROM a WHERE a.mask = b.mask), 0) AS occ FROM b)
SELECT 'union' AS op, {sql_text(6)} AS mask, occ FROM u UNION ALL SELECT 'a less b', {sql_text(6)}, occ FROM s WHERE occ > 0 UNION ALL SELECT 'b less a', {sql_text(6)}, occ FROM t WHERE occ > 0""",
)
def multiset_algebra(spark, d):
    """Union and difference (never below 0) of the evidence of two overlapping key ranges."""
    df, spec = load(spark, d, "part6")
    a, b = (state.checkpointed(evidence.evidence_tiles(df.where(c), spec), "ev") for c in ("rid <= 300", "rid > 100"))
    out = [("union", multiset.ms_union(a, b)), ("a less b", multiset.ms_subtract(a, b)), ("b less a", multiset.ms_subtract(b, a))]
    made = [shown(ev, 6).withColumn("op", F.lit(op)) for op, ev in out]
    return made[0].unionByName(made[1]).unionByName(made[2])


@registered("unordered_pairs_supp4", f"WITH r AS ({sql_relation('supp4')}) SELECT a.rid AS low, b.rid AS high FROM r a JOIN r b ON a.rid < b.rid AND (a.rid <= 20 OR b.rid <= 20)")
def pairs_query(spark, d):
    """Pairs of the relation with its first 20 keys, each once."""
    df, _ = load(spark, d, "supp4")
    return unordered_pairs(df, df.where("rid <= 20")).select(F.least("a", "b").alias("low"), F.greatest("a", "b").alias("high"))


def _tuple_sql(rel: str, m: int) -> str:
    return f"WITH r AS ({sql_relation(rel)}) SELECT t, {sql_text(m)} AS mask, count(*) AS occ FROM (SELECT b.rid AS t, {sql_mask(m)} AS mask FROM r a JOIN r b ON a.rid <> b.rid AND b.rid > {_LAST}) WHERE mask <> 0 GROUP BY t, mask"


@registered("tuple_evidence_pairs_cust5", _tuple_sql("cust5", 5))
def tuple_pairs(spark, d):
    """Tuple-evidence multisets of the last keys by definition."""
    df, spec, cut = _split(spark, d, "cust5")
    out = delta.tuple_evidence_pairs(df.where(F.col("rid") > cut), df, spec)
    return out.select("t", masks.text(F.col("mask"), spec.m).alias("mask"), "occ")


@registered("tuple_vector_multiset_supp4", _tuple_sql("supp4", 4))
def vector_multiset(spark, d):
    """The same from tuple-evidence vectors: own position and empty masks removed."""
    df, spec, cut = _split(spark, d, "supp4")
    coded = state.checkpointed(evidence.coded_relation(df, spec), "coded")
    batch = delta.batch_codes(coded.where(F.col("rid") > cut))
    out = delta.vector_to_multiset(delta.tuple_vectors(vectors.value_vectors(coded), batch, spec), spec.m)
    return out.select("t", masks.text(F.col("mask"), spec.m).alias("mask"), "occ")


_OPS = f"WITH r AS ({sql_relation('cust5')} WHERE c_custkey BETWEEN 100 AND 109)"


@registered("updates_to_ops_cust5", f"{_OPS} SELECT '-' AS op, v0 AS c_custkey, v4 AS c_mktsegment FROM r UNION ALL SELECT '+', v0, 'MACHINERY' FROM r")
def update_ops(spark, d):
    """Updates of c_mktsegment as a delete and an insert each."""
    df, _ = load(spark, d, "cust5")
    old = df.where("c_custkey BETWEEN 100 AND 109")
    updates = old.select("c_custkey", F.col("c_mktsegment").alias("old_c_mktsegment"), F.lit("MACHINERY").alias("new_c_mktsegment"))
    return delta.updates_to_ops(updates, ["c_mktsegment"], "c_custkey")


def _batched(spark, d, rel: str):
    df, spec, cut = _split(spark, d, rel)
    s = state.create(df.where(F.col("rid") <= cut), spec)
    return state.apply_batch(s, df.where(F.col("rid") <= BATCH // 2).select("rid"), df.where(F.col("rid") > cut).drop("rid")), spec


_BEFORE_AFTER = f"WITH r AS ({sql_relation('supp4')}), x AS ({sql_evidence('r', 4, f'a.rid < b.rid AND b.rid <= {_LAST}')}), y AS ({sql_evidence('r', 4, f'a.rid < b.rid AND a.rid > {BATCH // 2}')})"


@registered("current_agree_sets_supp4", f"{_BEFORE_AFTER} SELECT {sql_text(4)} AS mask FROM y")
def current_sets(spark, d):
    s, spec = _batched(spark, d, "supp4")
    return state.current_agree_sets(s).select(masks.text(F.col("mask"), spec.m).alias("mask"))


@registered("agree_sets_since_supp4", f"{_BEFORE_AFTER} SELECT {sql_text(4)} AS mask, CAST(sum(occ) AS BIGINT) AS change FROM (SELECT mask, occ FROM y UNION ALL SELECT mask, -occ FROM x) GROUP BY mask HAVING sum(occ) <> 0")
def sets_since(spark, d):
    """Signed changes since the first version, read back from the state's folder."""
    s, spec = _batched(spark, d, "supp4")
    again = state.load(spark, s.folder)
    return state.delta_agree_sets(again, 0).select(masks.text(F.col("mask"), spec.m).alias("mask"), F.col("change").cast("long").alias("change"))


def _all_but_first(mode: str, spark, d):
    """A state whose evidence is maintained, or built anew, over one batch."""
    df, spec, cut = _split(spark, d, "part6")
    s = state.create(df.where(F.col("rid") <= cut), spec)
    return shown(state.apply_batch(s, df.where(F.col("rid") <= BATCH), df.where(F.col("rid") > cut).drop("rid"), mode=mode).evidence, spec.m)


for mode in ("maintain", "rebuild"):
    registered(f"batch_next_part6_{mode}", f"WITH r AS ({sql_relation('part6')}), ev AS ({sql_evidence('r', 6, f'a.rid < b.rid AND a.rid > {BATCH}')}) SELECT {sql_text(6)} AS mask, occ FROM ev")(partial(_all_but_first, mode))


def _three_times(strategy: str, spark, d):
    """Products for the last suppliers, no two of which share two neighbouring values."""
    df, spec = load(spark, d, "supp4")
    few = df.where(F.col("rid") > df.agg(F.max("rid")).first()[0] - 5)
    plan = products.plan_products(delta.batch_codes(evidence.coded_relation(few, spec)), strategy)
    return spark.createDataFrame([(strategy, plan.products)], "strategy string, products long")


for strategy in ("greedy", "exhaustive"):
    registered(f"product_plan_{strategy}_supp4", f"WITH r AS ({sql_relation('supp4')}) SELECT '{strategy}' AS strategy, CAST(3 * count(*) AS BIGINT) AS products FROM r WHERE rid > (SELECT max(rid) - 5 FROM r)")(partial(_three_times, strategy))

# --- tree, checks ------------------------------------------------------------------------------------------------

_EV6 = f"WITH r AS ({sql_relation('part6')}), ev AS ({sql_evidence('r', 6)})"


def _part6(spark, d):
    df, spec = load(spark, d, "part6")
    return state.checkpointed(evidence.evidence_cube(df, spec), "ev"), df, spec


@registered("tree_add_part6", f"{_EV6}, paths AS (SELECT DISTINCT (e.mask >> g.range) << g.range AS node FROM ev e, range(7) g UNION SELECT 0) SELECT {sql_text(6, 'node')} AS node, CAST(bit_count(node) AS INTEGER) AS depth, node IN (SELECT mask FROM ev) AS held FROM paths")
def tree_grown(spark, d):
    """The tree of the masks without p_size, after the others have appeared."""
    ev, _, spec = _part6(spark, d)
    late = F.col("mask").bitwiseAND(F.lit(spec.bit("p_size"))) != 0
    nodes = tree.tree_add(tree.tree_build(ev.where(~late), spec.m), ev.where(late), spec.m)
    return nodes.select(masks.text(F.col("node_mask"), spec.m).alias("node"), "depth", "held")


@registered("tree_contains_part6", f"{_EV6} SELECT {sql_text(6, 'q.range')} AS mask, q.range IN (SELECT mask FROM ev) AS held FROM range(1, 64) q")
def tree_holds(spark, d):
    ev, _, spec = _part6(spark, d)
    nodes = state.checkpointed(tree.tree_build(ev, spec.m), "nodes")
    out = None
    for x in range(1, 1 << spec.m):
        one = tree.tree_contains(nodes, x, spec.m).select(F.lit(format(x, "06b")).alias("mask"), "held")
        out = one if out is None else out.unionByName(one)
    return out


@registered("subsets_part6", f"{_EV6} SELECT {sql_text(6)} AS mask, occ FROM ev WHERE (mask & ~CAST(14 AS BIGINT)) = 0")
def subsets_query(spark, d):
    """Agree-sets within brand, type and size."""
    ev, _, spec = _part6(spark, d)
    return shown(tree.subsets(ev, spec.mask(["p_brand", "p_type", "p_size"]), spec.m), spec.m)


@registered("fd_error_definition_part6", "WITH r AS (SELECT * FROM part) SELECT CAST(count(*) AS BIGINT) AS violations, CAST(count(*) AS DOUBLE) / CAST((SELECT count(*) * (count(*) - 1) // 2 FROM r) AS DOUBLE) AS error FROM r a JOIN r b ON a.p_partkey < b.p_partkey AND a.p_brand = b.p_brand AND (a.p_type <> b.p_type OR a.p_size <> b.p_size)")
def error_by_definition(spark, d):
    """brand -> type, size over all pairs."""
    df, spec = load(spark, d, "part6")
    return errors.fd_error_pairs(df, spec, ["p_brand"], ["p_type", "p_size"]).select(F.col("violations").cast("long").alias("violations"), "error")


@registered("fd_holds_part6", " UNION ALL ".join(f"SELECT '{x}' AS lhs, '{a}' AS rhs, (SELECT count(DISTINCT {x}) FROM part) = (SELECT count(*) FROM (SELECT DISTINCT {x}, {a} FROM part)) AS holds" for x in _P6 for a in _P6 if x != a))
def fds_hold(spark, d):
    ev, df, spec = _part6(spark, d)
    n, out = df.count(), None
    for x in spec.attrs:
        for a in spec.attrs:
            if x != a:
                one = dependencies.holds_fd(ev, n, spec.bit(x), spec.bit(a), spec.m).select(F.lit(x).alias("lhs"), F.lit(a).alias("rhs"), "holds")
                out = one if out is None else out.unionByName(one)
    return out


@registered("key_holds_part6", " UNION ALL ".join(f"SELECT '{x}' AS key, (SELECT count(DISTINCT {x}) = count(*) FROM part) AS holds" for x in _P6))
def keys_hold(spark, d):
    ev, df, spec = _part6(spark, d)
    n, out = df.count(), None
    for x in spec.attrs:
        one = dependencies.is_key(ev, n, spec.bit(x), spec.m).select(F.lit(x).alias("key"), "holds")
        out = one if out is None else out.unionByName(one)
    return out


def set_delete_wrong(before: DataFrame, minus: DataFrame) -> DataFrame:
    """What deletes would do to agree-sets kept without counts: every set of the deleted row's pairs goes,
    though other pairs may have it still. Wrong by design; shows why occurrences are counted."""
    return before.select("mask").distinct().join(minus.select("mask").distinct(), "mask", "left_anti")


_EMP4 = "e(rid, v0, v1, v2, v3) AS (VALUES " + ", ".join(f"({r[0]}, '{r[1]}', '{r[2]}', '{r[3]}', {r[4]})" for r in relations.EMP) + ")"


@registered(
    "set_delete_counterexample_emp",
    f"WITH {_EMP4}, x AS ({sql_evidence('e', 4, 'a.rid < b.rid', True)}), g AS ({sql_evidence('e', 4, 'a.rid < 4 AND b.rid = 4', True)}), y AS ({sql_evidence('e', 4, 'a.rid < b.rid AND b.rid < 4', True)}) SELECT {sql_text(4)} AS mask, 'lost' AS fault FROM y WHERE mask IN (SELECT mask FROM g)",
)
def counterexample(spark, d):
    """Agree-sets of the worked example that the set form loses when row 4 goes, and the counted form keeps."""
    df, spec = relations.emp(spark)
    before = evidence.evidence_pairs(df, spec, keep_empty=True)
    gone = relations.emp(spark, "deletes")[0]
    stay = df.join(gone.select("rid"), "rid", "left_anti")
    minus = delta._cross(stay, gone, spec)
    right = evidence.evidence_pairs(stay, spec, keep_empty=True)
    lost = right.select("mask").join(set_delete_wrong(before, minus), "mask", "left_anti")
    return lost.select(masks.text(F.col("mask"), 4).alias("mask"), F.lit("lost").alias("fault"))


# --- nulls and nested values -----------------------------------------------------------------------------------------


def labelled(spark, d, nulls: str):
    """Documents with their labels, which most lack: plain, array, struct and map attributes are null there."""
    docs, labels = relations.table(spark, d, "documents"), relations.table(spark, d, "labels")
    df = docs.join(labels, "doc_id", "left").select((F.col("doc_id") + 1).alias("rid"), "lang", "quality", "toxic", "n_chars")
    there = F.col("quality").isNotNull()
    df = df.select(
        "rid", "lang", "quality", F.when(there, F.array("quality", "toxic")).alias("pair"), F.when(there, F.struct("lang", "toxic")).alias("both"), F.when(there, F.create_map("lang", "quality")).alias("named"), "n_chars"
    )
    return df, RelationSpec("labelled", tuple(df.columns[1:]), ("rid",), nulls)


def _sql_labelled(nulls: str) -> str:
    cols = ["lang", "quality", "CASE WHEN quality IS NOT NULL THEN quality * 10 + toxic END", "CASE WHEN quality IS NOT NULL THEN lang || toxic END", "CASE WHEN quality IS NOT NULL THEN lang || quality END", "n_chars"]
    rel = "SELECT doc_id + 1 AS rid, " + ", ".join(f"{c} AS v{k}" for k, c in enumerate(cols)) + " FROM documents LEFT JOIN labels USING (doc_id)"
    ev = sql_evidence("r", 6)
    if nulls == "distinct":
        ev = ev.replace("IS NOT DISTINCT FROM", "=")
    return f"WITH r AS ({rel}), ev AS ({ev}) SELECT {sql_text(6)} AS mask, occ FROM ev"


def labelled_evidence(how: str, nulls: str, spark, d):
    from .queries import BUILDERS

    df, spec = labelled(spark, d, nulls)
    return shown(BUILDERS[how](df, spec), spec.m)


for nulls in ("equal", "distinct"):
    for how in ("pairs", "tiles", "weighted", "cube", "collisions"):
        registered(f"evidence_labelled_{nulls}_{how}", _sql_labelled(nulls))(partial(labelled_evidence, how, nulls))

# --- workloads: what can be known beforehand of each timed run -------------------------------------------------------------


def facts(wid: str, params: dict, spark, d):
    """The rows of a workload without its seconds (bench.py prints those)."""
    return workloads.run_workload(wid, spark, d, **params).select("wid", "relation", "n", "m", "batch", "op", "method", "status", "agreements")


def _sql_agreements(m: int, after: str, before: str = "false") -> str:
    """Equal values over all pairs in one state less those in another: the sum over a delta's masks of
    occurrences times size, from group sizes alone."""
    each = lambda where: " + ".join(f"coalesce((SELECT sum(g * (g - 1) // 2) FROM (SELECT count(*) AS g FROM r WHERE {where} GROUP BY v{k})), 0)" for k in range(m))
    return f"CAST(({each(after)}) - ({each(before)}) AS BIGINT)"


def _fact(wid: str, rel: str, m: int, n: str, batch: str, op: str, method: str, agreements: str) -> str:
    return f"SELECT '{wid}' AS wid, '{rel}' AS relation, CAST({n} AS BIGINT) AS n, CAST({m} AS INTEGER) AS m, CAST({batch} AS BIGINT) AS batch, '{op}' AS op, '{method}' AS method, 'finished' AS status, {agreements} AS agreements"


def _sql_ratios(wid: str, rel: str, m: int, op: str, ratios) -> str:
    """Inserts: n = floor(rows / (1 + largest ratio)); deletes: the first rows go."""
    parts = []
    for r in ratios:
        n = f"(SELECT CAST(floor(count(*) / {1 + max(ratios)}) AS BIGINT) FROM r)" if op == "insert" else "(SELECT count(*) FROM r)"
        b = f"greatest(1, CAST(floor({n} * {r}) AS BIGINT))"
        after = f"rid <= {n} + {b}" if op == "insert" else f"rid > {b}"
        for method in ("index", "naive", "static"):
            parts.append(_fact(wid, rel, m, n, b, op, method, _sql_agreements(m, after)))
    return f"WITH r AS ({sql_relation(rel)}) " + " UNION ALL ".join(parts)


INSERT_RATIOS, DELETE_RATIOS = (0.01, 0.1, 1.0, 10.0), (0.01, 0.1, 0.5, 0.75)
for rel, m in (("supp13", 13), ("cust5", 5)):
    registered(f"workload_W07_{rel}", _sql_ratios("W07", rel, m, "insert", INSERT_RATIOS))(partial(facts, "W07", {"names": (rel,), "ratios": INSERT_RATIOS}))
    registered(f"workload_W08_{rel}", _sql_ratios("W08", rel, m, "delete", DELETE_RATIOS))(partial(facts, "W08", {"names": (rel,), "ratios": DELETE_RATIOS}))


def _sql_quantiles(rel: str, m: int) -> str:
    ends = "(SELECT quantile_disc(rid, {q}) FROM r)"
    parts = [_fact("W02", rel, m, "(SELECT count(*) FROM r WHERE rid <= {e})".format(e=ends.format(q=q / 10)), "50", "insert", "index", _sql_agreements(m, f"rid <= {ends.format(q=q / 10)} + 50", f"rid <= {ends.format(q=q / 10)}")) for q in range(1, 10)]
    return f"WITH r AS ({sql_relation(rel)}) " + " UNION ALL ".join(parts)


for rel, m in (("cust5", 5), ("event10", 10)):
    registered(f"workload_W02_{rel}", _sql_quantiles(rel, m))(partial(facts, "W02", {"names": (rel,), "quantiles": tuple(range(1, 10))}))

SIZES = (10, 50, 100, 500, 1000)
registered(
    "workload_W04_event10",
    f"WITH r AS ({sql_relation('event10')}), t AS (SELECT count(*) AS n FROM r) " + " UNION ALL ".join(_fact("W04", "event10", 10, f"(SELECT n - {b} FROM t)", str(b), "insert", "index", _sql_agreements(10, "true", f"rid <= (SELECT n - {b} FROM t)")) + f" WHERE (SELECT n FROM t) > {b}" for b in SIZES),
)(partial(facts, "W04", {"names": ("event10",), "sizes": SIZES}))
for wid, params in {"W03": {}, "W16": {}, "W17": {}}.items():
    registered(f"workload_{wid}")(partial(facts, wid, params))
