"""The experiments as workloads: W00..W18, each a frame with one row per timed batch."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import delta, dependencies, errors, evidence, lattice, multiset, tree, vectors
from ..operators.relation import RelationSpec, with_positions
from ..sources import relations, state
from . import measures, planner, products

SCHEMA = "wid string, relation string, n long, m int, batch long, ratio double, op string, method string, repeat int, status string, seconds double, pairs long, distinct_masks long, value_vectors long, products long, checksum long, agreements long"
#: Relations that are slices of their table by default; workloads take them whole.
SLICED = ("orders5", "line11", "line15", "event5", "event10")
TALL, WIDE = ("line15", "event10"), ("nest109", "doc222")


class Log:
    def __init__(self, wid: str):
        self.wid, self.rows = wid, []
        self.advice: dict = {}  # what the planner says of a relation and ratio

    def add(self, relation, n, m, batch, ratio, op, method, timed: measures.Timed, repeat=0, pairs=None, masks=None, vecs=None, prods=None):
        self.rows.append((self.wid, relation, n, m, batch, ratio, op, method, repeat, timed.status, timed.seconds, pairs, masks, vecs, prods, timed.checksum, timed.agreements))

    def frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.rows, SCHEMA)


def _load(spark, d, name, limit=None) -> tuple[DataFrame, RelationSpec]:
    whole = {"limit": None} if name in SLICED else {}
    rows, spec = relations.RELATIONS[name](spark, d, **whole)
    if limit is not None:
        rows = rows.where(F.col("rid") <= limit)
    return state.checkpointed(rows, name), spec


def _coded(rows: DataFrame, spec: RelationSpec) -> DataFrame:
    return state.checkpointed(evidence.coded_relation(rows, spec), "coded")


def _maintained(rest: DataFrame) -> dict:
    """The vector index of the rows that stay: it is there before a batch comes, so it is not timed."""
    return {"dense": state.checkpointed(vectors.value_vectors(rest, state.DENSE_MIN), "dense"), "sparse": state.checkpointed(vectors.sparse_postings(rest, state.DENSE_MIN), "sparse")}


def _cut(rows: DataFrame, at: int):
    return rows.where(F.col("rid") <= at), lambda b: rows.where((F.col("rid") > at) & (F.col("rid") <= at + b))


def _ends(rows: DataFrame) -> list[int]:
    """Positions after each tenth of the rows (10 numbers): the least ones that have at least so many
    rows up to them, exactly, whatever the number of rows and gaps between positions."""
    placed = with_positions(rows.where(F.col("rid").isNotNull()).select(F.col("rid").alias("end_")), RelationSpec("ends", ("end_",)))
    n = placed.count()
    at = [(n * k + 9) // 10 for k in range(1, 11)]
    found = {r["rid"]: r["end_"] for r in placed.where(F.col("rid").isin(at)).collect()}
    return [found[k] for k in at] if n else []


def worked_example(spark, d, log: Log):
    df, spec = relations.emp(spark)
    nxt = relations.emp(spark, "next")[0]
    t = measures.timed(lambda: evidence.evidence_pairs(df, spec))
    log.add("emp", 4, 4, 0, 0.0, "build", "pairs", t, pairs=6)
    s = state.create(df, spec)
    t = measures.timed(lambda: state.apply_batch(s, relations.emp(spark, "deletes")[0], relations.emp(spark, "inserts")[0].drop("rid")).evidence)
    log.add("emp", 4, 4, 3, 0.75, "mixed", "index", t, pairs=10)
    log.add("emp", 5, 4, 0, 0.0, "build", "pairs", measures.timed(lambda: evidence.evidence_pairs(nxt, spec)), pairs=10)


def dataset_characteristics(spark, d, log: Log, names=("cust5", "supp13", "part6", "line15", "event10")):
    for name in names:
        rows, spec = _load(spark, d, name)
        out = {}

        def run():
            ev = state.checkpointed(planner.build(rows, spec, "tiles"), "ev")
            out.update(measures.characteristics(rows, spec, ev))
            return ev

        t = measures.timed(run)
        log.add(name, out.get("n"), spec.m, 0, 0.0, "build", "tiles", t, masks=out.get("agree_sets"), vecs=out.get("value_vectors"))


def batches_by_quantile(spark, d, log: Log, names=("cust5", "supp13"), batch=50, op="insert", limit=None, quantiles=(2, 5, 9), method="index"):
    for name in names:
        rows, spec = _load(spark, d, name, limit)
        coded = _coded(rows, spec)
        ends = _ends(rows)
        for q in quantiles:
            if not ends:
                continue
            at = ends[q - 1] if op == "insert" else ends[q - 1] - batch
            rest, more = _cut(coded, at)
            part = more(batch)
            n = rest.count()
            index = _maintained(rest)
            t = measures.timed(lambda: delta.delta_by_index(rest, part, spec, **index))
            fresh = evidence.cells_of(part).select("attr", "code").distinct().join(evidence.cells_of(rest).select("attr", "code").distinct(), ["attr", "code"], "left_anti").count()
            log.add(name, n, spec.m, batch, q / 10, op, method, t, pairs=delta.exact_pairs(n, batch), vecs=fresh)


def late_values(spark, d, log: Log, limit=None):
    """Rows of one supplier group come last: batches with unseen values are the slow ones."""
    rows, spec = relations.line15(spark, d, limit)
    key = rows.groupBy("l_suppkey").count().orderBy(F.desc("count"), "l_suppkey").first()[0]
    ordered = rows.drop("rid").withColumn("last_", (F.col("l_suppkey") == key).cast("int"))
    placed = state.checkpointed(with_positions(ordered, RelationSpec("late", spec.attrs, ("last_", *spec.attrs))), "late")
    coded = _coded(placed, spec)
    n = coded.count()
    for at, what in ((n // 2, "seen"), (n - 50, "unseen")):
        rest, more = _cut(coded, at)
        part = more(50)
        index = _maintained(rest)
        t = measures.timed(lambda: delta.delta_by_index(rest, part, spec, **index))
        fresh = evidence.cells_of(part).select("attr", "code").distinct().join(evidence.cells_of(rest).select("attr", "code").distinct(), ["attr", "code"], "left_anti").count()
        log.add("line15", at, spec.m, 50, at / n, what, "index", t, vecs=fresh)


def batch_sizes(spark, d, log: Log, names=("line15",), sizes=(10, 50, 100, 500), limit=None):
    for name in names:
        rows, spec = _load(spark, d, name, limit)
        coded = _coded(rows, spec)
        n = coded.count()
        for b in sizes:
            if b >= n:
                continue
            rest, more = _cut(coded, n - b)
            codes, index = delta.batch_codes(more(b)), _maintained(rest)
            t = measures.timed(lambda: delta.delta_by_index(rest, more(b), spec, **index))
            log.add(name, n - b, spec.m, b, b / n, "insert", "index", t, pairs=delta.exact_pairs(n - b, b), prods=products.plan_products(codes).products)


def schema_scaling(spark, d, log: Log, names=("cust5", "event10", "line15", "nest109", "doc222"), loaded=500, batch=50):
    for name in names:
        rows, spec = _load(spark, d, name)
        keep = rows.orderBy("rid").limit(loaded + batch)
        coded = _coded(keep, spec)
        cut = coded.agg(F.percentile_approx("rid", loaded / (loaded + batch), 10_000)).first()[0]
        rest, part = coded.where(F.col("rid") <= cut), coded.where(F.col("rid") > cut)
        v = vectors.value_vectors(coded).select("attr", "code").distinct().count()
        index = _maintained(rest)
        t = measures.timed(lambda: delta.delta_by_index(rest, part, spec, **index))
        log.add(name, loaded, spec.m, batch, batch / loaded, "insert", "index", t, vecs=v)


def against_static(spark, d, log: Log, names=("line15",), op="insert", ratios=(0.01, 0.1, 1.0), limit=None, base=None):
    """Batch by index against a recompute from classes; checksums of the next evidence must agree."""
    for name in names:
        rows, spec = _load(spark, d, name, limit)
        coded = _coded(rows, spec)
        every = coded.count()
        for ratio in ratios:
            n = (base or int(every / (1 + max(ratios)))) if op == "insert" else every
            b = max(1, int(n * ratio))
            if op == "insert":
                before, after = rows.where(F.col("rid") <= n), rows.where(F.col("rid") <= n + b)
                rest, part = coded.where(F.col("rid") <= n), coded.where((F.col("rid") > n) & (F.col("rid") <= n + b))
            else:
                before, after = rows, rows.where(F.col("rid") > b)
                rest, part = coded.where(F.col("rid") > b), coded.where(F.col("rid") <= b)
            ev = state.checkpointed(planner.build(before, spec, "tiles"), "ev")
            none, index = ev.limit(0), _maintained(rest)

            def incremental():
                change = delta.delta_by_index(rest, part, spec, **index)
                return multiset.merge_evidence(ev, change, none) if op == "insert" else multiset.merge_evidence(ev, none, change)

            pairs = delta.exact_pairs(rest.count(), b)
            def naive():
                if op == "insert":
                    new = after.join(before.select("rid"), "rid", "left_anti")
                    return multiset.merge_evidence(ev, delta.insert_delta_pairs(before, new, spec), none)
                gone = before.join(after.select("rid"), "rid", "left_anti")
                return multiset.merge_evidence(ev, none, delta.delete_delta_pairs(before, gone, spec))

            def static():
                return evidence.static_class_pairs(after, spec) if spec.m <= 63 else evidence.evidence_tiles(after, spec)

            for method, run in (("index", incremental), ("naive", naive), ("static", static)):
                if method != "naive" or spec.m <= 63:
                    log.add(name, n, spec.m, b, ratio, op, method, measures.timed(run), pairs=pairs)
            log.advice[name, ratio] = planner.maintain_or_rebuild(n, 0 if op == "insert" else b, b if op == "insert" else 0, spec.m)


def against_lattice(spark, d, log: Log, names=("event10",), ratios=(0.01, 0.1, 1.0), limit=None, seconds=60.0, base=None, derive=True):
    """Both sides end at minimal FDs (derive=False: the index side ends at the agree-sets, as minimal
    FDs of very wide relations are too many); the lattice baseline has a time limit and its outcome is
    kept."""
    for name in names:
        rows, spec = _load(spark, d, name, limit)
        coded = _coded(rows, spec)
        every = coded.count()
        for ratio in ratios:
            n = base or int(every / (1 + max(ratios)))
            b = max(1, int(n * ratio))
            before, after = rows.where(F.col("rid") <= n), rows.where(F.col("rid") <= n + b)
            rest, part = coded.where(F.col("rid") <= n), coded.where((F.col("rid") > n) & (F.col("rid") <= n + b))
            ev = state.checkpointed(planner.build(before, spec, "tiles"), "ev")

            index = _maintained(rest)

            def incremental():
                nxt = state.checkpointed(multiset.ms_union(ev, delta.delta_by_index(rest, part, spec, **index)), "next")
                if not derive:
                    return nxt
                return dependencies.fds_by_negative_cover(nxt, n + b, spec.m).select(F.concat("lhs", F.col("rhs").cast("string")).alias("mask"), F.lit(1).alias("occ"))

            log.add(name, n, spec.m, b, ratio, "insert", "index", measures.timed(incremental))
            first = measures.timed(lambda: lattice.lattice_init(before, spec, seconds))
            if first.status != "finished":
                log.add(name, n, spec.m, b, ratio, "insert", "lattice", first)
                continue
            out = measures.timed(lambda: lattice.lattice_insert(first.value, after, seconds))
            frame = measures.timed(lambda: lattice.as_frame(spark, out.value).select(F.concat("lhs", F.col("rhs").cast("string")).alias("mask"), F.lit(1).alias("occ"))) if out.value else out
            log.add(name, n, spec.m, b, ratio, "insert", "lattice", measures.Timed(out.status, out.seconds, frame.checksum), prods=out.value.validations if out.value else None)


def delete_position_search(spark, d, log: Log, names=("cust5",), batch=50):
    """Deletes with tombstones against compaction of positions."""
    for name in names:
        rows, spec = _load(spark, d, name)
        coded = _coded(rows, spec)
        gone = coded.where(F.col("rid") <= batch)
        for mode in ("tombstone", "compact"):
            t = measures.timed(lambda: vectors.apply_deletes(coded, gone, mode)[0].select(F.col("rid").alias("mask"), F.lit(1).alias("occ")))
            log.add(name, coded.count(), spec.m, batch, 0.0, "delete", mode, t)


def delete_most(spark, d, log: Log, names=WIDE):
    against_static(spark, d, log, names, "delete", (0.75,))


def tree_maintenance(spark, d, log: Log, names=("cust5", "line15"), batch=50):
    for name in names:
        rows, spec = _load(spark, d, name)
        coded = _coded(rows, spec)
        n = coded.count()
        rest, more = _cut(coded, n - batch)
        before = state.checkpointed(evidence.evidence_tiles(None, spec, coded=rest), "ev")
        after = state.checkpointed(evidence.evidence_tiles(None, spec, coded=coded), "ev")
        new = state.checkpointed(multiset.support_delta(before, after), "new").where("change = 'appeared'")
        nodes = state.checkpointed(tree.tree_build(before, spec.m), "nodes")
        count = lambda f: (lambda: f().select(F.col("node_mask").alias("mask"), F.lit(1).alias("occ")))
        grown = state.checkpointed(tree.tree_add(nodes, new, spec.m), "nodes")
        log.add(name, n, spec.m, batch, 0.0, "insert", "eager", measures.timed(count(lambda: tree.tree_add(nodes, new, spec.m))), masks=before.count())
        for mode in ("eager", "lazy"):
            log.add(name, n, spec.m, batch, 0.0, "delete", mode, measures.timed(count(lambda: tree.tree_remove(grown, new, spec.m, mode))), masks=after.count())
        some = [1 << k for k in range(min(8, spec.m))]
        log.add(name, n, spec.m, len(some), 0.0, "search", "trie", measures.timed(lambda: tree.batch_supersets(after, some, spec.m).select(F.col("query").alias("mask"), "occ")))
        log.add(name, n, spec.m, 1, 0.0, "search", "scan", measures.timed(lambda: tree.supersets(after, 1, spec.m)))


def error_queries(spark, d, log: Log, names=("cust5", "part6")):
    for name in names:
        rows, spec = _load(spark, d, name)
        n = rows.count()
        ev = state.checkpointed(planner.build(rows, spec), "ev")
        asked = [(1 << x, 1 << a) for x in range(spec.m) for a in range(spec.m) if x != a]
        wanted = errors.candidates(spark, asked, spec.m)
        t = measures.timed(lambda: errors.fd_error(ev, n, wanted, spec.m).select(F.concat("lhs_text", "rhs_text").alias("mask"), F.col("violations").alias("occ")))
        log.add(name, n, spec.m, len(asked), 0.0, "fd errors", "evidence", t)


def product_sharing(spark, d, log: Log, sizes=(10, 50, 200)):
    rows, spec = _load(spark, d, "line15")
    coded = _coded(rows, spec)
    for b in sizes:
        for order in ("sorted", "unsorted"):
            part = coded.orderBy("rid").limit(b) if order == "sorted" else coded.orderBy(F.xxhash64("rid")).limit(b)
            codes = delta.batch_codes(part)
            for s in ("independent", "suffix", "greedy"):
                t = measures.timed(lambda: products.plan_products(codes, s))
                log.add("line15", 0, spec.m, b, 0.0, order, s, t, prods=t.value.products)


def monitoring(spark, d, log: Log):
    from ..queries import fd_timeline_events, source_impact_documents

    t = measures.timed(lambda: fd_timeline_events(spark, d).select(F.concat_ws("|", "day", "dependency").alias("mask"), F.col("violations").alias("occ")))
    log.add("events", 0, 3, 0, 0.0, "timeline", "groups", t)
    # one order in a hundred gets another status: how far the errors of o_orderstatus rise
    rows, spec = _load(spark, d, "orders5")
    hit = F.pmod(F.xxhash64("rid"), F.lit(100)) == 0
    dirty = rows.withColumn("o_orderstatus", F.when(hit, F.concat(F.lit("x"), "o_orderstatus")).otherwise(F.col("o_orderstatus")))
    asked = [(spec.bit(x), spec.bit("o_orderstatus")) for x in spec.attrs if x != "o_orderstatus"]
    for what, df in (("clean", rows), ("corrupted", dirty)):
        def run(df=df):
            out = errors.fd_error_groups(df, spec, asked)
            return spark.createDataFrame([(format(x, "05b"), v) for (x, _), v in out.items()], "mask string, occ long")
        log.add("orders5", rows.count(), spec.m, 0, 0.01 if what == "corrupted" else 0.0, "errors", what, measures.timed(run))
    t = measures.timed(lambda: source_impact_documents(spark, d).select(F.col("source").alias("mask"), F.col("violations_all").alias("occ")))
    log.add("documents", 0, 3, 0, 0.0, "leave one out", "groups", t)


def near_copies(spark, d, log: Log):
    """Texts as dirty relations: coarser and coarser forms of whole texts as nested columns."""
    forms = {
        "whole": lambda t: t, "lower": F.lower, "letters": lambda t: F.regexp_replace(F.lower(t), "[^a-z]", ""), "shape": lambda t: F.regexp_replace(F.regexp_replace(t, r"\p{L}+", "w"), r"\d+", "9"),
        "size": F.length, "words": lambda t: F.size(F.split(t, r"\s+")),
    }
    for name, key, text, more in (("documents", "doc_id", "text", ("lang", "source")), ("pages", "page_id", "html", ("url",)), ("benchmark", "item_id", "text", ()), ("conversations", None, "text", ("role", "turn"))):
        docs = relations.table(spark, d, name)
        cols = [F.xxhash64(f(F.col(text))).alias(f"f_{n}") for n, f in forms.items()]
        if key:
            df = docs.select((F.col(key) + 1).cast("long").alias("rid"), *more, *cols)
        else:
            bare = docs.select(*more, *cols)
            df = with_positions(bare, RelationSpec(name, tuple(bare.columns)))
        df = state.checkpointed(df, name)
        spec = RelationSpec(name, tuple(c for c in df.columns if c != "rid"), ("rid",))
        t = measures.timed(lambda: planner.build(df, spec))
        log.add(name, df.count(), spec.m, 0, 0.0, "build", "planned", t)


WORKLOADS: dict[str, Callable] = {
    "W00": worked_example,
    "W01": dataset_characteristics,
    "W02": batches_by_quantile,
    "W03": late_values,
    "W04": batch_sizes,
    "W05": lambda s, d, log, names=WIDE, sizes=(10, 50, 100, 150), **k: batch_sizes(s, d, log, names, sizes, **k),
    "W06": schema_scaling,
    "W07": against_static,
    "W08": lambda s, d, log, names=("line15",), ratios=(0.01, 0.1, 0.5, 0.75), **k: against_static(s, d, log, names, "delete", ratios, **k),
    "W09": against_lattice,
    "W10": lambda s, d, log, names=("nest109",), ratios=(0.01,), seconds=20.0, derive=False, **k: against_lattice(s, d, log, names, ratios, seconds=seconds, derive=derive, **k),
    "W11": delete_position_search,
    "W12": delete_most,
    "W13": tree_maintenance,
    "W14": lambda s, d, log, names=("cust5",), **k: tree_maintenance(s, d, log, names, **k),
    "W15": error_queries,
    "W16": product_sharing,
    "W17": monitoring,
    "W18": near_copies,
}


def run_workload(wid: str, spark: SparkSession, sf_dir: str, **params) -> DataFrame:
    log = Log(wid)
    WORKLOADS[wid](spark, sf_dir, log, **params)
    return log.frame(spark)
