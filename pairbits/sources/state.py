"""Versioned state: each batch writes a new version of the tables, which cuts lineage and makes replays
harmless.

A small batch (LOCAL_ROWS rows) is planned on the driver: its rows are located and coded by two or three
scans that broadcast the batch, one job then meets the touched vectors chunk by chunk with deletes and
inserts in one signed product plan, and only the batch's own parts are written.  A larger batch is coded
by joins and cut into slices.  Either way the planner may find that building anew is cheaper.
"""

from __future__ import annotations

import json
import tempfile
import uuid
import zlib
from collections import Counter
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema

from ..functions import masks
from ..operators import delta, dictionary, multiset, vectors
from ..operators.relation import RelationSpec, canonical, encode, with_positions


def shared_root(spark: SparkSession) -> str:
    """spark.checkpoint.dir; a folder of our own where it is unset in a local session."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir has to name a folder that driver and executors share")
        root = "file://" + tempfile.mkdtemp(prefix="pairbits-")
        spark.conf.set("spark.checkpoint.dir", root)
    return root.rstrip("/")


def checkpointed(df: DataFrame, name: str) -> DataFrame:
    """Writes df to the shared folder and reads it back."""
    path = f"{shared_root(df.sparkSession)}/{name}-{uuid.uuid4().hex[:12]}.parquet"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


#: Batches after which the appended parts of a state are rewritten as one.
COMPACT_EVERY = 16
#: Values rarer than this in a chunk are kept as short lists of rows.
DENSE_MIN = 64
#: Rows of a batch that the driver plans at once, and those whose inner pairs it compares itself.
LOCAL_ROWS, INNER_ROWS = 10_000, 1_000
#: Cells of the relation per slot; a slot is a folder of the vector index and of the dictionary, and a
#: batch reads only the slots of its codes.
SLOT_CELLS, MAX_SLOTS = 4_000_000, 4096

DICTIONARY = "attr int, value string, code long, freq long, slot int"
CODED = "rid long, codes array<long>"
DENSE = "attr int, code long, chunk long, bits binary, slot int"
SPARSE = "attr int, code long, chunk long, rids array<long>, slot int"
DEAD = "chunk long, rids array<long>"


@dataclass(frozen=True)
class State:
    """Tables as lists of parts: rows (rid, attributes), coded (rid, codes), dictionary (attr, value,
    code, signed freq; a delete's parts name codes only), vector index (dense bitmaps, sparse lists),
    dead (positions of deleted rows), evidence (mask, occ). Beside them the number of rows, the last
    position, the next code per attribute, and the version (the batch id it stands for).

    A batch appends its own parts to each table and never rewrites what is there; only the evidence is
    written whole. Every COMPACT_EVERY batches the parts become one again. A manifest per version, written
    last, is what `load` starts from."""

    spark: SparkSession
    spec: RelationSpec
    schema: str
    files: dict[str, tuple[str, ...]]
    n: int
    top: int
    next_code: dict[int, int]
    slots: int
    version: int = 0
    folder: str = ""
    parts: int = 0

    @property
    def m(self) -> int:
        return self.spec.m

    def read(self, table: str) -> DataFrame:
        """All parts of a table. Folders by slot are read one by one, flat parts in one scan."""
        kinds = {"rows": self.schema, "coded": CODED, "dictionary": DICTIONARY, "dense": DENSE, "sparse": SPARSE, "dead": DEAD, "evidence": _evidence_schema(self.m)}
        schema = T.StructType.fromJson(json.loads(self.schema)) if table == "rows" else kinds[table]
        every = self.files[table]
        frames = [self.spark.read.schema(schema).parquet(p) for p in every if p.endswith("-slots")]
        flat = [p for p in every if not p.endswith("-slots")]
        if flat:
            frames.append(self.spark.read.schema(schema).parquet(*flat))
        if not frames:
            return self.spark.createDataFrame([], schema)
        out = frames[0]
        for f in frames[1:]:
            out = out.unionByName(f)
        return out

    def _live(self, table: str) -> DataFrame:
        out = self.read(table)
        if self.files["dead"]:
            out = out.join(self.read("dead").select(F.explode("rids").alias("rid")), "rid", "left_anti")
        return out

    @property
    def rows(self) -> DataFrame:
        return self._live("rows")

    @property
    def coded(self) -> DataFrame:
        return self._live("coded")

    @property
    def dictionary(self) -> DataFrame:
        return self.read("dictionary").drop("slot")

    @property
    def words(self) -> DataFrame:
        """The dictionary with one row per value."""
        return dictionary.settled(self.dictionary)

    @property
    def dense(self) -> DataFrame:
        return self.read("dense").drop("slot")

    @property
    def sparse(self) -> DataFrame:
        return self.read("sparse").drop("slot")

    @property
    def evidence(self) -> DataFrame:
        return self.read("evidence")

    def with_parts(self, **paths) -> "State":
        return replace(self, files={t: (*p, paths[t]) if paths.get(t) else p for t, p in self.files.items()})


def _evidence_schema(m: int) -> str:
    return "mask array<long>, occ long" if masks.is_wide(m) else "mask long, occ long"


def _put(df: DataFrame, folder: str, table: str, version: int, by_slot: bool = False) -> str:
    """Writes a part and returns its path."""
    path = f"{folder}/{table}/v={version}"
    if by_slot:
        path += "-slots"
        df.write.mode("overwrite").partitionBy("slot").parquet(path)
    else:
        df.write.mode("overwrite").parquet(path)
    return path


def _vector_slot(slots: int):
    return F.pmod(F.col("code") + F.col("attr") * 7919, F.lit(slots)).cast("int")


def _text_slot(slots: int):
    return F.pmod(F.crc32(F.coalesce("value", F.lit("")).cast("binary")) + F.col("attr"), F.lit(slots)).cast("int")


def _slots_for(cells: int) -> int:
    return max(1, min(MAX_SLOTS, -(-cells // SLOT_CELLS)))


def _whole_index(coded: DataFrame, folder: str, version: int, slots: int) -> dict[str, str]:
    out = {}
    for table, frame in (("dense", vectors.value_vectors(coded, DENSE_MIN).select("attr", "code", "chunk", "bits")), ("sparse", vectors.sparse_postings(coded, DENSE_MIN))):
        frame = frame.withColumn("slot", _vector_slot(slots)).repartition(slots, "slot").sortWithinPartitions("slot", "attr", "code", "chunk")
        out[table] = _put(frame, folder, table, version, by_slot=True)
    return out


def _whole_dictionary(words: DataFrame, folder: str, version: int, slots: int) -> str:
    placed = words.select("attr", "value", "code", "freq").withColumn("slot", _text_slot(slots))
    return _put(placed.repartition(slots, "slot").sortWithinPartitions("slot", "attr", "value"), folder, "dictionary", version, by_slot=True)


def _next_codes(words: DataFrame) -> dict[int, int]:
    return {r[0]: r[1] + 1 for r in words.groupBy("attr").agg(F.max("code")).collect()}  # one row per attribute


def create(rows: DataFrame, spec: RelationSpec, evidence: DataFrame | None = None, folder: str | None = None) -> State:
    """First version; rows have `rid`. The evidence is built by the planner's choice if not given."""
    from ..plans import planner

    spark = rows.sparkSession
    folder = folder or f"{shared_root(spark)}/state-{uuid.uuid4().hex[:12]}"
    kept = rows.select("rid", *spec.attrs)
    s = State(spark, spec, kept.schema.json(), {t: () for t in ("rows", "coded", "dictionary", "dense", "sparse", "dead", "evidence")}, 0, 0, {}, 1, 0, folder)
    s = s.with_parts(rows=_put(kept, folder, "rows", 0))
    n, top = s.read("rows").agg(F.count(F.lit(1)), F.coalesce(F.max("rid"), F.lit(0))).first()
    slots = _slots_for(n * spec.m)
    s = replace(s, n=n, top=top, slots=slots)
    s = s.with_parts(dictionary=_whole_dictionary(dictionary.build_dictionary(s.read("rows"), spec), folder, 0, slots))
    s = s.with_parts(coded=_put(encode(s.read("rows"), s.dictionary, spec), folder, "coded", 0))
    ev = evidence if evidence is not None else planner.build(s.read("rows"), spec, coded=s.read("coded"))
    s = s.with_parts(evidence=_put(ev.select("mask", "occ"), folder, "evidence", 0), **_whole_index(s.read("coded"), folder, 0, slots))
    return _recorded(replace(s, next_code=_next_codes(s.dictionary)))


def _located(state: State, deletes: DataFrame, wanted: int) -> DataFrame:
    """(rid, codes) of the rows that a frame of deletes names: by rid if it has one, else by id columns,
    else by all attributes (one row per deleted row). Only rows with matching keys are numbered."""
    spec, small = state.spec, wanted <= LOCAL_ROWS
    hint = F.broadcast if small else lambda df: df
    if "rid" in deletes.columns:
        return state.coded.join(hint(deletes.select("rid").distinct()), "rid", "left_semi")
    rows = state.rows
    by_id = spec.id_cols and all(c in rows.columns and c in deletes.columns for c in spec.id_cols)
    keys = list(spec.id_cols if by_id else spec.attrs)
    names = [f"k{i}" for i in range(len(keys))]
    texts = lambda df, prefix: [canonical(F.col(f"`{k}`"), df.schema[k].dataType).alias(prefix + n) for k, n in zip(keys, names)]
    want = deletes.select(*texts(deletes, "w_")).groupBy(*[f"w_{n}" for n in names]).agg(F.count(F.lit(1)).alias("want_"))
    same = F.lit(True)
    for n in names:
        same = same & F.col(n).eqNullSafe(F.col(f"w_{n}"))
    hit = rows.select("rid", *texts(rows, "")).join(hint(want), same)
    nth = F.row_number().over(Window.partitionBy(*names).orderBy("rid"))
    found = hit.withColumn("nth_", nth).where("nth_ <= want_").select("rid")
    return state.read("coded").join(hint(found), "rid", "left_semi")


def prepare_deletes(state: State, deletes: DataFrame) -> DataFrame:
    """(rid, codes) of the rows that a frame of deletes names. A delete that names no row raises."""
    wanted = deletes.count()
    found = checkpointed(_located(state, deletes, wanted), "deletes")
    if found.count() != wanted:
        raise ValueError(f"{wanted - found.count()} deleted rows are not in {state.spec.name}")
    return found


def apply_batch(state: State, deletes: DataFrame | None = None, inserts: DataFrame | None = None, version: int | None = None, order: str = "delete_first", strategy: str = "greedy", path: str = "bitmaps", mode: str = "auto") -> State:
    """Next state after a batch. Inserts get new positions after the last one. A batch id that is not
    above the state's version is a replay and changes nothing. Either order gives the same evidence.
    mode: 'maintain' (by the index), 'rebuild' (the evidence anew), or 'auto' (the planner's choice)."""
    version = state.version + 1 if version is None else version
    if version <= state.version:
        return state
    if order == "insert_first" and deletes is not None and inserts is not None:
        half = replace(state, folder=f"{state.folder}/half-{version}")
        middle = apply_batch(half, None, inserts, version, strategy=strategy, path=path, mode=mode)
        return apply_batch(replace(middle, version=version - 1, folder=state.folder), deletes, None, version, strategy=strategy, path=path, mode=mode)
    from ..plans import planner

    wanted = deletes.count() if deletes is not None else 0
    new = local = None
    coming = 0
    if inserts is not None:
        state.spec.check(inserts)
        new, local, coming = _taken(state, inserts)
    if mode == "auto":
        mode = planner.maintain_or_rebuild(state.n, wanted, coming, state.m)
    if wanted <= LOCAL_ROWS and (not coming or local is not None) and mode == "maintain" and path == "bitmaps":
        out = _small(state, deletes, wanted, new, local or [], version, strategy)
    else:
        out = _large(state, deletes, wanted, new, coming, version, strategy, path, mode)
    out = replace(out, version=version, parts=state.parts + 1)
    return _recorded(rewritten(out) if out.parts >= COMPACT_EVERY else out)


def _texts(df: DataFrame, spec: RelationSpec):
    return F.array(*[canonical(F.col(f"`{a}`"), df.schema[a].dataType) for a in spec.attrs])


def _order(values) -> tuple:
    """Sorts canonical texts as Spark does: nulls first, then by code points."""
    return tuple((v is not None, v or "") for v in values)


def _taken(state: State, inserts: DataFrame) -> tuple[DataFrame, list[tuple[int, list]] | None, int]:
    """(rows with their positions, the same as (rid, canonical texts) on the driver, number of rows); the
    driver takes LOCAL_ROWS rows at most, and None stands for more."""
    spec = state.spec
    if "rid" in inserts.columns:
        new = inserts.select("rid", *spec.attrs)
        got = [(r[0], r[1]) for r in new.select("rid", _texts(new, spec)).limit(LOCAL_ROWS + 1).collect()]
        return new, got if len(got) <= LOCAL_ROWS else None, len(got) if len(got) <= LOCAL_ROWS else new.count()
    bare = inserts.select(*spec.attrs)
    got = [r[0] for r in bare.select(_texts(bare, spec)).limit(LOCAL_ROWS + 1).collect()]
    if len(got) > LOCAL_ROWS:
        return with_positions(bare, RelationSpec(spec.name, spec.attrs), state.top + 1).select("rid", *spec.attrs), None, bare.count()
    keys = [canonical(F.col(f"`{a}`"), bare.schema[a].dataType) for a in spec.attrs]
    place = F.row_number().over(Window.partitionBy(F.lit(0)).orderBy(*keys))  # at most LOCAL_ROWS rows
    new = bare.withColumn("rid", (place + F.lit(state.top)).cast("long")).select("rid", *spec.attrs)
    return new, [(state.top + 1 + i, v) for i, v in enumerate(sorted(got, key=_order))], len(got)


def _quoted(text: str) -> str:
    return f"decode(X'{text.encode().hex()}', 'UTF-8')"


def _coded_batch(state: State, got: list[tuple[int, list]]) -> tuple[dict[int, tuple[int, ...]], list[tuple], dict[int, int]]:
    """A small batch on the driver: codes of its rows, its values as (attr, value, code, freq), and the
    next codes. The dictionary is scanned once, for the batch's values."""
    spec = state.spec
    distinct = sorted({(k, v) for _, values in got for k, v in enumerate(values) if v is not None or spec.nulls == "equal"}, key=lambda x: (x[0], _order([x[1]])))
    known: dict[tuple, int] = {}
    if distinct:
        slots = {(zlib.crc32((v or "").encode()) + k) % state.slots for k, v in distinct}
        words = state.read("dictionary").where("freq > 0")
        if len(slots) < state.slots:
            words = words.where(F.col("slot").isin(sorted(slots)))
        texts = sorted({v for _, v in distinct if v is not None})
        asked = set(distinct)
        # as hex, so that no text needs quoting; literals again once the constants are folded
        hit = " OR ".join(["value IS NULL", *([f"value IN ({', '.join(_quoted(v) for v in texts)})"] if texts else [])])
        for attr, value, code in words.where(hit).select("attr", "value", "code").collect():
            if (attr, value) in asked:
                known[attr, value] = code
    following = dict(state.next_code)
    for k, v in distinct:
        if (k, v) not in known:
            known[k, v] = following.get(k, 0)
            following[k] = known[k, v] + 1
    codes = {rid: tuple(-rid - 1 if v is None and spec.nulls == "distinct" else known[k, v] for k, v in enumerate(values)) for rid, values in got}
    count = Counter((k, c) for cs in codes.values() for k, c in enumerate(cs) if c >= 0)
    return codes, [(k, v, c, count[k, c]) for (k, v), c in known.items()], following


def _by_chunk(rids) -> dict[int, list[int]]:
    out: dict[int, list[int]] = {}
    for r in rids:
        out.setdefault((r - 1) // vectors.CHUNK + 1, []).append(r)
    return out


def _local(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    """A small frame, handed over as one Arrow table."""
    kind = to_arrow_schema(T._parse_datatype_string(schema))
    columns = list(zip(*rows)) or [()] * len(kind)
    return spark.createDataFrame(pa.table([pa.array(c, f.type) for c, f in zip(columns, kind)], schema=kind)).coalesce(1)


def _small(state: State, deletes, wanted: int, arriving: DataFrame | None, got: list, version: int, strategy: str) -> State:
    spec, spark, folder = state.spec, state.spark, state.folder
    gone: dict[int, tuple[int, ...]] = {}
    if wanted:
        gone = {r[0]: tuple(r[1]) for r in _located(state, deletes, wanted).collect()}
        if len(gone) != wanted:
            raise ValueError(f"{wanted - len(gone)} deleted rows are not in {spec.name}")
    new, words, following = _coded_batch(state, got)
    writes = {}
    out = state
    if gone:
        writes["dead"] = _local(spark, list(_by_chunk(gone).items()), DEAD)
        out = out.with_parts(dead=f"{folder}/dead/v={version}")
    less = [(k, None, c, -n, 0) for (k, c), n in Counter((k, c) for cs in gone.values() for k, c in enumerate(cs) if c >= 0).items()]
    more = [(k, v, c, n, (zlib.crc32((v or "").encode()) + k) % state.slots) for k, v, c, n in words]
    if less or more:
        writes["dictionary"] = _local(spark, less + more, DICTIONARY)
    signed = _signed_change(state, gone, new, strategy)
    ev = multiset.signed_merge(state.evidence, signed)
    if new:
        writes["rows"] = arriving
        writes["coded"] = _local(spark, [(r, list(c)) for r, c in new.items()], CODED)
        lists: dict[tuple, list[int]] = {}
        for r, cs in new.items():
            for k, c in enumerate(cs):
                if c >= 0:
                    lists.setdefault((k, c, (r - 1) // vectors.CHUNK + 1), []).append(r)
        writes["sparse"] = _local(spark, [(k, c, ch, rids, (c + k * 7919) % state.slots) for (k, c, ch), rids in lists.items()], SPARSE)
    writes["evidence"] = ev
    with ThreadPoolExecutor(len(writes)) as pool:  # small jobs side by side
        jobs = {t: pool.submit(inheritable_thread_target(spark)(_put), df, folder, t, version) for t, df in writes.items()}
        done = {t: j.result() for t, j in jobs.items()}
    done.pop("dead", None)
    ev_path = done.pop("evidence")
    out = out.with_parts(**done)
    out = replace(out, files={**out.files, "evidence": (ev_path,)})
    return replace(out, n=state.n - len(gone) + len(new), top=max(state.top, *new) if new else state.top, next_code=following)


def _signed_change(state: State, gone: dict, new: dict, strategy: str) -> DataFrame:
    """(mask, occ) with signs: deleted (-) and inserted (+) rows against the rows that stay, in one
    product plan, and the pairs inside each."""
    spec, spark, m = state.spec, state.spark, state.m
    batch = {**gone, **new}
    signs = {**dict.fromkeys(gone, -1), **dict.fromkeys(new, 1)}
    out = _local(spark, [], _evidence_schema(m))
    for sign, part in ((-1, gone), (1, new)):
        if len(part) < 2:
            continue
        if len(part) <= INNER_ROWS:
            rows, counts = masks.pair_histogram(np.array(list(part.values()), np.int64))
            words = masks.rows_to_words(rows, m).tolist()
            inner = _local(spark, [(w if masks.is_wide(m) else w[0], c * sign) for w, c in zip(words, counts.tolist())], _evidence_schema(m))
        else:
            from ..operators import evidence

            tiled = evidence.evidence_tiles(None, spec, None, spark.createDataFrame([(r, list(c)) for r, c in part.items()], CODED))
            inner = tiled.select("mask", (F.col("occ") * sign).alias("occ"))
        out = out.unionByName(inner)
    if batch:
        slots = {(c + k * 7919) % state.slots for cs in batch.values() for k, c in enumerate(cs) if c >= 0}
        pruned = lambda df: (df.where(F.col("slot").isin(sorted(slots))) if len(slots) < state.slots else df).drop("slot")
        dead = state.read("dead") if state.files["dead"] else None
        if gone:
            fresh = _local(spark, list(_by_chunk(gone).items()), DEAD)
            dead = fresh if dead is None else dead.unionByName(fresh)
        out = out.unionByName(delta.index_delta(pruned(state.read("dense")), pruned(state.read("sparse")), batch, spec, strategy, dead=dead, signs=signs))
    return out


def _large(state: State, deletes, wanted: int, arriving: DataFrame | None, coming: int, version: int, strategy: str, path: str, mode: str) -> State:
    """A batch of any size: coded by joins, met in slices, or followed by a build of the evidence."""
    from ..plans import planner

    spec, folder, out = state.spec, state.folder, state
    empty = state.evidence.limit(0)
    minus, plus = empty, empty
    change = lambda coded, batch, st: delta.delta_by_index(coded, batch, spec, strategy, path, dense=st.dense, sparse=st.sparse, dead=st.read("dead") if st.files["dead"] else None)
    maintain = mode == "maintain"
    if wanted:
        gone = prepare_deletes(state, deletes)
        chunks = gone.groupBy(vectors.chunk_of(F.col("rid")).alias("chunk")).agg(F.collect_list("rid").alias("rids"))
        less = gone.select(F.posexplode("codes").alias("attr", "code")).where("code >= 0").groupBy("attr", "code").agg((-F.count(F.lit(1))).alias("freq"))
        less = less.select("attr", F.lit(None).cast("string").alias("value"), "code", "freq", F.lit(0).alias("slot"))
        out = out.with_parts(dead=_put(chunks, folder, "dead", version), dictionary=_put(less, folder, "dictionary-less", version))
        out = replace(out, n=out.n - wanted)
        if maintain:
            minus = change(out.coded, gone, out)
    if coming:
        new_path = _put(arriving, folder, "rows", version)
        new = state.spark.read.schema(arriving.schema).parquet(new_path)
        more = dictionary.lookup(out.dictionary.where("freq > 0"), new, spec, out.next_code, broadcast=coming <= LOCAL_ROWS).withColumn("slot", _text_slot(state.slots))
        more_path = _put(more, folder, "dictionary", version)
        more = state.spark.read.schema(DICTIONARY).parquet(more_path).drop("slot")
        coded_path = _put(encode(new, more, spec), folder, "coded", version)
        new_coded = state.spark.read.schema(CODED).parquet(coded_path)
        if maintain:
            plus = change(out.coded, new_coded, out)
        index = {}
        for table, frame in (("dense", vectors.value_vectors(new_coded, DENSE_MIN).select("attr", "code", "chunk", "bits")), ("sparse", vectors.sparse_postings(new_coded, DENSE_MIN))):
            index[table] = _put(frame.withColumn("slot", _vector_slot(state.slots)), folder, table, version)
        high = new.agg(F.max("rid")).first()[0]
        codes = out.next_code | {a: max(c, out.next_code.get(a, 0)) for a, c in _next_codes(more).items()}
        out = out.with_parts(rows=new_path, dictionary=more_path, coded=coded_path, **index)
        out = replace(out, n=out.n + coming, top=max(out.top, high), next_code=codes)
    if maintain:
        ev = multiset.merge_evidence(state.evidence, plus, minus)
    else:
        ev = planner.build(out.rows, spec, coded=out.coded)
    return replace(out, files={**out.files, "evidence": (_put(ev.select("mask", "occ"), folder, "evidence", version),)})


def _rebuilt(state: State, folder: str, rows: DataFrame, coded: DataFrame, **changes) -> State:
    """The same version with each table in one part."""
    v = state.version
    slots = _slots_for(state.n * state.m)
    files = {t: () for t in state.files} | {"evidence": state.files["evidence"]}
    whole = replace(state, files=files, slots=slots, parts=0, **changes)
    whole = whole.with_parts(rows=_put(rows, folder, "rows", v), coded=_put(coded, folder, "coded", v), dictionary=_whole_dictionary(state.words, folder, v, slots))
    return whole.with_parts(**_whole_index(whole.read("coded"), folder, v, slots))


def rewritten(state: State) -> State:
    """The same version with each table in one part; deleted rows and emptied values are gone from
    the index and the dictionary. Positions stay."""
    return _rebuilt(state, f"{state.folder}/whole-{state.version}", state.rows, state.coded)


def compacted(state: State) -> State:
    """The state with positions renumbered without gaps (same version)."""
    folder = f"{state.folder}/compact-{state.version}"
    order = checkpointed(vectors.compact(state.coded.select("rid", "codes").withColumn("old_", F.col("rid"))), "compact")
    names = order.select(F.col("old_").alias("rid"), F.col("rid").alias("new_"))
    rows = state.rows.join(names, "rid").drop("rid").withColumnRenamed("new_", "rid").select("rid", *state.spec.attrs)
    top = order.agg(F.coalesce(F.max("rid"), F.lit(0))).first()[0]
    return _recorded(_rebuilt(state, folder, rows, order.select("rid", "codes"), top=top))


# --- manifests ---------------------------------------------------------------------------------------


def _files(spark: SparkSession, folder: str):
    jvm = spark.sparkContext._jvm
    place = jvm.org.apache.hadoop.fs.Path(folder)
    return place, place.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()), jvm.org.apache.hadoop.fs.Path


def _recorded(state: State) -> State:
    """Writes the manifest of the state's version, under another name first."""
    place, fs, path = _files(state.spark, f"{state.folder}/manifests")
    spec = state.spec
    body = {"spec": [spec.name, list(spec.attrs), list(spec.id_cols), spec.nulls], "schema": state.schema, "files": state.files, "n": state.n, "top": state.top, "next_code": state.next_code, "slots": state.slots, "version": state.version, "parts": state.parts}
    fs.mkdirs(place)
    name = path(place, f"{state.version:012d}.json")
    draft = path(place, f".{state.version:012d}.{uuid.uuid4().hex}")
    stream = fs.create(draft)
    stream.write(bytearray(json.dumps(body).encode()))
    stream.close()
    fs.delete(name, False)
    if not fs.rename(draft, name):
        raise OSError(f"no manifest {name}")
    return state


def load(spark: SparkSession, folder: str, version: int | None = None) -> State:
    """The newest (or a named) version of a state kept in a folder: what a restarted stream goes on from."""
    place, fs, path = _files(spark, f"{folder}/manifests")
    names = sorted(f.getPath().getName() for f in fs.listStatus(place)) if fs.exists(place) else []
    names = [n for n in names if n.endswith(".json") and (version is None or int(n[:-5]) == version)]
    if not names:
        raise FileNotFoundError(f"no state {version if version is not None else ''} in {folder}")
    stream = fs.open(path(place, names[-1]))
    body = json.loads(bytes(spark.sparkContext._jvm.org.apache.commons.io.IOUtils.toByteArray(stream)).decode())
    stream.close()
    name, attrs, ids, nulls = body["spec"]
    schema = T.StructType.fromJson(json.loads(body["schema"]))
    spec = RelationSpec(name, tuple(attrs), tuple(ids), nulls, T.StructType([schema[a] for a in attrs]))
    return State(spark, spec, body["schema"], {t: tuple(p) for t, p in body["files"].items()}, body["n"], body["top"], {int(k): v for k, v in body["next_code"].items()}, body["slots"], body["version"], folder, body["parts"])


def read_version(spark: SparkSession, folder: str, table: str, version: int) -> DataFrame:
    return load(spark, folder, version).read(table)


def current_agree_sets(state: State) -> DataFrame:
    return state.evidence.where("occ > 0").select("mask")


def delta_agree_sets(state: State, since: int) -> DataFrame:
    """(mask, change): signed changes of occurrences since an earlier version."""
    return multiset.evidence_change(read_version(state.spark, state.folder, "evidence", since), state.evidence)


def register_views(state: State, fds: DataFrame | None = None, history: DataFrame | None = None) -> None:
    """SQL views over a state: pb_evidence, pb_tree, pb_vectors, pb_postings, pb_dictionary, pb_fds, pb_history."""
    from ..operators import tree

    state.evidence.createOrReplaceTempView("pb_evidence")
    tree.tree_build(state.evidence, state.m).createOrReplaceTempView("pb_tree")
    vectors.value_vectors(state.coded).createOrReplaceTempView("pb_vectors")
    vectors.postings(state.coded).createOrReplaceTempView("pb_postings")
    state.words.createOrReplaceTempView("pb_dictionary")
    if fds is not None:
        fds.createOrReplaceTempView("pb_fds")
    if history is not None:
        history.createOrReplaceTempView("pb_history")
