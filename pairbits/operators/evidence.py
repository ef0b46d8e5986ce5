"""Evidence from scratch: the counted agree-sets of all unordered row pairs, six ways.

All give frames (mask, occ) without the empty agree-set (see multiset.with_empty).  Frames need a
unique `rid`; add one with relation.with_positions.
"""

from __future__ import annotations

import itertools

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions import masks
from . import dictionary, multiset
from .relation import RelationSpec, canonical, cells_of, encode, long_form, ship

MAX_CUBE = 16
SETS_PER_JOB = 64
TILE_ROWS = 4096
#: Rows of a block whose pairs are all compared, and blocks at most: a row is dealt to as many tasks.
BLOCK_ROWS, MAX_BLOCKS = 8192, 64
#: Tasks among which pairs of blocks are dealt, at least: their rows are few and their comparison is not.
TASKS = 96


def coded_relation(df: DataFrame, spec: RelationSpec) -> DataFrame:
    return encode(df, dictionary.build_dictionary(df, spec), spec)


def _sides(df: DataFrame, spec: RelationSpec, suffix: str) -> DataFrame:
    """The relation under names of one side; nested values as canonical texts, as maps do not compare."""
    nested = (T.ArrayType, T.MapType, T.StructType)
    cols = [canonical(F.col(f"`{a}`"), df.schema[a].dataType) if isinstance(df.schema[a].dataType, nested) else F.col(f"`{a}`") for a in spec.attrs]
    return df.select(F.col("rid").alias(f"rid{suffix}"), *[c.alias(f"{suffix}{k}") for k, c in enumerate(cols)])


def pair_mask(spec: RelationSpec, a: str = "a", b: str = "b"):
    names = range(spec.m)
    return masks.agree_mask({k: F.col(f"{a}{k}") for k in names}, {k: F.col(f"{b}{k}") for k in names}, list(names), spec.nulls)


def folded(pairs: DataFrame, m: int) -> DataFrame:
    """Histogram of a frame with a mask column, without the empty mask."""
    return pairs.where(~masks.is_empty(F.col("mask"), m)).groupBy("mask").agg(F.count(F.lit(1)).alias("occ"))


def _dealt(rows: DataFrame, *keys: str) -> DataFrame:
    """Rows by key in a stated number of tasks; partitions merged by their size would be one task's work."""
    parts = max(TASKS, int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    return rows.repartition(parts, *keys)


def _placed(rows: DataFrame, own, blocks) -> DataFrame:
    """Rows with their block `own`, in each pair (i, j) of blocks that they belong to, i <= j."""
    spread = F.transform(F.sequence(F.lit(0), blocks - 1), lambda u: F.struct(F.least(u, F.col("own")).alias("i"), F.greatest(u, F.col("own")).alias("j")))
    return rows.withColumn("own", own.cast("int")).withColumn("t", F.explode(spread)).select(*rows.columns, "own", "t.i", "t.j")


def _matrix(column: pa.ChunkedArray, m: int) -> np.ndarray:
    return np.asarray(column.combine_chunks().flatten()).reshape(-1, m)


def evidence_pairs(df: DataFrame, spec: RelationSpec, keep_empty: bool = False) -> DataFrame:
    """By definition: every pair is compared on every attribute, without merging or skipping rows; the
    all-pairs baseline. The rows are codes, and each task compares two blocks of them."""
    spec.check(df)
    ship(df.sparkSession)
    m, n = spec.m, df.count()
    blocks = min(MAX_BLOCKS, max(1, -(-n // BLOCK_ROWS)))
    placed = _placed(coded_relation(df, spec).select("rid", "codes"), F.pmod(F.xxhash64("rid"), F.lit(blocks)), F.lit(blocks))

    def compare(table: pa.Table) -> pa.Table:
        codes, own = _matrix(table.column("codes"), m), table.column("own").to_numpy()
        i, j = table.column("i")[0].as_py(), table.column("j")[0].as_py()
        sides = (codes, None) if i == j else (codes[own == i], codes[own == j])
        return histogram_batch(*masks.pair_histogram(*sides), m)

    ev = fold_words(_dealt(placed.select("i", "j", "own", "codes"), "i", "j").groupBy("i", "j").applyInArrow(compare, ROWS), m)
    return multiset.with_empty(ev, n, m) if keep_empty else ev


def evidence_set(df: DataFrame, spec: RelationSpec) -> DataFrame:
    return evidence_pairs(df, spec, keep_empty=True).select("mask").distinct()


def _bits(spec: RelationSpec, attr, on):
    """Aggregates that gather attribute bits into a mask column."""
    def bit(top: int, place):
        return F.call_function("shiftleft", F.lit(1).cast("long"), (F.lit(top) - place).cast("int"))

    none = F.lit(0).cast("long")
    if not masks.is_wide(spec.m):
        return F.sum(F.when(on, bit(spec.m - 1, attr)).otherwise(none)).alias("mask")
    words = []
    for i, w in enumerate(masks.widths(spec.m)):
        place = attr - F.lit(i * masks.WORD)
        words.append(F.sum(F.when(on & (place >= 0) & (place < w), bit(w - 1, place)).otherwise(none)))
    return F.array(*words).alias("mask")


def evidence_collisions(df: DataFrame, spec: RelationSpec) -> DataFrame:
    """Only pairs that share a value are formed, each once: in the posting of the first value it shares."""
    return _class_evidence(coded_relation(df, spec), spec, maximal_only=False)


def evidence_weighted(df: DataFrame, spec: RelationSpec) -> DataFrame:
    """Distinct rows with weights: a pair of distinct rows counts w1*w2 times, and the w copies of a
    row agree w(w-1)/2 times on all (non-null, under nulls='distinct') attributes."""
    cols = [canonical(F.col(f"`{a}`"), df.schema[a].dataType).alias(f"v{k}") for k, a in enumerate(spec.attrs)]
    rows = df.select(*cols).groupBy(*[f"v{k}" for k in range(spec.m)]).agg(F.count(F.lit(1)).alias("w"))
    rows = rows.withColumn("h", F.xxhash64(*[F.struct(F.col(f"v{k}")) for k in range(spec.m)]))
    names = list(range(spec.m))
    side = lambda s: rows.select(F.col("w").alias(f"w{s}"), F.col("h").alias(f"h{s}"), *[F.col(f"v{k}").alias(f"{s}{k}") for k in names])
    # any strict total order on distinct rows would do: hash first, then the values
    key = lambda s: F.struct(F.col(f"h{s}"), *[F.col(f"{s}{k}") for k in names])
    pairs = side("a").join(side("b"), key("a") < key("b")).select(pair_mask(spec).alias("mask"), (F.col("wa") * F.col("wb")).alias("w"))
    own = [F.col(f"v{k}").isNotNull() if spec.nulls == "distinct" else F.lit(True) for k in names]
    copies = rows.where("w > 1").select(masks.build(own, spec.m).alias("mask"), F.expr("w * (w - 1) div 2").alias("w"))
    both = pairs.unionByName(copies)
    return both.where(~masks.is_empty(F.col("mask"), spec.m)).groupBy("mask").agg(F.sum("w").alias("occ"))


ROWS = "mask_words array<long>, occ long"


def histogram_batch(rows: np.ndarray, counts: np.ndarray, m: int) -> pa.Table:
    words = masks.rows_to_words(rows, m)
    k = words.shape[1]
    lists = pa.ListArray.from_arrays(pa.array(np.arange(0, len(words) * k + 1, k, dtype=np.int32)), pa.array(words.reshape(-1)))
    return pa.table({"mask_words": lists, "occ": pa.array(counts.astype(np.int64))})


def fold_words(partial: DataFrame, m: int, *keys: str) -> DataFrame:
    """Sums partial histograms; single words become BIGINT masks."""
    mask = F.col("mask_words") if masks.is_wide(m) else F.element_at("mask_words", 1)
    return partial.select(*keys, mask.alias("mask"), "occ").groupBy(*keys, "mask").agg(F.sum("occ").alias("occ"))


def evidence_tiles(df: DataFrame, spec: RelationSpec, tiles: int | None = None, coded: DataFrame | None = None) -> DataFrame:
    """Blocks of rows, whose pairs are counted with NumPy. Up to MAX_CUBE attributes a block holds the
    rows that share a value of an attribute (see value_blocks), and no row is dealt out more often than
    it has attributes. Any width, or where codes or a number of tiles are given: a triangular grid of
    blocks of equal code rows, merged and weighted; each task compares two of about TILE_ROWS rows."""
    if coded is None and tiles is None and spec.m <= MAX_CUBE:
        return value_blocks(df, spec)
    coded = coded_relation(df, spec) if coded is None else coded
    ship(coded.sparkSession)
    m = spec.m
    rows = coded.groupBy("codes").agg(F.count(F.lit(1)).alias("w"))
    tiles = tiles or max(1, -(-(coded if df is None else df).count() // TILE_ROWS))
    own = F.pmod(F.xxhash64("codes"), F.lit(tiles)).cast("int")
    spread = F.transform(F.sequence(F.lit(0), F.lit(tiles - 1)), lambda u: F.struct(F.least(u, F.col("own")).alias("i"), F.greatest(u, F.col("own")).alias("j")))
    placed = rows.withColumn("own", own).withColumn("t", F.explode(spread)).select("t.i", "t.j", "own", "codes", "w")

    def compare(table: pa.Table) -> pa.Table:
        i, j = table.column("i")[0].as_py(), table.column("j")[0].as_py()
        codes = np.asarray(table.column("codes").combine_chunks().flatten()).reshape(-1, m)
        w, o = table.column("w").to_numpy(), table.column("own").to_numpy()
        if i != j:
            a = o == i
            return histogram_batch(*masks.pair_histogram(codes[a], codes[~a], w[a], w[~a]), m)
        found, counts = masks.pair_histogram(codes, None, w)
        many = w > 1
        own_rows = masks.pack_rows(codes[many] >= 0)
        some = own_rows.any(axis=1)
        found, counts = masks.unique_rows(np.concatenate((found, own_rows[some])), np.concatenate((counts, (w[many] * (w[many] - 1) // 2)[some])))
        return histogram_batch(found, counts, m)

    return fold_words(placed.groupBy("i", "j").applyInArrow(compare, ROWS), m)


#: Rows of a task of value_blocks.
PART_ROWS = 150_000


def _parts(spark, rows: int) -> int:
    """Tasks for so many rows: by their number, at least two a core where there are so many partitions.
    Small tables in many partitions would mostly wait for tasks to begin."""
    return max(min(int(spark.conf.get("spark.sql.shuffle.partitions")), 2 * spark.sparkContext.defaultParallelism), -(-rows // PART_ROWS))


def _plain(c: Column, kind: T.DataType) -> Column:
    """Equal where the values are; a type that Arrow can code."""
    if isinstance(kind, (T.DoubleType, T.FloatType)):
        return F.when(F.isnan(c), F.lit(float("nan")).cast(kind)).otherwise(c + F.lit(0).cast(kind))
    if isinstance(kind, (T.IntegralType, T.BooleanType, T.DateType, T.TimestampType, T.TimestampNTZType, T.DecimalType)):
        return c
    return canonical(c, kind)


def _refined(group: np.ndarray, cols: list[np.ndarray], w: np.ndarray, held: int, bits: list[int], out: dict[int, int], top: int | None = None) -> None:
    """Adds, for each attribute set that holds those of `held` and some of `bits`, the pairs of rows that
    agree there: rows of a group agree on `held`, and groups are refined by one attribute after another.
    Rows left alone in their group agree with no row on any larger set, and go. top: only sets that begin
    with one of so many attributes."""
    for k, bit in enumerate(bits[:top]):
        there = cols[k] >= 0
        g, c = (group, cols[k]) if there.all() else (group[there], cols[k][there])
        if len(g) == 0:
            continue
        card = int(c.max()) + 1
        key, size = g * card + c, (int(g.max()) + 1) * card
        if size > 8 * len(g) + 1024:
            values, key = np.unique(key, return_inverse=True)
            size = len(values)
        v = w if len(g) == len(w) else w[there]
        weight = np.bincount(key, v, size).astype(np.int64)
        some = weight > 1
        if not some.any():
            continue
        left = weight[some]
        out[held | bit] = out.get(held | bit, 0) + int((left * (left - 1) // 2).sum())
        if k + 1 == len(bits):
            continue
        mine, ids = some[key], np.cumsum(some) - 1
        rest = [x if len(g) == len(x) else x[there] for x in cols[k + 1 :]]
        if not mine.all():
            key, v, rest = key[mine], v[mine], [x[mine] for x in rest]
        _refined(ids[key], rest, v, held | bit, bits[k + 1 :], out)


def value_blocks(df: DataFrame, spec: RelationSpec) -> DataFrame:
    """Attributes in the order of their number of values, most first. For each, the rows with the same
    value there form a block; equal rows (on it and the attributes behind it) are merged and weighted.
    Inside a block pairs are not listed one by one: groups of rows that agree are refined by the
    attributes behind, which counts the pairs that agree at least on each set that begins there. From
    these at most 2^m counts inclusion-exclusion has the exact ones. Shuffled rows: at most one per row
    and attribute. Needs no `rid`."""
    m = spec.m
    ship(df.sparkSession)
    plain = df.select(*[_plain(F.col(f"`{a}`"), df.schema[a].dataType).alias(f"v{k}") for k, a in enumerate(spec.attrs)])
    n, *distinct = plain.agg(F.count(F.lit(1)), *[F.approx_count_distinct(f"v{k}") for k in range(m)]).first()
    order = sorted(range(m), key=lambda k: -distinct[k])
    parts = _parts(df.sparkSession, n)
    found: DataFrame | None = None
    for at in range(m):
        names, bits = [f"v{k}" for k in order[at:]], [1 << (m - 1 - k) for k in order[at:]]

        def count(batches, names=names, bits=bits):
            held = [b for b in batches if b.num_rows]
            if not held:
                return
            table, cols = pa.Table.from_batches(held), []
            for name in names:
                column = table.column(name).combine_chunks().dictionary_encode()
                codes = column.indices.fill_null(-1).to_numpy(zero_copy_only=False).astype(np.int64)
                if spec.nulls == "equal" and column.null_count:
                    codes[codes < 0] = len(column.dictionary)
                cols.append(codes)
            out: dict[int, int] = {}
            w = table.column("w").to_numpy()
            _refined(np.zeros(len(w), np.int64), cols, w, 0, bits, out, top=1)
            yield pa.RecordBatch.from_pydict({"mask": pa.array(list(out), pa.int64()), "pairs": pa.array(list(out.values()), pa.int64())})

        rows = plain.select(*names)
        values = 1
        for k in order[at:]:
            values *= distinct[k] + 1
        merged = rows.groupBy(*names).agg(F.count(F.lit(1)).alias("w")) if values < n else rows.withColumn("w", F.lit(1).cast("long"))
        made = merged.repartition(parts if values >= n else max(1, min(parts, distinct[order[at]])), names[0]).mapInArrow(count, "mask long, pairs long")
        found = made if found is None else found.unionByName(made)
    counts = {} if found is None else {r[0]: int(r[1]) for r in found.groupBy("mask").agg(F.sum("pairs")).collect()}
    return _frame(df, exact_from_supersets(counts, m), m)


def superset_counts(df: DataFrame, spec: RelationSpec, sets: list[int]) -> dict[int, int]:
    """For attribute sets given as masks: pairs that agree at least there. Linear in the rows; at most
    SETS_PER_JOB grouping sets a job."""
    names = [f"v{k}" for k in range(spec.m)]
    base = df.select(*[canonical(F.col(f"`{a}`"), df.schema[a].dataType).alias(n) for a, n in zip(spec.attrs, names)])
    full, out = (1 << spec.m) - 1, {}
    for lo in range(0, len(sets), SETS_PER_JOB):
        part = sets[lo : lo + SETS_PER_JOB]
        columns = [[n for k, n in enumerate(names) if s >> (spec.m - 1 - k) & 1] for s in part]
        used = [n for n in names if any(n in c for c in columns)]
        groups = base.groupingSets([[F.col(n) for n in c] for c in columns], *[F.col(n) for n in used]).agg(F.count(F.lit(1)).alias("g"), F.grouping_id(*[F.col(n) for n in used]).alias("gid"))
        pairs = F.expr("g * (g - 1) div 2")
        if spec.nulls == "distinct":
            lost = F.lit(False)
            for i, n in enumerate(used):
                lost = lost | (F.col(n).isNull() & (F.col("gid").bitwiseAND(1 << (len(used) - 1 - i)) == 0))
            pairs = F.when(lost, 0).otherwise(pairs)
        for gid, s in groups.groupBy("gid").agg(F.sum(pairs).alias("s")).collect():
            mask = 0
            for i, n in enumerate(used):
                if not gid >> (len(used) - 1 - i) & 1:
                    mask |= 1 << (spec.m - 1 - int(n[1:]))
            out[mask] = int(s)
    return {s: out.get(s, 0) for s in sets}


def exact_from_supersets(counts: dict[int, int], m: int) -> dict[int, int]:
    """Inclusion-exclusion: pairs whose agree-set is exactly the set; missing sets count 0."""
    left = dict(counts)
    for k in range(m):
        bit = 1 << k
        for s in [s for s in left if not s & bit]:
            left[s] -= left.get(s | bit, 0)
    return left


def _frame(df: DataFrame, exact: dict[int, int], m: int) -> DataFrame:
    rows = [(s, c) for s, c in exact.items() if s and c]
    # as an Arrow table they reach the JVM at once; a list of rows is parsed by Python workers
    return df.sparkSession.createDataFrame(pa.table([pa.array([r[i] for r in rows], pa.int64()) for i in range(2)], names=["mask", "occ"]))


def evidence_cube(df: DataFrame, spec: RelationSpec) -> DataFrame:
    """Superset counts of all 2^m attribute sets, inverted; no pair is formed. At most 2^16 counters
    reach the driver."""
    if spec.m > MAX_CUBE:
        raise ValueError(f"the cube is for at most {MAX_CUBE} attributes")
    sets = list(range(1, 1 << spec.m))
    return _frame(df, exact_from_supersets(superset_counts(df, spec, sets), spec.m), spec.m)


def evidence_levelwise(df: DataFrame, spec: RelationSpec, max_sets: int = 1 << 16) -> DataFrame:
    """As the cube, but a set is counted only if all its subsets of one attribute less have pairs."""
    if masks.is_wide(spec.m):
        raise ValueError("level-wise counting is for at most 63 attributes")
    found: dict[int, int] = {}
    level = [1 << k for k in range(spec.m)]
    while level:
        now = {s: c for s, c in superset_counts(df, spec, level).items() if c}
        found |= now
        if len(found) > max_sets:
            raise ValueError("too many attribute sets have pairs; use tiles")
        level = sorted({s | 1 << k for s in now for k in range(spec.m) if not s >> k & 1})
        level = [s for s in level if all(s & ~(1 << k) in now for k in range(spec.m) if s >> k & 1)]
    return _frame(df, exact_from_supersets(found, spec.m), spec.m)


def evidence_bootstrap(df: DataFrame, spec: RelationSpec, batch: int) -> DataFrame:
    """By insertion into the empty relation, batch after batch (definition form of the deltas): each row
    of a batch is compared with all rows of earlier batches, and with those of its own. No delta needs
    the evidence before it, so the deltas are made side by side and then summed."""
    low, high = df.agg(F.min("rid"), F.max("rid")).first()
    if low is None:
        return df.sparkSession.createDataFrame([], "mask long, occ long" if not masks.is_wide(spec.m) else "mask array<long>, occ long")
    ship(df.sparkSession)
    m, batches = spec.m, (high - low) // batch + 1
    # a block is some successive batches
    per = max(1, -(-BLOCK_ROWS // batch), -(-batches // MAX_BLOCKS))
    rows = coded_relation(df, spec).select(F.floor((F.col("rid") - F.lit(low)) / F.lit(batch)).cast("long").alias("batch"), "codes")
    placed = _placed(rows, F.floor(F.col("batch") / F.lit(per)), F.lit(-(-batches // per)))

    def compare(table: pa.Table) -> pa.Table:
        codes, own, at = _matrix(table.column("codes"), m), table.column("own").to_numpy(), table.column("batch").to_numpy()
        i, j = table.column("i")[0].as_py(), table.column("j")[0].as_py()
        deltas = []
        for b in np.unique(at[own == j]):
            new, old = codes[at == b], codes[at < b if i == j else own == i]
            deltas.append(masks.pair_histogram(new, old))
            if i == j:
                deltas.append(masks.pair_histogram(new))
        found, counts = (np.concatenate(x) for x in zip(*deltas)) if deltas else masks.pair_histogram(codes[:0])
        return histogram_batch(*masks.unique_rows(found, counts), m)

    return fold_words(_dealt(placed, "i", "j").groupBy("i", "j").applyInArrow(compare, ROWS), m)


#: Rows of a class up to which its pairs are formed together with those of other classes.
FEW = 32
#: Rows after which the complete classes of a task are compared.
HELD_ROWS = 100_000


def _few_pairs(run: np.ndarray, codes: np.ndarray, w: np.ndarray, seen: np.ndarray, attr: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Histogram of the pairs inside runs of few rows, over all the runs at once."""
    found, counts = [], []
    before = np.where(np.arange(codes.shape[1])[None, :] < attr[:, None], seen, -1)
    for d in range(1, FEW):
        a = np.flatnonzero(run[:-d] == run[d:]) if d < len(run) else np.empty(0, np.int64)
        if not len(a):
            break
        a = a[~((before[a] == before[a + d]) & (before[a] >= 0)).any(axis=1)]
        u, c = masks.unique_rows(masks.pack_rows((codes[a] == codes[a + d]) & (codes[a] >= 0)), w[a] * w[a + d])
        found.append(u)
        counts.append(c)
    if not found:
        return masks.pair_histogram(codes[:0])
    return masks.unique_rows(np.concatenate(found), np.concatenate(counts))


def _class_evidence(coded: DataFrame, spec: RelationSpec, maximal_only: bool) -> DataFrame:
    """Pairs inside the classes of rows that share a value (maximal_only: those inside no other class),
    each compared on all attributes, once: in the class of the first attribute on which it agrees and
    whose class is kept. Equal rows are merged and weighted, classes of many rows cut into blocks."""
    ship(coded.sparkSession)
    m = spec.m
    cells = cells_of(coded).where("code >= 0")
    classes = cells.groupBy("attr", "code").agg(F.count(F.lit(1)).alias("size")).where("size > 1")
    members = cells.join(classes, ["attr", "code"]).withColumn("kept", F.lit(True))
    if maximal_only:
        x = members.select(F.col("attr").alias("xa"), F.col("code").alias("xc"), F.col("size").alias("xs"), "rid")
        y = members.select(F.col("attr").alias("ya"), F.col("code").alias("yc"), F.col("size").alias("ys"), "rid")
        shared = x.join(y, "rid").where("xa <> ya AND (ys > xs OR (ys = xs AND ya < xa))").groupBy("xa", "xc", "xs", "ya", "yc").agg(F.count(F.lit(1)).alias("n"))
        inside = shared.where("n = xs").select(F.col("xa").alias("attr"), F.col("xc").alias("code"), F.lit(False).alias("in_")).distinct()
        members = members.join(inside, ["attr", "code"], "left").withColumn("kept", F.coalesce("in_", F.lit(True)))
    rows = members.groupBy("rid").agg(F.map_from_entries(F.collect_list(F.struct("attr", F.struct("code", "size", "kept")))).alias("of"))
    each = lambda f, none: F.transform(F.sequence(F.lit(0), F.lit(m - 1)), lambda k: F.coalesce(f(F.element_at("of", k)), F.lit(none).cast("long")))
    codes, seen, sizes = each(lambda c: c["code"], -1), each(lambda c: F.when(c["kept"], c["code"]), -1), each(lambda c: F.when(c["kept"], c["size"]), 0)
    merged = rows.select(codes.alias("codes"), seen.alias("seen"), sizes.alias("sizes")).groupBy("codes", "seen", "sizes").agg(F.count(F.lit(1)).alias("w"))
    inner = merged.select("codes", "seen", "w", F.posexplode(F.arrays_zip("seen", "sizes")).alias("attr", "c")).where("c.seen >= 0")
    inner = inner.select("codes", "seen", "w", "attr", F.col("c.seen").alias("code"), F.ceil(F.col("c.sizes") / F.lit(BLOCK_ROWS)).alias("blocks"))
    inner = inner.withColumn("blocks", F.least("blocks", F.lit(MAX_BLOCKS)).cast("int"))
    placed = _placed(inner, F.pmod(F.xxhash64("codes"), F.col("blocks")), F.col("blocks")).drop("blocks")
    keys = ("attr", "code", "i", "j")

    def compare(table: pa.Table) -> list[pa.RecordBatch]:
        codes, seen = _matrix(table.column("codes"), m), _matrix(table.column("seen"), m)
        w, own, *key = (table.column(c).to_numpy() for c in ("w", "own", *keys))
        new = np.any([np.diff(k) != 0 for k in key], axis=0)
        run = np.concatenate(([0], np.cumsum(new)))
        first = np.concatenate(([0], np.flatnonzero(new) + 1, [len(run)]))
        few = (np.diff(first) <= FEW)[run] & (key[2] == key[3])
        out = [_few_pairs(run[few], codes[few], w[few], seen[few], key[0][few])]
        for lo, hi in zip(first[:-1], first[1:]):
            if few[lo]:
                continue
            k, i, j = (int(key[x][lo]) for x in (0, 2, 3))
            c, s, u, o = codes[lo:hi], seen[lo:hi, :k], w[lo:hi], own[lo:hi]
            if i == j:
                out.append(masks.pair_histogram(c, None, u, seen=(s, s)))
            else:
                a, b = o == i, o == j
                out.append(masks.pair_histogram(c[a], c[b], u[a], u[b], seen=(s[a], s[b])))
        found, counts = masks.unique_rows(*(np.concatenate(x) for x in zip(*out)))
        return histogram_batch(found, counts, m).combine_chunks().to_batches()

    def run(batches):
        held: list[pa.RecordBatch] = []
        for batch in batches:
            held.append(batch)
            if sum(b.num_rows for b in held) < HELD_ROWS:
                continue
            table = pa.Table.from_batches(held)
            last = np.any([(col := table.column(k).to_numpy()) != col[-1] for k in keys], axis=0)
            ended = int(last.nonzero()[0][-1]) + 1 if last.any() else 0
            held = table.slice(ended).to_batches()
            if ended:
                yield from compare(table.slice(0, ended))
        if sum(b.num_rows for b in held):
            yield from compare(pa.Table.from_batches(held))

    made = fold_words(_dealt(placed, *keys).sortWithinPartitions(*keys).select("codes", "seen", "w", "own", *keys).mapInArrow(run, ROWS), m)
    copies = merged.where("w > 1").select(F.transform("codes", lambda c: c >= 0).alias("on"), F.expr("w * (w - 1) div 2").alias("occ"))
    copies = copies.select(masks.build([F.col("on")[k] for k in range(m)], m).alias("mask"), "occ")
    return multiset.ms_union(made, copies)


#: Attributes up to which pairs inside maximal classes are counted by refinement.
CLASS_CUBE = 8
#: Classes that the driver lists at most, and characters of their values.
MAX_CLASSES, LONGEST = 1 << 17, 64
#: Cells up to which maximal classes are counted on the driver.
LOCAL_CELLS = 1 << 20


def _whole(batches) -> pa.Table | None:
    held = [b for b in batches if b.num_rows]
    return pa.Table.from_batches(held) if held else None


def _larger(sizes: np.ndarray, k: int) -> np.ndarray:
    """Attributes, as a mask, on which a row's class is larger than that of k; of equal ones the first is."""
    m = sizes.shape[1]
    own, big = sizes[:, k], np.zeros(len(sizes), np.int64)
    for j in range(m):
        if j != k:
            big |= ((sizes[:, j] > own) | ((sizes[:, j] == own) & (j < k))).astype(np.int64) << (m - 1 - j)
    return big


def _maximal_pairs(codes: np.ndarray, big: np.ndarray, w: np.ndarray, k: int, m: int) -> dict[int, int]:
    """Pairs by agree-set whose largest shared class is one of attribute k, from the rows, weighted, of
    whole classes of k; big: attributes on which a row's class is larger. A class on all of whose rows
    such a larger one agrees is inside it, and dropped."""
    order = np.argsort(codes[:, k], kind="stable")
    codes, big, w = codes[order], big[order], w[order]
    first = np.flatnonzero(np.concatenate(([True], codes[1:, k] != codes[:-1, k])))
    sizes = np.diff(np.append(first, len(codes)))
    larger = {j: big >> (m - 1 - j) & 1 == 1 for j in range(m) if j != k}
    inside = np.zeros(len(first), np.bool_)
    for j, over in larger.items():
        inside |= np.logical_and.reduceat(over, first) & (np.minimum.reduceat(codes[:, j], first) == np.maximum.reduceat(codes[:, j], first))
    kept = np.repeat(~inside, sizes)
    if not kept.any():
        return {}
    cols, bits = [np.repeat(np.arange(len(first)), sizes)[kept]], [1 << (m - 1 - k)]
    for j, over in larger.items():
        own = np.unique(codes[kept, j], return_inverse=True)[1]
        for on, bit in ((~over[kept], 1 << (m - 1 - j)), (over[kept], 1 << (2 * m - 1 - j))):
            on = on & (codes[kept, j] >= 0)
            if on.any():
                cols.append(np.where(on, own, -1))
                bits.append(bit)
    out: dict[int, int] = {}
    _refined(np.zeros(len(cols[0]), np.int64), cols, w[kept], 0, bits, out, top=1)
    return {s: c for s, c in exact_from_supersets(out, 2 * m).items() if c and s < 1 << m}


def _maximal_classes(df: DataFrame, spec: RelationSpec) -> DataFrame:
    """Pairs inside maximal classes, each counted in the largest class it shares (of equal ones, that of
    the first attribute), which is inside no other: else the pair would share the outer one too. Rows are
    known by their classes of several rows; those by class are refined by their other classes, so that no
    pair is listed. Few classes are listed on the driver, many found by shuffles; up to LOCAL_CELLS cells
    are counted on the driver as well, since starting tasks takes longer."""
    spark, m, n = df.sparkSession, spec.m, df.count()
    # cut one character behind the longest listed value, other values stay apart from listed ones
    rows = df.select(*[F.substring(canonical(F.col(f"`{a}`"), df.schema[a].dataType), 1, LONGEST + 1).alias(f"v{k}") for k, a in enumerate(spec.attrs)])
    local = rows.toArrow() if n * m <= LOCAL_CELLS else None
    listed = _listed_classes(df, spec) if local is None else _classes_of(local, spec)
    if (pc.max(pc.utf8_length(listed.column("value"))).as_py() or 0) > LONGEST or listed.num_rows > MAX_CLASSES:
        ship(spark)
        return _fold_occ(_by_rounds(df, spec, n).mapInArrow(_counter(m), "mask long, occ long"))
    if listed.num_rows == 0:
        return _frame(df, {}, m)
    attr, sizes = listed.column("attr").to_numpy(), listed.column("size").to_numpy()
    code, count = _coder(attr, listed.column("value").combine_chunks(), m), _counter(m, sizes)
    if local is not None:
        out = pa.Table.from_batches(count(code(local.to_batches()))).to_pydict()
        return _frame(df, dict(zip(out["mask"], out["occ"])), m)
    ship(spark)
    used = rows.select(*[f"v{k}" for k in np.unique(attr).tolist()])
    placed = used.mapInArrow(code, "attr int, code long, codes array<long>, w long").repartition(min(_parts(spark, int(sizes.sum())), len(sizes)), "attr", "code")
    return _fold_occ(placed.mapInArrow(count, "mask long, occ long"))


def _fold_occ(made: DataFrame) -> DataFrame:
    return made.groupBy("mask").agg(F.sum("occ").alias("occ"))


def _listed_classes(df: DataFrame, spec: RelationSpec) -> pa.Table:
    """(attr, value, size) of classes of several rows, one more than MAX_CLASSES at most; values are
    canonical texts cut behind LONGEST. Each attribute is read and grouped by itself, before its values
    become texts."""
    found: DataFrame | None = None
    for k, a in enumerate(spec.attrs):
        values = df.select(_plain(F.col(f"`{a}`"), df.schema[a].dataType).alias("v"))
        if spec.nulls == "distinct":
            values = values.where("v IS NOT NULL")
        groups = values.groupBy("v").agg(F.count(F.lit(1)).alias("size")).where("size > 1")
        made = groups.select(F.lit(k).alias("attr"), F.substring(canonical(F.col("v"), values.schema["v"].dataType), 1, LONGEST + 1).alias("value"), "size")
        found = made if found is None else found.unionByName(made)
    return found.limit(MAX_CLASSES + 1).toArrow()


def _classes_of(rows: pa.Table, spec: RelationSpec) -> pa.Table:
    """The same from the cut texts of all rows; values alike up to the cut seem to be a class of a long one."""
    parts = [pa.table({"attr": pa.array([], pa.int32()), "value": pa.array([], pa.string()), "size": pa.array([], pa.int64())})]
    for k in range(spec.m):
        counted = rows.column(k).combine_chunks().value_counts()
        value, size = counted.field("values"), counted.field("counts")
        some = pc.greater(size, 1) if spec.nulls == "equal" else pc.and_(pc.greater(size, 1), pc.is_valid(value))
        value, size = value.filter(some), size.filter(some)
        parts.append(pa.table({"attr": pa.array(np.full(len(size), k, np.int32)), "value": value.cast(pa.string()), "size": size}))
    return pa.concat_tables(parts)


def _merged(codes: np.ndarray, w: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Equal rows once, with their weights summed."""
    key = np.zeros(len(codes), np.int64)
    for c in codes.T:
        key = np.unique(key * (int(c.max()) + 2) + c + 1, return_inverse=True)[1]
    first = np.unique(key, return_index=True)[1]
    return codes[first], np.bincount(key, w).astype(np.int64)


def _cells_batch(codes: np.ndarray, k: int, **more: np.ndarray) -> pa.RecordBatch:
    n, m = codes.shape
    listed = pa.ListArray.from_arrays(pa.array(np.arange(0, n * m + 1, m, dtype=np.int32)), pa.array(codes.reshape(-1)))
    return pa.RecordBatch.from_pydict({"attr": pa.array(np.full(n, k, np.int32)), "code": pa.array(codes[:, k]), "codes": listed} | {c: pa.array(x) for c, x in more.items()})


def _coder(attr: np.ndarray, value: pa.Array, m: int):
    """From rows v0, v1, ... to (attr, code, codes, w), one for each class of a row: codes are places among
    the listed classes, and rows of equal classes are merged and weighted before they are dealt out."""
    known = {k: (value.take(pa.array(at)), at) for k in np.unique(attr).tolist() for at in [np.flatnonzero(attr == k)]}

    def coded(held):
        table = pa.Table.from_batches(held)
        codes = np.full((table.num_rows, m), -1, np.int64)
        for k, (values, at) in known.items():
            place = pc.index_in(table.column(f"v{k}").combine_chunks().cast(values.type), value_set=values).fill_null(-1).to_numpy(zero_copy_only=False)
            codes[:, k] = np.where(place >= 0, at[place], -1)
        return _merged(codes, np.ones(len(codes), np.int64))

    def cells(codes, w):
        for k in known:
            here = codes[:, k] >= 0
            if here.any():
                yield _cells_batch(codes[here], k, w=w[here])

    def run(batches):
        held, codes, w = [], np.empty((0, m), np.int64), np.empty(0, np.int64)
        for batch in itertools.chain(batches, [None]):
            if batch is not None and batch.num_rows:
                held.append(batch)
            if held and (batch is None or sum(b.num_rows for b in held) >= HELD_ROWS):
                codes, w = _merged(*(np.concatenate(x) for x in zip((codes, w), coded(held))))
                held = []
            if len(codes) >= HELD_ROWS or batch is None:
                yield from cells(codes, w)
                codes, w = codes[:0], w[:0]

    return run


def _by_rounds(df: DataFrame, spec: RelationSpec, n: int) -> DataFrame:
    """(attr, code, codes, big, w) from any number of classes: cells by value give classes of several
    rows, cells by row say which of its classes are larger."""
    m = spec.m
    cells = long_form(df, spec)
    if spec.nulls == "distinct":
        cells = cells.where("value IS NOT NULL")
    parts = _parts(df.sparkSession, n * m)

    def classes(batches):
        table = _whole(batches)
        if table is None:
            return
        column = table.column("value").combine_chunks().dictionary_encode()
        # ranks of values, so that a task that runs again gives the same codes
        rank = np.empty(len(column.dictionary) + 1, np.int64)
        rank[pc.array_sort_indices(column.dictionary).to_numpy()] = np.arange(len(column.dictionary))
        rank[-1] = len(column.dictionary)
        value = rank[column.indices.fill_null(len(column.dictionary)).to_numpy(zero_copy_only=False)]
        code, back, size = np.unique(table.column("attr").to_numpy() * np.int64(len(rank)) + value, return_inverse=True, return_counts=True)
        code = np.arange(len(code)) + (np.int64(TaskContext.get().partitionId()) << 40)
        some = size[back] > 1
        back = back[some]
        yield pa.RecordBatch.from_pydict({"rid": pa.array(table.column("rid").to_numpy()[some]), "attr": pa.array(table.column("attr").to_numpy()[some]), "code": pa.array(code[back]), "size": pa.array(size[back].astype(np.int64))})

    def rows(batches):
        table = _whole(batches)
        if table is None:
            return
        row = np.unique(table.column("rid").to_numpy(), return_inverse=True)[1]
        attr = table.column("attr").to_numpy()
        codes, sizes = np.full((int(row.max()) + 1, m), -1, np.int64), np.zeros((int(row.max()) + 1, m), np.int64)
        codes[row, attr], sizes[row, attr] = table.column("code").to_numpy(), table.column("size").to_numpy()
        for k in range(m):
            here = codes[:, k] >= 0
            yield _cells_batch(codes[here], k, big=_larger(sizes[here], k), w=np.ones(int(here.sum()), np.int64))

    coded = cells.repartition(parts, "attr", "value").mapInArrow(classes, "rid long, attr int, code long, size long")
    placed = coded.repartition(parts, "rid").mapInArrow(rows, "attr int, code long, codes array<long>, big long, w long")
    return placed.repartition(parts, "attr", "code")


def _counter(m: int, sizes: np.ndarray | None = None):
    """From rows of whole classes to (mask, occ); sizes: of the classes by code, where rows do not say
    which of theirs are larger."""

    def count(batches):
        table = _whole(batches)
        if table is None:
            return
        attr, out = table.column("attr").to_numpy(), {}
        for k in np.unique(attr).tolist():
            rows = table.filter(pa.array(attr == k))
            codes = _matrix(rows.column("codes"), m)
            big = rows.column("big").to_numpy() if sizes is None else _larger(np.where(codes >= 0, sizes[codes], 0), k)
            for s, c in _maximal_pairs(codes, big, rows.column("w").to_numpy(), k, m).items():
                out[s] = out.get(s, 0) + c
        yield pa.RecordBatch.from_pydict({"mask": pa.array(list(out), pa.int64()), "occ": pa.array(list(out.values()), pa.int64())})

    return count


def static_class_pairs(df: DataFrame, spec: RelationSpec, maximal_only: bool = True, mask_by: str = "compare") -> DataFrame:
    """Static baseline: rows of equal value form classes per attribute; classes inside another are
    dropped (maximal_only); pairs inside the rest, each once, are compared on all attributes
    (mask_by='compare'), or all classes are kept ('collect'). Up to CLASS_CUBE attributes pairs inside
    maximal classes are counted by refinement (see _maximal_classes)."""
    maximal_only = maximal_only and mask_by != "collect"
    if maximal_only and spec.m <= CLASS_CUBE:
        return _maximal_classes(df, spec)
    return _class_evidence(coded_relation(df, spec), spec, maximal_only)
