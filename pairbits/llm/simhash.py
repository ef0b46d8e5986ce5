"""SimHash near-duplicate grouping with pigeonring filtering.

Fingerprints.  Each text's word shingles (repeats included) are hashed with XXH64; a bit is set
where over half the hashes have it.

Links.  Only distinct fingerprints are compared.  The 64 bits are a ring of m segments; two
fingerprints at distance d <= limit < m have at least m - limit equal segments, so they meet under
one key of that many segments.  Members of a key are compared block by block: a pair must have a
segment from which the differences of 1, 2, 3... consecutive segments stay within
proportional budgets (l * limit / m) before its full distance is taken.  Each block hands on a
spanning forest of its links, so its output is linear in its members; a key with many members is cut
into tiles and each pair of tiles is a task's work, so that no group has to fit one task and no link
is lost.

Groups are the connected components of the links, named by their smallest document id.  What a
fingerprint's group is, each row looks up in a memory-mapped store, so rows are never shuffled and a
fingerprint that a third of all rows share is no hot key.

Defined results: ids are integers; null, empty and blank texts have no shingle and fingerprint zero, linked like any
other; a text with fewer words than a shingle is one shingle; a null id takes part but never
names a group unless no other id is there; an empty table gives no rows; texts are read whole.
"""

from __future__ import annotations

from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import support, wordscan

SEED, SHINGLE, LIMIT, TILE = 42, 4, 4, 4096
HOT_NODES = 1000


def fingerprints_of(column, shingle: int = SHINGLE, seed: int = SEED) -> np.ndarray:
    """The 64-bit fingerprint of each text of an Arrow column."""
    raw, offsets = wordscan.text_buffers(column)
    raw = wordscan._LOWER[raw]
    starts, ends, first = wordscan.scan_words(raw, offsets)
    n = len(offsets) - 1
    out = np.zeros(n, np.uint64)
    if not len(starts):
        return out
    # words joined by single spaces, all texts in one buffer
    length = ends - starts
    put = np.concatenate(([0], np.cumsum(length + 1)))
    joined = np.full(int(put[-1]), 0x20, np.uint8)
    solid = ~wordscan._BLANK[raw]
    keep = np.ones(int(put[-1]), np.bool_)
    keep[put[1:] - 1] = False
    joined[keep] = raw[solid]
    view = memoryview(joined.tobytes())
    counts = np.diff(first)
    runs = np.where(counts >= shingle, counts - shingle + 1, (counts > 0).astype(np.int64))
    owner = np.repeat(np.arange(n), runs)
    begin = first[:-1][owner] + (np.arange(int(runs.sum())) - np.repeat(np.cumsum(runs) - runs, runs))
    last = np.minimum(begin + shingle, first[1:][owner]) - 1
    digest = xxhash.xxh64_intdigest
    lo, hi = put[begin].tolist(), (put[last] + length[last]).tolist()
    hashes = np.fromiter((digest(view[a:b], seed) for a, b in zip(lo, hi)), np.uint64, len(lo))
    edges = np.concatenate(([0], np.cumsum(runs)))
    full = np.flatnonzero(runs)
    half = runs[full] / 2
    for bit in range(64):
        ones = np.add.reduceat(((hashes >> np.uint64(bit)) & np.uint64(1)).astype(np.int64), edges[:-1][full])
        out[full] |= (ones > half).astype(np.uint64) << np.uint64(bit)
    return out


def fingerprints(docs: DataFrame, text: str = "text", out: str = "fingerprint", shingle: int = SHINGLE, seed: int = SEED) -> DataFrame:
    """Adds the fingerprint as a (signed) long; other columns are kept. No shuffle."""
    support.ship(docs.sparkSession)
    names = [n for n in docs.columns if n not in (out, text)]
    schema = T.StructType([docs.schema[n] for n in names] + [T.StructField(out, T.LongType())])

    def run(batches):
        for whole in batches:
            for b in support.sub_batches(whole, text):
                prints = fingerprints_of(b.column(text), shingle, seed).view(np.int64)
                yield pa.RecordBatch.from_arrays([*(b.column(n) for n in names), pa.array(prints)], names=schema.names)

    return docs.mapInArrow(run, schema)


def segment_masks(m: int) -> list[int]:
    """The ring's m segments of 64 bits, as even as can be."""
    edges = [round(i * 64 / m) for i in range(m + 1)]
    return [((1 << b) - 1) ^ ((1 << a) - 1) for a, b in zip(edges, edges[1:])]


def ring_viable(x: np.ndarray, masks: list[int], limit: int, depth: int) -> np.ndarray:
    """Which difference words have a start whose chains of 1..depth segments all keep their budgets."""
    m = len(masks)
    each = [np.bitwise_count(x & np.uint64(k)) for k in masks]
    out = np.zeros(x.shape, np.bool_)
    for s in range(m):
        ok = each[s] <= limit // m
        total = each[s].astype(np.uint8)
        for l in range(2, depth + 1):
            total = total + each[(s + l - 1) % m]
            ok &= total <= l * limit // m
        out |= ok
    return out


def forest(a: np.ndarray, b: np.ndarray | None, masks: list[int], limit: int, depth: int = 3, block: int = 512) -> list[tuple[int, int]]:
    """Spanning forest of the links inside a (b None) or between a and b: (x, y) pairs of values."""
    every = a if b is None else np.concatenate((a, b))
    root = np.arange(len(every))

    def top(i):
        while root[i] != i:
            root[i] = root[root[i]]
            i = root[i]
        return i

    other, shift = (a, 0) if b is None else (b, len(a))
    out = []
    for i in range(0, len(a), block):
        for j in range(i if b is None else 0, len(other), block):
            x = a[i : i + block, None] ^ other[None, j : j + block]
            ok = ring_viable(x, masks, limit, depth)
            p, q = np.nonzero(ok)
            near = np.bitwise_count(x[p, q]) <= limit
            for u, v in zip((p[near] + i).tolist(), (q[near] + j + shift).tolist()):
                if u != v:
                    ru, rv = top(u), top(v)
                    if ru != rv:
                        root[ru] = rv
                        out.append((int(every[u]), int(every[v])))
    return out


def segments_for(n: int, limit: int = LIMIT) -> int:
    """Segments whose keys keep expected chance meetings per fingerprint near one or fewer."""
    best = None
    for m in range(limit + 1, limit + 5):
        keys = len(list(combinations(range(m), m - limit)))
        cost = keys * (30 + n / 2.0 ** (64 * (m - limit) / m))
        best = min(best or (cost, m), (cost, m))
    return best[1]


def links(prints: DataFrame, limit: int = LIMIT, tile: int = TILE, segments: int | None = None) -> DataFrame:
    """(a, b) links between distinct fingerprints (column `fingerprint`, longs, unique): per key a
    spanning forest of all pairs at most `limit` bits apart."""
    spark = prints.sparkSession
    support.ship(spark)
    m = segments or segments_for(prints.count(), limit)
    masks = segment_masks(m)
    sets = [sum(masks[i] for i in c) for c in combinations(range(m), m - limit)]
    as_long = lambda v: v - (1 << 64) if v >> 63 else v
    fp = F.col("fingerprint")
    keys = F.array(*[F.struct(F.lit(i).alias("set"), fp.bitwiseAND(F.lit(as_long(s))).alias("part")) for i, s in enumerate(sets)])
    members = prints.select(fp, F.explode(keys).alias("k")).select("k.set", "k.part", "fingerprint")
    sizes = members.groupBy("set", "part").agg(F.count(F.lit(1)).alias("size")).where("size > 1")
    members = members.join(sizes, ["set", "part"])
    tiles = F.greatest(F.lit(1), F.ceil(F.col("size") / F.lit(tile))).cast("int")
    members = members.withColumn("tiles", tiles).withColumn("own", F.pmod(F.xxhash64("fingerprint"), F.col("tiles")).cast("int"))
    pairs = F.transform(F.sequence(F.lit(0), F.col("tiles") - 1), lambda u: F.struct(F.least(u, F.col("own")).alias("i"), F.greatest(u, F.col("own")).alias("j")))
    members = members.select("set", "part", "own", "fingerprint", F.explode(pairs).alias("t")).select("set", "part", "t.i", "t.j", "own", "fingerprint")
    members = members.repartition("set", "part", "i", "j").sortWithinPartitions("set", "part", "i", "j", "own")

    def run(batches):
        held = None

        def close(h):
            fps = np.concatenate(h[1]).view(np.uint64)
            own = np.concatenate(h[2])
            i, j = h[0][2], h[0][3]
            if i == j:
                return forest(fps, None, masks, limit)
            return forest(fps[own == i], fps[own == j], masks, limit)

        made: list[tuple[int, int]] = []
        for b in batches:
            s, p, i, j, own, fps = (b.column(c).to_numpy() for c in range(6))
            cut = np.flatnonzero((np.diff(s) != 0) | (np.diff(p) != 0) | (np.diff(i) != 0) | (np.diff(j) != 0)) + 1
            for lo, hi in zip([0, *cut.tolist()], [*cut.tolist(), len(s)]):
                if lo == hi:
                    continue
                key = (s[lo], p[lo], i[lo], j[lo])
                if held and held[0] == key:
                    held[1].append(fps[lo:hi])
                    held[2].append(own[lo:hi])
                else:
                    if held:
                        made += close(held)
                    held = (key, [fps[lo:hi]], [own[lo:hi]])
            if len(made) > 50_000:
                yield _edges(made)
                made = []
        if held:
            made += close(held)
        yield _edges(made)

    return members.mapInArrow(run, "a long, b long").distinct()


def _edges(pairs):
    x = np.array(pairs, np.uint64).reshape(-1, 2).view(np.int64)
    return pa.RecordBatch.from_arrays([pa.array(x[:, 0].copy()), pa.array(x[:, 1].copy())], names=["a", "b"])


def _beside(edges: DataFrame, low: DataFrame, rows: int) -> DataFrame:
    """edges (a, b) with the m of their a; low has (a, m, n), n being how many of the edges, `rows` at
    most, have that a. Nodes of over rows / HOT_NODES edges, fewer than HOT_NODES by that, are broadcast; their
    edges are dealt by a hash of both ends, where no node's edges meet in one task."""
    hot = low.where(F.col("n") * HOT_NODES > rows).select("a", F.col("m").alias("near"))
    known = edges.join(F.broadcast(hot), "a", "left")
    dealt = known.withColumn("k", F.when(F.col("near").isNull(), F.col("a")).otherwise(F.xxhash64("a", "b")))
    return dealt.join(low.select(F.col("a").alias("k"), "m"), "k", "left").select("a", "b", F.coalesce("near", "m").alias("m"))


def components(edges: DataFrame) -> DataFrame:
    """(node, root) for every node of the edges (columns a, b); root is the component's smallest
    node. Alternating large-star and small-star steps; each step is written to the shared folder."""

    def large(e, n):
        both = e.select("a", "b").unionByName(e.select(F.col("b").alias("a"), F.col("a").alias("b")))
        low = both.groupBy("a").agg(F.least("a", F.min("b")).alias("m"), F.count(F.lit(1)).alias("n"))
        return _beside(both, low, 2 * n).where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()

    def small(e, n):
        down = e.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
        low = down.groupBy("a").agg(F.min("b").alias("m"), F.count(F.lit(1)).alias("n"))
        moved = _beside(down, low, n).where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b"))
        return moved.unionByName(low.select("a", F.col("m").alias("b"))).distinct()

    now = support.checkpointed(edges.where("a <> b").select("a", "b"), "edges")
    mark, n = None, now.count()
    while True:
        for step in (large, small):
            now = support.checkpointed(step(now, n), "edges")
            n = now.count()
        sign = (n, *now.agg(F.sum(F.hash("a", "b").cast("long")), F.sum(F.xxhash64("a", "b") % 1000003)).first())
        if sign == mark:
            return now.select(F.col("a").alias("node"), F.col("b").alias("root"))
        mark = sign


def group(docs: DataFrame, id_col: str = "doc_id", text: str = "text", limit: int = LIMIT, shingle: int = SHINGLE, seed: int = SEED, tile: int = TILE, segments: int | None = None) -> DataFrame:
    """(id, fingerprint long, component_id) for every row."""
    prints = support.checkpointed(fingerprints(docs.select(F.col(id_col).alias("doc_id"), F.col(text).alias("text_")), "text_", shingle=shingle, seed=seed), "simhash")
    return group_prints(prints, limit, tile, segments)


def _classes(prints: DataFrame, best, limit: int, tile: int, segments: int | None) -> DataFrame:
    """(fingerprint, best, root): each distinct fingerprint, the least of its rows, and its component."""
    classes = support.checkpointed(prints.groupBy("fingerprint").agg(F.min(best).alias("best")), "classes")
    roots = components(links(classes.select("fingerprint"), limit, tile, segments))
    named = classes.join(roots, F.col("fingerprint") == F.col("node"), "left").select("fingerprint", "best", F.coalesce("root", "fingerprint").alias("root"))
    return support.checkpointed(named, "named")


def _lookup(df: DataFrame, key: str, values: list[str]) -> support.HashStore:
    """A store of df's longs under a unique long; keys are mixed, so that files fill evenly."""
    support.ship(df.sparkSession)

    def mix(batches):
        for b in batches:
            keys = wordscan.mix64(b.column(key).to_numpy().view(np.uint64)).view(np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(keys), *(b.column(v) for v in values)], names=["key", *values])

    mixed = df.select(key, *values).mapInArrow(mix, "key long, " + ", ".join(f"{v} long" for v in values))
    return support.build_store(mixed, f"by-{key}", "key", {v: "int64" for v in values}, df.count())


def _found(store: support.HashStore, column) -> dict[str, np.ndarray]:
    there, v = store.probe(wordscan.mix64(column.to_numpy().view(np.uint64)))
    if not there.all():
        raise ValueError("a fingerprint is missing from its store")
    return v


def group_prints(prints: DataFrame, limit: int = LIMIT, tile: int = TILE, segments: int | None = None) -> DataFrame:
    """prints: (doc_id, fingerprint). Copies share a fingerprint and are compared once."""
    prints = prints.select(F.col("doc_id").cast("long").alias("doc_id"), "fingerprint")
    named = _classes(prints, F.struct(F.col("doc_id").isNull().alias("none"), "doc_id"), limit, tile, segments)
    lows = named.groupBy("root").agg(F.min("best").alias("low"))
    roots = _lookup(lows.select("root", F.col("low.none").cast("long").alias("none"), F.coalesce("low.doc_id", F.lit(0)).cast("long").alias("low")), "root", ["none", "low"])

    def by_root(batches):
        for b in batches:
            v = _found(roots, b.column("root"))
            yield pa.RecordBatch.from_arrays([b.column("fingerprint"), pa.array(v["none"]), pa.array(v["low"])], names=["fingerprint", "none", "low"])

    store = _lookup(named.select("fingerprint", "root").mapInArrow(by_root, "fingerprint long, none long, low long"), "fingerprint", ["none", "low"])

    def by_print(batches):
        for b in batches:
            v = _found(store, b.column("fingerprint"))
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("fingerprint"), pa.array(v["low"], mask=v["none"] != 0)], names=["doc_id", "fingerprint", "component_id"])

    return prints.mapInArrow(by_print, "doc_id long, fingerprint long, component_id long")


def one_of_each(docs: DataFrame, id_col: str = "doc_id", text: str = "text", limit: int = LIMIT, shingle: int = SHINGLE, seed: int = SEED, tile: int = TILE, segments: int | None = None) -> DataFrame:
    """docs with one row of each group: the one of smallest id (a null id only where no other is
    there); among rows of that id, the smallest fingerprint; among repeated rows, the first. All columns
    are kept."""
    names = docs.columns
    inner = docs.toDF(*[f"c{i}" for i in range(len(names))])
    own, id_ = f"c{names.index(text)}", f"c{names.index(id_col)}"
    support.ship(docs.sparkSession)
    schema = T.StructType(inner.schema.fields + [T.StructField("mark_", T.LongType())])

    def run(batches):
        for whole in batches:
            for b in support.sub_batches(whole, own):
                prints = fingerprints_of(b.column(own), shingle, seed).view(np.int64)
                yield pa.RecordBatch.from_arrays([*b.columns, pa.array(prints)], names=schema.names)

    marked = support.checkpointed(inner.mapInArrow(run, schema).withColumn("row_", F.monotonically_increasing_id()), "marked")
    rows = marked.select(F.col(id_).alias("id"), F.col("mark_").alias("fingerprint"), "row_")
    named = _classes(rows, F.struct(F.col("id").isNull().alias("none"), "id", "row_"), limit, tile, segments)
    first = named.groupBy("root").agg(F.min(F.struct("best.none", "best.id", "fingerprint", "best.row_")).alias("k"))
    store = _lookup(first.select(F.col("k.row_").alias("row_"), F.col("k.fingerprint").alias("fingerprint")), "row_", ["fingerprint"])
    inner_schema, inner_names = T.StructType(inner.schema.fields), inner.columns

    def take(batches):
        for b in batches:
            there, _ = store.probe(wordscan.mix64(b.column("row_").to_numpy().view(np.uint64)))
            yield b.filter(pa.array(there)).select(inner_names)

    return marked.select(*inner_names, "row_").mapInArrow(take, inner_schema).toDF(*names)
