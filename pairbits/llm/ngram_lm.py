"""Interpolated modified Kneser-Ney language model of any order, counted in Spark.

Words are hashed to 64 bits and numbered by falling frequency; n-grams are tuples of numbers.  Each
map task counts the n-grams of its texts and sends each shard one packed blob of distinct n-grams;
shards follow the context, so a context's totals are known where its n-grams are.  The successors of
hot contexts (more than an eighth of a shard's mean load) are spread over all shards; which contexts
are hot is counted beforehand, order by order, and kept in stores, never on the driver.  Lower orders
are counted from the distinct n-grams above them, in the same job.

All is stored as sorted hash arrays in the shared folder, and workers score texts by vectorised
binary search over memory maps.  An n-gram's key keeps 32 bits behind its shard and bucket: about one
probe in 10^8 of an absent n-gram finds another one.  Counts and the statistics of contexts take one
byte, with an escape to stores of large values.

A text's tokens are its words (A-Z lower-cased) and one end.  Its first words see start symbols as
context; these are never predicted.  The lowest order is interpolated with the uniform distribution
over the known words and one unknown, so every text has a probability above zero.

Defined results: null and blank texts are scored as the end alone; repeated rows count as often as
they occur; an empty training set gives the uniform distribution over the unknown word alone; texts
are read whole; input columns named as the scores are replaced by them.  A store whose file is lost
raises.
"""

from __future__ import annotations

import os
import struct

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import support, wordscan

SHARD_TOKENS, FLUSH = 2_500_000, 2_000_000
END = np.uint64(0x454E44)
#: Numbers of the start symbol and of words that the training texts lack; words count on from 2.
START, UNKNOWN = np.uint64(0), np.uint64(1)
ESCAPE = 255
WORDS_A_SLICE = 1 << 20
GATHERED = 6  # bits: the stores of 64 shards become one file


def tokens_of(column) -> tuple[np.ndarray, np.ndarray]:
    """(64-bit hashes of all tokens, ends included; index of each text's first token)."""
    raw, offsets = wordscan.text_buffers(column)
    starts, ends, first = wordscan.scan_words(raw, offsets)
    words = wordscan.hash_words(raw, starts, ends, lower=True)
    n = len(first) - 1
    out = np.full(len(words) + n, END, np.uint64)
    keep = np.ones(len(out), np.bool_)
    bounds = first + np.arange(n + 1)
    keep[bounds[1:] - 1] = False
    out[keep] = words
    return out, bounds


def grams_of(ids: np.ndarray, first: np.ndarray, order: int) -> list[np.ndarray]:
    """Columns: for every token its order-1 predecessors in its text, start symbols before the text's
    beginning, then itself."""
    place = np.arange(len(ids)) - np.repeat(first[:-1], np.diff(first))
    out = []
    for back in range(order - 1, 0, -1):
        column = np.empty_like(ids)
        column[back:] = ids[: len(ids) - back]
        column[: min(back, len(ids))] = START
        column[place < back] = START
        out.append(column)
    return [*out, ids]


def context_key(columns: list[np.ndarray]) -> np.ndarray:
    acc = np.full(len(columns[0]), np.uint64(len(columns)), np.uint64)
    for c in columns:
        acc = wordscan.mix64(acc * np.uint64(0xD6E8FEB86659FD93) + c)
    return acc


def gram_key(context: np.ndarray, word: np.ndarray, hot: np.ndarray | None, bits: int) -> np.ndarray:
    """64-bit key of an n-gram; its top bits, the shard, are the context's (of a hot context: its
    own). hot: which of the contexts are."""
    own = wordscan.mix64(context ^ (word * np.uint64(0x9E3779B97F4A7C15)))
    if not bits:
        return own
    lead = context if hot is None else np.where(hot, own, context)
    keep = np.uint64(bits)
    return ((lead >> (np.uint64(64) - keep)) << (np.uint64(64) - keep)) | (own >> keep)


def _planes(a: np.ndarray) -> tuple[int, bytes]:
    """(bytes a value, the values byte by byte)."""
    width = max(1, (int(a.max()).bit_length() + 7) // 8) if len(a) else 1
    return width, np.ascontiguousarray(a.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :width].T).tobytes()


def _unplanes(data: bytes, at: int, n: int, width: int) -> np.ndarray:
    out = np.zeros((n, 8), np.uint8)
    out[:, :width] = np.frombuffer(data, np.uint8, n * width, at).reshape(width, n).T
    return out.reshape(-1).view("<u8").astype(np.uint64)


def pack(columns: list[np.ndarray], counts: np.ndarray) -> bytes:
    """n-grams and counts as a compressed blob; small if sorted by their first two columns, which are
    kept as gaps (64-bit arithmetic wraps, so any order comes back right)."""
    made = [np.diff(columns[0], prepend=np.uint64(0))]
    if len(columns) > 1:
        gap = np.diff(columns[1], prepend=np.uint64(0))
        made.append(np.where(made[0] == 0, gap, columns[1]))
        made += columns[2:]
    parts = [_planes(c) for c in [*made, counts]]
    head = struct.pack("<qq", len(counts), len(columns)) + bytes(w for w, _ in parts)
    return zstandard.ZstdCompressor(level=3).compress(head + b"".join(p for _, p in parts))


def unpack(blob: bytes) -> tuple[list[np.ndarray], np.ndarray]:
    data = zstandard.ZstdDecompressor().decompress(blob)
    n, k = struct.unpack_from("<qq", data)
    widths, at = data[16 : 17 + k], 17 + k
    parts = []
    for w in widths:
        parts.append(_unplanes(data, at, n, w))
        at += w * n
    columns, gaps = parts[:-1], parts[0]
    if k > 1 and n:
        # sums of gaps inside each run of equal first columns; a run begins with the value itself
        lead = gaps != 0
        lead[0] = True
        begin = np.flatnonzero(lead)
        total = np.cumsum(columns[1])
        columns[1] = total - np.repeat(total[begin] - columns[1][begin], np.diff(np.append(begin, n)))
    columns[0] = np.cumsum(gaps)
    return columns, parts[-1].astype(np.int64)


def merged(columns: list[np.ndarray], counts: np.ndarray) -> tuple[list[np.ndarray], np.ndarray]:
    """Distinct n-grams with summed counts, sorted by their first two columns."""
    if not len(counts):
        return columns, counts
    key = context_key(columns) if len(columns) > 1 else columns[0]
    order = support.order_of(key)
    key = key[order]
    lead = np.flatnonzero(np.concatenate(([True], key[1:] != key[:-1])))
    counts = np.add.reduceat(counts[order], lead)
    pick = order[lead]
    columns = [c[pick] for c in columns]
    if len(columns) > 1:
        if int(columns[1].max()) < 1 << 32 and int(columns[0].max()) < 1 << 32:
            behind = np.uint64(int(columns[1].max()).bit_length())
            by = support.order_of((columns[0] << behind) | columns[1])
        else:
            by = np.lexsort((columns[1], columns[0]))
        columns, counts = [c[by] for c in columns], counts[by]
    return columns, counts


def _small_stats() -> tuple[np.ndarray, np.ndarray]:
    """One-byte codes of a context's (total, n1, n2, n3): all combinations in order of the total, as
    far as 255 codes go. (code of each combination or ESCAPE, combination of each code)."""
    most, rows = 0, []
    while True:
        more = [(most + 1, a, b, c) for a in range(most + 2) for b in range(most + 2) for c in range(most + 2) if (rest := most + 1 - a - 2 * b) >= 3 * c and (rest == 0) == (c == 0)]
        if len(rows) + len(more) > ESCAPE:
            break
        rows += more
        most += 1
    codes = np.full((most + 2,) * 4, ESCAPE, np.uint8)
    for i, r in enumerate(rows):
        codes[r] = i
    return codes, np.array(rows, np.int64)


CODES, COMBINATIONS = _small_stats()


def encode_stats(stats: np.ndarray) -> np.ndarray:
    low = np.minimum(stats, CODES.shape[0] - 1)
    return CODES[low[:, 0], low[:, 1], low[:, 2], low[:, 3]]


class Discounts:
    """The three discounts of one order, from its counts of counts."""

    def __init__(self, n: list[int]):
        n1, n2, n3, n4 = (float(x) for x in n)
        y = n1 / (n1 + 2 * n2) if n1 else 0.0
        raw = [1 - 2 * y * n2 / n1 if n1 else 0.5, 2 - 3 * y * n3 / n2 if n2 else 1.0, 3 - 4 * y * n4 / n3 if n3 else 1.5]
        self.d = np.array([0.0, *(min(max(x, 0.05), k - 0.05) for k, x in zip((1, 2, 3), raw))])

    def of(self, counts: np.ndarray) -> np.ndarray:
        return self.d[np.minimum(counts, 3)]

    def mass(self, n1, n2, n3):
        return self.d[1] * n1 + self.d[2] * n2 + self.d[3] * n3


class Model:
    """Everything workers need: stores, totals, discounts."""

    def __init__(self, order: int, bits: int):
        self.order, self.bits = order, bits
        self.words = None  # word hash -> raw count, number
        self.total = self.vocab = 0
        self.grams: dict[int, support.CompactStore] = {}
        self.large: dict[int, support.CompactStore] = {}
        self.contexts: dict[int, support.CompactStore] = {}
        self.large_contexts: dict[int, support.CompactStore] = {}
        self.hot: dict[int, support.HashStore | None] = {}  # order -> statistics of hot contexts
        self.discounts: dict[int, Discounts] = {}
        self.low_total, self.low_mass = 0, 0.0

    def base(self, counts: np.ndarray) -> np.ndarray:
        return np.log10((counts + 0.1) / (self.total + 0.1 * (self.vocab + 1)))

    def _count(self, k: int, keys: np.ndarray) -> np.ndarray:
        found, v = self.grams[k].probe_sorted(keys)
        counts = v["count"].astype(np.int64)
        big = np.flatnonzero(found & (counts == ESCAPE))
        if len(big):
            counts[big] = self.large[k].probe_sorted(keys[big])[1]["count"]
        return counts

    def _context(self, k: int, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray | None]:
        """(total, n1, n2, n3) rows of sorted context keys, and which of them are hot."""
        found, v = self.contexts[k].probe_sorted(keys)
        out = np.zeros((len(keys), 4), np.int64)
        small = found & (v["code"] != ESCAPE)
        out[small] = COMBINATIONS[v["code"][small]]
        for store, rows in ((self.large_contexts[k], np.flatnonzero(found & ~small)), (self.hot[k], np.arange(len(keys)))):
            if store is None or not len(rows):
                continue
            there, v = store.probe_sorted(keys[rows])
            out[rows[there]] = np.stack([v[c][there].astype(np.int64) for c in STATS], axis=1)
        return out, there if self.hot[k] is not None else None

    def numbered(self, tokens: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(raw count and number of the distinct tokens, which of them each token is)."""
        words, back = support.distinct(tokens)
        found, v = self.words.probe_sorted(words)
        return v["count"].astype(np.int64), np.where(found, v["id"].astype(np.uint64), UNKNOWN), back

    def probabilities(self, tokens: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(model probability, raw unigram count) of every token."""
        raw, ids, back = self.numbered(tokens)
        keys = wordscan.mix64(ids)
        by = support.order_of(keys)
        c = np.empty(len(ids), np.int64)
        c[by] = self._count(1, keys[by])
        c[raw == 0] = 0
        uniform = 1.0 / (self.vocab + 1)
        if self.low_total:
            p = np.maximum(c - self.discounts[1].of(c), 0) / self.low_total + self.low_mass / self.low_total * uniform
        else:
            p = np.full(len(ids), uniform)
        p = p[back]
        columns = grams_of(ids[back], first, self.order) if self.order > 1 else []
        for k in range(2, self.order + 1):
            own = columns[self.order - k :]
            ctx = context_key(own[:-1])
            ctxs, at = support.distinct(ctx)
            stats, hot = self._context(k, ctxs)
            keys, where = support.distinct(gram_key(ctx, own[-1], None if hot is None else hot[at], self.bits))
            c = self._count(k, keys)[where]
            d = self.discounts[k]
            total = stats[:, 0]
            gamma = np.where(total > 0, d.mass(stats[:, 1], stats[:, 2], stats[:, 3]) / np.maximum(total, 1), 1.0)
            seen = np.maximum(total, 1)[at]
            c[total[at] == 0] = 0
            p = np.maximum(c - d.of(c), 0) / seen + gamma[at] * p
        return p, raw[back]


STATS = ("total", "n1", "n2", "n3")
BLOBS = "shard int, blob binary"


def _batch(rows):
    return pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows], pa.int32()), pa.array([r[1] for r in rows], pa.binary())], names=["shard", "blob"])


def _by_shard(batches):
    """(shard, blobs) for rows sorted by shard."""
    now, held = None, []
    for b in batches:
        for s, blob in zip(b.column("shard").to_pylist(), b.column("blob").to_pylist()):
            if s != now:
                if held:
                    yield now, held
                now, held = s, []
            held.append(blob)
    if held:
        yield now, held


def _joined(blobs: list[bytes]):
    parts = [unpack(b) for b in blobs]
    return merged([np.concatenate(c) for c in zip(*(p[0] for p in parts))], np.concatenate([p[1] for p in parts]))


def _split(columns, counts, shards: np.ndarray):
    """One packed row per shard."""
    order = support.order_of(shards.astype(np.uint64))
    edges = np.flatnonzero(np.diff(shards[order])) + 1
    return [(int(shards[o[0]]), pack([c[o] for c in columns], counts[o])) for o in np.split(order, edges) if len(o)]


def _vocabulary(counts: DataFrame, total: int, vocab: int) -> support.HashStore:
    """Word hash -> raw count and number. Numbers fall with frequency inside each hash slice, slices
    take turns, so no task ranks the whole vocabulary."""
    slices = max(1, -(-vocab // WORDS_A_SLICE))
    placed = counts.withColumn("slice", F.pmod(F.xxhash64("key"), F.lit(slices)))
    rank = F.row_number().over(Window.partitionBy("slice").orderBy(F.desc("count"), "key"))
    numbered = placed.select("key", "count", ((rank.cast("long") - 1) * slices + F.col("slice") + 2).alias("id"))
    return support.build_store(numbered, "words", "key", {"count": "uint32" if total < 1 << 32 else "uint64", "id": "uint32" if vocab < 1 << 31 else "uint64"}, vocab)


def fit(docs: DataFrame, text: str = "text", order: int = 2, shard_tokens: int = SHARD_TOKENS) -> Model:
    """Counts all whole texts of docs."""
    if order < 1:
        raise ValueError("order must be 1 or more")
    spark = docs.sparkSession
    support.ship(spark)
    narrow = docs.select(F.col(text).alias("text_"))

    def unigrams(batches):
        held, size = [], 0

        def flush():
            keys, at = np.unique(np.concatenate([k for k, _ in held]), return_inverse=True)
            n = np.bincount(at, np.concatenate([c for _, c in held]), len(keys)).astype(np.int64)
            return pa.RecordBatch.from_arrays([pa.array(keys.view(np.int64)), pa.array(n)], names=["key", "count"])

        for whole in batches:
            for b in support.sub_batches(whole, "text_"):
                held.append(np.unique(tokens_of(b.column("text_"))[0], return_counts=True))
                size += len(held[-1][0])
                if size > FLUSH:
                    yield flush()
                    held, size = [], 0
        if held:
            yield flush()

    counts = support.checkpointed(narrow.mapInArrow(unigrams, "key long, count long").groupBy("key").agg(F.sum("count").alias("count")), "unigrams")
    vocab, total = counts.agg(F.count(F.lit(1)), F.coalesce(F.sum("count"), F.lit(0))).first()
    bits = max(0, int(np.ceil(np.log2(max(1, total) / shard_tokens))))
    shards = 1 << bits
    model = Model(order, bits)
    model.vocab, model.total = vocab, total
    model.words = _vocabulary(counts, total, vocab)
    folder = support.mounted(support.shared_dir(spark, "grams"))
    hot = _hot_contexts(narrow, model, order, max(1, total // (8 * shards))) if bits else {}

    def is_hot(k, context):
        return hot[k].has(context) if k in hot else None

    def shard_ids(keys):
        return (keys >> np.uint64(64 - bits)).astype(np.int64) if bits else np.zeros(len(keys), np.int64)

    def shards_of(columns):
        if len(columns) == 1:
            return shard_ids(wordscan.mix64(columns[0]))
        context = context_key(columns[:-1])
        return shard_ids(gram_key(context, columns[-1], is_hot(len(columns), context), bits))

    def top(batches):
        held, size = [], 0

        def flush():
            columns, n = merged([np.concatenate(c) for c in zip(*(h[0] for h in held))], np.concatenate([h[1] for h in held]))
            return _batch(_split(columns, n, shards_of(columns)))

        for whole in batches:
            for b in support.sub_batches(whole, "text_"):
                tokens, first = tokens_of(b.column("text_"))
                _, ids, back = model.numbered(tokens)
                held.append(merged(grams_of(ids[back], first, order), np.ones(len(tokens), np.int64)))
                size += len(held[-1][1])
                if size > FLUSH:
                    yield flush()
                    held, size = [], 0
        if held:
            yield flush()

    def store_of(k, what, values, keys):
        store = support.CompactStore(f"{folder}/{k}-{what}", bits, values, keys=keys // shards + 1)
        support.mounted(store.folder)
        return store

    for k in range(1, order + 1):
        most, contexts = total if k > 1 else vocab, total if k > 2 else vocab
        model.grams[k], model.large[k] = store_of(k, "grams", ("count",), most), store_of(k, "large", ("count",), most // ESCAPE)
        support.mounted(f"{folder}/{k}-sums")
        if k > 1:
            model.contexts[k], model.large_contexts[k] = store_of(k, "contexts", ("code",), contexts), store_of(k, "large-contexts", STATS, contexts // 8)
            support.mounted(f"{folder}/{k}-hot")

    def count_level(k):
        """Stores of order k; hands on the n-grams one shorter."""

        def run(batches):
            for shard, blobs in _by_shard(batches):
                columns, n = _joined(blobs)
                if k > 1:
                    ctx = context_key(columns[:-1])
                    mine = is_hot(k, ctx)
                    key = gram_key(ctx, columns[-1], mine, bits)
                else:
                    key = wordscan.mix64(columns[0])
                big = n >= ESCAPE
                model.grams[k].write(shard, key, count=np.minimum(n, ESCAPE).astype(np.uint8))
                model.large[k].write(shard, key[big], count=n[big])
                if k > 1:
                    # n-grams of up to three words come sorted by their context
                    order_ = slice(None) if k <= 3 else support.order_of(ctx)
                    c, m = ctx[order_], n[order_]
                    lead = np.flatnonzero(np.concatenate(([True], c[1:] != c[:-1])))
                    stats = np.stack([np.add.reduceat(x, lead) for x in (m, (m == 1).astype(np.int64), (m == 2).astype(np.int64), (m >= 3).astype(np.int64))], axis=1)
                    keys = c[lead]
                    spread = np.zeros(len(keys), np.bool_) if mine is None else mine[order_][lead]
                    if k in hot:
                        support.atomic_save(f"{folder}/{k}-hot/{shard}.npy", np.column_stack((keys[spread].view(np.int64), stats[spread])))
                    keys, stats = keys[~spread], stats[~spread]
                    codes = encode_stats(stats)
                    large = codes == ESCAPE
                    model.contexts[k].write(shard, keys, code=codes)
                    model.large_contexts[k].write(shard, keys[large], **{w: stats[large, i] for i, w in enumerate(STATS)})
                support.atomic_save(f"{folder}/{k}-sums/{shard}.npy", np.array([*((n == i).sum() for i in (1, 2, 3, 4)), (n >= 3).sum(), n.sum(), len(n)], np.int64))
                if k > 1:
                    lower, up = merged(columns[1:], np.ones(len(n), np.int64))
                    yield _batch(_split(lower, up, shards_of(lower)))
                else:
                    yield _batch([(shard, b"")])

        return run

    level = narrow.mapInArrow(top, BLOBS)
    for k in range(order, 0, -1):  # one job: shuffles follow one another, nothing between them is written
        level = level.repartition(shards, "shard").sortWithinPartitions("shard").mapInArrow(count_level(k), BLOBS)
    level.agg(F.count(F.lit(1))).collect()
    want = total
    for k in range(order, 0, -1):
        sums, there = _sums(spark, f"{folder}/{k}-sums", shards)
        if int(sums[5]) != want:
            raise ValueError(f"the stores of order {k} hold {int(sums[5])} of {want} counts: files were lost")
        want = int(sums[6])
        for store in (model.grams[k], model.large[k], *((model.contexts[k], model.large_contexts[k]) if k > 1 else ())):
            store.parts = there
        model.discounts[k] = Discounts(sums[:4].tolist())
        if k > 1:
            model.hot[k] = _hot_stats(spark, f"{folder}/{k}-hot", there) if k in hot else None
    if bits:
        _gather(spark, model, bits)
    model.low_total = int(sums[5])
    model.low_mass = float(model.discounts[1].mass(sums[0], sums[1], sums[4]))
    return model


def _hot_contexts(narrow: DataFrame, model: Model, order: int, least: int) -> dict[int, support.HashStore]:
    """order -> store of the contexts that occur at least `least` times. A context can only be hot if
    the shorter ones at both its ends are, so each pass counts few of them."""
    out: dict[int, support.HashStore] = {}
    for k in range(2, order + 1):

        def contexts(batches, k=k):
            for whole in batches:
                for b in support.sub_batches(whole, "text_"):
                    tokens, first = tokens_of(b.column("text_"))
                    raw, ids, back = model.numbered(tokens)
                    columns = grams_of(ids[back], first, k)[:-1]
                    if k == 2:
                        ok = (np.append(raw, 0)[np.where(columns[0] == START, len(raw), np.concatenate(([0], back[:-1])))] >= least) | (columns[0] == START)
                    else:
                        ok = out[k - 1].has(context_key(columns[1:]))
                        ok[ok] = out[k - 1].has(context_key([c[ok] for c in columns[:-1]]))
                    keys, n = np.unique(context_key([c[ok] for c in columns]), return_counts=True)
                    yield pa.RecordBatch.from_arrays([pa.array(keys.view(np.int64)), pa.array(n.astype(np.int64))], names=["key", "n"])

        found = narrow.mapInArrow(contexts, "key long, n long").groupBy("key").agg(F.sum("n").alias("n")).where(F.col("n") >= least)
        found = support.checkpointed(found.select("key"), "hot")
        out[k] = support.build_store(found, "hot-store", "key", {}, found.count())
    return out


def _sums(spark, folder: str, shards: int) -> tuple[np.ndarray, np.ndarray]:
    """Sums over the shards' files, and which shards have one."""

    def read(batches):
        for b in batches:
            there = [i for i in b.column("id").to_pylist() if os.path.exists(f"{folder}/{i}.npy")]
            rows = [np.load(f"{folder}/{i}.npy").tolist() for i in there]
            yield pa.RecordBatch.from_arrays([pa.array(there, pa.int64()), pa.array(rows, pa.list_(pa.int64()))], names=["id", "sums"])

    made = support.checkpointed(spark.range(shards).mapInArrow(read, "id long, sums array<long>"), "sums")
    row = made.agg(*[F.coalesce(F.sum(F.col("sums")[i]), F.lit(0)) for i in range(7)]).first()
    there = np.zeros(shards, np.bool_)
    there[[r[0] for r in made.select("id").toLocalIterator()]] = True  # a bit per file
    return np.array(row, np.int64), there


def _hot_stats(spark, folder: str, there: np.ndarray) -> support.HashStore:
    """Sums the shards' parts of the hot contexts."""

    def read(batches):
        for b in batches:
            for i in b.column("id").to_pylist():
                if there[i]:
                    a = np.load(f"{folder}/{i}.npy")
                    yield pa.RecordBatch.from_arrays([pa.array(a[:, j].copy()) for j in range(5)], names=["key", *STATS])

    rows = spark.range(len(there)).mapInArrow(read, "key long, " + ", ".join(f"{c} long" for c in STATS))
    rows = support.checkpointed(rows.groupBy("key").agg(*[F.sum(c).alias(c) for c in STATS]), "hot-stats")
    return support.build_store(rows, "hot-stats", "key", {c: "int64" for c in STATS}, rows.count())


def _gather(spark, model: Model, bits: int) -> None:
    """Puts the files of every GATHERED shards together: scoring looks up each batch of texts in all
    files, so their number has to stay small where the corpus is large."""
    less = max(0, bits - GATHERED)
    stores = [(d, k) for d in (model.grams, model.large, model.contexts, model.large_contexts) for k in d]
    pairs = [(d[k], d[k].gathered(less)) for d, k in stores]
    for store, to in pairs:
        support.mounted(to.folder)
        to.parts = store.parts.reshape(1 << less, -1).any(axis=1)

    def run(batches):
        for b in batches:
            for i in b.column("id").to_pylist():
                store, to = pairs[i % len(pairs)]
                if to.parts[i // len(pairs)]:
                    store.gather(to, i // len(pairs))
            yield pa.RecordBatch.from_arrays([b.column("id")], names=["id"])

    tasks = len(pairs) << less
    spark.range(0, tasks, 1, min(tasks, 4096)).mapInArrow(run, "id long").agg(F.count(F.lit(1))).collect()
    for (d, k), (_, to) in zip(stores, pairs):
        d[k] = to


SCORES = [("n_tokens", T.LongType()), ("n_known", T.LongType()), ("train_tokens", T.LongType()), ("base_score", T.DoubleType()), ("score", T.DoubleType()), ("perplexity", T.DoubleType())]


def score(docs: DataFrame, model: Model, text: str = "text") -> DataFrame:
    """Adds token counts, log10 probabilities (base: unigram with added 0.1) and perplexity; the
    text is dropped, other columns are kept. No shuffle."""
    spark = docs.sparkSession
    support.ship(spark)
    new = [n for n, _ in SCORES]
    names = [n for n in docs.columns if n != text and n not in new]
    schema = T.StructType([docs.schema[n] for n in names] + [T.StructField(n, t) for n, t in SCORES])
    held = spark.sparkContext.broadcast(model)  # paths, totals and a bit per file

    def run(batches):
        m = held.value
        for whole in batches:
            for b in support.sub_batches(whole, text):
                tokens, first = tokens_of(b.column(text))
                p, raw = m.probabilities(tokens, first)
                at = first[:-1]
                n = np.diff(first)
                total = np.add.reduceat(np.log10(p), at)
                columns = [n, np.add.reduceat((raw > 0).astype(np.int64), at), np.full(len(n), m.total, np.int64), np.add.reduceat(m.base(raw), at), total, 10.0 ** np.minimum(-total / n, 300)]
                yield pa.RecordBatch.from_arrays([*(b.column(c) for c in names), *map(pa.array, columns)], names=schema.names)

    return docs.mapInArrow(run, schema)


def train_test(docs: DataFrame, held_out: Column, text: str = "text", order: int = 2, **options) -> DataFrame:
    """Learns from the rows where held_out is false and scores every row."""
    model = fit(docs.where(~held_out), text, order, **options)
    return score(docs.withColumn("held_out", held_out), model, text)
