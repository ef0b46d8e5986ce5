"""Benchmark decontamination: items found in documents up to a share of word edits.

Words are runs of ASCII letters, digits and non-ASCII bytes, A-Z lower-cased.  An item of n words is
in a document when some stretch of it is at word edit distance <= floor(edits * n) from the item.

1. Counting filter (loses nothing): d edits spoil at most 3d of an item's n-2 word triples, so a
   window of n+d words with fewer than n-2-3d triples known from items cannot match.
2. CGK embedding: each item-sized window that is left walks through its words, a random bit per
   (word, step) saying whether to move on; edit distance becomes Hamming distance between the
   sequences of visited words.
3. Bit-sampling LSH: a few sampled steps form a key; keys of windows are looked up among the keys of
   the items of that length.  The number of repetitions follows from the collision rate measured on
   items edited to the limit, so that the target recall is reached.
4. Exact verification of the candidates with a free-end alignment.

Items of fewer than `min_words` words are too short to be told from common phrases once edited; they
match exactly (distance 0), looked up by the hash of the whole item.

Defined results: null and empty texts hold no item, items without words are in no text; repeated rows
are judged alike; a null id is kept as null; empty tables give no rows; texts are read whole.  A
length of items whose target recall is out of reach raises.  Items are handled in blocks of at most
BLOCK_CHARS characters and ENTRIES table entries, so the index sent to workers is bounded whatever the
benchmark's size.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import support, wordscan

EDITS, MIN_WORDS, RECALL, SAMPLED, DRAWS = 0.2, 8, 0.99, 2, 4
TRIALS, REPEATS = 1024, 256
BLOCK_CHARS, ENTRIES = 8_000_000, 4_000_000

_SPLIT = np.ones(256, np.bool_)
_SPLIT[[*range(0x30, 0x3A), *range(0x41, 0x5B), *range(0x61, 0x7B), *range(0x80, 0x100)]] = False


def word_hashes(column) -> tuple[np.ndarray, np.ndarray]:
    """(hashes of all words, index of each text's first word)."""
    raw, offsets = wordscan.text_buffers(column)
    clean = np.where(_SPLIT[raw], np.uint8(0x20), wordscan._LOWER[raw])
    starts, ends, first = wordscan.scan_words(clean, offsets)
    return wordscan.hash_words(clean, starts, ends), first


def distance_within(item: np.ndarray, text: np.ndarray, limit: int) -> tuple[int, int] | None:
    """(distance, end) of the best alignment of item to any stretch of text, if at most limit."""
    n = len(item)
    masks: dict[int, int] = {}
    for i, w in enumerate(item.tolist()):
        masks[w] = masks.get(w, 0) | 1 << i
    full, high = (1 << n) - 1, 1 << (n - 1)
    up, down, score, best = full, 0, n, None
    for j, w in enumerate(text.tolist()):  # bit-parallel columns of the alignment matrix
        eq = masks.get(w, 0)
        d0 = (((eq & up) + up) ^ up) | eq | down
        hp = down | (full & ~(d0 | up))
        hn = up & d0
        score += bool(hp & high) - bool(hn & high)
        hp, hn = (hp << 1) & full, (hn << 1) & full
        up, down = hn | (full & ~(d0 | hp)), hp & d0
        if score <= limit and (best is None or score < best[0]):
            best = (score, j + 1)
    return best


def compact(words: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Only the words that some window covers, one blank symbol behind them, and the windows' bounds
    among them."""
    n = int((ends - starts).max())
    covered = np.unique(np.minimum(starts[:, None] + np.arange(n), ends[:, None] - 1))
    at = np.searchsorted(covered, starts)
    return np.append(words[covered], np.uint64(0)), at, at + (ends - starts)


def cgk_keys(span: np.ndarray, starts: np.ndarray, ends: np.ndarray, repeat: int, steps: np.ndarray) -> list[np.ndarray]:
    """LSH keys of each window span[start : end] (the last word of span is blank): its CGK walk's
    words at the sampled steps; one key per row of `steps`."""
    seed = np.uint64((repeat + 1) * 0x9E3779B97F4A7C15 % (1 << 64))
    at, end = starts.copy(), ends
    last = len(span) - 1
    top = int(steps.max())
    walk = {}
    coins = [wordscan.mix64(span ^ seed ^ np.uint64(0xABCDEF1234567 * (k + 1))) for k in range(top // 64 + 1)]
    want = set(steps.ravel().tolist())
    for t in range(top + 1):
        here = np.where(at < end, at, last)
        if t in want:
            walk[t] = span[here]
        at += np.where(here == last, 1, ((coins[t // 64][here] >> np.uint64(t % 64)) & np.uint64(1)).astype(np.int64))
    out = []
    for draw, row in enumerate(steps.tolist()):
        key = np.full(len(starts), seed + np.uint64(draw), np.uint64)
        for t in row:
            key = wordscan.mix64(key * np.uint64(31) + walk[t])
        out.append(key)
    return out


class KeyTable:
    """Items by LSH key, as two sorted arrays."""

    def __init__(self, keys: np.ndarray, items: np.ndarray):
        order = np.argsort(keys, kind="stable")
        self.keys, self.items = keys[order], items[order].astype(np.int32)

    def lookup(self, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(index into keys, item) of every entry that a key meets."""
        lo, hi = np.searchsorted(self.keys, keys), np.searchsorted(self.keys, keys, "right")
        n = hi - lo
        at = np.repeat(lo - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))
        return np.repeat(np.arange(len(keys)), n), self.items[at]

    def get(self, key: int, default=()):
        found = self.lookup(np.array([key], np.uint64))[1].tolist()
        return found or default


class ItemIndex:
    """What workers need of a block of items: words, known triples, LSH tables per item length."""

    def __init__(self, ids: list, texts: list[str], edits: float = EDITS, min_words: int = MIN_WORDS, recall: float = RECALL, sampled: int = SAMPLED, seed: int = 5):
        words, first = word_hashes(pa.array(texts, pa.large_string()))
        kept = [(i, words[a:b]) for i, a, b in zip(ids, first[:-1], first[1:]) if b > a]
        self.ids, self.words, self.edits = [i for i, _ in kept], [w for _, w in kept], edits
        by: dict[int, list[int]] = {}
        for k, w in enumerate(self.words):
            by.setdefault(len(w), []).append(k)
        self.by_length = {n: own for n, own in by.items() if n >= min_words}
        self.short = {n: KeyTable(np.array([wordscan.hash_runs(self.words[k], n)[0] for k in own], np.uint64), np.array(own)) for n, own in by.items() if n < min_words}
        long_ = [self.words[k] for own in self.by_length.values() for k in own]
        self.triples = np.unique(np.concatenate([wordscan.hash_runs(w, 3) for w in long_])) if long_ else np.empty(0, np.uint64)
        self.table = np.zeros(1 << 20, np.bool_)
        self.table[(self.triples >> np.uint64(44)).astype(np.int64)] = True
        self.by_triple = {n: np.unique(np.concatenate([wordscan.hash_runs(self.words[k], 3) for k in own])) for n, own in self.by_length.items()}
        self.plans: dict[int, list[tuple[np.ndarray, list[KeyTable]]]] = {}
        rng = np.random.default_rng(seed)
        for n, own in sorted(self.by_length.items()):
            self.plans[n] = self._plan(n, own, recall, sampled, rng)

    @property
    def entries(self) -> int:
        return sum(len(t.keys) for plan in self.plans.values() for _, tables in plan for t in tables)

    def limit(self, n: int) -> int:
        return int(self.edits * n)

    def needed(self, n: int) -> int:
        left = n - 2 - 3 * self.limit(n)
        if left < 1:
            raise ValueError(f"the counting filter cannot keep {self.limit(n)} edits in {n} words")
        return left

    def _plan(self, n, own, recall, sampled, rng):
        """Repetitions until the measured chance of missing an item edited to the limit is at most
        1 - recall; a key shared with another item does not count as finding it."""
        d = self.limit(n)
        trials, edited = TRIALS, []
        picks = [own[k] for k in rng.integers(len(own), size=trials)]
        for pick in picks:
            w = self.words[pick].tolist()
            places, kinds = rng.random(d).tolist(), rng.integers(3, size=d).tolist()
            fresh = rng.integers(1 << 62, size=d + n).tolist()
            for place, kind, new in zip(places, kinds, fresh):
                i = int(place * len(w))
                if kind == 0:
                    w[i] = new
                elif kind == 1 and len(w) > 1:
                    del w[i]
                else:
                    w.insert(i, new)
            edited.append(np.array((w + fresh[d:])[:n], np.uint64))
        own_flat = np.append(np.concatenate([self.words[k] for k in own]), np.uint64(0))
        own_at = np.arange(len(own)) * n
        out, missed = [], np.ones(trials, np.bool_)
        for r in range(REPEATS):
            steps = np.sort(rng.integers(0, max(2, 2 * n), (DRAWS, sampled)), axis=1)
            tables = [KeyTable(keys, np.array(own)) for keys in cgk_keys(own_flat, own_at, own_at + n, r, steps)]
            out.append((steps, tables))
            left = np.flatnonzero(missed)
            flat, at = np.append(np.concatenate([edited[t] for t in left]), np.uint64(0)), np.arange(len(left)) * n
            for table, keys in zip(tables, cgk_keys(flat, at, at + n, r, steps)):
                trial, item = table.lookup(keys)
                missed[left[trial[item == np.array(picks)[left[trial]]]]] = False
            if d == 0 or missed.mean() <= 1 - recall:
                return out
        raise ValueError(f"items of {n} words with {d} edits: recall {1 - missed.mean():.3f} after {REPEATS} repetitions, {recall} asked")

    def search(self, column) -> list[tuple[int, int, int, int]]:
        """(row, item, distance, end word) for each item in each text of a column, once per pair."""
        if not self.words:
            return []
        words, first = word_hashes(column)
        out: dict[tuple[int, int], tuple[int, int]] = {}
        for n, table in self.short.items():
            starts = np.flatnonzero(wordscan.inside(first, n)) if len(words) >= n else np.empty(0, np.int64)
            at, items = table.lookup(wordscan.hash_runs(words, n)[starts])
            for s, item in zip(starts[at].tolist(), items.tolist()):
                row = int(np.searchsorted(first, s, "right")) - 1
                if (row, item) not in out and (words[s : s + n] == self.words[item]).all():
                    out[row, item] = (0, s + n - int(first[row]))
        triple = wordscan.hash_runs(words, 3)
        at = np.flatnonzero(self.table[(triple >> np.uint64(44)).astype(np.int64)])
        at = at[np.isin(triple[at], self.triples)]
        row = np.searchsorted(first, at, "right") - 1
        inside = at + 3 <= first[row + 1]
        every, rows = at[inside], row[inside]
        known = triple[every]
        for n in self.by_length:
            d, k = self.limit(n), self.needed(n)
            mine = np.isin(known, self.by_triple[n])
            at, row = every[mine], rows[mine]
            if len(at) < k:
                continue
            i = np.flatnonzero((row[k - 1 :] == row[: len(row) - k + 1]) & (at[k - 1 :] - at[: len(at) - k + 1] <= n + d - 3))
            if not len(i):
                continue
            lo = np.maximum(at[i + k - 1] + 3 - (n + d), first[row[i]])
            sizes = at[i] - lo + 1
            starts = np.unique(np.repeat(lo, sizes) + np.arange(int(sizes.sum())) - np.repeat(np.cumsum(sizes) - sizes, sizes))
            own = np.searchsorted(first, starts, "right") - 1
            ends = np.minimum(starts + n, first[own + 1])
            near = compact(words, starts, ends)
            todo: dict[tuple[int, int], set[int]] = {}
            for r, (steps, tables) in enumerate(self.plans[n]):
                for table, keys in zip(tables, cgk_keys(*near, r, steps)):
                    hit, items = table.lookup(keys)
                    for s, o, item in zip(starts[hit].tolist(), own[hit].tolist(), items.tolist()):
                        todo.setdefault((o, item), set()).add(s)
            for (o, item), places in todo.items():
                best, reached = None, -1
                for s in sorted(places):
                    if s + n + d <= reached:
                        continue
                    a = max(int(first[o]), s - d)
                    reached = min(int(first[o + 1]), s + n + 2 * d)
                    found = distance_within(self.words[item], words[a:reached], d)
                    if found and (best is None or found[0] < best[0]):
                        best = (found[0], a - int(first[o]) + found[1])
                if best:
                    out[o, item] = best
        return [(r, i, *v) for (r, i), v in out.items()]


def _indexes(benchmark: DataFrame, item_col: str, text_col: str, block_chars: int, **options):
    """The benchmark's items as indexes of bounded size."""
    rows = benchmark.select(F.col(item_col).alias("i"), F.coalesce(F.col(text_col), F.lit("")).alias("t"))
    total = rows.agg(F.sum(F.length("t"))).first()[0] or 0
    n = math.ceil(total / block_chars) or 1
    for k in range(n):
        part = rows if n == 1 else rows.where(F.pmod(F.xxhash64("i", "t"), F.lit(n)) == k)
        todo = [part.collect()]  # about block_chars characters
        while todo:
            block = todo.pop()
            index = ItemIndex([r["i"] for r in block], [r["t"] for r in block], **options)
            if index.entries > ENTRIES and len(block) > 1:
                todo += [block[: len(block) // 2], block[len(block) // 2 :]]
            else:
                yield index


FOUND = "doc_id long, item_id long, distance int, end_word long"


def find(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text: str = "text", item_col: str = "item_id", item_text: str = "text", block_chars: int = BLOCK_CHARS, **options) -> DataFrame:
    """(doc_id, item_id, distance, end_word): every document that holds an item. No shuffle."""
    spark = docs.sparkSession
    support.ship(spark)
    narrow = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text).alias("text_"))
    out = None
    for made in _indexes(benchmark, item_col, item_text, block_chars, **options):
        index = spark.sparkContext.broadcast(made)

        def run(batches, index=index):
            ix = index.value
            for whole in batches:
                for b in support.sub_batches(whole, "text_"):
                    hits = ix.search(b.column("text_"))
                    ids = b.column("doc_id").to_pylist()
                    yield pa.RecordBatch.from_arrays(
                        [pa.array([ids[r] for r, *_ in hits], pa.int64()), pa.array([ix.ids[i] for _, i, *_ in hits], pa.int64()), pa.array([d for *_, d, _ in hits], pa.int32()), pa.array([e for *_, e in hits], pa.int64())],
                        names=["doc_id", "item_id", "distance", "end_word"],
                    )

        part = narrow.mapInArrow(run, FOUND)
        out = part if out is None else out.unionByName(part)
    return out


def clean(docs: DataFrame, benchmark: DataFrame, text: str = "text", item_col: str = "item_id", item_text: str = "text", block_chars: int = BLOCK_CHARS, **options) -> DataFrame:
    """docs without the rows whose text holds an item; all columns kept, no shuffle."""
    spark = docs.sparkSession
    support.ship(spark)
    for made in _indexes(benchmark, item_col, item_text, block_chars, **options):
        index = spark.sparkContext.broadcast(made)

        def run(batches, index=index):
            for whole in batches:
                for b in support.sub_batches(whole, text):
                    hold = np.ones(b.num_rows, np.bool_)
                    for r, *_ in index.value.search(b.column(text)):
                        hold[r] = False
                    yield b.filter(pa.array(hold))

        docs = docs.mapInArrow(run, T.StructType(docs.schema.fields))
    return docs
