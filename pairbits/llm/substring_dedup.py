"""Substring dedup with suffix automata of reference shards.

A window is a fixed number of consecutive words of one document; it repeats if its word sequence also
starts anywhere else.  Every word that a repeating window covers is removed.

1. Anchors.  In each window the k-word run of smallest hash is its anchor, the same in every copy.
   Runs are counted over all documents; a window whose anchor occurs once cannot repeat.
2. Reference.  Windows with a recurring anchor are counted by hash.  Of each recurring window one
   occurrence stands for all (smallest hash of document and block, then position); neighbouring
   ones join to passages.  The passages, each distinct repeated text about once, are cut into shards
   of bounded size, and a generalised suffix automaton of each shard is written as arrays to the
   shared folder, which is how shards are broadcast: workers memory-map them.
3. Streaming.  Stretches of documents go to the shard that can hold them (salted by the shard's load,
   so that a popular one is read by many tasks), run through its automaton, and give matching statistics; where the
   match reaches the window's length, the matched words form a span.  Spans are united per document
   and looked up in a last pass over the texts, so texts are never shuffled.

All counts are hash aggregations with map-side combining; no group of copies is ever gathered.  Rows
of equal id and text, or of no id, may all stand for a window; each task hands on their passages once,
and a shard takes each passage once.

Defined results: null and blank texts have no words and keep nothing; texts shorter than a window
lose nothing; a repeated row makes all its windows repeat; equal ids with different texts are kept
apart; an empty table gives no rows; texts are read whole.
"""

from __future__ import annotations

import hashlib
import os

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import support, wordscan

WINDOW, ANCHOR = 35, 18
SHARD_WINDOWS, SALTS, BLOCK_BITS = 200_000, 8, 16
SALT_WINDOWS, SEEN = 1_000_000, 200_000


class Words:
    """Word hashes of a column of texts."""

    def __init__(self, column):
        raw, offsets = wordscan.text_buffers(column)
        starts, ends, self.first = wordscan.scan_words(raw, offsets)
        self.words = wordscan.hash_words(raw, starts, ends)


class Scan(Words):
    """Words, windows and anchors of a column of texts."""

    def __init__(self, column, window: int = WINDOW, anchor: int = ANCHOR):
        super().__init__(column)
        self.window = window
        self.runs = wordscan.hash_runs(self.words, anchor)
        self.span = window - anchor + 1
        at = np.flatnonzero(wordscan.inside(self.first, window)) if len(self.words) >= window else np.empty(0, np.int64)
        self.at = at  # starts of the windows
        self.anchor = _sliding(self.runs, self.span, np.minimum)[at] if len(at) else np.empty(0, np.uint64)
        self.row = np.searchsorted(self.first, at, "right") - 1

    def anchor_counts(self):
        """Distinct anchor occurrences: one per run that is some window's anchor."""
        if not len(self.at):
            return np.empty(0, np.uint64), np.empty(0, np.int64)
        # a run is an anchor if the largest of the minima of the windows over it is its own hash
        low = np.zeros(len(self.runs) + self.span - 1, np.uint64)
        low[self.at + self.span - 1] = self.anchor
        return np.unique(self.runs[_sliding(low, self.span, np.maximum) == self.runs], return_counts=True)


def _sliding(values: np.ndarray, span: int, pick) -> np.ndarray:
    """pick over each `span` consecutive values, by doubling."""
    width = 1
    while width * 2 <= span:
        values = pick(values[: len(values) - width], values[width:])
        width *= 2
    if width < span:
        values = pick(values[: len(values) - (span - width)], values[span - width :])
    return values


def rank_of(ids: np.ndarray, row: np.ndarray, position: np.ndarray) -> np.ndarray:
    """Sortable name of an occurrence: 31 hash bits of its document and block, then its position."""
    doc = wordscan.mix64(ids[row].astype(np.int64).view(np.uint64) ^ wordscan.mix64((position >> BLOCK_BITS).astype(np.uint64) + np.uint64(77)))
    return ((doc >> np.uint64(33)).astype(np.int64) << 32) | (position & 0xFFFFFFFF)


def shard_of(rank: np.ndarray, shards: int) -> np.ndarray:
    return ((rank >> 32) % shards).astype(np.int64)


class Automaton:
    """Generalised suffix automaton over word hashes, as arrays: sorted transition keys
    (state << 32 | symbol), their targets, suffix links and lengths; symbols number the sorted
    vocabulary."""

    def __init__(self, vocab, keys, targets, link, length):
        self.vocab, self.keys, self.targets, self.link, self.length = vocab, keys, targets, link, length

    @classmethod
    def build(cls, passages: list[np.ndarray]) -> "Automaton":
        flat = np.concatenate(passages) if passages else np.empty(0, np.uint64)
        vocab, ids = np.unique(flat, return_inverse=True)
        step: list[dict[int, int]] = [{}]
        link, length = [-1], [0]
        at = 0
        for p in passages:
            last = 0
            for c in ids[at : at + len(p)].tolist():
                have = step[last].get(c)
                if have is not None and length[have] == length[last] + 1:
                    last = have
                    continue
                if have is not None:
                    last = cls._clone(step, link, length, last, c, have)
                    continue
                now = len(step)
                step.append({})
                link.append(0)
                length.append(length[last] + 1)
                q = last
                while q >= 0 and c not in step[q]:
                    step[q][c] = now
                    q = link[q]
                if q >= 0:
                    t = step[q][c]
                    link[now] = t if length[t] == length[q] + 1 else cls._clone(step, link, length, q, c, t)
                last = now
            at += len(p)
        keys = np.fromiter((s << 32 | c for s, d in enumerate(step) for c in d), np.uint64)
        targets = np.fromiter((t for d in step for t in d.values()), np.int64, len(keys))
        order = np.argsort(keys)
        return cls(vocab, keys[order], targets[order], np.array(link, np.int64), np.array(length, np.int64))

    @staticmethod
    def _clone(step, link, length, q, c, t):
        twin = len(step)
        step.append(dict(step[t]))
        link.append(link[t])
        length.append(length[q] + 1)
        link[t] = twin
        while q >= 0 and step[q].get(c) == t:
            step[q][c] = twin
            q = link[q]
        return twin

    def save(self, folder: str) -> None:
        os.makedirs(folder, exist_ok=True)
        for k in ("vocab", "keys", "targets", "link", "length"):
            support.atomic_save(f"{folder}/{k}.npy", getattr(self, k))

    @classmethod
    def load(cls, folder: str) -> "Automaton":
        return cls(*(np.load(f"{folder}/{k}.npy", mmap_mode="r") for k in ("vocab", "keys", "targets", "link", "length")))

    def _next(self, state: np.ndarray, symbol: np.ndarray) -> np.ndarray:
        key = (state.astype(np.uint64) << np.uint64(32)) | symbol.astype(np.uint64)
        at = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
        return np.where((self.keys[at] == key) & (symbol >= 0), self.targets[at], -1)

    def matches(self, flat: np.ndarray, starts: np.ndarray, sizes: np.ndarray) -> np.ndarray:
        """Matching statistics of many stretches flat[s : s + n] at once: for each word, the length of
        the longest suffix up to it that occurs in the shard."""
        out = np.zeros(len(flat), np.int64)
        if not len(self.keys) or not len(flat):
            return out
        at = np.minimum(np.searchsorted(self.vocab, flat), len(self.vocab) - 1)
        symbols = np.where(self.vocab[at] == flat, at, -1)
        order = np.argsort(-sizes, kind="stable")
        starts, sizes = starts[order], sizes[order]
        state, length = np.zeros(len(starts), np.int64), np.zeros(len(starts), np.int64)
        for t in range(int(sizes[0])):
            live = int(np.searchsorted(-sizes, -t, "left"))  # stretches with more than t words
            c = symbols[starts[:live] + t]
            to = self._next(state[:live], c)
            lost = np.flatnonzero(to < 0)
            while len(lost):
                up = self.link[state[lost]]
                dead = (up < 0) | (c[lost] < 0)
                state[lost[dead]], length[lost[dead]] = 0, 0
                lost, up = lost[~dead], up[~dead]
                state[lost], length[lost] = up, self.length[up]
                got = self._next(up, c[lost])
                to[lost] = got
                lost = lost[got < 0]
            ok = to >= 0
            state[:live][ok] = to[ok]
            length[:live][ok] += 1
            out[starts[:live] + t] = length[:live]
        return out


def _candidates(scan: Scan, anchors: support.HashStore) -> np.ndarray:
    """Indexes (into scan.at) of the windows whose anchor recurs."""
    if not len(scan.at):
        return np.empty(0, np.int64)
    lead = np.ones(len(scan.at), np.bool_)
    lead[1:] = scan.anchor[1:] != scan.anchor[:-1]
    known, _ = anchors.probe(scan.anchor[lead])
    return np.flatnonzero(known[np.cumsum(lead) - 1])


def _window_hashes(scan: Scan, at: np.ndarray) -> np.ndarray:
    if not len(at):
        return np.empty(0, np.uint64)
    return wordscan.hash_runs(scan.words, scan.window)[at]


def _stretches(at: np.ndarray, group: np.ndarray, window: int):
    """Runs of neighbouring windows of one group: (first word, word count, first index)."""
    lead = np.ones(len(at), np.bool_)
    lead[1:] = (at[1:] != at[:-1] + 1) | (group[1:] != group[:-1])
    begin = np.flatnonzero(lead)
    n = np.diff(np.append(begin, len(at)))
    return at[begin], n + window - 1, begin


SPANS = "doc_id long, print_ long, spans_ array<long>"


def _print(scan: Words) -> np.ndarray:
    """A fingerprint of each text (its bytes' word hashes in order), to keep equal ids apart."""
    out = np.zeros(len(scan.first) - 1, np.uint64)
    weights = wordscan.mix64(np.arange(len(scan.words), dtype=np.uint64) - scan.first[:-1].astype(np.uint64)[np.repeat(np.arange(len(out)), np.diff(scan.first))]) if len(scan.words) else None
    if weights is not None:
        sizes = np.diff(scan.first)
        full = np.flatnonzero(sizes)
        out[full] = np.add.reduceat(scan.words * weights, scan.first[:-1][full])
    return wordscan.mix64(out).view(np.int64)


def repeated_spans(docs: DataFrame, id_col: str = "doc_id", text: str = "text", window: int = WINDOW, anchor: int = ANCHOR, shard_windows: int = SHARD_WINDOWS) -> DataFrame:
    """(doc_id, print_, spans_): for documents with removable words, flat [from, to) word bounds,
    in any order and possibly overlapping; print_ tells texts of equal id apart."""
    spark = docs.sparkSession
    support.ship(spark)
    narrow = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text).alias("text_"))

    def counted(batches):
        for whole in batches:
            for b in support.sub_batches(whole, "text_"):
                keys, n = Scan(b.column("text_"), window, anchor).anchor_counts()
                yield pa.RecordBatch.from_arrays([pa.array(keys.view(np.int64)), pa.array(n)], names=["key", "n"])

    anchors = narrow.select("text_").mapInArrow(counted, "key long, n long").groupBy("key").agg(F.sum("n").alias("n")).where("n > 1").select("key")
    anchors = support.checkpointed(anchors, "anchors")
    anchor_store = support.build_store(anchors, "anchor-store", "key", {}, anchors.count())

    def windows(batches):
        for whole in batches:
            for b in support.sub_batches(whole, "text_"):
                scan = Scan(b.column("text_"), window, anchor)
                c = _candidates(scan, anchor_store)
                ids = b.column("doc_id").fill_null(0).to_numpy()
                at, row = scan.at[c], scan.row[c]
                hashes = _window_hashes(scan, at)
                rank = rank_of(ids, row, at - scan.first[row])
                order = np.lexsort((rank, hashes))
                hashes, rank = hashes[order], rank[order]
                lead = np.flatnonzero(np.concatenate(([True], hashes[1:] != hashes[:-1]))) if len(hashes) else np.empty(0, np.int64)
                n = np.diff(np.append(lead, len(hashes)))
                yield pa.RecordBatch.from_arrays([pa.array(hashes[lead].view(np.int64)), pa.array(rank[lead]), pa.array(n.astype(np.int32))], names=["key", "rank", "n"])

    repeats = narrow.mapInArrow(windows, "key long, rank long, n int").groupBy("key").agg(F.min("rank").alias("rank"), F.sum("n").alias("n")).where("n > 1")
    repeats = support.checkpointed(repeats, "windows")
    total = repeats.count()
    window_store = support.build_store(repeats.select("key", "rank"), "window-store", "key", {"rank": "int64"}, total)
    shards = max(1, -(-total // shard_windows))
    loads = repeats.groupBy((F.shiftright("rank", 32) % F.lit(shards)).alias("shard")).agg(F.sum("n").alias("load"))
    # shards of more than SALTS times SALT_WINDOWS occurrences: one number each, few by definition
    popular = {r[0]: -(-r[1] // SALT_WINDOWS) for r in loads.where(F.col("load") > SALTS * SALT_WINDOWS).collect()}
    folder = support.mounted(support.shared_dir(spark, "automata"))

    def found(b):
        """The scan of a batch and, of its recurring windows, start, row, rank of the occurrence that
        stands for it, own rank."""
        scan = Scan(b.column("text_"), window, anchor)
        c = _candidates(scan, anchor_store)
        known, values = window_store.probe(_window_hashes(scan, scan.at[c]))
        c = c[known]
        ids = b.column("doc_id").fill_null(0).to_numpy()
        at, row = scan.at[c], scan.row[c]
        return scan, at, row, values["rank"][known].astype(np.int64), rank_of(ids, row, at - scan.first[row])

    def words_of(scan, begin, sizes):
        flat = np.repeat(begin - np.concatenate(([0], np.cumsum(sizes)[:-1])), sizes) + np.arange(int(sizes.sum()))
        offsets = np.concatenate(([0], np.cumsum(sizes))).astype(np.int32)
        return pa.ListArray.from_arrays(pa.array(offsets), pa.array(scan.words[flat].view(np.int64)))

    def passages(batches):
        seen: set[int] = set()
        for whole in batches:
            for b in support.sub_batches(whole, "text_"):
                scan, at, row, rank, own = found(b)
                mine = rank == own
                at, rank = at[mine], rank[mine]
                begin, sizes, lead = _stretches(at, rank >> 32, window)
                name = wordscan.mix64(rank[lead].view(np.uint64) ^ wordscan.mix64(sizes.astype(np.uint64) ^ scan.words[begin])).view(np.int64)
                new = np.array([not (x in seen or seen.add(x)) for x in name.tolist()], np.bool_)
                if len(seen) > SEEN:
                    seen.clear()
                yield pa.RecordBatch.from_arrays([pa.array(shard_of(rank[lead[new]], shards)), pa.array(name[new]), words_of(scan, begin[new], sizes[new])], names=["shard", "name", "words"])

    def construct(batches):
        held: list[np.ndarray] = []
        now, last, done = None, None, 0

        def close():
            Automaton.build(held).save(f"{folder}/{now:08d}")

        for b in batches:
            for s, name, words in zip(b.column("shard").to_pylist(), b.column("name").to_pylist(), b.column("words")):
                if s != now:
                    if held:
                        close()
                        done += 1
                    held, now, last = [], s, None
                if name != last:
                    held.append(words.values.to_numpy(zero_copy_only=False).view(np.uint64))
                last = name
        if held:
            close()
            done += 1
        yield pa.RecordBatch.from_arrays([pa.array([done], pa.int64())], names=["done"])

    reference = narrow.mapInArrow(passages, "shard long, name long, words array<long>")
    reference.repartition(shards, "shard").sortWithinPartitions("shard", "name").mapInArrow(construct, "done long").agg(F.sum("done")).collect()

    def stretches(batches):
        for whole in batches:
            for b in support.sub_batches(whole, "text_"):
                scan, at, row, rank, _ = found(b)
                shard = shard_of(rank, shards)
                begin, sizes, lead = _stretches(at, shard, window)
                r = row[lead]
                prints = _print(scan)
                ids = b.column("doc_id").take(pa.array(r))
                mixed = wordscan.mix64(prints[r].view(np.uint64) + begin.astype(np.uint64)) >> np.uint64(2)
                salt = (mixed % np.array([popular.get(x, SALTS) for x in shard[lead].tolist()], np.uint64)).astype(np.int64)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(shard[lead]), pa.array(salt), ids, pa.array(prints[r]), pa.array(begin - scan.first[r]), words_of(scan, begin, sizes)],
                    names=["shard", "salt", "doc_id", "print_", "begin", "words"],
                )

    def stream(batches):
        now, automaton = None, None
        for b in batches:
            shard = b.column("shard").to_numpy()
            words = b.column("words")
            flat = words.flatten().to_numpy(zero_copy_only=False).view(np.uint64)
            offsets = np.concatenate(([0], np.cumsum(np.asarray(pc.list_value_length(words), np.int64))))
            begin = b.column("begin").to_numpy()
            spans: list[list[int]] = [[] for _ in range(b.num_rows)]
            cut = np.flatnonzero(np.diff(shard)) + 1
            for lo, hi in zip([0, *cut.tolist()], [*cut.tolist(), len(shard)]):
                if lo == hi:
                    continue
                if shard[lo] != now:
                    now = shard[lo]
                    automaton = Automaton.load(f"{folder}/{now:08d}")
                part = flat[offsets[lo] : offsets[hi]]
                length = automaton.matches(part, offsets[lo:hi] - offsets[lo], np.diff(offsets[lo : hi + 1]))
                long = np.flatnonzero(length >= window)
                row = np.searchsorted(offsets[lo : hi + 1] - offsets[lo], long, "right") - 1
                # spans of one row whose ends are neighbours and whose starts do not move away are one
                lead = np.ones(len(long), np.bool_)
                lead[1:] = (long[1:] != long[:-1] + 1) | (row[1:] != row[:-1])
                first = np.flatnonzero(lead)
                last = np.append(first[1:], len(long)) - 1
                for f, l in zip(first.tolist(), last.tolist()):
                    r = int(row[f])
                    base = int(begin[lo + r]) - int(offsets[lo + r] - offsets[lo])
                    low = min(int(long[f]) - int(length[long[f]]) + 1, int((long[f : l + 1] - length[long[f : l + 1]]).min()) + 1)
                    spans[lo + r] += [base + low, base + int(long[l]) + 1]
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("print_"), pa.array(spans, pa.list_(pa.int64()))], names=["doc_id", "print_", "spans_"])

    moved = narrow.mapInArrow(stretches, "shard long, salt long, doc_id long, print_ long, begin long, words array<long>")
    moved = moved.repartition("shard", "salt").sortWithinPartitions("shard").drop("salt")
    return moved.mapInArrow(stream, SPANS)


def _kept(scan: Words, r: int, spans) -> np.ndarray:
    lo, hi = int(scan.first[r]), int(scan.first[r + 1])
    keep = np.ones(hi - lo, np.bool_)
    if spans is not None and len(spans):
        edge = np.zeros(hi - lo + 1, np.int64)
        np.add.at(edge, spans[0::2], 1)
        np.add.at(edge, spans[1::2], -1)
        keep = np.cumsum(edge[:-1]) == 0
    return keep


class SpanStore:
    """Spans by document, memory-mapped: sorted document keys, a second hash that confirms a hit, and
    offsets into one flat array, per file of keys with equal top bits."""

    def __init__(self, folder: str, bits: int):
        self.store = support.HashStore(folder, bits, ("check", "begin", "size"))

    @staticmethod
    def keys(doc_id: np.ndarray, prints: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        ids, p = doc_id.astype(np.int64).view(np.uint64), prints.astype(np.int64).view(np.uint64)
        return wordscan.mix64(p ^ wordscan.mix64(ids + np.uint64(1))), wordscan.mix64(wordscan.mix64(p + np.uint64(5)) + ids)

    def write(self, part: int, keys, check, spans: list) -> None:
        sizes = np.array([len(x) for x in spans], np.int64)
        support.atomic_save(self.store.file(part, "flat"), np.array([v for x in spans for v in x], np.int64))
        self.store.write(part, keys, check=check, begin=np.cumsum(sizes) - sizes, size=sizes)

    def spans(self, doc_id: np.ndarray, prints: np.ndarray) -> list:
        """Per document its flat [from, to) bounds, or None."""
        keys, check = self.keys(doc_id, prints)
        found, v = self.store.probe(keys)
        out: list = [None] * len(keys)
        parts = self.store.part_of(keys)
        flats: dict[int, np.ndarray] = {}  # a file is opened once for a batch
        for i in np.flatnonzero(found & (v["check"].astype(np.uint64) == check)).tolist():
            p = int(parts[i])
            if p not in flats:
                flats[p] = np.load(self.store.file(p, "flat"), mmap_mode="r")
            out[i] = np.array(flats[p][int(v["begin"][i]) : int(v["begin"][i] + v["size"][i])])
        return out


def span_store(spans: DataFrame) -> SpanStore:
    """Unites the spans of each document and writes them for the last pass, so that no text is
    shuffled."""
    spark = spans.sparkSession
    united = support.checkpointed(spans.where(F.size("spans_") > 0).groupBy("doc_id", "print_").agg(F.flatten(F.collect_set("spans_")).alias("spans_")), "spans")
    store = SpanStore(support.mounted(support.shared_dir(spark, "span-store")), support.bits_for(united.count(), 200_000))
    bits = store.store.bits

    def keyed(batches):
        for b in batches:
            keys, check = SpanStore.keys(b.column("doc_id").fill_null(0).to_numpy(), b.column("print_").to_numpy())
            part = store.store.part_of(keys)
            yield pa.RecordBatch.from_arrays([pa.array(part), pa.array(keys.view(np.int64)), pa.array(check.view(np.int64)), b.column("spans_")], names=["part", "key", "check", "spans_"])

    def save(batches):
        held: dict[int, list] = {}
        for b in batches:
            for p, k, c, x in zip(b.column("part").to_pylist(), b.column("key").to_pylist(), b.column("check").to_pylist(), b.column("spans_").to_pylist()):
                held.setdefault(p, []).append((k, c, x))
        for p, rows in held.items():
            store.write(p, np.array([r[0] for r in rows], np.int64).view(np.uint64), np.array([r[1] for r in rows], np.int64).view(np.uint64), [r[2] for r in rows])
        yield pa.RecordBatch.from_arrays([pa.array(list(held), pa.int64())], names=["part"])

    rows = united.mapInArrow(keyed, "part long, key long, check long, spans_ array<long>")
    store.store.parts = support.written(rows.repartition(1 << bits, "part").mapInArrow(save, "part long"), 1 << bits)
    return store


def remove(docs: DataFrame, id_col: str = "doc_id", text: str = "text", **options) -> DataFrame:
    """docs with the repeated words taken out of their texts: rows without any keep their text as it
    is, others get their kept words joined by one space. Other columns stay, whatever their names."""
    names = docs.columns
    inner = docs.toDF(*[f"c{i}" for i in range(len(names))])
    own, id_ = f"c{names.index(text)}", f"c{names.index(id_col)}"
    store = span_store(repeated_spans(inner, id_, own, **options))
    schema = T.StructType(inner.schema.fields)

    def run(batches):
        for whole in batches:
            for b in support.sub_batches(whole, own):
                texts = b.column(own).to_pylist()
                words = Words(b.column(own))
                for r, s in enumerate(store.spans(b.column(id_).cast(pa.int64()).fill_null(0).to_numpy(), _print(words))):
                    if s is not None:
                        keep = _kept(words, r, s).tolist()
                        texts[r] = b" ".join(w for w, k in zip(texts[r].encode().split(), keep) if k).decode()
                yield pa.RecordBatch.from_arrays([pa.array(texts, pa.string()) if n == own else b.column(n) for n in schema.names], names=schema.names)

    return inner.mapInArrow(run, schema).toDF(*names)


DIGEST = "doc_id long, n_words long, n_removed long, kept_sha256 string"


def digest(docs: DataFrame, id_col: str = "doc_id", text: str = "text", **options) -> DataFrame:
    """Per row: words, removed words, and the digest of the kept words joined by one space."""
    narrow = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text).alias("text_"))
    store = span_store(repeated_spans(narrow, "doc_id", "text_", **options))

    def run(batches):
        for whole in batches:
            for b in support.sub_batches(whole, "text_"):
                words = Words(b.column("text_"))
                total, gone, digests = [], [], []
                spans = store.spans(b.column("doc_id").fill_null(0).to_numpy(), _print(words))
                for r, (t, s) in enumerate(zip(b.column("text_").to_pylist(), spans)):
                    own = (t or "").encode().split()
                    total.append(len(own))
                    if s is not None:
                        own = [w for w, k in zip(own, _kept(words, r, s).tolist()) if k]
                    gone.append(total[-1] - len(own))
                    digests.append(hashlib.sha256(b" ".join(own)).hexdigest())
                yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(total, pa.int64()), pa.array(gone, pa.int64()), pa.array(digests, pa.string())], names=["doc_id", "n_words", "n_removed", "kept_sha256"])

    return narrow.mapInArrow(run, DIGEST)
