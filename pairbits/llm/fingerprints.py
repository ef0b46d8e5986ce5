"""Document fingerprints by one-permutation MinHash.

Each text's word shingles are hashed once; the hash's top bits name a bin and the bin keeps its
smallest hash.  An empty bin borrows from a full one chosen by that bin's own random ranking of all
bins (optimal densification: the choice is uniform over the full bins and the same for all texts).
The low-order bits of each bin are packed.  The likeness of two fingerprints is the share of equal
bins, corrected for chance agreement of the packed bits, and held in 0..1.

Defined results: a null or blank text has the empty fingerprint; likeness is 1 between two of
them, 0 between one and any other.  A text with fewer words than a shingle is one shingle.  Equal
texts have equal fingerprints.  Texts of any length are read whole; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import support, wordscan

BINS, PACKED_BITS, SHINGLE = 512, 4, 5


class MinHasher:
    def __init__(self, bins: int = BINS, bits: int = PACKED_BITS, shingle: int = SHINGLE, seed: int = 7):
        if bins & (bins - 1) or bits not in (1, 2, 4, 8):
            raise ValueError("bins must be a power of two and bits one of 1, 2, 4, 8")
        self.bins, self.bits, self.shingle = bins, bits, shingle
        # each bin packs its hash in its own way, so that chance agreement is independent between bins
        self._salt = wordscan.mix64(np.arange(1, bins + 1, dtype=np.uint64))
        self._rank = np.random.default_rng(seed).random((bins, bins)).argsort(axis=1).argsort(axis=1).astype(np.int16)

    def _bin(self, hashes: np.ndarray) -> np.ndarray:
        shift = np.uint64(64 - self.bins.bit_length() + 1)
        hs = np.sort(hashes)
        at = (hs >> shift).astype(np.int64)
        lead = np.ones(len(hs), np.bool_)
        np.not_equal(at[1:], at[:-1], out=lead[1:])
        full, low = at[lead], hs[lead]
        if len(full) == self.bins:
            return low
        out = np.empty(self.bins, np.uint64)
        out[full] = low
        gap = np.ones(self.bins, np.bool_)
        gap[full] = False
        gap = np.flatnonzero(gap)
        out[gap] = low[self._rank[np.ix_(gap, full)].argmin(axis=1)]
        return out

    def pack(self, column) -> list[bytes]:
        """Packed fingerprints of a column of texts."""
        raw, offsets = wordscan.text_buffers(column)
        starts, ends, first = wordscan.scan_words(raw, offsets)
        words = wordscan.hash_words(raw, starts, ends)
        runs = wordscan.hash_runs(words, self.shingle)
        out = []
        for a, b in zip(first[:-1].tolist(), first[1:].tolist()):
            if a == b:
                out.append(b"")
                continue
            if b - a < self.shingle:
                own = wordscan.hash_runs(words[a:b], b - a)
            else:
                own = runs[a : b - self.shingle + 1]
            low = (wordscan.mix64(self._bin(own) ^ self._salt) & np.uint64((1 << self.bits) - 1)).astype(np.uint8)
            per = 8 // self.bits
            packed = np.zeros(self.bins // per, np.uint8)
            for i in range(per):
                packed |= low[i::per] << np.uint8(i * self.bits)
            out.append(packed.tobytes())
        return out

    def likeness(self, a: bytes, b: bytes) -> float:
        if not a or not b:
            return float(a == b)
        x = np.frombuffer(a, np.uint8) ^ np.frombuffer(b, np.uint8)
        same, mask = 0, (1 << self.bits) - 1
        for i in range(8 // self.bits):
            same += int(np.count_nonzero((x >> np.uint8(i * self.bits)) & np.uint8(mask) == 0))
        chance = 0.5**self.bits
        return float(min(1.0, max(0.0, (same / self.bins - chance) / (1 - chance))))


def fingerprint(docs: DataFrame, text: str = "text", hasher: MinHasher | None = None, out: str = "fingerprint") -> DataFrame:
    """Adds a hex fingerprint column to docs (all its other columns are kept); streaming, no shuffle."""
    hasher = hasher or MinHasher()
    support.ship(docs.sparkSession)
    schema = T.StructType([f for f in docs.schema.fields if f.name != out] + [T.StructField(out, T.StringType())])
    names = [f.name for f in schema.fields[:-1]]

    def run(batches):
        for whole in batches:
            for b in support.sub_batches(whole, text):
                prints = [x.hex() for x in hasher.pack(b.column(text))]
                yield pa.RecordBatch.from_arrays([*(b.column(n) for n in names), pa.array(prints, pa.string())], names=[*names, out])

    return docs.mapInArrow(run, schema)


def with_next(docs: DataFrame, id_col: str, text: str) -> DataFrame:
    """Rows (block, tail, id, text) such that, sorted by (block, tail, id, text), every row with
    tail = 0 stands right before its successor in ascending id (the last one's is the first).

    Ids are cut into blocks at approximate quantiles (any cut is right); only a block's smallest
    id, one row per block, is sent to the driver.  Text is shuffled once.  A null id comes first."""
    spark = docs.sparkSession
    blocks = 4 * max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))
    key = F.coalesce(F.col(id_col).cast("long"), F.lit(-(1 << 63)))
    ids = docs.select(key.alias("k"))
    cuts = ids.agg(F.percentile_approx("k", [i / blocks for i in range(1, blocks)], 20 * blocks)).first()[0] or []
    edges = np.array(sorted(set(cuts)), np.int64)

    @F.pandas_udf("int")
    def block(k: pd.Series) -> pd.Series:
        return pd.Series(np.searchsorted(edges, k.to_numpy(), "right").astype(np.int32))

    lows = {r[0]: r[1] for r in ids.select(block("k").alias("block"), "k").groupBy("block").agg(F.min("k")).collect()}
    order = sorted(lows)
    before = [(int(lows[b]), int(order[i - 1])) for i, b in enumerate(order)]  # the first row follows the last block
    # one row per block: bounded by the number of blocks, whatever the data
    tails = F.broadcast(spark.createDataFrame(before, "k_ long, prev_ int"))
    spread = docs.select(key.alias("k_"), F.col(id_col).cast("long").alias("id_"), F.col(text).alias("text_"))
    spread = spread.withColumn("own_", block("k_")).join(tails, "k_", "left")
    places = F.array(F.struct(F.col("own_").alias("block_"), F.lit(0).alias("tail_")), F.when(F.col("prev_").isNotNull(), F.struct(F.col("prev_").alias("block_"), F.lit(1).alias("tail_"))))
    return spread.select(F.explode(F.filter(places, lambda x: x.isNotNull())).alias("at_"), "k_", "id_", "text_").select("at_.block_", "at_.tail_", "k_", "id_", "text_")


EDITED = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"


def edit_probe(docs: DataFrame, id_col: str = "doc_id", text: str = "text", hasher: MinHasher | None = None) -> DataFrame:
    """For every text: its fingerprint, that of the text whose last half is replaced by the next
    document's beginning, and the likeness to the edited and to the next text.

    Ties of id are put in the order of their texts; a null text counts as empty."""
    hasher = hasher or MinHasher()
    support.ship(docs.sparkSession)
    rows = with_next(docs, id_col, text)
    rows = rows.repartition("block_").sortWithinPartitions("block_", "tail_", "k_", "text_")

    def flush(held, after):
        """held: (block, tail, id, text, fingerprint) rows; after: the row that follows them."""
        following = held[1:] + [after]
        todo = [(r, f) for r, f in zip(held, following) if not r[1] and f is not None and f[0] == r[0]]
        edited = []
        for r, f in todo:
            half = len(r[3]) // 2
            edited.append(r[3][: len(r[3]) - half] + f[3][:half])
        prints = hasher.pack(pa.array(edited, pa.large_string()))
        return pa.RecordBatch.from_arrays(
            [
                pa.array([r[2] for r, _ in todo], pa.int64()),
                pa.array([len(r[3]) for r, _ in todo], pa.int64()),
                pa.array([hashlib.sha256(e.encode()).hexdigest() for e in edited], pa.string()),
                pa.array([r[4].hex() for r, _ in todo], pa.string()),
                pa.array([p.hex() for p in prints], pa.string()),
                pa.array([hasher.likeness(r[4], p) for (r, _), p in zip(todo, prints)], pa.float64()),
                pa.array([hasher.likeness(r[4], f[4]) for r, f in todo], pa.float64()),
            ],
            names=[c.split()[0] for c in EDITED.split(", ")],
        )

    def run(batches):
        held: list = []
        for whole in batches:
            for b in support.sub_batches(whole, "text_"):
                prints = hasher.pack(b.column("text_"))
                texts = [t or "" for t in b.column("text_").to_pylist()]
                rows = list(zip(b.column("block_").to_pylist(), b.column("tail_").to_pylist(), b.column("id_").to_pylist(), texts, prints))
                if held:
                    yield flush(held, rows[0])
                yield flush(rows[:-1], rows[-1]) if len(rows) > 1 else flush([], None)
                held = rows[-1:]
        if held:
            yield flush(held, None)

    return rows.select("block_", "tail_", "id_", "text_").mapInArrow(run, EDITED)
