"""What the text operators share: the shared folder, shipping the package to workers, batching,
and stores of sorted hash arrays that workers memory-map.

Folders.  Files that executors write for one another go to the folder of ``spark.checkpoint.dir``,
which has to be mounted on driver and executors alike (``file:`` or a bare path).  Where the setting
is absent, a local session (tests) gets a folder of its own and any other raises.  Each file is
written under a temporary name and renamed, so a retried task leaves the same file.  Stores know which
files were written, and a probe of one that is lost raises.  `clean` deletes all that a session has
written; call it when its results are stored elsewhere.
"""

from __future__ import annotations

import ctypes
import os
import tempfile
import uuid
import zipfile
from collections.abc import Callable, Iterator
from pathlib import Path
from urllib.parse import urlparse

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

SUB_BATCH_BYTES = 2 << 20
BLOCK = 1 << 15  # keys looked up at once, so that their arrays stay in the cache


def shared_dir(spark: SparkSession, name: str) -> str:
    """A fresh folder (as URI) below spark.checkpoint.dir."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir has to name a folder that driver and executors share")
        root = "file://" + tempfile.mkdtemp(prefix="pairbits-")
        spark.conf.set("spark.checkpoint.dir", root)
    if spark.sparkContext._jsc.sc().getCheckpointDir().isEmpty():
        spark.sparkContext.setCheckpointDir(root)
    path = f"{root.rstrip('/')}/{name}-{uuid.uuid4().hex[:12]}"
    _made.append(path)
    return path


_made: list[str] = []


def made() -> list[str]:
    """The folders that shared_dir has named so far, but for those deleted."""
    return list(_made)


def clean(spark: SparkSession, names: list[str] | None = None) -> int:
    """Deletes the folders that shared_dir has named so far, or these of them, and returns their number.
    Frames that still read them fail afterwards."""
    jvm = spark.sparkContext._jvm
    n = 0
    for name in made() if names is None else names:
        _made.remove(name)
        for path in (name, name + ".parquet"):
            place = jvm.org.apache.hadoop.fs.Path(path)
            n += bool(place.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(place, True))
    return n


def mounted(uri: str) -> str:
    """The local path of a shared folder; it has to be on a file system mounted everywhere."""
    u = urlparse(uri)
    if u.scheme not in ("", "file"):
        raise ValueError(f"memory-mapped stores need a mounted spark.checkpoint.dir, not {uri}")
    os.makedirs(u.path, exist_ok=True)
    return u.path


def ship(spark: SparkSession) -> None:
    """Makes this package importable in Python workers, once per context."""
    sc = spark.sparkContext
    if getattr(sc, "_pairbits_shipped", False):
        return
    top = Path(__file__).resolve().parent.parent
    out = Path(tempfile.mkdtemp(prefix="pairbits-zip-")) / "pairbits_package.zip"
    with zipfile.ZipFile(out, "w") as z:
        for p in sorted(top.rglob("*.py")):
            z.write(p, str(p.relative_to(top.parent)))
    sc.addPyFile(str(out))
    sc._pairbits_shipped = True


def checkpointed(df: DataFrame, name: str) -> DataFrame:
    """Cuts lineage: writes df to the shared folder as Parquet and reads it back."""
    spark = df.sparkSession
    path = f"{shared_dir(spark, name)}.parquet"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def sub_batches(batch: pa.RecordBatch, column: str, limit: int = SUB_BATCH_BYTES) -> Iterator[pa.RecordBatch]:
    """Cuts a batch so that each piece has at most `limit` bytes in one string column (a longer
    single text stands alone)."""
    n = batch.num_rows
    if n == 0:
        return
    sizes = np.asarray(pc.fill_null(pc.binary_length(batch.column(column)), 0), np.int64)
    total = np.cumsum(sizes)
    i = 0
    while i < n:
        base = total[i - 1] if i else 0
        j = max(i + 1, int(np.searchsorted(total, base + limit, "right")))
        yield batch.slice(i, j - i)
        i = j


#: What a Python worker keeps from one task to the next, by its operator: how it is let go.
KEPT: dict[str, Callable[[], None]] = {}


def trim() -> None:
    """Gives memory that is free in this process back to the system."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):  # not glibc
        pass


def let_go(operator: str) -> None:
    """Lets go what all other operators keep in this process."""
    for name, clear in KEPT.items():
        if name != operator:
            clear()
    trim()


def lean(run: Callable, operator: str = "") -> Callable:
    """run, a function over batches, in a worker that other operators' tasks ran in before: what they
    keep there is let go first, and free memory given back before and after."""

    def alone(batches):
        let_go(operator)  # the worker's own, as functions of modules are sent by name
        yield from run(batches)
        trim()

    return alone


def atomic_save(path: str, array: np.ndarray) -> None:
    tmp = f"{path}.{uuid.uuid4().hex}.tmp"
    with open(tmp, "wb") as f:
        np.save(f, array)
    os.replace(tmp, path)


def atomic_join(path: str, files: list[str], n: int) -> None:
    """Saves arrays of n entries in all one after the other; one is held at a time."""
    tmp = f"{path}.{uuid.uuid4().hex}.tmp"
    with open(tmp, "wb") as f:
        for k, file in enumerate(files):
            own = np.load(file)
            if not k:
                np.lib.format.write_array_header_1_0(f, {"descr": np.lib.format.dtype_to_descr(own.dtype), "fortran_order": False, "shape": (n,)})
            f.write(own.tobytes())
    os.replace(tmp, path)


def words_column(text: Column) -> Column:
    """Words of a text, as wordscan has them, with built-in functions."""
    return F.filter(F.split(F.coalesce(text, F.lit("")), "[\\x20\\x09-\\x0D]+"), lambda w: w != "")


def order_of(keys: np.ndarray) -> np.ndarray:
    """Stable order of unsigned 64-bit keys. Sorting values is several times faster than sorting indices,
    so the keys' leading bits are sorted with the index behind them; where bits did not fit, the nearly
    sorted rest is put right."""
    n = len(keys)
    if n < 2:
        return np.arange(n)
    index = np.uint64((n - 1).bit_length())
    mask = (np.uint64(1) << index) - np.uint64(1)
    packed = keys - keys.min()
    spare = 64 - int(packed.max()).bit_length()
    if spare == 64:
        return np.arange(n)
    packed <<= np.uint64(spare)
    packed &= ~mask
    packed |= np.arange(n, dtype=np.uint64)
    packed.sort()
    packed &= mask
    order = packed.view(np.int64)
    if spare < int(index):
        placed = keys[order]
        if (placed[1:] < placed[:-1]).any():
            order = order[np.argsort(placed, kind="stable")]
    return order


def distinct(keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(sorted distinct keys, which of them each key is)."""
    if not len(keys):
        return keys, np.zeros(0, np.int64)
    order = order_of(keys)
    placed = keys[order]
    lead = np.concatenate(([True], placed[1:] != placed[:-1]))
    back = np.empty(len(keys), np.int64)
    back[order] = np.cumsum(lead) - 1
    return placed[lead], back


def signed(a: np.ndarray) -> np.ndarray:
    return a.view(np.int64)


class _Files:
    """Arrays of a store, cut by the keys' top bits into files below one folder. parts: which of them
    were written (None: not known yet)."""

    def __init__(self, folder: str, bits: int, values: tuple[str, ...], whats: tuple[str, ...], parts: np.ndarray | None = None):
        self.folder, self.bits, self.values, self.whats, self.parts, self._maps = folder, bits, values, whats, parts, {}

    def __getstate__(self):
        return {**self.__dict__, "_maps": {}}

    def file(self, part: int, what: str) -> str:
        return f"{self.folder}/{part:06d}.{what}.npy"

    def _open(self, part: int):
        if part not in self._maps:
            if len(self._maps) > 256:
                self._maps.clear()
            if self.parts is not None and not self.parts[part]:
                self._maps[part] = None
            else:
                # as plain arrays over the maps: slices of memmap objects are slow
                self._maps[part] = {k: np.asarray(np.load(self.file(part, k), mmap_mode="r")) for k in self.whats}
        return self._maps[part]

    def part_of(self, keys: np.ndarray) -> np.ndarray:
        return (keys >> np.uint64(64 - self.bits)).astype(np.int64) if self.bits else np.zeros(len(keys), np.int64)

    def _pieces(self, keys: np.ndarray):
        """(arrays, from, to) for sorted keys, file by file; files without keys are left out."""
        if not len(keys):
            return
        parts = self.part_of(keys)
        cuts = np.flatnonzero(np.diff(parts)) + 1
        for lo, hi in zip([0, *cuts.tolist()], [*cuts.tolist(), len(keys)]):
            m = self._open(int(parts[lo]))
            if m is not None:
                yield m, lo, hi

    def probe_sorted(self, uniq: np.ndarray) -> tuple[np.ndarray, dict[str, np.ndarray]]:
        """For sorted keys: which are present, and their values (0 where absent)."""
        found = np.zeros(len(uniq), np.bool_)
        out: dict[str, np.ndarray] = {}
        for m, lo, hi in self._pieces(uniq):
            hit, at = self._find(m, uniq[lo:hi])
            found[lo:hi] = hit
            for k in self.values:
                if k not in out:
                    out[k] = np.zeros(len(uniq), m[k].dtype)
                out[k][lo:hi][hit] = m[k][at[hit]]
        for k in self.values:
            out.setdefault(k, np.zeros(len(uniq), np.int64))
        return found, out


class HashStore(_Files):
    """Sorted arrays of 64-bit keys with values; probed by vectorised binary search over memory maps."""

    def __init__(self, folder: str, bits: int, values: tuple[str, ...], parts: np.ndarray | None = None):
        super().__init__(folder, bits, values, ("key", *values), parts)

    def write(self, part: int, keys: np.ndarray, **values: np.ndarray) -> None:
        order = order_of(keys)
        for k in self.values:
            atomic_save(self.file(part, k), values[k][order])
        atomic_save(self.file(part, "key"), keys[order])

    def _find(self, m, keys):
        if not len(m["key"]):
            return np.zeros(len(keys), np.bool_), np.zeros(len(keys), np.int64)
        at = np.searchsorted(m["key"], keys)
        at[at == len(m["key"])] = 0
        return m["key"][at] == keys, at

    def probe(self, keys: np.ndarray) -> tuple[np.ndarray, dict[str, np.ndarray]]:
        """For keys in any order: which are present, and their values (0 where absent)."""
        uniq, back = np.unique(keys, return_inverse=True)
        found, out = self.probe_sorted(uniq)
        return found[back], {k: v[back] for k, v in out.items()}

    def has(self, keys: np.ndarray) -> np.ndarray:
        """Which keys, in any order, are present."""
        if not self.bits and len(keys):
            m = self._open(0)
            return np.zeros(len(keys), np.bool_) if m is None else self._find(m, keys)[0]
        return self.probe(keys)[0]


class CompactStore(_Files):
    """As HashStore, in four bytes a key: inside a file the next bits lead to a bucket of some 32 keys,
    of which 32 more bits are kept. An absent key is taken for a present one about once in 10^8. keys: how
    many a file is expected to have (its buckets grow and shrink with their number)."""

    def __init__(self, folder: str, bits: int, values: tuple[str, ...], parts: np.ndarray | None = None, keys: int = 1):
        super().__init__(folder, bits, values, ("low", "bucket", *values), parts)
        self.more = bits_for(keys, 32)

    def write(self, part: int, keys: np.ndarray, **values: np.ndarray) -> None:
        order = order_of(keys)
        bucket, low = self._cut(keys[order], self.more)
        for k in self.values:
            atomic_save(self.file(part, k), values[k][order])
        atomic_save(self.file(part, "bucket"), np.searchsorted(bucket, np.arange((1 << self.more) + 1)).astype(np.uint32))
        atomic_save(self.file(part, "low"), low)

    def gathered(self, bits: int) -> "CompactStore":
        """The store with files cut by fewer bits (written by `gather`)."""
        out = CompactStore(f"{self.folder}/gathered", bits, self.values)
        out.more = self.more + self.bits - bits
        return out

    def gather(self, to: "CompactStore", part: int) -> None:
        """Writes one file of `to` from those of this store, which are deleted: keys are sorted across
        files, so arrays follow one another. Run again, it leaves the same files."""
        each = 1 << (self.bits - to.bits)
        mine = [i for i in range(part * each, (part + 1) * each) if self.parts is None or self.parts[i]]
        if not os.path.exists(to.file(part, "low")):
            first, edges, one = 0, [np.zeros(1, np.int64)], 1 << self.more
            for i in range(part * each, (part + 1) * each):
                own = np.load(self.file(i, "bucket"))[1:].astype(np.int64) if i in mine else np.zeros(one, np.int64)
                edges.append(own + first)
                first += int(own[-1])
            atomic_save(to.file(part, "bucket"), np.concatenate(edges).astype(np.uint32))
            for what in (*self.values, "low"):  # the last one tells that all are there
                atomic_join(to.file(part, what), [self.file(i, what) for i in mine], first)
        for i in mine:
            for what in self.whats:
                if os.path.exists(self.file(i, what)):
                    os.remove(self.file(i, what))

    def _cut(self, keys: np.ndarray, more: int) -> tuple[np.ndarray, np.ndarray]:
        """(bucket, 32 bits behind it)."""
        rest = keys << np.uint64(self.bits) if self.bits else keys
        bucket = rest >> np.uint64(64 - more) if more else np.zeros(len(keys), np.uint64)
        return bucket.astype(np.int64), ((rest << np.uint64(more)) >> np.uint64(32)).astype(np.uint32)

    def _find(self, m, keys):
        low, edges = m["low"], m["bucket"]
        if not len(low):
            return np.zeros(len(keys), np.bool_), np.zeros(len(keys), np.int64)
        found, at = np.empty(len(keys), np.bool_), np.empty(len(keys), np.int64)
        more = (len(edges) - 1).bit_length() - 1
        for i in range(0, len(keys), BLOCK):
            found[i : i + BLOCK], at[i : i + BLOCK] = self._first(low, edges, *self._cut(keys[i : i + BLOCK], more))
        return found, at

    @staticmethod
    def _first(low, edges, bucket, want):
        """The first key of each bucket that is not less."""
        lo, end = edges[bucket].astype(np.int64), edges[bucket + 1].astype(np.int64)
        step = (1 << int((end - lo).max()).bit_length()) >> 1
        while step:
            past = lo + step
            less = low.take(past - 1, mode="clip") < want
            less &= past <= end
            lo += less * step
            step >>= 1
        at = np.minimum(lo, len(low) - 1)
        return (lo < end) & (low[at] == want), at


def bits_for(rows: int, per_file: int = 2_000_000) -> int:
    """Top bits that cut `rows` keys into files of about `per_file`."""
    return max(0, int(np.ceil(np.log2(max(1, rows) / per_file))))


def build_store(df: DataFrame, name: str, key: str, values: dict[str, str], rows: int) -> HashStore:
    """Writes a store from a frame with a unique long key: one shuffle by the keys' top bits.
    values: column -> NumPy type."""
    spark = df.sparkSession
    ship(spark)
    bits = bits_for(rows)
    store = HashStore(mounted(shared_dir(spark, name)), bits, tuple(values))
    part = F.shiftrightunsigned(F.col(key), 64 - bits).cast("int") if bits else F.lit(0)
    kinds = {k: np.dtype(v) for k, v in values.items()}

    def save(batches):
        held: dict[int, list] = {}
        for b in batches:
            p = b.column("part_").to_numpy()
            cols = [b.column(key).to_numpy().view(np.uint64), *(b.column(k).to_numpy().astype(t) for k, t in kinds.items())]
            for x in np.unique(p):
                held.setdefault(int(x), []).append([c[p == x] for c in cols])
        for x, pieces in held.items():
            keys, *vals = (np.concatenate(c) for c in zip(*pieces))
            store.write(x, keys, **dict(zip(kinds, vals)))
        yield pa.RecordBatch.from_arrays([pa.array(list(held), pa.int64())], names=["part"])

    out = df.select(key, *values, part.alias("part_")).repartition(1 << bits, "part_")
    store.parts = written(out.mapInArrow(save, "part long"), 1 << bits)
    return store


def written(parts: DataFrame, files: int) -> np.ndarray:
    """Runs the writing of a store and marks its files: one boolean per file of some 10^6 keys."""
    out = np.zeros(files, np.bool_)
    out[[r[0] for r in parts.distinct().collect()]] = True
    return out
