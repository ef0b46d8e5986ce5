"""Byte-level BPE encoding and decoding with a pair occurrence index.

The distinct pre-tokens of a batch are laid out as one chain of symbols.  An index maps each
mergeable pair to its positions; the active ranks are taken in ascending order, all of a pair's
occurrences are merged at once by NumPy (of overlapping ones each second, from the left), and only
the lists of the neighbouring pairs change.

Defined results: a null text counts as empty and has no tokens; texts are encoded whole, whatever
their length; repeated rows give repeated results; an empty table gives no rows.  The vocabulary
file is a parameter (a `tokenizers` JSON file of a byte-level BPE without normaliser); input columns
named as the outputs (ids, n_tokens, round_trip...) are replaced, all others are kept.
"""

from __future__ import annotations

import hashlib
import heapq
import json

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from . import support

#: The pre-tokenisation pattern of this family of vocabularies.
PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
CACHE = 400_000
PIECE = 1 << 20  # bytes of text encoded at once
NONE = np.iinfo(np.int32).max  # rank of pairs that never merge


def byte_symbols() -> list[str]:
    """The printable stand-in for each byte: printable Latin-1 stands for itself, the rest count on
    from code point 256."""
    plain = {*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)}
    out, spare = [], 256
    for b in range(256):
        if b in plain:
            out.append(chr(b))
        else:
            out.append(chr(spare))
            spare += 1
    return out


def _partners(rules) -> dict[int, tuple[np.ndarray, np.ndarray]]:
    """symbol -> (symbols that may stand beside it, ranks of these pairs)."""
    out: dict[int, tuple[list[int], list[int]]] = {}
    for rank, (symbol, beside, _) in rules:
        them, ranks = out.setdefault(symbol, ([], []))
        them.append(beside)
        ranks.append(rank)
    return {symbol: (np.array(them, np.int32), np.array(ranks, np.int32)) for symbol, (them, ranks) in out.items()}


class PairIndexBPE:
    def __init__(self, path: str):
        import regex

        spec = json.load(open(path, encoding="utf-8"))
        model = spec["model"]
        if spec.get("normalizer") or model["type"] != "BPE" or (spec.get("pre_tokenizer") or {}).get("type") != "ByteLevel":
            raise ValueError(f"{path} is no plain byte-level BPE")
        vocab, symbols = model["vocab"], byte_symbols()
        back = {s: b for b, s in enumerate(symbols)}
        self.special = {x["content"]: x["id"] for x in spec.get("added_tokens", [])}
        self._token = {i: bytes(back[c] for c in t) for t, i in vocab.items() if t not in self.special}
        self._token |= {i: t.encode() for t, i in self.special.items()}
        self._byte_id = [vocab[s] for s in symbols]
        merge: dict[tuple[int, int], tuple[int, int]] = {}
        for rank, m in enumerate(model["merges"]):
            a, b = m if isinstance(m, list) else m.split(" ")
            merge[vocab[a], vocab[b]] = (rank, vocab[a + b])
        self._rules = {rank: (a, b, new) for (a, b), (rank, new) in merge.items()}
        self._right, self._left = _partners(self._rules.items()), _partners((rank, (b, a, new)) for rank, (a, b, new) in self._rules.items())
        self._between = max(self._token, default=0) + 1
        self._first_id = np.array([*self._byte_id[:255], self._between], np.int32)
        self._first_rank = np.array([[merge.get((a, b), (NONE,))[0] for b in self._byte_id[:255]] + [NONE] for a in self._byte_id[:255]] + [[NONE] * 256], np.int32)
        self._table = np.full(self._between + 1, NONE, np.int32)
        self._pattern = regex.compile(PATTERN)
        self._split = regex.compile("|".join(map(regex.escape, sorted(self.special, key=len, reverse=True)))) if self.special else None
        self._known: dict[str, bytes] = {}

    def _index(self, ranks: np.ndarray, at: np.ndarray, index: dict[int, list[np.ndarray]], active: list[int]) -> None:
        """Enters positions under the ranks of their pairs; new ranks become active."""
        by = np.argsort(ranks, kind="stable")
        ranks, at = ranks[by], at[by]
        cuts = np.flatnonzero(ranks[1:] != ranks[:-1]) + 1
        lo = 0
        for hi in [*cuts.tolist(), len(at)]:
            rank = int(ranks[lo])
            if rank in index:
                index[rank].append(at[lo:hi])
            else:
                index[rank] = [at[lo:hi]]
                heapq.heappush(active, rank)
            lo = hi

    def _encode_new(self, tokens: list[str]) -> None:
        """Encodes distinct pre-tokens together and adds them to the cache. A byte that UTF-8 lacks stands
        before, between and behind them as a symbol that never merges, so each other one has neighbours."""
        raw = np.frombuffer(b"\xff" + b"\xff".join([t.encode() for t in tokens]) + b"\xff", np.uint8)
        ids = self._first_id[raw]
        prev, after = np.arange(-1, len(ids) - 1, dtype=np.int32), np.arange(1, len(ids) + 1, dtype=np.int32)
        index: dict[int, list[np.ndarray]] = {}
        active: list[int] = []
        ranks = self._first_rank[raw[:-1], raw[1:]]
        at = np.flatnonzero(ranks != NONE).astype(np.int32)
        if len(at):
            self._index(ranks[at], at, index, active)
        table = self._table
        while active:
            rank = heapq.heappop(active)
            held = index.pop(rank)
            p = held[0] if len(held) == 1 else np.concatenate(held)
            a, b, new = self._rules[rank]
            if a == b:
                p = np.unique(p)
            q = after[p]
            ok = (ids[p] == a) & (ids[q] == b)  # else an earlier merge took one of the two
            if not ok.all():
                p, q = p[ok], q[ok]
                if not len(p):
                    continue
            if a == b and len(p) > 1:  # in a run of overlapping ones every second is taken, from the left
                place = np.arange(len(p))
                begin = np.concatenate(([True], q[:-1] != p[1:]))
                odd = (place - np.maximum.accumulate(np.where(begin, place, 0))) & 1
                p, q = p[odd == 0], q[odd == 0]
            r = after[q]
            ids[p], ids[q] = new, -1
            after[p] = r
            prev[r] = p
            for others, where, at in ((self._right.get(new), r, p), (self._left.get(new), None, None)):
                if others is None:
                    continue
                if where is None:
                    where = at = prev[p]
                symbols, their = others
                table[symbols] = their
                ranks = table[ids[where]]
                table[symbols] = NONE
                hit = np.flatnonzero(ranks != NONE)
                if len(hit):
                    self._index(ranks[hit], at[hit], index, active)
        kept = ids[ids >= 0]
        ends = np.flatnonzero(kept == self._between)
        made = kept.astype("<u4").tobytes()
        ends = (ends * 4).tolist()
        for t, lo, hi in zip(tokens, ends, ends[1:]):
            self._known[t] = made[lo + 4 : hi]

    def encode(self, texts: list[str]) -> list[bytes]:
        """Ids of each text, as little-endian unsigned 32-bit integers."""
        cut: list[list] = []
        for t in texts:
            pieces, at = [], 0
            if self._split is not None:
                for m in self._split.finditer(t):
                    pieces += [self._pattern.findall(t[at : m.start()]), self.special[m.group()]]
                    at = m.end()
            pieces.append(self._pattern.findall(t[at:] if at else t))
            cut.append(pieces)
        if len(self._known) > CACHE:
            self._known.clear()
        fresh: set[str] = set()
        for pieces in cut:
            for p in pieces:
                if isinstance(p, list):
                    fresh.update(p)
        fresh -= self._known.keys()
        todo = list(fresh)
        for i in range(0, len(todo), 50_000):
            self._encode_new(todo[i : i + 50_000])
        get = self._known.__getitem__
        return [b"".join(b"".join(map(get, p)) if isinstance(p, list) else p.to_bytes(4, "little") for p in pieces) for pieces in cut]

    def decode(self, ids: bytes) -> str:
        get = self._token.__getitem__
        return b"".join(map(get, np.frombuffer(ids, "<u4").tolist())).decode("utf-8", "replace")


_coders: dict[str, PairIndexBPE] = {}
support.KEPT["bpe"] = _coders.clear


def coder(path: str) -> PairIndexBPE:
    if path not in _coders:
        _coders[path] = PairIndexBPE(path)
    return _coders[path]


def encode(docs: DataFrame, path: str, text: str = "text", out: str = "ids") -> DataFrame:
    """Adds the array of token ids; columns of other names are kept."""
    return _mapped(docs, path, text, T.StructType([T.StructField(out, T.ArrayType(T.IntegerType()))]), lambda c, texts: [_ids_column(c.encode(texts))])


def decode(df: DataFrame, path: str, ids: str = "ids", out: str = "text") -> DataFrame:
    """Adds the text of an array of token ids (null ids: empty text)."""
    support.ship(df.sparkSession)
    names = [n for n in df.columns if n != out]
    schema = T.StructType([df.schema[n] for n in names] + [T.StructField(out, T.StringType())])

    def run(batches):
        c = coder(path)
        for b in batches:
            texts = [c.decode(np.array(x or [], "<u4").tobytes()) for x in b.column(ids).to_pylist()]
            yield pa.RecordBatch.from_arrays([*(b.column(n) for n in names), pa.array(texts, pa.string())], names=[*names, out])

    return df.mapInArrow(run, schema)


def digest(docs: DataFrame, path: str, text: str = "text", keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """Token count, digest of the ids and digest of the text decoded from them, per row."""
    fields = [T.StructField("n_tokens", T.LongType()), T.StructField("ids_sha256", T.StringType()), T.StructField("decoded_sha256", T.StringType())]

    def columns(c, texts):
        ids = c.encode(texts)
        return [
            pa.array([len(x) // 4 for x in ids], pa.int64()),
            pa.array([hashlib.sha256(x).hexdigest() for x in ids], pa.string()),
            pa.array([hashlib.sha256(c.decode(x).encode()).hexdigest() for x in ids], pa.string()),
        ]

    return _mapped(docs.select(*keep, text), path, text, T.StructType(fields), columns, drop=True)


def encode_checked(docs: DataFrame, path: str, text: str = "text") -> DataFrame:
    """Token ids in place of the text: adds n_tokens, ids, and whether decoding gives the text back."""
    fields = [T.StructField("n_tokens", T.LongType()), T.StructField("ids", T.ArrayType(T.IntegerType())), T.StructField("round_trip", T.BooleanType())]

    def columns(c, texts):
        ids = c.encode(texts)
        return [pa.array([len(x) // 4 for x in ids], pa.int64()), _ids_column(ids), pa.array([c.decode(x) == t for x, t in zip(ids, texts)])]

    return _mapped(docs, path, text, T.StructType(fields), columns, drop=True)


def _ids_column(ids: list[bytes]):
    offsets = np.cumsum([0, *(len(x) // 4 for x in ids)]).astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.frombuffer(b"".join(ids), "<i4")))


def _mapped(docs: DataFrame, path: str, text: str, fields: T.StructType, columns, drop: bool = False) -> DataFrame:
    support.ship(docs.sparkSession)
    new = {f.name for f in fields}
    names = [n for n in docs.columns if n not in new and not (drop and n == text)]
    schema = T.StructType([docs.schema[n] for n in names] + list(fields))

    def run(batches):
        c = coder(path)
        for whole in batches:
            for b in support.sub_batches(whole, text, PIECE):
                made = columns(c, [t or "" for t in b.column(text).to_pylist()])
                yield pa.RecordBatch.from_arrays([*(b.column(n) for n in names), *made], names=schema.names)

    return docs.mapInArrow(support.lean(run, "bpe"), schema)
