"""Vectorised word scanning over Arrow text columns.

A word is a maximal run of bytes other than 0x20 and 0x09-0x0D of the UTF-8 text (so non-ASCII
blanks belong to words).  Whole batches are scanned at once with NumPy: no Python loop runs over
words.  A null text has no words; a text of any length is scanned whole.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa

_BASE = np.uint64(0x9E3779B97F4A7C15 | 1)
_BASE_INV = np.uint64(pow(int(_BASE), -1, 1 << 64))
_M1, _M2 = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)
_BLANK = np.zeros(256, np.bool_)
_BLANK[[0x20, 9, 10, 11, 12, 13]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32


def mix64(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser (bijective), element by element."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(30)
    x *= _M1
    x ^= x >> np.uint64(27)
    x *= _M2
    x ^= x >> np.uint64(31)
    return x


_powers: dict[str, np.ndarray] = {}


def _power_table(base: np.uint64, name: str, n: int) -> np.ndarray:
    have = _powers.get(name)
    if have is None or len(have) < n:
        size = max(n, 1 << 16)
        have = np.empty(size, np.uint64)
        have[0] = 1
        have[1:] = base
        np.multiply.accumulate(have, out=have)
        if size <= 1 << 22:
            _powers[name] = have
    return have[:n]


def text_buffers(column) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of a string column; nulls become empty texts."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = column.cast(pa.large_string()).fill_null("")
    n = len(column)
    if n == 0:
        return np.empty(0, np.uint8), np.zeros(1, np.int64)
    _, offs, data = column.buffers()
    offsets = np.frombuffer(offs, np.int64, n + 1 + column.offset)[column.offset :]
    raw = np.frombuffer(data, np.uint8) if data is not None else np.empty(0, np.uint8)
    return raw[offsets[0] : offsets[-1]], offsets - offsets[0]


def scan_words(raw: np.ndarray, offsets: np.ndarray, lower: bool = False):
    """(starts, ends, first): byte bounds of every word, and the index of each text's first word
    (len(texts) + 1 entries)."""
    n = len(raw)
    if n == 0:
        return np.empty(0, np.int64), np.empty(0, np.int64), np.zeros(len(offsets), np.int64)
    solid = ~_BLANK[raw]
    before = np.empty(n, np.bool_)
    before[0] = False
    before[1:] = solid[:-1]
    cut = offsets[(offsets > 0) & (offsets < n)]
    before[cut] = False  # a text's first byte never continues the text before it
    starts = np.flatnonzero(solid & ~before)
    after = np.empty(n, np.bool_)
    after[-1] = False
    after[:-1] = solid[1:]
    after[cut - 1] = False
    ends = np.flatnonzero(solid & ~after) + 1
    return starts, ends, np.searchsorted(starts, offsets)


def hash_words(raw: np.ndarray, starts: np.ndarray, ends: np.ndarray, lower: bool = False, block: int = 1 << 20) -> np.ndarray:
    """A 64-bit hash of every word's bytes (A-Z lower-cased on request): differences of a prefix
    polynomial, finalised.  Works in blocks, so memory stays bounded."""
    out = np.empty(len(starts), np.uint64)
    i = 0
    while i < len(starts):
        j = int(np.searchsorted(starts, starts[i] + block))
        j = max(j, i + 1)
        lo, hi = int(starts[i]), int(ends[j - 1])
        part = raw[lo:hi]
        if lower:
            part = _LOWER[part]
        prefix = np.zeros(hi - lo + 1, np.uint64)
        np.cumsum((part.astype(np.uint64) + np.uint64(1)) * _power_table(_BASE, "up", hi - lo), out=prefix[1:])
        s = starts[i:j] - lo
        out[i:j] = (prefix[ends[i:j] - lo] - prefix[s]) * _power_table(_BASE_INV, "down", hi - lo)[s]
        i = j
    return mix64(out)


_STEP = np.uint64(0xD6E8FEB86659FD93)


def hash_runs(words: np.ndarray, k: int) -> np.ndarray:
    """Hash of each run of k consecutive entries (len - k + 1 of them; runs may span texts, the
    caller drops those)."""
    n = len(words) - k + 1
    if n <= 0:
        return np.empty(0, np.uint64)
    acc = np.zeros(n, np.uint64)
    for i in range(k):
        acc *= _STEP
        acc += words[i : i + n]
    return mix64(acc)


def inside(first: np.ndarray, k: int, n: int | None = None) -> np.ndarray:
    """Which starts of k-word runs lie inside one text."""
    total = int(first[-1]) if n is None else n
    m = max(0, total - k + 1)
    ok = np.ones(m, np.bool_)
    sizes = np.diff(first)
    for back in range(1, k):
        at = first[1:][sizes >= 0] - back
        at = at[(at >= 0) & (at < m)]
        ok[at] = False
    return ok
