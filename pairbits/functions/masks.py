"""Attribute masks.

Attribute k of m (in spec order) is bit m-1-k, so the printed 0/1 text reads in attribute order.
Up to 63 attributes a mask is a BIGINT; beyond, it is an ARRAY<BIGINT> of 63-bit words.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

WORD = 63


def is_wide(m: int) -> bool:
    return m > WORD


def widths(m: int) -> list[int]:
    """Bits in each word."""
    return [min(WORD, m - lo) for lo in range(0, max(m, 1), WORD)]


def mask_of(attrs, names) -> int:
    """Python integer of a set of attribute names (any width)."""
    names = list(names)
    out = 0
    for a in attrs:
        out |= 1 << (len(names) - 1 - names.index(a))
    return out


def attrs_of(mask: int, names) -> list[str]:
    m = len(names)
    return [a for k, a in enumerate(names) if mask >> (m - 1 - k) & 1]


def words_of(mask: int, m: int) -> list[int]:
    out, left = [], m
    for w in widths(m):
        left -= w
        out.append(mask >> left & (1 << w) - 1)
    return out


def from_words(words, m: int) -> int:
    out = 0
    for v, w in zip(words, widths(m)):
        out = out << w | int(v)
    return out


def literal(mask: int, m: int) -> Column:
    if not is_wide(m):
        return F.lit(mask).cast("long")
    return F.array(*[F.lit(w).cast("long") for w in words_of(mask, m)])


def text(mask: Column, m: int) -> Column:
    """The 0/1 text of a mask column."""
    if not is_wide(m):
        return F.lpad(F.bin(mask), m, "0")
    return F.concat(*[F.lpad(F.bin(F.element_at(mask, i + 1)), w, "0") for i, w in enumerate(widths(m))])


def build(equal: list[Column], m: int) -> Column:
    """Mask from one boolean per attribute (null counts as false)."""

    def word(lo: int, w: int) -> Column:
        out = F.lit(0).cast("long")
        for i in range(w):
            out = out + F.when(equal[lo + i], F.lit(1 << (w - 1 - i)).cast("long")).otherwise(F.lit(0).cast("long"))
        return out

    if not is_wide(m):
        return word(0, m)
    return F.array(*[word(i * WORD, w) for i, w in enumerate(widths(m))])


def agree_mask(a: dict[str, Column], b: dict[str, Column], names, nulls: str = "equal") -> Column:
    """Agree-set of two rows given as columns by attribute."""
    same = [a[n].eqNullSafe(b[n]) if nulls == "equal" else a[n] == b[n] for n in names]
    return build(same, len(names))


def is_empty(mask: Column, m: int) -> Column:
    return mask == 0 if not is_wide(m) else ~F.exists(mask, lambda w: w != 0)


def covers(mask: Column, part: Column, m: int) -> Column:
    """part is a subset of mask."""
    if not is_wide(m):
        return mask.bitwiseAND(part) == part
    return F.forall(F.zip_with(mask, part, lambda a, b: a.bitwiseAND(b) == b), lambda x: x)


def meets(mask: Column, part: Column, m: int) -> Column:
    """mask and part share an attribute."""
    if not is_wide(m):
        return mask.bitwiseAND(part) != 0
    return F.exists(F.zip_with(mask, part, lambda a, b: a.bitwiseAND(b) != 0), lambda x: x)


def size(mask: Column, m: int) -> Column:
    if not is_wide(m):
        return F.bit_count(mask)
    return F.aggregate(mask, F.lit(0), lambda acc, w: acc + F.bit_count(w))


def satisfies(mask: Column, lhs: Column, rhs: Column, m: int) -> Column:
    """A pair with this agree-set does not violate lhs -> rhs (all of rhs)."""
    return ~(covers(mask, lhs, m) & ~covers(mask, rhs, m))


def project(mask: Column, names, kept) -> Column:
    """Mask over the kept attributes only (in the order given)."""
    names = list(names)
    m = len(names)
    bits = []
    for a in kept:
        bits.append(meets(mask, literal(1 << (m - 1 - names.index(a)), m), m))
    return build(bits, len(kept))


# --- the same over NumPy -------------------------------------------------------------------


def pack_rows(equal: np.ndarray) -> np.ndarray:
    """Rows of booleans (pairs x m) as rows of 64-bit chunks, comparable and hashable by value."""
    packed = np.packbits(equal, axis=1)
    room = -packed.shape[1] % 8
    if room:
        packed = np.pad(packed, ((0, 0), (0, room)))
    return np.ascontiguousarray(packed).view(np.uint64)


def unique_rows(rows: np.ndarray, counts: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Distinct rows of 64-bit chunks with summed counts."""
    if not len(rows):
        return rows, np.zeros(0, np.int64)
    if rows.shape[1] == 1:
        uniq, back = np.unique(rows[:, 0], return_inverse=True)
        uniq = uniq[:, None]
    else:
        order = np.lexsort(rows.T)
        ordered = rows[order]
        lead = np.concatenate(([True], (ordered[1:] != ordered[:-1]).any(axis=1)))
        back = np.empty(len(rows), np.int64)
        back[order] = np.cumsum(lead) - 1
        uniq = ordered[lead]
    if counts is None:
        return uniq, np.bincount(back, minlength=len(uniq)).astype(np.int64)
    out = np.zeros(len(uniq), np.int64)
    np.add.at(out, back, counts)
    return uniq, out


def rows_to_words(rows: np.ndarray, m: int) -> np.ndarray:
    """Rows made by pack_rows as 63-bit words (rows x words, int64)."""
    if not len(rows):
        return np.zeros((0, len(widths(m))), np.int64)
    bits = np.unpackbits(np.ascontiguousarray(rows).view(np.uint8).reshape(len(rows), -1), axis=1)[:, :m]
    out = np.zeros((len(rows), len(widths(m))), np.int64)
    for i, w in enumerate(widths(m)):
        part = bits[:, i * WORD : i * WORD + w].astype(np.int64)
        out[:, i] = part @ (np.int64(1) << np.arange(w - 1, -1, -1, dtype=np.int64))
    return out


#: Attributes up to which the masks of a block of pairs are counted in a table.
NARROW = 16
#: Pairs whose masks are held at once, small enough for a CPU's cache.
CACHED = 1 << 17


def pair_histogram(
    a: np.ndarray, b: np.ndarray | None = None, wa: np.ndarray | None = None, wb: np.ndarray | None = None, budget: int = 1 << 22, seen: tuple[np.ndarray, np.ndarray] | None = None
) -> tuple[np.ndarray, np.ndarray]:
    """Distinct agree rows of a x b (b None: unordered pairs inside a) with their pair counts; code
    matrices are rows x attributes, negative codes agree with nothing. Empty agree-sets are left out, and
    pairs that agree on a column of `seen`, two more code matrices of the rows of a and of b."""
    if a.shape[1] <= NARROW:
        return _narrow_histogram(a, b, wa, wb, seen)
    inner = b is None
    other = a if inner else b
    step = max(1, budget // max(1, len(other) * max(1, a.shape[1])))
    found, counts = [], []
    for lo in range(0, len(a), step):
        part = a[lo : lo + step]
        start = lo + 1 if inner else 0
        if start >= len(other):
            continue
        rest = other[start:]
        equal = part[:, None, :] == rest[None, :, :]
        if (part < 0).any():
            equal &= part[:, None, :] >= 0
        if inner and len(part) > 1:
            equal &= (np.arange(start, len(other))[None, :] > np.arange(lo, lo + len(part))[:, None])[:, :, None]
        if seen is not None:
            for k in range(seen[0].shape[1]):
                own = seen[0][lo : lo + step, k, None]
                equal &= ~((own == seen[1][None, start:, k]) & (own >= 0))[:, :, None]
        rows = pack_rows(equal.reshape(-1, a.shape[1]))
        weights = None
        if wa is not None:
            weights = (wa[lo : lo + step, None] * (wa if inner else wb)[None, start:]).reshape(-1)
        some = rows.any(axis=1)
        u, c = unique_rows(rows[some], None if weights is None else weights[some])
        found.append(u)
        counts.append(c)
    if not found:
        return np.zeros((0, -(-a.shape[1] // 64)), np.uint64), np.zeros(0, np.int64)
    return unique_rows(np.concatenate(found), np.concatenate(counts))


def _sided(a: np.ndarray, b: np.ndarray) -> list[tuple[int, np.ndarray, np.ndarray]]:
    """(column, codes of a, codes of b) where both have codes; negative ones differ between the sides."""
    out = []
    for k in range(a.shape[1]):
        x, y = a[:, k], b[:, k]
        if len(x) and len(y) and x.max() >= 0 and y.max() >= 0:
            kind = np.int32 if max(x.max(), y.max()) < 1 << 31 else np.int64
            out.append((k, np.maximum(x, -1).astype(kind), np.where(y < 0, -2, y).astype(kind)))
    return out


def _narrow_histogram(a, b, wa, wb, seen) -> tuple[np.ndarray, np.ndarray]:
    """pair_histogram of few attributes: the mask of a pair is an index into a table of counts."""
    inner = b is None
    other, wb = (a, wa) if inner else (b, wb)
    m, cols = a.shape[1], _sided(a, other)
    before = [] if seen is None else _sided(*seen)
    kind = np.uint8 if len(cols) <= 8 else np.uint16
    table = np.zeros(1 << len(cols), np.int64)
    weighted = wa is not None and len(a) > 0 and len(other) > 0 and max(wa.max(), wb.max()) > 1
    whole = weighted and int(wa.sum()) * int(wb.sum()) >= 1 << 53  # sums of doubles would not be exact
    step = max(1, CACHED // max(1, len(other)))
    for lo in range(0, len(a) if cols else 0, step):
        hi, start = min(len(a), lo + step), lo + 1 if inner else 0
        if start >= len(other):
            continue
        acc = np.zeros((hi - lo, len(other) - start), kind)
        for _, x, y in cols:
            np.left_shift(acc, 1, out=acc)
            np.bitwise_or(acc, x[lo:hi, None] == y[None, start:], out=acc)
        for _, x, y in before:
            acc *= x[lo:hi, None] != y[None, start:]
        if inner:
            for r in range(1, hi - lo):
                acc[r, :r] = 0
        if not weighted:
            table += np.bincount(acc.ravel(), minlength=len(table))
            continue
        weights = (wa[lo:hi, None] * wb[None, start:]).ravel()
        if whole:
            np.add.at(table, acc.ravel(), weights)
        else:
            table += np.bincount(acc.ravel(), weights, len(table)).astype(np.int64)
    table[0] = 0
    found = np.flatnonzero(table)
    equal = np.zeros((len(found), m), np.bool_)
    for i, (k, _, _) in enumerate(cols):
        equal[:, k] = found >> (len(cols) - 1 - i) & 1
    return pack_rows(equal) if len(found) else np.zeros((0, -(-m // 64)), np.uint64), table[found]
