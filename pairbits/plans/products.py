"""Planning and running zip products.

A leaf is the vector of one (attribute, code); a product joins two neighbouring nodes into the
vector of all their attributes' bits.  Rows of a batch that share codes on an interval of attributes
can share its product.  A plan depends on the batch's codes only and is run on every chunk.
"""

from __future__ import annotations

import heapq
from dataclasses import dataclass, field

import numpy as np

from ..functions import masks

Leaf = tuple[int, int]


@dataclass
class ProductPlan:
    """nodes[i] is a leaf (attribute, code) or a pair of earlier node numbers; roots maps a batch row
    to its last node. order lists inner nodes so that operands come first."""

    leaves: dict[Leaf, int] = field(default_factory=dict)
    nodes: list = field(default_factory=list)
    width: list[int] = field(default_factory=list)
    roots: dict[int, int] = field(default_factory=dict)
    made: dict[tuple[int, int], int] = field(default_factory=dict)
    picks: list[tuple[int, int, int]] = field(default_factory=list)

    def leaf(self, attr: int, code: int) -> int:
        if (attr, code) not in self.leaves:
            self.leaves[attr, code] = len(self.nodes)
            self.nodes.append((attr, code))
            self.width.append(1)
        return self.leaves[attr, code]

    def product(self, left: int, right: int) -> int:
        if (left, right) not in self.made:
            self.made[left, right] = len(self.nodes)
            self.nodes.append((left, right))
            self.width.append(self.width[left] + self.width[right])
        return self.made[left, right]

    @property
    def products(self) -> int:
        return len(self.made)

    def is_leaf(self, node: int) -> bool:
        return self.width[node] == 1


def tuple_vectors_map(batch: dict[int, tuple[int, ...]]) -> dict[int, list[Leaf]]:
    """Batch row -> its vectors in attribute order."""
    return {t: list(enumerate(codes)) for t, codes in batch.items()}


def pair_tuples_map(batch: dict[int, tuple[int, ...]]) -> dict[tuple[Leaf, Leaf], list[int]]:
    """Neighbouring vectors -> batch rows that have both."""
    out: dict[tuple[Leaf, Leaf], list[int]] = {}
    for t, codes in batch.items():
        for k in range(len(codes) - 1):
            out.setdefault(((k, codes[k]), (k + 1, codes[k + 1])), []).append(t)
    return out


def plan_products(batch: dict[int, tuple[int, ...]], strategy: str = "greedy") -> ProductPlan:
    """Strategies: 'greedy' (the neighbouring pair with most rows first), 'suffix' (all distinct
    suffixes, or prefixes if there are fewer), 'independent' (each distinct row on its own),
    'exhaustive' (fewest products over all bracketings per row; tiny batches only)."""
    plan = ProductPlan()
    if not batch:
        return plan
    alike: dict[tuple[int, ...], list[int]] = {}
    for t, codes in sorted(batch.items()):
        alike.setdefault(tuple(codes), []).append(t)
    roots = {"greedy": _greedy, "suffix": _suffix, "independent": _independent, "exhaustive": _exhaustive}[strategy](plan, list(alike))
    for codes, rows in alike.items():
        for t in rows:
            plan.roots[t] = roots[codes]
    return plan


def _independent(plan: ProductPlan, rows):
    out = {}
    for codes in rows:
        node = plan.leaf(0, codes[0])
        for k in range(1, len(codes)):
            # a node of its own even where another row has made the same product
            right = plan.leaf(k, codes[k])
            plan.nodes.append((node, right))
            plan.width.append(plan.width[node] + 1)
            node = len(plan.nodes) - 1
            plan.made[node, -1] = node
        out[codes] = node
    return out


def _suffix(plan: ProductPlan, rows):
    m = len(rows[0])
    suffixes = sum(len({c[k:] for c in rows}) for k in range(m - 1))
    prefixes = sum(len({c[: k + 1] for c in rows}) for k in range(1, m))
    out = {}
    for codes in rows:
        leaves = [plan.leaf(k, c) for k, c in enumerate(codes)]
        if suffixes <= prefixes:
            node = leaves[-1]
            for left in reversed(leaves[:-1]):
                node = plan.product(left, node)
        else:
            node = leaves[0]
            for right in leaves[1:]:
                node = plan.product(node, right)
        out[codes] = node
    return out


def _greedy(plan: ProductPlan, rows):
    """Each row is a linked list of nodes; `where` maps a neighbouring node pair to the rows that have
    it. The fullest pair is taken from a heap, whose outdated entries are skipped."""
    after: list[dict[int, int | None]] = []
    before: list[dict[int, int | None]] = []
    where: dict[tuple[int, int], set[int]] = {}
    place: dict[int, int] = {}
    for r, codes in enumerate(rows):
        leaves = [plan.leaf(k, c) for k, c in enumerate(codes)]
        for k, n in enumerate(leaves):
            place[n] = k
        after.append(dict(zip(leaves, [*leaves[1:], None])))
        before.append(dict(zip(leaves, [None, *leaves[:-1]])))
        for pair in zip(leaves, leaves[1:]):
            where.setdefault(pair, set()).add(r)
    heap = [(-len(s), place[p[0]], p) for p, s in where.items()]
    heapq.heapify(heap)
    while heap:
        n, at, pair = heapq.heappop(heap)
        own = where.get(pair)
        if not own or len(own) != -n:
            continue
        u, v = pair
        node = plan.product(u, v)
        place[node] = at
        plan.picks.append((u, v, len(own)))
        del where[pair]
        changed = set()
        for r in own:
            p, q = before[r].pop(u), after[r].pop(v)
            del after[r][u], before[r][v]
            before[r][node], after[r][node] = p, q
            for old, new, side in (((p, u), (p, node), p), ((v, q), (node, q), q)):
                if side is None:
                    continue
                left = where.get(old)
                if left is not None:
                    left.discard(r)
                    changed.add(old)
                    if not left:
                        del where[old]
                where.setdefault(new, set()).add(r)
                changed.add(new)
            if p is not None:
                after[r][p] = node
            if q is not None:
                before[r][q] = node
        for c in changed:
            if c in where:
                heapq.heappush(heap, (-len(where[c]), place[c[0]], c))
    return {codes: next(iter(after[r])) for r, codes in enumerate(rows)}


def _exhaustive(plan: ProductPlan, rows, limit: int = 200_000):
    m = len(rows[0])

    def trees(lo, hi):
        if hi - lo == 1:
            return [lo]
        return [(a, b) for cut in range(lo + 1, hi) for a in trees(lo, cut) for b in trees(cut, hi)]

    shapes = trees(0, m)
    if len(shapes) ** len(rows) > limit:
        raise ValueError("too many bracketings; use 'greedy'")

    def parts(shape):
        """Inner intervals (lo, hi) of a bracketing."""
        if isinstance(shape, int):
            return (shape, shape + 1), []
        (lo, _), a = parts(shape[0])
        (_, hi), b = parts(shape[1])
        return (lo, hi), [*a, *b, (lo, hi, shape)]

    inner = [parts(s)[1] for s in shapes]
    best = None

    def search(r, have, chosen):
        nonlocal best
        if best is not None and len(have) >= best[0]:
            return
        if r == len(rows):
            best = (len(have), list(chosen))
            return
        for s, parts_ in zip(shapes, inner):
            more = {(lo, rows[r][lo:hi], str(sh)) for lo, hi, sh in parts_}
            search(r + 1, have | more, [*chosen, s])

    search(0, frozenset(), [])

    def build(codes, shape):
        if isinstance(shape, int):
            return plan.leaf(shape, codes[shape])
        return plan.product(build(codes, shape[0]), build(codes, shape[1]))

    return {codes: build(codes, s) for codes, s in zip(rows, best[1])}


# --- running a plan over one chunk -----------------------------------------------------------


def zip_bits(left: np.ndarray, right: np.ndarray, right_width: int, wide: bool) -> np.ndarray:
    """The product: bits of left before bits of right, position by position. Narrow vectors are
    unsigned integers, wide ones rows of booleans. Associative, not commutative."""
    if wide:
        return np.concatenate((left, right), axis=1)
    return (left << np.uint64(right_width)) | right


def run_products(plan: ProductPlan, vectors: dict[Leaf, np.ndarray], size: int, m: int, alive: np.ndarray | None = None) -> dict[int, tuple[np.ndarray, np.ndarray]]:
    """For each distinct root node: (distinct agree rows, counts) against the chunk's live positions,
    without empty agree-sets. vectors: booleans per position; absent ones are all 0."""
    # only positions where some touched vector has a bit can agree on anything
    some = np.zeros(size, np.bool_)
    for v in vectors.values():
        some |= v
    if alive is not None:
        some &= alive
    at = np.flatnonzero(some)
    vectors, size = {k: v[at] for k, v in vectors.items()}, len(at)
    wide = masks.is_wide(m)
    uses = [0] * len(plan.nodes)
    for i, n in enumerate(plan.nodes):
        if not plan.is_leaf(i):
            uses[n[0]] += 1
            uses[n[1]] += 1
    roots = set(plan.roots.values())
    held: dict[int, np.ndarray] = {}
    out = {}

    def value(i):
        if i not in held:
            v = vectors.get(tuple(plan.nodes[i]))
            if v is None:
                v = np.zeros(size, np.bool_)
            held[i] = v[:, None] if wide else v.astype(np.uint64)
        return held[i]

    for i in range(len(plan.nodes)):
        if plan.is_leaf(i):
            if i not in roots:
                continue
            now = value(i)
        else:
            a, b = plan.nodes[i]
            now = held[i] = zip_bits(value(a), value(b), plan.width[b], wide)
            for x in (a, b):
                uses[x] -= 1
                if not uses[x] and x not in roots:
                    held.pop(x, None)
        if i in roots:
            if wide:
                rows = masks.pack_rows(now)
            elif m <= 16:  # few enough masks to count them in place
                counts = np.bincount(now.astype(np.int64), minlength=1)
                counts[0] = 0
                some = np.flatnonzero(counts)
                out[i] = (some.astype(np.uint64) << np.uint64(64 - m))[:, None].byteswap(), counts[some]
                if not uses[i]:
                    held.pop(i, None)
                continue
            else:
                rows = (now << np.uint64(64 - m))[:, None].byteswap()  # as packed big-endian bits
            out[i] = masks.unique_rows(rows[rows.any(axis=1)])
            if not uses[i]:
                held.pop(i, None)
    return out
