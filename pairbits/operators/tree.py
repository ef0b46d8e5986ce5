"""Prefix tree over agree-sets.

A node is labelled by a mask restricted to a prefix of its attributes; its path follows the attribute
order, and `held` marks masks that occur.  Nodes are a frame (node_mask, parent_mask, edge_attr,
depth, held); counts stay in the evidence frame, so the tree changes only when a mask appears or
vanishes.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import masks

SCHEMA = "node_mask, parent_mask, edge_attr, depth, held"


def _prefixes(mask, m: int):
    """All prefix masks of a mask, the root (0) included."""
    if not masks.is_wide(m):
        return F.array_distinct(F.transform(F.sequence(F.lit(0), F.lit(m)), lambda i: mask.bitwiseAND(F.call_function("shiftleft", F.lit(-1).cast("long"), i))))
    ws = masks.widths(m)
    out = []
    for k in range(m + 1):  # the first k attributes
        words, left = [], k
        for i, w in enumerate(ws):
            take = min(w, max(0, left))
            left -= take
            keep = ((1 << take) - 1) << (w - take)
            words.append(F.element_at(mask, i + 1).bitwiseAND(F.lit(keep).cast("long")))
        out.append(F.array(*words))
    return F.array_distinct(F.array(*out))


def _described(nodes: DataFrame, m: int) -> DataFrame:
    """Adds parent, edge attribute (0-based; null at the root) and depth to node_mask."""
    x = F.col("node_mask")
    if not masks.is_wide(m):
        low = x.bitwiseAND(-x)
        parent = F.when(x != 0, x.bitwiseAND(x - 1))
        edge = F.when(x != 0, (F.lit(m) - F.length(F.bin(low))).cast("int"))
        return nodes.withColumn("parent_mask", parent).withColumn("edge_attr", edge).withColumn("depth", F.bit_count(x).cast("int"))
    text = masks.text(x, m)
    last = F.lit(m) - F.instr(F.reverse(text), "1")
    edge = F.when(F.instr(text, "1") > 0, last.cast("int"))
    ws = masks.widths(m)
    parent = []
    for i, w in enumerate(ws):
        e = F.element_at(x, i + 1)
        place = F.col("edge_attr") - i * masks.WORD
        bit = F.expr(f"shiftleft(1L, cast({w - 1} - (edge_attr - {i * masks.WORD}) as int))")
        parent.append(F.when((place >= 0) & (place < w), e - bit).otherwise(e))
    out = nodes.withColumn("edge_attr", edge).withColumn("depth", masks.size(x, m).cast("int"))
    return out.withColumn("parent_mask", F.when(F.col("edge_attr").isNotNull(), F.array(*parent)))


def tree_build(ev: DataFrame, m: int) -> DataFrame:
    """Nodes of all masks of ev with occ > 0; the root is always there."""
    held = ev.where("occ > 0").select("mask").distinct()
    return _grown(held, m)


def _grown(held: DataFrame, m: int) -> DataFrame:
    spark = held.sparkSession
    paths = held.select(F.explode(_prefixes(F.col("mask"), m)).alias("node_mask"), "mask").select("node_mask", (F.col("node_mask") == F.col("mask")).alias("held"))
    root = spark.range(1).select(masks.literal(0, m).alias("node_mask"), F.lit(False).alias("held"))
    nodes = paths.unionByName(root).groupBy("node_mask").agg(F.max("held").alias("held"))
    return _described(nodes, m).select("node_mask", "parent_mask", "edge_attr", "depth", "held")


def tree_add(nodes: DataFrame, appeared: DataFrame, m: int) -> DataFrame:
    """Inserts new masks (column mask)."""
    new = _grown(appeared.select("mask").distinct(), m)
    both = nodes.unionByName(new)
    return both.groupBy("node_mask", "parent_mask", "edge_attr", "depth").agg(F.max("held").alias("held")).select("node_mask", "parent_mask", "edge_attr", "depth", "held")


def tree_remove(nodes: DataFrame, vanished: DataFrame, m: int, mode: str = "eager") -> DataFrame:
    """'eager': flags go and so do all nodes that lead to no held mask; 'lazy': the tree stays, and
    searches filter by the evidence."""
    if mode == "lazy":
        return nodes
    if mode != "eager":
        raise ValueError("mode is 'eager' or 'lazy'")
    gone = vanished.select(F.col("mask").alias("node_mask")).distinct()
    left = nodes.where("held").join(gone, "node_mask", "left_anti").select(F.col("node_mask").alias("mask"))
    return _grown(left, m)


def tree_vacuum(nodes: DataFrame, ev: DataFrame, m: int) -> DataFrame:
    """What lazy deletes have left behind goes."""
    live = ev.where("occ > 0").select(F.col("mask").alias("node_mask"))
    return _grown(nodes.where("held").join(live, "node_mask", "left_semi").select(F.col("node_mask").alias("mask")), m)


def tree_contains(nodes: DataFrame, mask: int, m: int) -> DataFrame:
    """One row: whether the mask is held."""
    return nodes.where((F.col("node_mask") == masks.literal(mask, m)) & F.col("held")).agg((F.count(F.lit(1)) > 0).alias("held"))


def supersets(ev: DataFrame, x: int, m: int) -> DataFrame:
    """Specialisations of x in the evidence, by a scan of masks."""
    return ev.where((F.col("occ") > 0) & masks.covers(F.col("mask"), masks.literal(x, m), m))


def subsets(ev: DataFrame, x: int, m: int) -> DataFrame:
    """Generalisations of x in the evidence."""
    return ev.where((F.col("occ") > 0) & masks.covers(masks.literal(x, m), F.col("mask"), m))


def tree_supersets(nodes: DataFrame, x: int, m: int) -> DataFrame:
    """Specialisations of x, level by level: an edge past the next attribute that x still needs is
    never followed; once x is used up, all below counts. Frame (mask). At most m rounds over nodes."""
    needed = [k for k in range(m) if x >> (m - 1 - k) & 1]
    root = nodes.where("depth = 0").select("node_mask", F.lit(0).alias("used"))
    found, level = None, root
    spark = nodes.sparkSession
    want = F.lit(np.array(needed + [m], np.int64)) if needed else None
    for _ in range(m + 1):
        hit = level.where(F.col("used") >= len(needed)).select("node_mask")
        found = hit if found is None else found.unionByName(hit)
        step = nodes.select(F.col("node_mask").alias("child"), F.col("parent_mask").alias("node_mask"), "edge_attr").where("depth > 0")
        level = level.join(step, "node_mask")
        if want is not None:
            due = F.element_at(want, F.least(F.col("used"), F.lit(len(needed))) + 1)
            level = level.where(F.col("edge_attr") <= due).withColumn("used", F.col("used") + (F.col("edge_attr") == due).cast("int"))
        level = level.select(F.col("child").alias("node_mask"), "used")
        if level.isEmpty():
            break
        level = _cut(level, spark)
    return found.join(nodes.where("held").select("node_mask"), "node_mask", "left_semi").select(F.col("node_mask").alias("mask"))


def _cut(df: DataFrame, spark) -> DataFrame:
    from ..sources.state import checkpointed

    return checkpointed(df, "tree-level")


class Trie:
    """The same tree in one process, for many searches over evidence that fits a task."""

    def __init__(self, found, m: int):
        self.m, self.root = m, [{}, 0]
        for mask, count in found:
            self.add(mask, count)

    def add(self, mask: int, count: int = 1) -> None:
        node = self.root
        for k in range(self.m):
            if mask >> (self.m - 1 - k) & 1:
                node = node[0].setdefault(k, [{}, 0])
        node[1] += count

    def remove(self, mask: int, eager: bool = True) -> None:
        path = [(None, self.root)]
        for k in range(self.m):
            if mask >> (self.m - 1 - k) & 1:
                path.append((k, path[-1][1][0][k]))
        path[-1][1][1] = 0
        if eager:
            for (_, parent), (k, node) in zip(reversed(path[:-1]), reversed(path[1:])):
                if node[0] or node[1]:
                    break
                del parent[0][k]

    def superset_count(self, x: int) -> int:
        """Occurrences of all supersets of x."""
        return sum(c for _, c in self.search(x))

    def search(self, x: int):
        needed = [k for k in range(self.m) if x >> (self.m - 1 - k) & 1]
        stack = [(self.root, 0, 0)]
        while stack:
            (edges, count), used, mask = stack.pop()
            if used == len(needed) and count:
                yield mask, count
            due = needed[used] if used < len(needed) else self.m
            for k, child in edges.items():
                if k <= due:
                    stack.append((child, used + (k == due), mask | 1 << (self.m - 1 - k)))


def batch_supersets(ev: DataFrame, queries: list[int], m: int) -> DataFrame:
    """(query, occ): occurrences of all supersets of each of many masks. Evidence is split over tasks;
    each builds its own trie and answers all queries (driver parameters), and the sums are added."""
    texts = [format(q, f"0{m}b") for q in queries]

    def run(batches):
        trie = Trie((), m)
        for b in batches:
            for mask, count in zip(b["mask"], b["occ"]):
                trie.add(int(mask, 2), int(count))
        yield pd.DataFrame({"query": texts, "occ": [trie.superset_count(q) for q in queries]})

    source = ev.where("occ > 0").select(masks.text(F.col("mask"), m).alias("mask"), "occ")
    return source.mapInPandas(run, "query string, occ long").groupBy("query").agg(F.sum("occ").alias("occ"))
