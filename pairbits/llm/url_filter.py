"""URL filters over a sorted digest array.

Rules (host plus path prefix) are hashed with 64-bit xxhash; the sorted digests lie in one file that
workers memory-map and probe by vectorised binary search.  The rules' full strings are stored in the
same order and confirm every hit, so a digest collision cannot give a verdict.

A rule fits its host and all subdomains when the url's path starts with the rule's path; the longest
rule wins (equal lengths: the longer host).  Candidates of a url are the suffixes of its host at
dots that are no longer than any rule's host, each with the prefixes of its path at the lengths that
rules have, so their number is bounded by the rules and not by the url.

Defined results: a null url or one without `://` has empty host and path, no rule, and the default
verdict (allow); repeated urls are judged alike; an empty table gives no rows; input columns named
host, path, rule or verdict are replaced, all others are kept.
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from . import support

_PARTS = re.compile(r"://([^/?#]*)([^?#]*)", re.S)
_LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def split_url(url: str | None) -> tuple[str, str]:
    m = _PARTS.search(url) if url is not None else None
    return (m[1].translate(_LOWER), m[2]) if m else ("", "")


class RuleIndex:
    """Digest, offset and verdict arrays, and the rules' bytes, as files of one folder."""

    def __init__(self, folder: str):
        self.folder, self._open = folder, None

    def __getstate__(self):
        return {"folder": self.folder, "_open": None}

    @classmethod
    def build(cls, folder: str, rules: list[tuple[str, str]]) -> "RuleIndex":
        """rules: (verdict, "host/path") pairs; of equal rules the last one counts."""
        said = {r: v for v, r in rules}
        for r, v in said.items():
            if "/" not in r or v not in ("allow", "block"):
                raise ValueError(f"no rule: {v} {r}")
        texts = list(said)
        keys = np.array([xxhash.xxh64_intdigest(r.encode()) for r in texts], np.uint64)
        order = np.argsort(keys, kind="stable")
        data = [texts[i].encode() for i in order]
        support.atomic_save(f"{folder}/key.npy", keys[order])
        support.atomic_save(f"{folder}/offset.npy", np.cumsum([0, *map(len, data)]).astype(np.int64))
        support.atomic_save(f"{folder}/text.npy", np.frombuffer(b"".join(data), np.uint8))
        support.atomic_save(f"{folder}/block.npy", np.array([said[texts[i]] == "block" for i in order], np.bool_))
        support.atomic_save(f"{folder}/lengths.npy", np.array(sorted({len(r) - r.index("/") for r in texts}), np.int64))
        support.atomic_save(f"{folder}/longest.npy", np.array([max((r.index("/") for r in texts), default=-1)], np.int64))
        return cls(folder)

    def arrays(self):
        if self._open is None:
            self._open = {k: np.load(f"{self.folder}/{k}.npy", mmap_mode="r") for k in ("key", "offset", "text", "block", "lengths", "longest")}
        return self._open

    def find(self, candidates: list[str]) -> np.ndarray:
        """Position of each candidate's rule, or -1."""
        a = self.arrays()
        out = np.full(len(candidates), -1, np.int64)
        if not candidates or not len(a["key"]):
            return out
        keys = np.array([xxhash.xxh64_intdigest(c.encode()) for c in candidates], np.uint64)
        at = np.searchsorted(a["key"], keys)
        hit = np.flatnonzero(a["key"][np.minimum(at, len(a["key"]) - 1)] == keys)
        for i in hit.tolist():
            p = int(at[i])
            while p < len(a["key"]) and a["key"][p] == keys[i]:  # all that share the digest
                if a["text"][a["offset"][p] : a["offset"][p + 1]].tobytes() == candidates[i].encode():
                    out[i] = p
                    break
                p += 1
        return out

    def rule(self, p: int) -> tuple[str, str]:
        a = self.arrays()
        return a["text"][a["offset"][p] : a["offset"][p + 1]].tobytes().decode(), "block" if a["block"][p] else "allow"


def candidates(host: str, path: str, lengths: list[int], longest: int) -> list[str]:
    """Every rule that could fit, the winner first. longest: characters of the longest rule's host."""
    hosts, at = [host] if len(host) <= longest else [], host.find(".", max(0, len(host) - longest - 1))
    while at >= 0:
        hosts.append(host[at + 1 :])
        at = host.find(".", at + 1)
    out = [(len(h) + n, len(h), h + path[:n]) for h in hosts for n in lengths if n <= len(path)]
    return [c for _, _, c in sorted(out, key=lambda x: (-x[0], -x[1]))]


def judge(pages: DataFrame, rules: list[tuple[str, str]], url: str = "url", default: str = "allow") -> DataFrame:
    """Adds host, path, rule and verdict to every row; columns of other names are kept. No shuffle."""
    spark = pages.sparkSession
    support.ship(spark)
    index = RuleIndex.build(support.mounted(support.shared_dir(spark, "url-rules")), rules)
    new = ("host", "path", "rule", "verdict")
    names = [n for n in pages.columns if n not in new]
    schema = T.StructType([pages.schema[n] for n in names] + [T.StructField(n, T.StringType()) for n in new])

    def run(batches):
        lengths, longest = index.arrays()["lengths"].tolist(), int(index.arrays()["longest"][0])
        for b in batches:
            parts = [split_url(u) for u in b.column(url).to_pylist()]
            tried, first = [], [0]
            for h, p in parts:
                tried += candidates(h, p, lengths, longest)
                first.append(len(tried))
            found = index.find(tried)
            hits = np.flatnonzero(found >= 0)
            at = np.searchsorted(hits, first)
            made = [index.rule(int(found[hits[i]])) if i < j else (None, default) for i, j in zip(at[:-1].tolist(), at[1:].tolist())]
            columns = [[h for h, _ in parts], [p for _, p in parts], [r for r, _ in made], [v for _, v in made]]
            yield pa.RecordBatch.from_arrays([*(b.column(n) for n in names), *(pa.array(c, pa.string()) for c in columns)], names=[*names, *new])

    return pages.mapInArrow(run, schema)
