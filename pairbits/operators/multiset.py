"""Counted agree-sets: frames (mask, occ) under multiset union and difference."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import masks


def occ(ev: DataFrame, mask: int, m: int) -> DataFrame:
    """One row: occurrences of a mask (0 where absent)."""
    return ev.where(F.col("mask") == masks.literal(mask, m)).agg(F.coalesce(F.sum("occ"), F.lit(0)).alias("occ"))


def support(ev: DataFrame) -> DataFrame:
    return ev.where("occ > 0").select("mask").distinct()


def ms_union(x: DataFrame, y: DataFrame) -> DataFrame:
    return x.select("mask", "occ").unionByName(y.select("mask", "occ")).groupBy("mask").agg(F.sum("occ").alias("occ"))


def ms_subtract(x: DataFrame, y: DataFrame, strict: bool = False) -> DataFrame:
    """x less y; counts are held at 0, or, if strict, a negative one raises."""
    both = x.select("mask", "occ").unionByName(y.select("mask", (-F.col("occ")).alias("occ"))).groupBy("mask").agg(F.sum("occ").alias("occ"))
    return _settled(both, strict)


def _settled(signed: DataFrame, strict: bool) -> DataFrame:
    if strict:
        bad = F.when(F.col("occ") < 0, F.raise_error(F.lit("an agree-set occurs fewer than 0 times"))).otherwise(F.col("occ"))
        signed = signed.withColumn("occ", bad.cast("long"))
    return signed.where("occ > 0")


def merge_evidence(ev: DataFrame, plus: DataFrame, minus: DataFrame, strict: bool = True) -> DataFrame:
    """next = current + plus - minus, in one pass of signed counts."""
    signed = ev.select("mask", "occ").unionByName(plus.select("mask", "occ")).unionByName(minus.select("mask", (-F.col("occ")).alias("occ")))
    return _settled(signed.groupBy("mask").agg(F.sum("occ").alias("occ")), strict)


def signed_merge(ev: DataFrame, signed: DataFrame, strict: bool = True) -> DataFrame:
    """next = current + a delta with signed counts."""
    both = ev.select("mask", "occ").unionByName(signed.select("mask", "occ"))
    return _settled(both.groupBy("mask").agg(F.sum("occ").alias("occ")), strict)


def signed_delta(plus: DataFrame, minus: DataFrame) -> DataFrame:
    """(mask, change) with changes other than 0."""
    both = plus.select("mask", F.col("occ").alias("change")).unionByName(minus.select("mask", (-F.col("occ")).alias("change")))
    return both.groupBy("mask").agg(F.sum("change").alias("change")).where("change <> 0")


def empty_occ(ev: DataFrame, n: int) -> DataFrame:
    """One row: how many of the n(n-1)/2 pairs agree on nothing."""
    return ev.agg((F.lit(n * (n - 1) // 2) - F.coalesce(F.sum("occ"), F.lit(0))).alias("occ"))


def with_empty(ev: DataFrame, n: int, m: int) -> DataFrame:
    """ev with the empty agree-set as a row of its own, where it occurs."""
    none = empty_occ(ev, n).where("occ > 0").select(masks.literal(0, m).alias("mask"), "occ")
    return ev.select("mask", "occ").unionByName(none)


def support_delta(before: DataFrame, after: DataFrame) -> DataFrame:
    """(mask, change): 'appeared' or 'vanished'."""
    a = before.where("occ > 0").select("mask", F.lit(1).alias("was"), F.lit(0).alias("is"))
    b = after.where("occ > 0").select("mask", F.lit(0).alias("was"), F.lit(1).alias("is"))
    both = a.unionByName(b).groupBy("mask").agg(F.max("was").alias("was"), F.max("is").alias("is"))
    return both.where("was <> is").select("mask", F.when(F.col("is") == 1, "appeared").otherwise("vanished").alias("change"))


def evidence_change(before: DataFrame, after: DataFrame) -> DataFrame:
    """(mask, change): signed differences of occurrences between two states."""
    return signed_delta(after, before)


def project_evidence(ev: DataFrame, names, kept) -> DataFrame:
    """Evidence over a subset of the attributes, without looking at the rows again."""
    out = ev.select(masks.project(F.col("mask"), names, kept).alias("mask"), "occ")
    return out.where(~masks.is_empty(F.col("mask"), len(kept))).groupBy("mask").agg(F.sum("occ").alias("occ"))


def as_text(ev: DataFrame, m: int) -> DataFrame:
    """Masks as 0/1 text, for printing and comparing."""
    return ev.withColumn("mask", masks.text(F.col("mask"), m))
