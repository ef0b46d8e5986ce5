"""Dictionaries: integer codes per attribute, stable under growth."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .relation import RelationSpec, long_form


def build_dictionary(df: DataFrame, spec: RelationSpec) -> DataFrame:
    """(attr, value, code, freq): codes from 0 in each attribute. df has `rid`.

    Counting is pre-aggregated; codes come from a rank per attribute and hash slice, with slice
    offsets, so that no single task ranks all values of a large attribute."""
    counts = long_form(df, spec).groupBy("attr", "value").agg(F.count(F.lit(1)).alias("freq"), F.min("rid").alias("first_"))
    return _numbered(counts, None)


def _numbered(counts: DataFrame, top: DataFrame | None) -> DataFrame:
    slices = max(1, int(counts.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    sliced = counts.withColumn("slice_", F.pmod(F.xxhash64("value"), F.lit(slices)).cast("int"))
    ranked = sliced.withColumn("at_", F.row_number().over(Window.partitionBy("attr", "slice_").orderBy("first_", "value")))
    sizes = ranked.groupBy("attr", "slice_").agg(F.max("at_").alias("n_"))
    w = Window.partitionBy("attr").orderBy("slice_").rowsBetween(Window.unboundedPreceding, -1)
    sizes = sizes.withColumn("base_", F.coalesce(F.sum("n_").over(w), F.lit(0)))
    if top is not None:
        sizes = sizes.join(F.broadcast(top), "attr", "left").withColumn("base_", F.col("base_") + F.coalesce("next_", F.lit(0)))
    out = ranked.join(sizes.select("attr", "slice_", "base_"), ["attr", "slice_"])
    return out.select("attr", "value", (F.col("base_") + F.col("at_") - 1).cast("long").alias("code"), F.col("freq").cast("long"))


def extend_dictionary(dictionary: DataFrame, batch: DataFrame, spec: RelationSpec) -> DataFrame:
    """The dictionary after inserting batch (which has `rid`): old codes stay, unseen values get the
    next ones, frequencies grow."""
    seen = long_form(batch, spec).groupBy("attr", "value").agg(F.count(F.lit(1)).alias("more_"), F.min("rid").alias("first_"))
    b = seen.select(F.col("attr").alias("a_"), F.col("value").alias("v_"), "more_", "first_")
    same = (F.col("attr") == F.col("a_")) & F.col("value").eqNullSafe(F.col("v_"))
    grown = dictionary.join(b, same, "left").select("attr", "value", "code", (F.col("freq") + F.coalesce("more_", F.lit(0))).alias("freq"))
    d = dictionary.select("attr", "value")
    unseen = b.join(d, same, "left_anti").select(F.col("a_").alias("attr"), F.col("v_").alias("value"), F.col("more_").alias("freq"), "first_")
    top = dictionary.groupBy("attr").agg((F.max("code") + 1).alias("next_"))  # one row per attribute
    return grown.unionByName(_numbered(unseen, top))


def shrink_dictionary(dictionary: DataFrame, batch: DataFrame, spec: RelationSpec, prune: bool = True) -> DataFrame:
    """The dictionary after deleting batch; values whose last row left go (prune)."""
    gone = long_form(batch, spec).groupBy("attr", "value").agg(F.count(F.lit(1)).alias("less_"))
    b = gone.select(F.col("attr").alias("a_"), F.col("value").alias("v_"), "less_")
    same = (F.col("attr") == F.col("a_")) & F.col("value").eqNullSafe(F.col("v_"))
    left = dictionary.join(b, same, "left").select("attr", "value", "code", (F.col("freq") - F.coalesce("less_", F.lit(0))).alias("freq"))
    return prune_empty(left) if prune else left


def prune_empty(dictionary: DataFrame) -> DataFrame:
    return dictionary.where("freq > 0")


# --- append-only form: a dictionary as signed parts ------------------------------------------------


def settled(parts: DataFrame) -> DataFrame:
    """One row per (attr, code) with summed frequencies; emptied values go. Parts of negative frequency
    need not name the value."""
    out = parts.groupBy("attr", "code").agg(F.max("value").alias("value"), F.sum("freq").alias("freq"))
    return prune_empty(out).select("attr", "value", "code", "freq")


def lookup(parts: DataFrame, batch: DataFrame, spec: RelationSpec, next_code: dict[int, int], broadcast: bool = True) -> DataFrame:
    """(attr, value, code, freq) of a batch's values only, freq counting the batch: known values keep
    their codes, unseen ones get the next codes of their attribute. The dictionary is scanned once, with
    the values of a small batch broadcast; it is not rewritten."""
    seen = long_form(batch, spec).groupBy("attr", "value").agg(F.count(F.lit(1)).alias("freq"), F.min("rid").alias("first_"))
    b = seen.select(F.col("attr").alias("a_"), F.col("value").alias("v_"))
    b = F.broadcast(b) if broadcast else b
    known = parts.join(b, (F.col("attr") == F.col("a_")) & F.col("value").eqNullSafe(F.col("v_")), "left_semi").groupBy("attr", "value").agg(F.min("code").alias("code"))
    k = known.select(F.col("attr").alias("a_"), F.col("value").alias("v_"), "code")
    same = (F.col("attr") == F.col("a_")) & F.col("value").eqNullSafe(F.col("v_"))
    both = seen.join(k, same, "left").select("attr", "value", "code", "freq", "first_")
    old = both.where("code IS NOT NULL").select("attr", "value", "code", F.col("freq").cast("long").alias("freq"))
    top = parts.sparkSession.createDataFrame([(a, c) for a, c in next_code.items()] or [(-1, 0)], "attr int, next_ long")
    new = _numbered(both.where("code IS NULL").select("attr", "value", "freq", "first_"), top)
    return old.unionByName(new)
