"""Value vectors: one bitmap per (attribute, value) over row positions, in chunks of 32,768, and the
inverted index from values to row ids.

A chunk without a value's rows has no bitmap (all 0).  Values rarer than `dense_min` in a chunk stay
in the postings form, which bounds the index by the number of cells.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .relation import RelationSpec, cells_of

CHUNK = 32_768


def chunk_of(rid):
    return F.bitmap_bucket_number(rid)


def value_vectors(coded: DataFrame, dense_min: int = 0) -> DataFrame:
    """(attr, code, chunk, bits, freq): bits is a bitmap of 4,096 bytes, lowest position first."""
    cells = cells_of(coded).where("code >= 0").withColumn("chunk", chunk_of(F.col("rid")))
    out = cells.groupBy("attr", "code", "chunk").agg(F.bitmap_construct_agg(F.bitmap_bit_position("rid")).alias("bits"), F.count(F.lit(1)).alias("freq"))
    return out.where(F.col("freq") >= dense_min) if dense_min else out


def postings(coded: DataFrame) -> DataFrame:
    """(attr, code, rid): the inverted index in join-friendly form."""
    return cells_of(coded).where("code >= 0").select("attr", "code", "rid")


def inverted_sets(coded: DataFrame) -> DataFrame:
    """(attr, code, rids): value clusters as sorted arrays."""
    return postings(coded).groupBy("attr", "code").agg(F.sort_array(F.collect_list("rid")).alias("rids"))


def sparse_postings(coded: DataFrame, dense_min: int) -> DataFrame:
    """(attr, code, chunk, rids) of values rarer than dense_min in a chunk; arrays are shorter than
    dense_min."""
    cells = postings(coded).withColumn("chunk", chunk_of(F.col("rid")))
    return cells.groupBy("attr", "code", "chunk").agg(F.collect_list("rid").alias("rids")).where(F.size("rids") < dense_min)


def count_value_vectors(df: DataFrame, spec: RelationSpec, approximate: bool = False) -> DataFrame:
    """(attr, vectors): distinct values per attribute (a null is a value)."""
    from .relation import canonical

    cols = [F.struct(canonical(F.col(f"`{a}`"), df.schema[a].dataType)) for a in spec.attrs]
    if approximate:
        counts = [F.approx_count_distinct(F.xxhash64(c)) for c in cols]
    else:
        counts = [F.count_distinct(c) for c in cols]
    one = df.agg(*[c.alias(f"n{k}") for k, c in enumerate(counts)])
    rows = F.array(*[F.struct(F.lit(a).alias("attr"), F.col(f"n{k}").alias("vectors")) for k, a in enumerate(spec.attrs)])
    return one.select(F.explode(rows).alias("r")).select("r.attr", "r.vectors")


class VectorIndex:
    """list / get / put / drop over a frame of value vectors."""

    def __init__(self, vectors: DataFrame):
        self.vectors = vectors

    def all(self) -> DataFrame:
        return self.vectors

    def get(self, attr: int, code: int) -> DataFrame:
        return self.vectors.where((F.col("attr") == attr) & (F.col("code") == code))

    def put(self, more: DataFrame) -> "VectorIndex":
        """Adds vectors; bitmaps of a (attr, code, chunk) already there are united."""
        both = self.vectors.unionByName(more)
        return VectorIndex(both.groupBy("attr", "code", "chunk").agg(F.bitmap_or_agg("bits").alias("bits"), F.sum("freq").alias("freq")))

    def drop(self, attr: int, code: int) -> "VectorIndex":
        return VectorIndex(self.vectors.where(~((F.col("attr") == attr) & (F.col("code") == code))))

    def select(self, wanted: DataFrame) -> DataFrame:
        """Vectors of the (attr, code) pairs of a batch."""
        return self.vectors.join(F.broadcast(wanted.select("attr", "code").distinct()), ["attr", "code"])


def apply_inserts(vectors: DataFrame, coded_batch: DataFrame) -> DataFrame:
    """Appends a batch's bits: rows of the batch only are touched; other vectors keep their absent
    chunks."""
    return VectorIndex(vectors).put(value_vectors(coded_batch)).all()


def apply_deletes(coded: DataFrame, gone: DataFrame, mode: str = "tombstone", alive: DataFrame | None = None):
    """'tombstone': (coded, alive) where alive has one bitmap per chunk without the deleted rows.
    'compact': (coded renumbered without gaps, None)."""
    left = coded.join(gone.select("rid"), "rid", "left_anti")
    if mode == "compact":
        return compact(left), None
    if mode != "tombstone":
        raise ValueError("mode is 'tombstone' or 'compact'")
    return left, alive_bitmaps(left)


def alive_bitmaps(coded: DataFrame) -> DataFrame:
    """(chunk, bits) of the rows that are there."""
    return coded.groupBy(chunk_of(F.col("rid")).alias("chunk")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("rid")).alias("bits"))


def dead_bitmaps(gone: DataFrame) -> DataFrame:
    """(chunk, bits) of deleted rows: what a batch appends, whatever the relation's size."""
    return gone.groupBy(chunk_of(F.col("rid")).alias("chunk")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("rid")).alias("bits"))


def compact(coded: DataFrame) -> DataFrame:
    """Renumbers positions so that chunks are dense again, keeping their order; chunk counts (one row
    per chunk) are summed in a frame."""
    from pyspark.sql import Window

    placed = coded.withColumn("chunk_", chunk_of(F.col("rid")))
    sizes = placed.groupBy("chunk_").agg(F.count(F.lit(1)).alias("n_"))
    before = F.coalesce(F.sum("n_").over(Window.orderBy("chunk_").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    sizes = sizes.withColumn("base_", before).drop("n_")
    inside = F.row_number().over(Window.partitionBy("chunk_").orderBy("rid"))
    return placed.withColumn("at_", inside).join(F.broadcast(sizes), "chunk_").withColumn("rid", (F.col("base_") + F.col("at_")).cast("long")).drop("chunk_", "at_", "base_")


def needs_compaction(coded: DataFrame, ratio: float = 0.3) -> bool:
    """Whether the positions between the first and last row are emptier than 1 - ratio."""
    n, low, high = coded.agg(F.count(F.lit(1)), F.min("rid"), F.max("rid")).first()
    return bool(n) and (high - low + 1 - n) > ratio * (high - low + 1)


def vector_bytes(vectors: DataFrame) -> DataFrame:
    """One row: number of vectors, bitmaps and their bytes."""
    return vectors.agg(F.count_distinct("attr", "code").alias("vectors"), F.count(F.lit(1)).alias("bitmaps"), F.coalesce(F.sum(F.length("bits")), F.lit(0)).alias("bytes"))
