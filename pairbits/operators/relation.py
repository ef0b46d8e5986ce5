"""Relations: attribute order, row positions, codes, unordered pairs."""

from __future__ import annotations

import tempfile
import zipfile
from dataclasses import dataclass, field
from pathlib import Path

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions import masks


@dataclass(frozen=True)
class RelationSpec:
    """Order of attributes (fixes bit positions), key columns and null policy ('equal': null agrees
    with null; 'distinct': null agrees with nothing). NaN equals NaN and -0.0 equals 0.0."""

    name: str
    attrs: tuple[str, ...]
    id_cols: tuple[str, ...] = ()
    nulls: str = "equal"
    schema: T.StructType | None = field(default=None, compare=False)

    def __post_init__(self):
        if self.nulls not in ("equal", "distinct"):
            raise ValueError("nulls is 'equal' or 'distinct'")
        if len(set(self.attrs)) != len(self.attrs):
            raise ValueError("attributes repeat")
        object.__setattr__(self, "attrs", tuple(self.attrs))
        object.__setattr__(self, "id_cols", tuple(self.id_cols))

    @classmethod
    def infer(cls, df: DataFrame, name: str = "r", id_cols=(), nulls: str = "equal", attrs=None) -> "RelationSpec":
        attrs = tuple(attrs or [c for c in df.columns if c not in id_cols])
        return cls(name, attrs, tuple(id_cols), nulls, T.StructType([df.schema[a] for a in attrs]))

    @property
    def m(self) -> int:
        return len(self.attrs)

    def check(self, df: DataFrame) -> None:
        """Refuses a frame whose attributes differ in name or type."""
        have = {f.name: f.dataType for f in df.schema}
        for a in self.attrs:
            if a not in have:
                raise ValueError(f"{self.name}: attribute {a} is missing")
            if self.schema is not None and self.schema[a].dataType != have[a]:
                raise ValueError(f"{self.name}: {a} is {have[a].simpleString()}, not {self.schema[a].dataType.simpleString()}")

    def mask(self, attrs) -> int:
        return masks.mask_of(attrs, self.attrs)

    def bit(self, attr: str) -> int:
        return 1 << (self.m - 1 - self.attrs.index(attr))


def with_positions(df: DataFrame, spec: RelationSpec, start: int = 1) -> DataFrame:
    """Adds `rid`, dense from `start`, in the order of the id columns (all columns where there are
    none). Rows are range-partitioned and numbered inside partitions; only one count per partition goes
    to the driver, so nothing is sorted in one task."""
    order = [F.col(c) for c in (spec.id_cols or df.columns)]
    spark = df.sparkSession
    parts = max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))
    ranged = df.repartitionByRange(parts, *order).withColumn("pid_", F.spark_partition_id()).persist()
    counts = {r[0]: r[1] for r in ranged.groupBy("pid_").count().collect()}
    offset, offsets = start - 1, []
    for p in sorted(counts):
        offsets.append((p, offset))
        offset += counts[p]
    if not offsets:
        return df.withColumn("rid", F.lit(None).cast("long"))
    known = F.broadcast(spark.createDataFrame(offsets, "pid_ int, base_ long"))
    inside = F.row_number().over(Window.partitionBy("pid_").orderBy(*order)).cast("long")
    return ranged.withColumn("at_", inside).join(known, "pid_").withColumn("rid", F.col("base_") + F.col("at_")).drop("pid_", "at_", "base_")


def ship(spark) -> None:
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


def canonical(c: Column, kind: T.DataType) -> Column:
    """Text under which equal values, and only those, are equal; null for null."""
    if isinstance(kind, (T.DoubleType, T.FloatType)):
        return F.when(F.isnan(c), F.lit("NaN")).otherwise((c + F.lit(0.0)).cast("string"))
    if isinstance(kind, T.MapType):
        return F.when(c.isNotNull(), F.to_json(F.struct(F.array_sort(F.map_entries(c)).alias("v"))))
    if isinstance(kind, (T.ArrayType, T.StructType)):
        return F.when(c.isNotNull(), F.to_json(F.struct(c.alias("v"))))
    if isinstance(kind, T.BinaryType):
        return F.hex(c)
    if isinstance(kind, T.TimestampType):  # its text repeats an hour when clocks go back
        return F.unix_micros(c).cast("string")
    return c.cast("string")


def long_form(df: DataFrame, spec: RelationSpec) -> DataFrame:
    """(rid, attr, value): one row per cell; values are canonical texts."""
    cells = [F.struct(F.lit(k).alias("attr"), canonical(F.col(f"`{a}`"), df.schema[a].dataType).alias("value")) for k, a in enumerate(spec.attrs)]
    return df.select("rid", F.explode(F.array(*cells)).alias("c")).select("rid", "c.attr", "c.value")


#: Rows of a value from which its code is broadcast; at most cells / HOT_ROWS values have as many.
HOT_ROWS = 1_000_000


def encode(df: DataFrame, dictionary: DataFrame, spec: RelationSpec) -> DataFrame:
    """(rid, codes ARRAY<BIGINT>): joins in long form, frequent values apart. Under nulls='distinct' a null gets the code
    -rid-1, which agrees with nothing."""
    cells = long_form(df, spec)
    d = dictionary.select(F.col("attr").alias("a_"), F.col("value").alias("v_"), "code", "freq")
    # a value with very many rows would be one task's work: such values are few, and broadcast
    often = F.broadcast(d.where(F.col("freq") > HOT_ROWS).select(F.col("a_").alias("ha"), F.col("v_").alias("hv"), F.col("code").alias("hc")))
    hot = cells.join(often, (F.col("attr") == F.col("ha")) & F.col("value").eqNullSafe(F.col("hv")), "left")
    rest, d = hot.where("hc IS NULL").select("rid", "attr", "value"), d.where(F.col("freq") <= HOT_ROWS)
    known = hot.where("hc IS NOT NULL").select("rid", "attr", "value", F.col("hc").alias("code"))
    joined = rest.join(d, (F.col("attr") == F.col("a_")) & F.col("value").eqNullSafe(F.col("v_")), "left").select("rid", "attr", "value", "code").unionByName(known)
    code = F.col("code")
    if spec.nulls == "distinct":
        code = F.when(F.col("value").isNull(), -F.col("rid") - 1).otherwise(code)
    out = joined.groupBy("rid").agg(F.sort_array(F.collect_list(F.struct("attr", code.alias("code")))).alias("cells"))
    return out.select("rid", F.col("cells.code").alias("codes"))


def cells_of(coded: DataFrame, id_col: str = "rid") -> DataFrame:
    """(rid, attr, code) of a coded relation."""
    return coded.select(id_col, F.posexplode("codes").alias("attr", "code"))


def unordered_pairs(r: DataFrame, s: DataFrame | None = None, rid: str = "rid") -> DataFrame:
    """(a, b) row ids of the pairs of r with s, each unordered pair once, no row with itself; s, when
    given, is a subset of r. A theta join: meant for definitions and tests."""
    left = r.select(F.col(rid).alias("a"))
    right = (r if s is None else s).select(F.col(rid).alias("b"))
    if s is None:
        return left.join(right, F.col("a") < F.col("b"))
    inside = s.select(F.col(rid).alias("s_"), F.lit(True).alias("in_"))
    left = left.join(inside, F.col("a") == F.col("s_"), "left").select("a", F.coalesce("in_", F.lit(False)).alias("in_"))
    return left.join(right, (F.col("a") != F.col("b")) & (~F.col("in_") | (F.col("a") < F.col("b")))).select("a", "b")
