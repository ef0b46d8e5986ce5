"""SQL entry: functions and table functions for masks."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import types as T
from pyspark.sql.functions import pandas_udf, udtf


@pandas_udf(T.StringType())
def agree_text(a: pd.Series, b: pd.Series) -> pd.Series:
    """0/1 text of the agree-set of two code arrays (any width)."""
    return pd.Series(["".join("1" if x == y and x >= 0 else "0" for x, y in zip(p, q)) for p, q in zip(a, b)])


@udtf(returnType=T.StructType([T.StructField("position", T.IntegerType()), T.StructField("attribute", T.StringType())]))
class MaskAttributes:
    """mask_attributes('0110', array('a', 'b', 'c', 'd')): a row per attribute in the mask."""

    def eval(self, mask: str, names: list):
        for i, c in enumerate(mask or ""):
            if c == "1":
                yield i, names[i]


@udtf(returnType=T.StructType([T.StructField("mask", T.StringType())]))
class MaskPrefixes:
    """mask_prefixes('0110'): the labels of the mask's path in the prefix tree, root first."""

    def eval(self, mask: str):
        if mask is None:
            return
        yield ("0" * len(mask),)
        for i, c in enumerate(mask):
            if c == "1":
                yield (mask[: i + 1] + "0" * (len(mask) - i - 1),)


@pandas_udf(T.LongType())
def histogram_size(mask: pd.Series) -> int:
    """Aggregate: distinct masks of a (small) group."""
    return int(mask.nunique())


def register(spark: SparkSession) -> None:
    spark.udf.register("agree_text", agree_text)
    spark.udf.register("histogram_size", histogram_size)
    spark.udtf.register("mask_attributes", MaskAttributes)
    spark.udtf.register("mask_prefixes", MaskPrefixes)
