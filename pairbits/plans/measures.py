"""Cost and accuracy measures: timers, counts, sizes, outcome flags."""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..operators import vectors
from ..operators.relation import RelationSpec


@dataclass
class Timed:
    status: str
    seconds: float
    checksum: int | None
    value: object = None
    agreements: int | None = None


def checksum(ev: DataFrame) -> tuple[int, int, int | None]:
    """(distinct masks, order-free checksum of masks and counts, equal values over all pairs): the action
    that ends a timed run, so that lazy evaluation hides no work and rivals can be compared. Equal values
    (occurrences times size) follow from group sizes too; None where masks are texts."""
    kind = ev.schema["mask"].dataType
    size = F.bit_count("mask") if isinstance(kind, T.LongType) else F.aggregate("mask", F.lit(0), lambda acc, w: acc + F.bit_count(w)) if isinstance(kind, T.ArrayType) else F.lit(None).cast("int")
    n, s, a = ev.agg(F.count(F.lit(1)), F.coalesce(F.bit_xor(F.xxhash64(F.to_json(F.struct("mask")), F.col("occ").cast("long"))), F.lit(0)), F.sum(F.col("occ") * size)).first()
    return n, s, None if isinstance(kind, T.StringType) else int(a or 0)


def timed(run: Callable[[], object], limit: float | None = None) -> Timed:
    """Runs, ends DataFrames by their checksum, and reports 'finished', 'over time' or 'crashed'."""
    began = time.perf_counter()
    try:
        value = run()
        _, mark, agreements = checksum(value) if isinstance(value, DataFrame) else (None, None, None)
    except Exception as e:
        from ..operators.lattice import TimeLimit

        return Timed("over time" if isinstance(e, TimeLimit) else "crashed", time.perf_counter() - began, None, None if isinstance(e, TimeLimit) else e)
    seconds = time.perf_counter() - began
    return Timed("finished" if limit is None or seconds <= limit else "over time", seconds, mark, value, agreements)


def characteristics(rows: DataFrame, spec: RelationSpec, ev: DataFrame) -> dict:
    """Rows, columns, distinct agree-sets, value vectors."""
    n = rows.count()
    v = vectors.count_value_vectors(rows, spec).agg(F.sum("vectors")).first()[0]
    return {"n": n, "m": spec.m, "agree_sets": ev.count(), "value_vectors": v}


def state_bytes(coded: DataFrame) -> DataFrame:
    return vectors.vector_bytes(vectors.value_vectors(coded))


def spark_counters(spark) -> dict:
    """Completed stages and tasks of the session so far, from the status tracker."""
    store = spark.sparkContext._jsc.sc().statusStore()
    sc = spark.sparkContext
    stages = store.stageList(None, False, False, sc._gateway.new_array(sc._jvm.double, 0), sc._jvm.java.util.ArrayList())
    out = {"stages": 0, "tasks": 0, "shuffle_write": 0, "spilled": 0}
    for i in range(stages.size()):
        s = stages.apply(i)
        out["stages"] += 1
        out["tasks"] += s.numCompleteTasks()
        out["shuffle_write"] += s.shuffleWriteBytes()
        out["spilled"] += s.diskBytesSpilled()
    return out


def speedups(results: DataFrame, base: str, rival: str) -> DataFrame:
    """Median seconds of rival over those of base, per relation, batch, ratio and op."""
    keys = ["relation", "batch", "ratio", "op"]
    med = results.where("status = 'finished'").groupBy(*keys, "method").agg(F.expr("percentile(seconds, 0.5)").alias("s"))
    a = med.where(F.col("method") == base).select(*keys, F.col("s").alias("a"))
    b = med.where(F.col("method") == rival).select(*keys, F.col("s").alias("b"))
    return a.join(b, keys).select(*keys, (F.col("b") / F.col("a")).alias("speedup"))
