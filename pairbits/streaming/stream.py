"""Streaming forms: maintenance by micro-batches, evidence per time window, running superset counters."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..functions import masks
from ..operators.evidence import pair_mask
from ..operators.relation import RelationSpec, canonical
from ..sources import state as versions


def assign_windows(df: DataFrame, time: str, kind: str, length: str, slide: str | None = None) -> DataFrame:
    """Adds win_start: tumbling or sliding windows (a row of a sliding window is repeated), or session
    windows closed by a gap of `length` (over all rows)."""
    if kind == "tumbling":
        return df.withColumn("win_start", F.window(time, length)["start"])
    if kind == "sliding":
        return df.withColumn("win_start", F.window(time, length, slide)["start"])
    if kind != "session":
        raise ValueError("kind is tumbling, sliding or session")
    # Rows closer than the gap never part, so neither do rows of one bucket as long as the gap: only
    # buckets (time span / gap of them) are put in order, and rows meet their bucket by an equi-join.
    gap = df.sparkSession.sql(f"SELECT unix_micros(timestamp_micros(0) + INTERVAL {length})").first()[0]
    micros = F.unix_micros(F.col(time).cast("timestamp"))
    placed = df.withColumn("bucket_", F.floor(micros / F.lit(gap)))
    buckets = placed.groupBy("bucket_").agg(F.min(micros).alias("low_"), F.max(micros).alias("high_"), F.min(time).alias("first_"))
    order = Window.partitionBy(F.lit(0)).orderBy("bucket_")
    cut = (F.col("low_") - F.lag("high_").over(order) >= gap) | F.lag("high_").over(order).isNull()
    starts = buckets.withColumn("win_start", F.last(F.when(cut, F.col("first_")), ignorenulls=True).over(order)).select("bucket_", "win_start")
    return placed.join(starts, "bucket_").drop("bucket_")


def window_evidence(df: DataFrame, spec: RelationSpec) -> DataFrame:
    """(win_start, mask, occ) of rows with win_start and rid: pairs inside each window only, by an
    equi-join on the window; windows bound the pairs."""
    side = lambda s: df.select(F.col("win_start").alias(f"w{s}"), F.col("rid").alias(f"rid{s}"), *[F.col(f"`{a}`").alias(f"{s}{k}") for k, a in enumerate(spec.attrs)])
    pairs = side("a").join(side("b"), (F.col("wa") == F.col("wb")) & (F.col("rida") < F.col("ridb")))
    pairs = pairs.select(F.col("wa").alias("win_start"), pair_mask(spec).alias("mask"))
    return pairs.where(~masks.is_empty(F.col("mask"), spec.m)).groupBy("win_start", "mask").agg(F.count(F.lit(1)).alias("occ"))


class Maintainer:
    """Applies micro-batches of rows with an `op` column ('+' or '-', absent: '+') to a state. The
    batch id is the state's version, so a replayed batch changes nothing; after a restart begin with
    `resumed`, which goes on from the last version in the state's folder."""

    def __init__(self, state: versions.State, horizon: str | None = None, time: str = "ts", **options):
        self.state, self.horizon, self.time, self.options = state, horizon, time, options

    @classmethod
    def resumed(cls, spark, folder: str, **options) -> "Maintainer":
        return cls(versions.load(spark, folder), **options)

    def __call__(self, batch: DataFrame, batch_id: int) -> None:
        version = batch_id + 1
        if version <= self.state.version:
            return
        batch = versions.checkpointed(batch, "micro-batch")
        if batch.isEmpty():
            return
        attrs = list(self.state.spec.attrs)
        deletes = None
        inserts = batch
        if "op" in batch.columns:
            deletes, inserts = batch.where("op = '-'").select(*attrs), batch.where("op = '+'")
            deletes = None if deletes.isEmpty() else deletes
        inserts = inserts.select(*attrs)
        if self.horizon is not None:
            # rows that leave the sliding frame once this batch is in
            newest = batch.agg(F.max(self.time)).first()[0]
            left = self.state.rows.where(F.col(self.time) < F.lit(newest) - F.expr(f"INTERVAL {self.horizon}")).select("rid")
            if not left.isEmpty():
                deletes = left if deletes is None else versions.prepare_deletes(self.state, deletes).select("rid").unionByName(left).distinct()
        inserts = None if inserts.isEmpty() else inserts
        self.state = versions.apply_batch(self.state, deletes, inserts, version, **self.options)


def maintain(stream: DataFrame, keeper: Maintainer, checkpoint: str, once: bool = True) -> StreamingQuery:
    """Starts the maintenance of a stream; with once it stops when all there is has been read."""
    writer = stream.writeStream.foreachBatch(keeper).option("checkpointLocation", checkpoint)
    return (writer.trigger(availableNow=True) if once else writer).start()


def counters_stream(stream: DataFrame, spec: RelationSpec, sets: list[int]) -> DataFrame:
    """Running (set, key, g, pairs): per attribute set and value, rows seen so far and their pairs;
    a stateful operator with one counter per key. Violations of X -> A are the pairs of X less those of
    X with A."""
    cells = []
    for s in sets:
        own = masks.attrs_of(s, spec.attrs)
        key = F.to_json(F.array(*[F.coalesce(F.concat(F.lit("v"), canonical(F.col(f"`{a}`"), stream.schema[a].dataType)), F.lit("n")) for a in own]))
        cells.append(F.struct(F.lit(s).cast("long").alias("set"), key.alias("key")))
    keyed = stream.select(F.explode(F.array(*cells)).alias("k")).select("k.set", "k.key")

    def count(key, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        g = state.get[0] if state.exists else 0
        g += sum(len(f) for f in frames)
        state.update((g,))
        yield pd.DataFrame([(key[0], key[1], g, g * (g - 1) // 2)], columns=["set", "key", "g", "pairs"])

    return keyed.groupBy("set", "key").applyInPandasWithState(count, "set long, key string, g long, pairs long", "g long", "update", GroupStateTimeout.NoTimeout)


def deduplicated(stream: DataFrame, keys: list[str], time: str, delay: str) -> DataFrame:
    return stream.withWatermark(time, delay).dropDuplicatesWithinWatermark(keys)


def windowed_counts(stream: DataFrame, time: str, delay: str, length: str, keys: list[str], slide: str | None = None) -> DataFrame:
    """Group sizes per event-time window: rows later than the watermark are dropped, others count in
    their window. Superset counts of a window follow as g(g-1)/2."""
    win = F.window(time, length, slide) if slide else F.window(time, length)
    return stream.withWatermark(time, delay).groupBy(win.alias("win"), *keys).agg(F.count(F.lit(1)).alias("g")).select(F.col("win.start").alias("win_start"), *keys, "g")


def as_of(events: DataFrame, version_times: DataFrame, time: str, unit: str = "hour") -> DataFrame:
    """Adds the state version valid at each row's time: the last one at or before it (null before the
    first; of versions of one time the largest). version_times: (version, at). Rows and versions are
    merged in time order inside each `unit`; what was valid before it is carried over from a row per unit,
    so no side is broadcast and no row meets more than one version."""
    unit_of = lambda c: F.date_trunc(unit, F.col(c).cast("timestamp"))
    versions = version_times.select(unit_of("at").alias("unit_"), F.col("at").alias("at_"), F.col("version").alias("v_"))
    rows = events.select(unit_of(time).alias("unit_"), F.col(time).alias("at_"), F.struct(*[F.col(f"`{c}`") for c in events.columns]).alias("row_"))
    last = versions.groupBy("unit_").agg(F.max(F.struct("at_", "v_")).alias("last_")).select("unit_", F.col("last_.v_").alias("last_"))
    units = rows.select("unit_").distinct().join(last, "unit_", "full")
    before = Window.partitionBy(F.lit(0)).orderBy("unit_").rowsBetween(Window.unboundedPreceding, -1)  # one row per unit
    carried = units.select("unit_", F.last("last_", ignorenulls=True).over(before).alias("carried_"))
    none = F.lit(None).cast(rows.schema["row_"].dataType)
    both = rows.withColumn("v_", F.lit(None).cast(versions.schema["v_"].dataType)).unionByName(versions.withColumn("row_", none))
    order = Window.partitionBy("unit_").orderBy("at_", F.col("row_").isNotNull(), "v_").rowsBetween(Window.unboundedPreceding, 0)
    met = both.withColumn("v_", F.last("v_", ignorenulls=True).over(order)).where("row_ IS NOT NULL")
    return met.join(carried, "unit_").select("row_.*", F.coalesce("v_", "carried_").alias("version"))


def near_pairs(df: DataFrame, time: str, rid: str, seconds: int) -> DataFrame:
    """(a, b) rows at most `seconds` apart: an interval join by time buckets, each row in its own and
    the next bucket."""
    t = F.unix_seconds(F.col(time).cast("timestamp"))
    side = df.select(F.col(rid).alias("id"), t.alias("t")).withColumn("b", F.floor(F.col("t") / seconds))
    left = side.select(F.col("id").alias("a"), F.col("t").alias("ta"), F.explode(F.array(F.col("b"), F.col("b") + 1, F.col("b") - 1)).alias("b"))
    right = side.select(F.col("id").alias("bid"), F.col("t").alias("tb"), "b")
    return left.join(right, "b").where((F.abs(F.col("ta") - F.col("tb")) <= seconds) & (F.col("a") < F.col("bid"))).select("a", F.col("bid").alias("b")).distinct()
