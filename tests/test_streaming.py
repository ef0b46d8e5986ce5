"""Streams give what the batch form gives."""

from pyspark.sql import functions as F

from pairbits.functions import registry
from pairbits.operators import evidence, multiset
from pairbits.operators.relation import RelationSpec
from pairbits.plans import measures, workloads
from pairbits.sources import io, relations, state
from pairbits.streaming import stream


def texts(ev, m):
    return {r["mask"]: r["occ"] for r in multiset.as_text(ev, m).collect()}


def test_maintenance(spark, tmp_path):
    rows = [(i, i % 3, i % 2) for i in range(12)]
    for part in range(3):
        spark.createDataFrame(rows[part * 4 : part * 4 + 4], "k int, a int, b int").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    schema = spark.read.parquet(str(tmp_path / "in")).schema
    spec = RelationSpec("s", ("a", "b"))
    empty = spark.createDataFrame([], "rid long, a int, b int")
    keeper = stream.Maintainer(state.create(empty, spec, evidence=spark.createDataFrame([], "mask long, occ long")))
    q = stream.maintain(io.event_stream(spark, str(tmp_path / "in"), schema), keeper, str(tmp_path / "ck"))
    q.awaitTermination()
    whole = spark.createDataFrame([(i + 1, a, b) for i, (_, a, b) in enumerate(rows)], "rid long, a int, b int")
    assert texts(keeper.state.evidence, 2) == texts(evidence.evidence_pairs(whole, spec), 2)
    before = keeper.state
    keeper(whole, 0)  # a replayed batch
    assert keeper.state is before


def test_counters(spark, tmp_path):
    spark.createDataFrame([(1, 1), (1, 2), (1, 1), (2, 1)], "a int, b int").coalesce(1).write.parquet(str(tmp_path / "in"))
    src = io.event_stream(spark, str(tmp_path / "in"), spark.read.parquet(str(tmp_path / "in")).schema)
    out = stream.counters_stream(src, RelationSpec("s", ("a", "b")), [2, 3])
    q = out.writeStream.format("memory").queryName("counters").outputMode("update").option("checkpointLocation", str(tmp_path / "ck")).trigger(availableNow=True).start()
    q.awaitTermination()
    got = {r["set"]: r["p"] for r in spark.sql("SELECT set, sum(pairs) AS p FROM counters GROUP BY set").collect()}
    assert got == {2: 3, 3: 1}


def test_windows_of_a_stream(spark, sf, tmp_path):
    events = relations.table(spark, sf, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    events.coalesce(1).write.parquet(str(tmp_path / "in"))
    src = io.event_stream(spark, str(tmp_path / "in"), events.schema)
    out = stream.windowed_counts(src, "ts", "1 hour", "1 hour", ["event_type"])
    q = out.writeStream.format("memory").queryName("wins").outputMode("append").option("checkpointLocation", str(tmp_path / "ck")).trigger(availableNow=True).start()
    q.awaitTermination()
    closed = spark.sql("SELECT * FROM wins")
    want = events.groupBy(F.window("ts", "1 hour")["start"].alias("win_start"), "event_type").count()
    assert closed.count() > 0 and closed.join(want, ["win_start", "event_type"]).where("g <> count").count() == 0


def test_sql_entry(spark):
    registry.register(spark)
    df, spec = relations.emp(spark)
    state.register_views(state.create(df, spec))
    assert spark.sql("SELECT sum(occ) FROM pb_evidence").first()[0] == 5
    assert spark.sql("SELECT count(*) FROM pb_dictionary").first()[0] == 11
    assert [r[1] for r in spark.sql("SELECT * FROM mask_attributes('0110', array('a','b','c','d'))").collect()] == ["b", "c"]
    assert spark.sql("SELECT count(*) FROM mask_prefixes('0110')").first()[0] == 3
    assert spark.sql("SELECT agree_text(array(1, 2), array(1, 3))").first()[0] == "10"


def test_measures(spark, sf):
    out = workloads.run_workload("W15", spark, sf, names=("cust5",))
    assert out.first()["status"] == "finished" and out.columns == [c.split()[0] for c in workloads.SCHEMA.split(", ")]
    assert measures.timed(lambda: 1 / 0).status == "crashed"
    assert measures.spark_counters(spark)["tasks"] > 0


def test_sources(spark, tmp_path):
    df = io.literal_relation(spark, [(1, "x"), (2, "y")], "a int, b string")
    for kind in ("csv", "json", "orc"):
        df.write.format(kind).option("header", "true").save(str(tmp_path / kind))
        assert io.read_text_table(spark, str(tmp_path / kind), kind, "a int, b string").count() == 2
    io.write_parquet(df, str(tmp_path / "p"), ("b",))
    assert io.read_parquet(spark, str(tmp_path / "p")).count() == 2
