"""Workloads take their relations whole, and end their tenths where SQL does."""

import duckdb

from pairbits.plans import workloads
from pairbits.sources import relations


def test_tall_relations_are_whole(spark, sf2):
    for name, source in (("event10", "events"), ("line15", "lineitem"), ("orders5", "orders")):
        rows, _ = workloads._load(spark, sf2, name)
        assert rows.count() == relations.table(spark, sf2, source).count() > 2001, name
    assert workloads._load(spark, sf2, "event10", 100)[0].count() <= 100


def test_ends_are_exact(spark, sf2):
    events = workloads._load(spark, sf2, "event10")[0].select("rid")
    gaps = spark.range(30_011).selectExpr("id * id + id % 7 AS rid")
    for rows in (events, gaps, spark.range(1, 8).selectExpr("id AS rid"), spark.range(1).selectExpr("id AS rid")):
        con = duckdb.connect()
        con.register("r", rows.toPandas())
        want = con.execute("SELECT " + ", ".join(f"quantile_disc(rid, {k / 10})" for k in range(1, 11)) + " FROM r").fetchone()
        assert workloads._ends(rows) == list(want)
    assert workloads._ends(spark.range(0).selectExpr("id AS rid")) == []
