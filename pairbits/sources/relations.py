"""The relations of the experiments, built from the given tables, and the worked example."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.relation import RelationSpec, with_positions

#: The worked example, rows before the batch and the batch.
EMP_ATTRS = ("FN", "LN", "P", "S")
EMP = [(1, "John", "Bond", "Manager", 2500), (2, "Marie", "Miller", "Manager", 3000), (3, "Marie", "Bond", "Employee", 2000), (4, "Tom", "Gray", "Manager", 3000)]
EMP_DELETES = [4]
EMP_INSERTS = [(5, "John", "Miller", "Employee", 2000), (6, "Anna", "Scott", "Manager", 3000)]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def emp(spark: SparkSession, which: str = "current") -> tuple[DataFrame, RelationSpec]:
    rows = {"current": EMP, "inserts": EMP_INSERTS, "next": [r for r in EMP if r[0] not in EMP_DELETES] + EMP_INSERTS, "deletes": [r for r in EMP if r[0] in EMP_DELETES]}[which]
    df = spark.createDataFrame(rows, "rid long, FN string, LN string, P string, S int")
    return df, RelationSpec.infer(df, "emp", ["rid"])


def _keyed(df: DataFrame, key: str, name: str, attrs=None, shift: int = 1) -> tuple[DataFrame, RelationSpec]:
    """A unique integer key gives the position (shifted to start at 1)."""
    out = df.withColumn("rid", F.col(key).cast("long") + shift)
    attrs = list(attrs or df.columns)
    return out.select("rid", *attrs), RelationSpec.infer(out.select(*attrs), name)


def nation3(spark, d):
    return _keyed(table(spark, d, "nation"), "n_nationkey", "nation3")


def region2(spark, d):
    return _keyed(table(spark, d, "region"), "r_regionkey", "region2")


def supp4(spark, d):
    return _keyed(table(spark, d, "supplier"), "s_suppkey", "supp4")


def cust5(spark, d):
    return _keyed(table(spark, d, "customer"), "c_custkey", "cust5")


def part6(spark, d):
    return _keyed(table(spark, d, "part"), "p_partkey", "part6")


ORDERS = ["o_custkey", "o_orderstatus", "o_totalprice", "o_orderdate", "o_orderpriority"]


def orders5(spark, d, limit: int | None = 2000):
    df = table(spark, d, "orders")
    df = df.where(F.col("o_orderkey") <= limit) if limit is not None else df
    return _keyed(df, "o_orderkey", "orders5", ORDERS)


def line11(spark, d, limit: int | None = 500):
    df = table(spark, d, "lineitem")
    df = df.where(F.col("l_orderkey") <= limit) if limit is not None else df
    return with_positions(df, RelationSpec("line11", tuple(df.columns))), RelationSpec.infer(df, "line11")


def line11_rows(spark, d):
    """All of lineitem without positions, for builders that need none."""
    df = table(spark, d, "lineitem")
    return df, RelationSpec.infer(df, "line11")


def line15(spark, d, limit: int | None = 500):
    df = table(spark, d, "lineitem")
    df = df.where(F.col("l_orderkey") <= limit) if limit is not None else df
    o = table(spark, d, "orders").select("o_orderkey", "o_custkey", "o_orderstatus", "o_orderdate", "o_orderpriority")
    df = df.join(o, df.l_orderkey == o.o_orderkey).drop("o_orderkey")
    spec = RelationSpec.infer(df, "line15")
    return with_positions(df, spec), spec


EVENTS = ["ts", "user_id", "event_type", "value", "props"]


def event5(spark, d, limit: int | None = 2000):
    df = table(spark, d, "events")
    df = df.where(F.col("event_id") <= limit) if limit is not None else df
    return _keyed(df, "event_id", "event5", EVENTS)


def event10(spark, d, limit: int | None = 2000):
    df = table(spark, d, "events")
    df = df.where(F.col("event_id") <= limit) if limit is not None else df
    k = F.get_json_object("props", "$.k").cast("int")
    df = df.select(
        "event_id", "user_id", "event_type", "value", k.alias("k"), F.to_date("ts").alias("date"), F.hour("ts").alias("hour"), F.minute("ts").alias("minute"),
        F.dayofweek("ts").alias("weekday"), F.floor("value").alias("whole"), (k % 10).alias("k10"),
    )
    return _keyed(df, "event_id", "event10", df.columns[1:])


def doc4(spark, d):
    return _keyed(table(spark, d, "documents"), "doc_id", "doc4", ["text", "lang", "source", "n_chars"])


def supp13(spark, d):
    s, n, r = table(spark, d, "supplier"), table(spark, d, "nation"), table(spark, d, "region")
    df = s.join(F.broadcast(n), s.s_nationkey == n.n_nationkey).join(F.broadcast(r), F.col("n_regionkey") == r.r_regionkey)
    df = df.select(
        "s_suppkey", "s_name", "s_nationkey", "s_acctbal", "n_name", "n_regionkey", "r_name", F.floor(F.col("s_acctbal") / 1000).alias("band"), (F.col("s_acctbal") < 0).alias("debt"),
        (F.col("s_suppkey") % 10).alias("digit"), F.length("n_name").alias("n_len"), (F.col("s_nationkey") % 2).alias("odd"), F.substring("r_name", 1, 1).alias("initial"),
    )
    return _keyed(df, "s_suppkey", "supp13")


def nest109(spark, d):
    o, c, n, r = (table(spark, d, t) for t in ("orders", "customer", "nation", "region"))
    df = o.where("o_orderkey < 1000").join(F.broadcast(c), o.o_custkey == c.c_custkey).join(F.broadcast(n), F.col("c_nationkey") == n.n_nationkey).join(F.broadcast(r), F.col("n_regionkey") == r.r_regionkey)
    base = ["o_orderkey", "o_custkey", "o_orderstatus", "o_totalprice", "o_orderdate", "o_orderpriority", "c_name", "c_nationkey", "c_acctbal", "c_mktsegment", "n_name", "n_regionkey", "r_name"]
    cols = [F.col(x) for x in base] + [F.year("o_orderdate").alias("year")]
    price, acct = F.floor("o_totalprice").cast("long"), F.floor(F.col("c_acctbal") + 1000).cast("long")
    days = F.datediff(F.to_date("o_orderdate"), F.lit("1990-01-01").cast("date")).cast("long")
    for name, c_, hi in (("price", price, 19), ("acct", acct, 13), ("order", F.col("o_orderkey").cast("long"), 10), ("cust", F.col("o_custkey").cast("long"), 10), ("days", days, 13)):
        cols += [F.shiftright(c_, k).alias(f"{name}_{k}") for k in range(1, hi + 1)]
    for name, lengths in (("c_name", range(9, 19)), ("r_name", range(1, 7)), ("o_orderpriority", range(1, 4)), ("c_mktsegment", range(1, 5))):
        cols += [F.substring(name, 1, k).alias(f"{name}_p{k}") for k in lengths]
    cols += [F.floor(price / 10**k).alias(f"price_t{k}") for k in range(1, 6)]
    cols += [F.date_format("o_orderdate", "yyyy-MM").alias("month"), F.quarter("o_orderdate").alias("quarter")]
    out = df.select(*cols)
    return _keyed(out, "o_orderkey", "nest109")


def star46(spark, d):
    l, o, c, p, s, n, r = (table(spark, d, t) for t in ("lineitem", "orders", "customer", "part", "supplier", "nation", "region"))
    order = ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice"]
    l = l.orderBy(*order).limit(1000)
    df = l.join(o, l.l_orderkey == o.o_orderkey).join(c, F.col("o_custkey") == c.c_custkey).join(p, F.col("l_partkey") == p.p_partkey).join(s, F.col("l_suppkey") == s.s_suppkey)
    for side, key in (("c", "c_nationkey"), ("s", "s_nationkey")):
        nn = n.select(*[F.col(x).alias(f"{side}_{x}") for x in n.columns])
        rr = r.select(*[F.col(x).alias(f"{side}_{x}") for x in r.columns])
        df = df.join(F.broadcast(nn), F.col(key) == F.col(f"{side}_n_nationkey")).join(F.broadcast(rr), F.col(f"{side}_n_regionkey") == F.col(f"{side}_r_regionkey"))
    cols = [*l.columns, "o_custkey", "o_orderstatus", "o_totalprice", "o_orderdate", "o_orderpriority", "c_name", "c_nationkey", "c_acctbal", "c_mktsegment",
            "p_name", "p_brand", "p_type", "p_size", "p_retailprice", "s_name", "s_nationkey", "s_acctbal", "c_n_name", "c_n_regionkey", "c_r_name", "s_n_name", "s_n_regionkey", "s_r_name"]
    parts = []
    for t in ("l_shipdate", "o_orderdate"):
        parts += [F.year(t).alias(f"{t}_y"), F.quarter(t).alias(f"{t}_q"), F.month(t).alias(f"{t}_m"), F.dayofmonth(t).alias(f"{t}_d"), F.dayofweek(t).alias(f"{t}_w"), F.weekofyear(t).alias(f"{t}_k")]
    out = df.select(*cols, *parts)
    spec = RelationSpec("star46", tuple(out.columns), tuple(order))
    return with_positions(out, spec), RelationSpec.infer(out, "star46")


#: First and second letters of the counted pairs.
FIRST, SECOND = "abcdefghijklmnopqrstuvwxyz", "aeioulnrs"


def letter_pairs(n: int) -> list[str]:
    return [a + b for a in FIRST for b in SECOND][:n]


def doc222(spark, d, pairs: int = 217):
    docs, labels = table(spark, d, "documents"), table(spark, d, "labels")
    t = F.lower(F.coalesce("text", F.lit("")))
    counts = [((F.length(t) - F.length(F.replace(t, F.lit(p), F.lit("")))) / 2).cast("int").alias(f"n_{p}") for p in letter_pairs(pairs)]
    out = docs.join(labels, "doc_id", "left").select("doc_id", "lang", "source", "n_chars", "quality", "toxic", *counts)
    return _keyed(out, "doc_id", "doc222", out.columns[1:])


def emb64(spark, d, rows: int | None = 300):
    df = table(spark, d, "embeddings")
    key = df.columns[0]
    out = df.select(F.col(key).alias("key_"), *[F.floor(F.col("embedding")[k] * 20).alias(f"e{k}") for k in range(64)])
    out = out.where(F.col("key_") < rows) if rows is not None else out
    return _keyed(out, "key_", "emb64", out.columns[1:])


RELATIONS: dict[str, Callable] = {f.__name__: f for f in (nation3, region2, supp4, cust5, part6, orders5, line11, line15, event5, event10, doc4, supp13, nest109, star46, doc222, emb64)}
