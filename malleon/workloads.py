"""The experiments' tables, made from the given ones."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from malleon.sources.flat import FlatStore, written
from malleon.sources.readers import table
from malleon.sources.wide import WideStore
from malleon.plans.tree import SchemaTree

FD5 = ["c1", "c2", "c3", "c4", "c5"]
GEO = ["r_regionkey", "r_name", "n_nationkey", "n_name", "c_mktsegment"]


def _gathered(name: str, *cols: str):
    return F.array_sort(F.collect_list(F.when(F.col(cols[0]).isNotNull(), F.struct(*cols)))).alias(name)


def segment_book(spark: SparkSession, d: str) -> DataFrame:
    """(nation, segment) with customers and their orders."""
    o = table(spark, d, "orders").select(F.col("o_custkey").alias("c_custkey"), "o_orderkey", "o_totalprice")
    rows = table(spark, d, "customer").select("c_nationkey", "c_mktsegment", "c_custkey").join(o, "c_custkey", "left")
    people = rows.groupBy("c_nationkey", "c_mktsegment", "c_custkey").agg(_gathered("orders", "o_orderkey", "o_totalprice"))
    return people.groupBy("c_nationkey", "c_mktsegment").agg(_gathered("persons", "c_custkey", "orders"))


def doc_categories(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "documents").groupBy("source").agg(_gathered("docs", "lang", "doc_id"))


def region_two_branches(spark: SparkSession, d: str) -> DataFrame:
    """Nations with suppliers and customers side by side."""
    s = table(spark, d, "supplier").groupBy(F.col("s_nationkey").alias("n_nationkey")).agg(_gathered("suppliers", "s_suppkey"))
    c = table(spark, d, "customer").groupBy(F.col("c_nationkey").alias("n_nationkey")).agg(_gathered("customers", "c_custkey"))
    n = table(spark, d, "nation").join(s, "n_nationkey", "left").join(c, "n_nationkey", "left")
    full = [F.coalesce(x, F.array().cast(f"array<struct<{k}: bigint>>")).alias(x) for x, k in (("suppliers", "s_suppkey"), ("customers", "c_custkey"))]
    return n.select("n_regionkey", "n_name", *full)


def region_names(spark: SparkSession, d: str) -> DataFrame:
    c = table(spark, d, "customer").groupBy(F.col("c_nationkey").alias("n_nationkey")).agg(_gathered("customers", "c_custkey", "c_name", "c_mktsegment"))
    n = table(spark, d, "nation").join(c, "n_nationkey").groupBy("n_regionkey").agg(_gathered("nations", "n_nationkey", "n_name", "customers"))
    return table(spark, d, "region").join(n, F.col("r_regionkey") == F.col("n_regionkey")).select("r_regionkey", "r_name", "nations")


def customer_orders(spark: SparkSession, d: str) -> DataFrame:
    o = table(spark, d, "orders").groupBy(F.col("o_custkey").alias("c_custkey")).agg(_gathered("orders", "o_orderkey", "o_orderpriority", "o_orderstatus"))
    c = table(spark, d, "customer").join(o, "c_custkey", "left")
    return c.select("c_custkey", "c_nationkey", "c_mktsegment", F.coalesce("orders", F.array().cast(o.schema["orders"].dataType)).alias("orders"))


def orders_lines(spark: SparkSession, d: str) -> DataFrame:
    l = table(spark, d, "lineitem").groupBy(F.col("l_orderkey").alias("o_orderkey")).agg(_gathered("lines", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity"))
    o = table(spark, d, "orders").join(l, "o_orderkey", "left")
    return o.select("o_orderkey", "o_orderpriority", F.coalesce("lines", F.array().cast(l.schema["lines"].dataType)).alias("lines"))


def part_pairs(spark: SparkSession, d: str) -> DataFrame:
    """Distinct pairs of parts that an order has both of, the smaller first, with what describes either side."""
    l = table(spark, d, "lineitem").select("l_orderkey", F.col("l_partkey").alias("gid")).distinct()
    a, b = l.withColumnRenamed("gid", "gid1"), l.withColumnRenamed("gid", "gid2")
    pairs = a.join(b, "l_orderkey").where("gid1 < gid2").select("gid1", "gid2").distinct()
    p = table(spark, d, "part")
    side = lambda i: p.select(F.col("p_partkey").alias(f"gid{i}"), F.col("p_name").alias(f"name{i}"), F.col("p_type").alias(f"type{i}"), F.col("p_size").alias(f"size{i}"))
    return pairs.join(side(1), "gid1").join(side(2), "gid2").select(F.concat_ws("-", "gid1", "gid2").alias("pair_id"), "gid1", "name1", "type1", "size1", "gid2", "name2", "type2", "size2")


PAIR_TREE = SchemaTree.of(
    "part", ("p_partkey", "bigint"), ("p_name", "string"), ("p_type", "string"), ("p_size", "int"), ("p_brand", "string"),
    ("pairs", [("pair_id", "string"), ("gid1", "bigint"), ("name1", "string"), ("type1", "string"), ("size1", "int"), ("gid2", "bigint"), ("name2", "string"), ("type2", "string"), ("size2", "int")]),
)


def pair_store(spark: SparkSession, d: str) -> FlatStore:
    """Parts with the pairs they are the smaller side of, by natural keys: a pair's id is made of both part keys, which are 31 bits each at most."""
    p = table(spark, d, "part").select("p_partkey", "p_name", "p_type", "p_size", "p_brand")
    pairs = part_pairs(spark, d).withColumn("_key", F.shiftleft("gid1", 32) + F.col("gid2"))
    return FlatStore.from_keys(PAIR_TREE, {"": (p, "p_partkey", None), "pairs": (pairs, "_key", "gid1")})


_stored: dict[tuple[str, str, str], object] = {}


def _once(spark: SparkSession, d: str, kind: str, make):
    key = (spark.sparkContext.applicationId, d, kind)
    if key not in _stored:
        _stored[key] = make()
    return _stored[key]


def stored_pairs(spark: SparkSession, d: str) -> FlatStore:
    """The pair store on disk, a file set for each atom and each link; written once for an application and a folder."""
    return _once(spark, d, "vertical", lambda: pair_store(spark, d).materialised())


def stored_wide(spark: SparkSession, d: str) -> WideStore:
    """The same in full width: a table of parts and one of pairs, written once."""
    part = table(spark, d, "part").select("p_partkey", "p_name", "p_type", "p_size", "p_brand")
    return _once(spark, d, "wide", lambda: WideStore(written(part)[0], written(part_pairs(spark, d))[0], "p_partkey", "gid1"))


def conversations(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "conversations")


def fd5(spark: SparkSession, d: str) -> DataFrame:
    """event_id and five columns of ten values each, with c1 -> c2 on over half of the rows."""
    e = table(spark, d, "events")
    tens = lambda x: F.floor(x).cast("long") % 10
    c1 = F.col("user_id") % 10
    return e.select(
        "event_id", c1.alias("c1"), F.when(F.col("event_id") % 2 == 0, c1).otherwise(F.floor(F.col("event_id") / 10).cast("long") % 10).alias("c2"),
        tens(F.col("event_id") * 7919 / 13).alias("c3"), tens(F.col("value")).alias("c4"), (F.second("ts") % 10).cast("long").alias("c5"),
    )


def repaired(df: DataFrame, below: int | None = None) -> DataFrame:
    """fd5 after c2 := c1 on rows that break c1 -> c2: odd ids below a bound, or all."""
    hit = F.col("event_id") % 2 == 1 if below is None else (F.col("event_id") % 2 == 1) & (F.col("event_id") < below)
    return df.withColumn("c2", F.when(hit, F.col("c1")).otherwise(F.col("c2")))


def geo(spark: SparkSession, d: str) -> DataFrame:
    n = table(spark, d, "nation").join(table(spark, d, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    c = table(spark, d, "customer").join(F.broadcast(n), F.col("c_nationkey") == F.col("n_nationkey"))  # nation has a fixed 25 rows
    return c.select("c_custkey", *GEO)
