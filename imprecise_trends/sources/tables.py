"""Objects of the two experiment streams from the given tables, and readers of other formats."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

SALES_PATH = [[], ["r_name"], ["r_name", "p_type"], ["r_name", "p_type", "c_mktsegment"], ["r_name", "p_type", "c_mktsegment", "s_nation"]]
EVENT_PATH = [[], ["event_type"], ["event_type", "k_bin"], ["event_type", "k_bin", "user_bin"]]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def sales_objects(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Line items with the dimensions of their customer, part and supplier: seed, cents, tick (days) and dimensions.

    Only region and nation are small by nature and may always be broadcast; how the other tables are
    joined is left to their sizes.
    """
    t = {n: table(spark, sf_dir, n) for n in ("lineitem", "orders", "customer", "nation", "region", "part", "supplier")}
    place = t["nation"].join(F.broadcast(t["region"]), F.col("n_regionkey") == F.col("r_regionkey"))
    customer = t["customer"].join(F.broadcast(place.select(F.col("n_nationkey").alias("ck"), "n_name", "r_name")), F.col("c_nationkey") == F.col("ck")).select("c_custkey", "c_mktsegment", "n_name", "r_name")
    supplier = t["supplier"].join(F.broadcast(t["nation"].select(F.col("n_nationkey").alias("sk"), F.col("n_name").alias("s_nation"))), F.col("s_nationkey") == F.col("sk")).select("s_suppkey", "s_nation")
    rows = (t["lineitem"].select("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_extendedprice", "l_shipdate")
            .join(t["orders"].select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey"))
            .join(customer, F.col("o_custkey") == F.col("c_custkey")).join(t["part"].select("p_partkey", "p_type", "p_brand"), F.col("l_partkey") == F.col("p_partkey"))
            .join(supplier, F.col("l_suppkey") == F.col("s_suppkey")))
    return rows.select(
        F.expr("l_orderkey * 8 + l_linenumber + 131 * l_partkey + 1009 * l_suppkey").alias("seed"), F.round(F.col("l_extendedprice") * 100).cast("long").alias("cents"),
        (F.datediff("l_shipdate", F.lit("1995-01-01").cast("date")) + 1).cast("long").alias("tick"), "r_name", "n_name", "p_type", "p_brand", "c_mktsegment", "s_nation", "l_shipdate")


def item_objects(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Line items joined with parts only."""
    rows = table(spark, sf_dir, "lineitem").join(table(spark, sf_dir, "part").select("p_partkey", "p_type", "p_brand"), F.col("l_partkey") == F.col("p_partkey"))
    return rows.select(F.expr("l_orderkey * 8 + l_linenumber + 131 * l_partkey + 1009 * l_suppkey").alias("seed"), F.round(F.col("l_extendedprice") * 100).cast("long").alias("cents"),
                       (F.datediff("l_shipdate", F.lit("1995-01-01").cast("date")) + 1).cast("long").alias("tick"), "p_type", "p_brand", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_shipdate")


def as_event_objects(events: DataFrame) -> DataFrame:
    """The same columns from event rows, batch or streaming."""
    k = F.get_json_object("props", "$.k").cast("long")
    return events.select(F.col("event_id").alias("seed"), F.round(F.col("value") * 100).cast("long").alias("cents"),
                         (F.timestamp_diff("HOUR", F.lit("2024-01-01 00:00:00").cast("timestamp_ntz"), F.col("ts").cast("timestamp_ntz")) + 1).cast("long").alias("tick"),
                         "event_type", k.alias("k"), F.floor(k / 10).cast("long").alias("k_bin"), (F.col("user_id") % 12).alias("user_bin"), F.col("ts").cast("timestamp").alias("ts"), "event_id")


def event_objects(spark: SparkSession, sf_dir: str) -> DataFrame:
    return as_event_objects(table(spark, sf_dir, "events"))


def read_as(spark: SparkSession, path: str, kind: str, schema) -> DataFrame:
    """User feeds as parquet, orc, json or csv, with a declared schema: nothing is inferred."""
    reader = spark.read.schema(schema)
    return reader.option("header", True).csv(path) if kind == "csv" else reader.format(kind).load(path)


def scratch(spark: SparkSession) -> str:
    """A new folder that all executors share: below `spark.checkpoint.dir`, or a temporary one where driver and executors are one process."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found and not spark.sparkContext.master.startswith("local["):
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    return f"{found or 'file://' + tempfile.mkdtemp(prefix='shared-')}/trends-{uuid.uuid4().hex}"
