"""The given tables, and the denormalised fact table that layouts are built on."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def denormalized(spark: SparkSession, sf_dir: str) -> DataFrame:
    """lineitem with its order, customer, part, supplier, and both nations and regions, and the month of the
    order as ``part_key``.  Dimensions are left to the optimiser's size checks; nation and region (25 and 5
    rows by definition) are broadcast."""
    t = lambda n: table(spark, sf_dir, n)
    nation = t("nation").join(F.broadcast(t("region")), F.col("n_regionkey") == F.col("r_regionkey"))
    place = lambda side: F.broadcast(nation.select(F.col("n_nationkey").alias(f"{side}_nationkey"), F.col("n_name").alias(f"{side}_nation"), F.col("r_name").alias(f"{side}_region")))
    customer = t("customer").select("c_custkey", "c_name", "c_acctbal", "c_nationkey", "c_mktsegment").join(place("c"), "c_nationkey")
    supplier = t("supplier").select("s_suppkey", "s_nationkey").join(place("s"), "s_nationkey")
    orders = t("orders").join(customer, F.col("o_custkey") == F.col("c_custkey"))
    return (
        t("lineitem")
        .join(orders, F.col("l_orderkey") == F.col("o_orderkey"))
        .join(t("part"), F.col("l_partkey") == F.col("p_partkey"))
        .join(supplier, F.col("l_suppkey") == F.col("s_suppkey"))
        .drop("s_suppkey")
        .withColumn("part_key", F.date_trunc("month", "o_orderdate").cast("timestamp_ntz"))
    )


#: The same table as SQL, for oracles.
DENORMALIZED_SQL = """
SELECT l.*, o.*, c.c_custkey, c.c_name, c.c_acctbal, c.c_nationkey, c.c_mktsegment, p.*, s.s_nationkey,
  cn.n_name AS c_nation, cr.r_name AS c_region, sn.n_name AS s_nation, sr.r_name AS s_region,
  CAST(date_trunc('month', o_orderdate) AS TIMESTAMP) AS part_key
FROM lineitem l JOIN orders o ON l_orderkey = o_orderkey JOIN customer c ON o_custkey = c_custkey JOIN part p ON l_partkey = p_partkey
JOIN supplier s ON l_suppkey = s_suppkey JOIN nation cn ON c_nationkey = cn.n_nationkey JOIN region cr ON cn.n_regionkey = cr.r_regionkey
JOIN nation sn ON s_nationkey = sn.n_nationkey JOIN region sr ON sn.n_regionkey = sr.r_regionkey
"""


def documents_with_labels(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents with optional labels, without their texts: unlabelled rows carry nulls."""
    d = table(spark, sf_dir, "documents").select("doc_id", "lang", "source", "n_chars")
    return d.join(table(spark, sf_dir, "labels"), "doc_id", "left")


def events_by_day(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "events").withColumn("part_key", F.date_trunc("day", "ts").cast("timestamp_ntz"))
