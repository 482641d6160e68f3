"""Workload specifications: purchases (cid, t, item) from the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Columns each workload needs; Parquet scans read no others.
WORKLOADS = ("W1", "W2", "W3", "W4", "W5", "W6", "W7", "W8", "W9:toxic=1", "W9:toxic=0")
#: A word of W8: Latin letters between spaces.
WORD = "(?<![^ ])[a-z]+(?![^ ])"


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _orders(spark: SparkSession, sf_dir: str, item: str) -> DataFrame:
    orders = read(spark, sf_dir, "orders").select("o_orderkey", F.col("o_custkey").alias("cid"), F.col("o_orderdate").alias("t"))
    lines = read(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("o_orderkey"), "l_partkey")
    bought = orders.join(lines, "o_orderkey")
    if item == "partkey":
        return bought.select("cid", "t", F.col("l_partkey").cast("string").alias("item"))
    columns = {"type": F.col("p_type"), "brand": F.col("p_brand"), "both": F.concat_ws("/", "p_brand", "p_type")}
    parts = read(spark, sf_dir, "part").select(F.col("p_partkey").alias("l_partkey"), columns[item].alias("item"))
    return bought.join(parts, "l_partkey").select("cid", "t", "item")


def purchases(spark: SparkSession, sf_dir: str, workload: str) -> DataFrame:
    """Purchases of a workload W1 to W8, or of a class, as in W9:toxic=1; ``t`` is of any orderable type."""
    if workload in ("W1", "W2", "W3", "W4"):
        return _orders(spark, sf_dir, {"W1": "type", "W2": "brand", "W3": "both", "W4": "partkey"}[workload])
    if workload in ("W5", "W6"):
        kinds, unit = (("purchase", "click"), "day") if workload == "W5" else (("purchase", "error"), "week")
        events = read(spark, sf_dir, "events").select("user_id", "ts", "event_type").where(F.col("event_type").isin(*kinds))
        return events.select(F.col("user_id").alias("cid"), F.date_trunc(unit, "ts").alias("t"), F.col("event_type").alias("item"))
    if workload == "W7":
        return read(spark, sf_dir, "conversations").select(F.col("conv_id").alias("cid"), F.col("turn").alias("t"), F.col("role").alias("item"))
    if workload == "W8":
        lines = read(spark, sf_dir, "documents").select(F.col("doc_id").alias("cid"), F.posexplode(F.split("text", "\n")).alias("t", "line"))
        words = F.regexp_extract_all(F.lower("line"), F.lit(WORD), 0)
        return lines.select("cid", F.col("t").cast("long").alias("t"), F.explode(F.array_distinct(words)).alias("item"))
    if workload.startswith("W9:"):  # W8 of the documents with one label
        return purchases(spark, sf_dir, "W8").join(customers(spark, sf_dir, workload), "cid", "left_semi")
    raise ValueError(workload)


def customers(spark: SparkSession, sf_dir: str, workload: str) -> DataFrame:
    """Distinct cids of the population, customers without purchases included."""
    if workload.startswith("W9:"):
        column, value = workload[3:].split("=")
        return read(spark, sf_dir, "labels").where(F.col(column) == int(value)).select(F.col("doc_id").alias("cid")).distinct()
    table, key = {"W5": ("events", "user_id"), "W6": ("events", "user_id"), "W7": ("conversations", "conv_id"), "W8": ("documents", "doc_id")}.get(workload, ("orders", "o_custkey"))
    return read(spark, sf_dir, table).select(F.col(key).alias("cid")).distinct()
