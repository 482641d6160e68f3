"""Users' own purchases from files, and where results go."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from seqmine.model import PURCHASES


def read_purchases(spark: SparkSession, path: str, fmt: str = "parquet", **options) -> DataFrame:
    """(cid, t, item) from Parquet, ORC, CSV or JSON with the declared schema, never an inferred one; text files hold
    one transaction a line: customer, time and items, separated by tabs and spaces."""
    if fmt == "text":
        parts = spark.read.text(path).select(F.split("value", "\t").alias("p")).where(F.size("p") >= 3)
        return parts.select(F.col("p")[0].cast("long").alias("cid"), F.to_timestamp(F.col("p")[1]).alias("t"), F.explode(F.split(F.col("p")[2], " ")).alias("item"))
    return spark.read.format(fmt).schema(PURCHASES).options(**options).load(path)


def write_large(large: DataFrame, path: str) -> None:
    """Large sequences by length: a reader of one length opens its folder only."""
    large.write.mode("overwrite").partitionBy("k").parquet(path)


def write_encoded(encoded: DataFrame, table: str, buckets: int) -> None:
    """Transformed data bucketed by customer: later joins on cid need no exchange."""
    encoded.write.mode("overwrite").bucketBy(buckets, "cid").sortBy("cid", "pos").saveAsTable(table)
