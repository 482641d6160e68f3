"""Sort phase: customer sequences, in long and packed form, and the item dictionary."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from seqmine.stages import numbered


def build_positions(purchases: DataFrame) -> DataFrame:
    """(cid, pos, t, item): items of equal timestamps are one transaction; positions count a customer's transactions
    from 1. Rows with nulls and repeated items go. The long form shuffles and spills row by row, once, by customer."""
    rows = purchases.select("cid", "t", "item").where("cid is not null and t is not null and item is not null").repartition("cid").distinct()
    return rows.select("cid", F.dense_rank().over(Window.partitionBy("cid").orderBy("t")).alias("pos"), "t", "item")


def build_sequences(purchases: DataFrame) -> DataFrame:
    """(cid, elems): one row a customer, its transactions in time order, each with its sorted set of items."""
    rows = purchases.where("cid is not null and t is not null and item is not null")
    baskets = rows.groupBy("cid", "t").agg(F.array_sort(F.collect_set("item")).alias("items"))
    return baskets.groupBy("cid").agg(F.array_sort(F.collect_list(F.struct("t", "items"))).alias("elems"))


def item_dictionary(purchases: DataFrame, min_count: int = 1) -> DataFrame:
    """(item, iid, support): contiguous numbers, most supported item first, of items that enough customers bought."""
    frequent = purchases.select("cid", "item").distinct().groupBy("item").agg(F.count("*").alias("support")).where(F.col("support") >= min_count)
    return numbered(frequent, "iid", F.desc("support"), "item").select("item", "iid", "support")
