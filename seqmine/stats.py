"""Cost and accuracy measures over runs and datasets."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from seqmine.operators.miners import Mined


def normalise(times: DataFrame, size: str = "size", seconds: str = "seconds") -> DataFrame:
    """Times relative to the smallest size of each group (algorithm, minsup)."""
    base = times.groupBy("algorithm", "minsup").agg(F.min_by(seconds, size).alias("base"))
    return times.join(base, ["algorithm", "minsup"]).withColumn("relative", F.col(seconds) / F.col("base")).drop("base")


def linearity(relative: DataFrame, size: str = "size") -> DataFrame:
    """Least-squares slope and R squared of relative time against size."""
    return relative.groupBy("algorithm", "minsup").agg(F.regr_slope("relative", size).alias("slope"), F.regr_r2("relative", size).alias("r2"))


def describe_dataset(positions: DataFrame) -> DataFrame:
    """Customers, transactions, rows, bytes of the items' names, and the mean number of transactions a customer and items
    a transaction."""
    per = positions.groupBy("cid", "pos").agg(F.count("*").alias("items"), F.sum(F.octet_length("item")).alias("bytes"))
    return per.agg(F.count_distinct("cid").alias("customers"), F.count("*").alias("transactions"), F.sum("items").alias("item_rows"), F.sum("bytes").alias("item_bytes")).select(
        "customers", "transactions", "item_rows", "item_bytes", F.round(F.col("transactions") / F.col("customers"), 6).alias("mean_transactions"), F.round(F.col("item_rows") / F.col("transactions"), 6).alias("mean_items")
    )


def wasted_work(mined: Mined, complete: Mined, answer_lengths: dict[int, int]) -> list[tuple[int, int, int]]:
    """(k, large sequences counted that are not maximal, candidates counted that proved small) of each counted pass.
    ``complete``: a run that has every large sequence; ``answer_lengths``: maximal sequences of each length."""
    out = []
    for p in mined.stats.passes:
        if p.counted:
            large = complete.levels[p.k].n if p.k in complete.levels else 0
            counted = p.n_after_delete if p.phase == "backward" else p.n_candidates
            out.append((p.k, max(0, p.n_large - answer_lengths.get(p.k, 0)), counted - min(p.n_large, large)))
    return out


def differences(a: DataFrame, b: DataFrame) -> DataFrame:
    """Rows of one answer that the other lacks, both ways: empty if the miners agree."""
    return a.exceptAll(b).withColumn("only_in", F.lit("first")).unionByName(b.exceptAll(a).withColumn("only_in", F.lit("second")))
