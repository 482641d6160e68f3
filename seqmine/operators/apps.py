"""Uses of mined patterns: prefix ratios, recounts, supporters, supports of given sequences."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from seqmine.functions.containment import contains_sets
from seqmine.operators import counting
from seqmine.stages import Settled, settle


def prefix_ratio(answers: DataFrame, large: DataFrame) -> DataFrame:
    """For each sequence of ``answers`` (seq) and each 0 < k < length: how many of the customers that support its
    first k elements support its first k+1. ``large``: (seq, support) of all prefixes."""
    steps = answers.where(F.size("seq") > 1).select("seq", F.explode(F.sequence(F.lit(1), F.size("seq") - 1)).alias("k"))
    steps = steps.select("seq", "k", F.slice("seq", 1, F.col("k")).alias("head"), F.slice("seq", 1, F.col("k") + 1).alias("more"))
    known = large.select("seq", "support")
    joined = steps.join(known.select(F.col("seq").alias("head"), F.col("support").alias("head_support")), "head").join(known.select(F.col("seq").alias("more"), F.col("support").alias("more_support")), "more")
    return joined.select("seq", "k", "head_support", "more_support", (F.col("more_support") / F.col("head_support")).alias("ratio"))


def count_missing_prefixes(answers: DataFrame, known: DataFrame, encoded: DataFrame, packed: DataFrame) -> DataFrame:
    """(seq, support) of all prefixes of ``answers``: those not in ``known`` are counted in one more pass over the data,
    which miners that skip lengths need."""
    prefixes = answers.select(F.explode(F.transform(F.sequence(F.lit(1), F.size("seq")), lambda k: F.slice("seq", 1, k))).alias("seq")).distinct()
    missing = settle(prefixes.join(known.select("seq"), "seq", "left_anti"), "prefixes")
    have = prefixes.join(known.select("seq", "support"), "seq")
    if not missing.n:
        return have
    longest = missing.df.agg(F.max(F.size("seq"))).first()[0]
    if missing.rows is not None:
        return have.unionByName(counting.count_trie(packed, missing))
    for k in range(1, longest + 1):
        have = have.unionByName(counting.count_join(encoded, missing.df.where(F.size("seq") == k), k))
    return have


def supporters(patterns: Settled, sequences: DataFrame) -> DataFrame:
    """(cid, pattern): who supports what. ``patterns``: pattern, elements; ``sequences``: cid, elems of (t, items).

    A few patterns are broadcast to the customers; many are dealt by the first item of their first element, and a
    customer goes where the items it holds are."""
    items = sequences.select("cid", F.col("elems.items").alias("sets"))
    if patterns.rows is not None:
        met = items.crossJoin(patterns.hinted().select("pattern", "elements"))
    else:
        routed = items.select("cid", "sets", F.explode(F.array_distinct(F.flatten("sets"))).alias("first"))
        met = routed.join(patterns.df.select("pattern", "elements", F.col("elements")[0][0].alias("first")), "first")
    return met.where(contains_sets(F.col("sets"), F.col("elements"))).select("cid", "pattern")


def support_of(queries: Settled, sequences: DataFrame) -> DataFrame:
    """(pattern, support_count) of given sequences, those without supporters included; one pass."""
    found = supporters(queries, sequences).groupBy("pattern").agg(F.count("*").alias("n"))
    return queries.df.select("pattern").join(found, "pattern", "left").select("pattern", F.coalesce("n", F.lit(0)).alias("support_count"))
