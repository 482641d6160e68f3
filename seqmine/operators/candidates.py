"""Candidate generation: prefix join with prune, its generalisation that grows by j, and the per-customer join."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def deletions(seq: Column, k: int) -> Column:
    """The k subsequences of a k-sequence that lack one element."""
    return F.transform(F.sequence(F.lit(1), F.lit(k)), lambda d: F.concat(F.slice(seq, 1, d - 1), F.slice(seq, d + 1, k)))


def _head(seq: str, n: int) -> Column:
    return F.slice(seq, 1, n) if n > 0 else F.array().cast("array<int>")


def join_same_prefix(prev: DataFrame, k: int) -> DataFrame:
    """k-sequences from (k-1)-sequences that agree on all but the last element, in both orders and with themselves.
    Pairs meet by an equi-join on the prefix; at k=2 the prefix is empty and the result all pairs (see count_pairs)."""
    a = prev.select(_head("seq", k - 2).alias("head"), "seq")
    b = prev.select(_head("seq", k - 2).alias("head"), F.element_at("seq", -1).alias("tail"))
    return a.join(b, "head").select(F.concat("seq", F.array("tail")).alias("seq"))


def prune(candidates: DataFrame, prev: DataFrame, k: int) -> DataFrame:
    """Drop candidates with a one-element deletion outside ``prev``. The two deletions the join came from are in it,
    so are equal deletions of a repeated element; distinct ones are counted."""
    parts = candidates.select("seq", F.array_distinct(deletions(F.col("seq"), k)).alias("parts"))
    single = parts.select("seq", F.size("parts").alias("n"), F.explode("parts").alias("part"))
    known = single.join(prev.select(F.col("seq").alias("part")), "part", "left_semi")
    return known.groupBy("seq").agg(F.count("*").alias("m"), F.first("n").alias("n")).where("m = n").select("seq")


def prefix_join_candidates(prev: DataFrame, k: int, pruned: bool = True) -> DataFrame:
    joined = join_same_prefix(prev, k)
    return prune(joined, prev, k) if pruned and k > 2 else joined


def join_on_driver(prev: list[tuple[int, ...]], k: int, pruned: bool, limit: int) -> list[tuple[int, ...]] | None:
    """The same candidates from a driver-sized level, without a job; None if more than ``limit`` would come out."""
    tails: dict[tuple, list[int]] = {}
    for s in prev:
        tails.setdefault(s[: k - 2], []).append(s[-1])
    known, out = set(prev), []
    for s in prev:
        for x in tails[s[: k - 2]]:
            c = (*s, x)
            if not pruned or k == 2 or all(c[:d] + c[d + 1 :] in known for d in range(k - 2)):
                out.append(c)
                if len(out) > limit:
                    return None
    return out


def suffix_join_candidates(large_k: DataFrame, k: int, j: int, pruned: bool = True) -> DataFrame:
    """(k+j)-sequences: two k-sequences agree on their first k-j elements; the first goes on with the second's last
    j. j=k crosses all with all. Pruned by the k-subsequences that lack j elements in a row."""
    if not 1 <= j <= k:
        raise ValueError("1 <= j <= k")
    a = large_k.select(_head("seq", k - j).alias("head"), "seq")
    b = large_k.select(_head("seq", k - j).alias("head"), F.slice("seq", k - j + 1, j).alias("tail"))
    joined = a.join(b, "head").select(F.concat("seq", "tail").alias("seq"))
    if not pruned:
        return joined
    windows = F.transform(F.sequence(F.lit(1), F.lit(k + 1)), lambda d: F.concat(F.slice("seq", 1, d - 1), F.slice("seq", d + j, k + j)))
    single = joined.select("seq", F.array_distinct(windows).alias("parts")).select("seq", F.size("parts").alias("n"), F.explode("parts").alias("part"))
    known = single.join(large_k.select(F.col("seq").alias("part")), "part", "left_semi")
    return known.groupBy("seq").agg(F.count("*").alias("m"), F.first("n").alias("n")).where("m = n").select("seq")


def split_join_candidates(occ_fwd: DataFrame, occ_rev: DataFrame) -> DataFrame:
    """(cid, seq): per customer, a left part that ends before a right part starts, once each: a customer has one row a
    part, and the parts' lengths are fixed, so no two pairs make the same sequence.

    Occurrences are joined on the customer, a hot customer's rows can be split by AQE; as a left part ends earliest and
    a right part starts latest, a customer holds the concatenation exactly if the two do not overlap."""
    joined = occ_fwd.select("cid", F.col("seq").alias("l"), "pos_end").join(occ_rev.select("cid", F.col("seq").alias("r"), "pos_start"), "cid").where("pos_end < pos_start")
    return joined.select("cid", F.concat("l", "r").alias("seq"))
