"""Exact duplicates by progressive refinement: length, then prefix hash, then full hash."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from seqmine.llm.common import checked_broadcast, free_names, materialize, table

#: Characters of a normalised text that the prefix hash reads.
PREFIX = 64


def normalised(text: Column) -> Column:
    """Each run of [space, tab..carriage return] becomes one space; single spaces are left alone, so the
    pattern touches only runs that change. Null counts as empty."""
    return F.regexp_replace(F.coalesce(text, F.lit("")), "[\\x09-\\x0D][\\x20\\x09-\\x0D]*|\\x20[\\x20\\x09-\\x0D]+", " ")


def _prefix_hash(norm: Column, chars: int) -> Column:
    return F.xxhash64(F.substring(norm, 1, chars))


def contested_prefixes(docs: DataFrame, text_col: str = "text", prefix_chars: int = PREFIX) -> DataFrame:
    """(n, p) of normalised texts that agree with another row's in length and in the hash of the first characters.

    Lengths are counted first; only rows of a contested length are counted by prefix hash. Counts are partial
    aggregates, so a group of any size is one row a task."""
    norm = normalised(F.col(text_col))
    sig = materialize(docs.select(F.length(norm).alias("n"), _prefix_hash(norm, prefix_chars).alias("p")).groupBy("n", "p").count(), "dedup-signatures")
    lengths = sig.groupBy("n").agg(F.sum("count").alias("rows")).where("rows > 1").select("n")
    return materialize(sig.join(lengths, "n", "left_semi").where("count > 1").select("n", "p"), "dedup-contested")


def exact_groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", prefix_chars: int = PREFIX, contested: DataFrame | None = None) -> DataFrame:
    """Groups of two or more equal normalised texts: (text_sha256, keep_id, group_size).

    Only rows that are contested by length and prefix are read in full and hashed. Null and empty texts are equal; null
    ids never become keep_id unless all ids of the group are null; rows that repeat a doc_id count as often as they
    occur; an empty table has no groups."""
    contested = contested if contested is not None else contested_prefixes(docs, text_col, prefix_chars)
    norm = normalised(F.col(text_col))
    full = docs.select(F.col(id_col).alias("id"), norm.alias("t")).select("id", F.length("t").alias("n"), _prefix_hash(F.col("t"), prefix_chars).alias("p"), "t")
    survivors = full.join(checked_broadcast(contested), ["n", "p"], "left_semi")
    return (
        survivors.select("id", F.sha2(F.encode("t", "UTF-8"), 256).alias("text_sha256"))
        .groupBy("text_sha256")
        .agg(F.min("id").alias("keep_id"), F.count("*").alias("group_size"))
        .where("group_size > 1")
    )


def mark_exact(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per input row: id, keep_id, group_size, kept, text_sha256 (asked for of every row, so unique
    texts are hashed as well in this last scan)."""
    digests = docs.select(F.col(id_col).alias("doc_id"), F.sha2(F.encode(normalised(F.col(text_col)), "UTF-8"), 256).alias("text_sha256"))
    groups = materialize(exact_groups(docs, id_col, text_col), "dedup-groups")
    return digests.join(checked_broadcast(groups), "text_sha256", "left").select(
        "doc_id",
        F.when(F.col("group_size").isNull(), F.col("doc_id")).otherwise(F.col("keep_id")).alias("keep_id"),
        F.coalesce("group_size", F.lit(1)).cast("long").alias("group_size"),
        F.when(F.col("group_size").isNull(), F.lit(True)).otherwise(F.col("doc_id").eqNullSafe(F.col("keep_id"))).alias("kept"),
        "text_sha256",
    )


def drop_exact(docs: DataFrame) -> DataFrame:
    """The rows of ``docs`` whose text has no equal text with a smaller doc_id, all columns kept, whatever their names.
    Rows that repeat a kept doc_id stay together: they are one document. Full texts are hashed only where length and
    prefix are contested; other rows join by a key of their own that meets nothing."""
    contested = contested_prefixes(docs)
    n, p, some, sha, keep = free_names(docs, "dedup_n", "dedup_p", "dedup_some", "dedup_sha", "dedup_keep")
    groups = materialize(exact_groups(docs, contested=contested), "dedup-groups").select(F.col("text_sha256").alias(sha), F.col("keep_id").alias(keep))
    norm = normalised(F.col("text"))
    keyed = docs.withColumns({n: F.length(norm), p: _prefix_hash(norm, PREFIX)})
    marked = keyed.join(checked_broadcast(contested).select(F.col("n").alias(n), F.col("p").alias(p), F.lit(True).alias(some)), [n, p], "left")
    hashed = marked.withColumn(sha, F.when(F.col(some), F.sha2(F.encode(norm, "UTF-8"), 256)).otherwise(F.col(p).cast("string")))
    return hashed.join(checked_broadcast(groups), sha, "left").where(F.col(keep).isNull() | F.col("doc_id").eqNullSafe(F.col(keep))).select(*docs.columns)


def op1_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mark_exact(table(spark, sf_dir, "documents"))


OP1_SQL = r"""
WITH n AS (SELECT doc_id, sha256(regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]+', ' ', 'g')) AS text_sha256 FROM documents)
SELECT doc_id, min(doc_id) OVER w AS keep_id, count(*) OVER w AS group_size,
       doc_id = min(doc_id) OVER w AS kept, text_sha256
FROM n WINDOW w AS (PARTITION BY text_sha256)
"""
