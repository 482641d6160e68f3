"""Functions for SQL users. The Column forms in ``containment`` and ``model`` stay in the JVM and are the default; these
are for ad-hoc SQL over patterns as text."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from seqmine.model import parse


@F.pandas_udf(T.IntegerType())
def pattern_length(pattern: pd.Series) -> pd.Series:
    """Elements of a pattern's text; null for null."""
    return pattern.map(lambda p: None if p is None else len(parse(p))).astype("Int32")


@F.pandas_udf(T.BooleanType())
def contains_seq(a: pd.Series, b: pd.Series) -> pd.Series:
    """Does pattern a contain pattern b?"""
    from seqmine.naive import contains

    return pd.Series([None if x is None or y is None else contains(parse(x), parse(y)) for x, y in zip(a, b, strict=True)], dtype="boolean")


@F.pandas_udf(T.StringType())
def longest_pattern(pattern: pd.Series) -> str:
    """Of a group: the pattern with most elements, the first in text order among equals (grouped aggregate)."""
    return min(pattern.dropna(), key=lambda p: (-len(parse(p)), p), default=None)


@F.udtf(returnType="part string")
class Subsequences:
    """Table function: the patterns that lack one element of the one given."""

    def eval(self, pattern: str) -> Iterator[tuple[str]]:
        elements = ["(" + " ".join(e) + ")" for e in parse(pattern or "")]
        for part in sorted({"".join(elements[:k] + elements[k + 1 :]) for k in range(len(elements))}):
            if part:
                yield (part,)


@F.udtf(returnType="seq array<int>")
class SplitJoin:
    """Table function for one customer: the sequences of its left parts (sequence, earliest end) with right parts
    (sequence, latest start) that begin after them."""

    def eval(self, lefts: list, rights: list) -> Iterator[tuple[list[int]]]:
        for left in lefts or []:
            for right in rights or []:
                if left["pos_end"] < right["pos_start"]:
                    yield ([*left["seq"], *right["seq"]],)


def register(spark: SparkSession) -> None:
    spark.udtf.register("split_join", SplitJoin)
    spark.udf.register("pattern_length", pattern_length)
    spark.udf.register("contains_seq", contains_seq)
    spark.udf.register("longest_pattern", longest_pattern)
    spark.udtf.register("subsequences", Subsequences)
