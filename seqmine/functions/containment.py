"""Containment of sequences as Column expressions: greedy leftmost matching, which is exact."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def _walk(elements: Column, wanted: Column, fits) -> Column:
    """Number of leading elements of ``wanted`` that ``elements`` matches in order."""
    step = lambda i, e: F.when((i < F.size(wanted)) & fits(e, F.get(wanted, i)), i + 1).otherwise(i)
    return F.aggregate(elements, F.lit(0), step)


def contains_ids(elements: Column, seq: Column) -> Column:
    """Does array<array<int>> contain the id sequence array<int>, one element an id?"""
    return _walk(elements, seq, lambda e, w: F.array_contains(e, w)) == F.size(seq)


def contains_sets(a: Column, b: Column) -> Column:
    """Does a sequence of sets ``a`` contain ``b``: each element of b inside another element of a, in order?"""
    return _walk(a, b, lambda e, w: F.size(F.array_except(w, e)) == 0) == F.size(b)


def earliest_end(elements: Column, seq: Column) -> Column:
    """1-based end of the shortest prefix of ``elements`` that contains ``seq``; null if none does."""
    start = F.struct(F.lit(0).alias("i"), F.lit(0).alias("at"), F.lit(0).alias("end"))

    def step(s: Column, e: Column) -> Column:
        hit = (s["i"] < F.size(seq)) & F.array_contains(e, F.get(seq, s["i"]))
        return F.struct(F.when(hit, s["i"] + 1).otherwise(s["i"]).alias("i"), (s["at"] + 1).alias("at"), F.when(hit, s["at"] + 1).otherwise(s["end"]).alias("end"))

    return F.aggregate(elements, start, step, lambda s: F.when(s["i"] == F.size(seq), s["end"]))


def latest_start(elements: Column, seq: Column) -> Column:
    """1-based start of the shortest suffix of ``elements`` that contains ``seq``; null if none does."""
    return F.size(elements) + 1 - earliest_end(F.reverse(elements), F.reverse(seq))
