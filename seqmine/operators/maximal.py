"""Maximal phase: sequences contained in no other one, by atomic ids or by itemsets."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from seqmine.model import render
from seqmine.operators.candidates import deletions
from seqmine.stages import LOCAL_ROWS, Settled, settle, settled_rows


def with_elements(large: DataFrame, litemsets: DataFrame) -> DataFrame:
    """Add elements array<array<string>>: each id's items in place of the id."""
    single = large.select("seq").distinct().select("seq", F.posexplode("seq").alias("i", "lid")).join(litemsets.select("lid", "items"), "lid")
    elements = single.groupBy("seq").agg(F.array_sort(F.collect_list(F.struct("i", "items"))).alias("e")).select("seq", F.col("e.items").alias("elements"))
    return large.join(elements, "seq")


def item_deletions(elements: Column) -> Column:
    """All sequences that lack one item of one element; an element left empty goes."""
    without = lambda i, j: F.filter(
        F.transform(elements, lambda e, x: F.when(x == i, F.concat(F.slice(e, 1, j), F.slice(e, j + 2, F.size(e)))).otherwise(e)), lambda e: F.size(e) > 0
    )
    return F.flatten(F.transform(elements, lambda e, i: F.transform(e, lambda _, j: without(i, j))))


def drop_contained(candidates: DataFrame, cover: DataFrame) -> DataFrame:
    """Candidates (seq) that no longer large sequence contains; ``cover`` holds what those contain at this length."""
    return candidates.join(cover, "seq", "left_anti")


def cover_below(longer: DataFrame, k: int) -> DataFrame:
    """Distinct (k-1)-subsequences of k-sequences: what they contain one length down."""
    return longer.select(F.explode(deletions(F.col("seq"), k)).alias("seq")).distinct()


def keep_maximal_atomic(levels: dict[int, Settled]) -> DataFrame:
    """(k, seq, support) of sequences contained in no longer one, ids being opaque. Contained sequences are passed
    down length by length, so the levels need not be complete."""
    cover = out = None
    for k in sorted(levels, reverse=True):
        level = levels[k].df
        kept = level if cover is None else drop_contained(level, cover.hinted())
        kept = kept.select(F.lit(k).alias("k"), "seq", "support")
        out = kept if out is None else out.unionByName(kept)
        below = level.select("seq") if cover is None else level.select("seq").unionByName(cover.df).distinct()
        if k > 1:
            cover = settle(cover_below(below, k), "cover")
    return out


PATTERNS = "pattern string, elements array<array<string>>, k int, n_items int, support_count long"


def maximal_on_driver(levels: dict[int, Settled], litemsets: Settled, complete: bool) -> Settled | None:
    """``keep_maximal`` without a job, where all levels are on the driver and few; else None."""
    if litemsets.rows is None or any(v.rows is None for v in levels.values()) or sum(v.n for v in levels.values()) > LOCAL_ROWS:
        return None
    items = {r["lid"]: tuple(r["items"]) for r in litemsets.rows}
    large = {tuple(items[x] for x in r["seq"]): r["support"] for v in levels.values() for r in v.rows}
    size = lambda s: sum(map(len, s))

    def smaller(s):
        for i, e in enumerate(s):
            for j in range(len(e)):
                yield s[:i] + ((e[:j] + e[j + 1 :],) if len(e) > 1 else ()) + s[i + 1 :]

    if complete:
        inside = {d for s in large for d in smaller(s)}
    else:
        inside, cover = set(), set()
        for n in range(max(map(size, large), default=0), 0, -1):
            inside |= cover
            cover = {d for s in cover | {s for s in large if size(s) == n} for d in smaller(s)}
            if len(inside) > 50 * LOCAL_ROWS:
                return None
    rows = [("".join(f"({' '.join(e)})" for e in s), [list(e) for e in s], len(s), size(s), n) for s, n in large.items() if s not in inside]
    return settled_rows(litemsets.df.sparkSession, rows, PATTERNS)


def keep_maximal(large: DataFrame, litemsets: Settled, complete: bool) -> DataFrame:
    """(pattern, elements, k, n_items, support_count) contained in no other sequence at the level of itemsets, shorter,
    equally long or single ones.

    If ``large`` is complete, all subsets of a member are members, and one deleted item reaches every member that
    is not maximal. Otherwise what members contain is passed down item by item, members or not."""
    full = with_elements(large, litemsets.hinted())
    full = full.select(render(F.col("elements")).alias("pattern"), "elements", F.size("seq").alias("k"), F.aggregate("elements", F.lit(0), lambda n, e: n + F.size(e)).alias("n_items"), F.col("support").alias("support_count"))
    settled = settle(full, "patterns")
    if complete:
        inside = settled.df.select(F.explode(item_deletions(F.col("elements"))).alias("d")).select(render(F.col("d")).alias("pattern")).distinct()
        return settled.df.join(inside, "pattern", "left_anti")
    sizes = sorted((r[0] for r in settled.df.select("n_items").distinct().collect()), reverse=True)
    cover = out = None
    for n in range(sizes[0] if sizes else 0, 0, -1):
        level = settled.df.where(F.col("n_items") == n)
        kept = level if cover is None else level.join(cover.df.select("pattern"), "pattern", "left_anti")
        out = kept if out is None else out.unionByName(kept)
        all_n = level.select("pattern", "elements") if cover is None else level.select("pattern", "elements").unionByName(cover.df).dropDuplicates(["pattern"])
        if n > 1:
            down = all_n.select(F.explode(item_deletions(F.col("elements"))).alias("elements"))
            cover = settle(down.select(render(F.col("elements")).alias("pattern"), "elements").dropDuplicates(["pattern"]), "cover")
    return settled.df if out is None else out
