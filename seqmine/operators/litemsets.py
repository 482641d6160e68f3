"""Large itemsets: level-wise by customer or transaction support, or through FPGrowth with a recount."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from seqmine.operators.transform import BITS, basket_bits
from seqmine.stages import Settled, settle, settled_rows, write_stage


def _set_candidates(large: DataFrame, size: int) -> DataFrame:
    """Sets of ``size`` whose subsets one smaller are all in ``large`` (items)."""
    head = F.slice("items", 1, size - 2) if size > 2 else F.array().cast("array<string>")
    a = large.select(head.alias("head"), F.element_at("items", -1).alias("x"))
    b = large.select(head.alias("head"), F.element_at("items", -1).alias("y"))
    joined = a.join(b, "head").where("x < y").select(F.concat("head", F.array("x", "y")).alias("items"))
    if size == 2:
        return joined
    parts = joined.select("items", F.explode(F.transform("items", lambda d: F.filter("items", lambda i: i != d))).alias("part"))
    known = parts.join(large.select(F.col("items").alias("part")), "part")
    return known.groupBy("items").count().where(F.col("count") == size).select("items")


def mine_litemsets(positions: DataFrame, min_count: int, max_size: int | None = None, unit: str = "customer", method: str = "levelwise") -> DataFrame:
    """(items, support) of all itemsets with at least ``min_count`` customers (or transactions).

    An itemset has to lie inside one transaction; a customer counts once however often that happens. Large items are
    written once, and so are each level's occurrences, which the next level extends; candidates are broadcast when their
    number allows. Few large items are bits of one number a transaction, and a level is a scan of customers' numbers."""
    if method == "fpgrowth":
        return _by_fpgrowth(positions, min_count, unit)
    owner = ["cid"] if unit == "customer" else ["cid", "pos"]
    single = positions.select(*owner, "item").distinct().groupBy("item").agg(F.count("*").alias("support")).where(F.col("support") >= min_count)
    level = settle(single.select(F.array("item").alias("items"), "support"), "litemsets")
    if unit == "customer" and level.rows is not None and 2 <= level.n <= BITS:
        return _mine_bits(positions, level, min_count, max_size)
    found = [level]
    size, items, occurrences = 2, None, None
    while level.n >= 2 and (max_size is None or size <= max_size):
        if size == 2:  # every pair of large items is a candidate
            items = write_stage(positions.select("cid", "pos", "item").join(level.hinted().select(F.col("items")[0].alias("item")), "item", "left_semi"), "large-items")
            occurrences = items.select("cid", "pos", F.array("item").alias("items"))
        elif not (candidates := _candidates(level, size)).n:
            break
        grown = occurrences.join(items, ["cid", "pos"]).where(F.col("item") > F.element_at("items", -1)).select("cid", "pos", F.concat("items", F.array("item")).alias("items"))
        occurrences = write_stage(grown if size == 2 else grown.join(candidates.hinted(), "items", "left_semi"), f"itemsets-{size}")
        counted = occurrences.select(*owner, "items").distinct().groupBy("items").agg(F.count("*").alias("support")).where(F.col("support") >= min_count)
        level = settle(counted, "litemsets", level.n**2 if size == 2 else candidates.n)
        if not level.n:
            break
        found.append(level)
        occurrences = occurrences.join(level.hinted().select("items"), "items", "left_semi")
        size += 1
    return _together(found)


def _together(found: list[Settled]) -> DataFrame:
    out = found[0].df
    for more in found[1:]:
        out = out.unionByName(more.df)
    return out


def _mine_bits(positions: DataFrame, level: Settled, min_count: int, max_size: int | None) -> DataFrame:
    """Levels from the second on, from each customer's distinct transactions as bits."""
    items = [r["items"][0] for r in level.rows]
    baskets = write_stage(basket_bits(positions, items).groupBy("cid").agg(F.collect_set("bits").alias("baskets")), "baskets")
    found, size = [level], 2
    while (max_size is None or size <= max_size) and (candidates := _candidates(level, size)).n:
        counted = _count_bits(baskets, items, candidates).where(F.col("support") >= min_count)
        level = settle(counted, "litemsets", candidates.n)
        if not level.n:
            break
        found.append(level)
        size += 1
    return _together(found)


def _count_bits(baskets: DataFrame, items: list[str], candidates: Settled) -> DataFrame:
    wanted = [list(r["items"]) for r in candidates.rows]
    number = {x: n for n, x in enumerate(items)}
    bits = [sum(1 << number[x] for x in s) for s in wanted]

    def run(batches):
        counts = np.zeros(len(bits), np.int64)
        for batch in batches:
            held = batch.column(0)
            customer, flat = np.repeat(np.arange(len(held)), held.value_lengths().to_numpy()), held.flatten().to_numpy()
            for k, b in enumerate(bits):
                with_all = customer[flat & b == b]
                if len(with_all):
                    counts[k] += 1 + np.count_nonzero(with_all[1:] != with_all[:-1])
        yield pa.RecordBatch.from_arrays([pa.array(wanted, pa.list_(pa.string())), pa.array(counts)], ["items", "support"])

    counted = baskets.select("baskets").mapInArrow(run, "items array<string>, support long")
    return counted.groupBy("items").agg(F.sum("support").alias("support"))


def _candidates(level: Settled, size: int) -> Settled:
    """Sets of ``size`` from the level below: on the driver where it is small, else by joins."""
    if level.rows is None:
        return settle(_set_candidates(level.df.select("items"), size), "litemset-candidates")
    known = {tuple(r["items"]) for r in level.rows}
    tails: dict[tuple, list[str]] = {}
    for s in known:
        tails.setdefault(s[:-1], []).append(s[-1])
    joined = [(*s, x) for s in known for x in tails[s[:-1]] if x > s[-1]]
    out = [(list(c),) for c in joined if all(c[:d] + c[d + 1 :] in known for d in range(size - 2))]
    return settled_rows(level.df.sparkSession, out, "items array<string>")


def _by_fpgrowth(positions: DataFrame, min_count: int, unit: str) -> DataFrame:
    """Sets with enough transactions are a superset of those with enough customers; the superset is recounted."""
    from pyspark.ml.fpm import FPGrowth

    baskets = positions.groupBy("cid", "pos").agg(F.collect_set("item").alias("basket"))
    total = baskets.count()
    if not total or total < min_count:
        return positions.sparkSession.createDataFrame([], "items array<string>, support long")
    model = FPGrowth(itemsCol="basket", minSupport=(min_count - 0.5) / total, minConfidence=1.0).fit(baskets)
    sets = settle(model.freqItemsets.select(F.array_sort("items").alias("items"), F.col("freq").alias("support")), "fp-sets")
    if unit == "transaction":
        return sets.df
    heads = sets.df.select("items", F.col("items")[0].alias("first"))
    hits = baskets.select("cid", F.explode("basket").alias("first"), "basket").join(F.broadcast(heads) if sets.rows is not None else heads, "first").where(F.size(F.array_except("items", "basket")) == 0)
    return hits.select("cid", "items").distinct().groupBy("items").agg(F.count("*").alias("support")).where(F.col("support") >= min_count)


def assign_lids(litemsets: DataFrame) -> DataFrame:
    """(lid, items, support): contiguous ids by (size, items), so equality of itemsets is equality of numbers."""
    order = Window.orderBy(F.size("items"), "items")
    return litemsets.select(F.row_number().over(order).alias("lid"), "items", "support")


def large_itemsets(positions: DataFrame, min_count: int, **kw) -> Settled:
    return settle_lids(mine_litemsets(positions, min_count, **kw))


def settle_lids(litemsets: DataFrame) -> Settled:
    """``assign_lids``, on the driver where the itemsets are few."""
    found = settle(litemsets.select("items", "support"), "litemsets")
    if found.rows is None:
        return settle(assign_lids(found.df), "lids")
    order = sorted(found.rows, key=lambda r: (len(r["items"]), r["items"]))
    return settled_rows(found.df.sparkSession, [(k, r["items"], r["support"]) for k, r in enumerate(order, 1)], "lid int, items array<string>, support long")
