"""From a workload and a support to what the miners need."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession

from seqmine.operators.extensions import close_taxonomy, drop_redundant_sets
from seqmine.operators.litemsets import large_itemsets, mine_litemsets, settle_lids
from seqmine.operators.sequences import build_positions
from seqmine.operators.transform import encode
from seqmine.sources.tables import customers, purchases
from seqmine.stages import Settled, write_stage
from seqmine.support import min_count


@dataclass
class Prepared:
    positions: DataFrame
    n: int
    min_count: int
    litemsets: Settled
    encoded: DataFrame


def prepare_purchases(bought: DataFrame, n: int, minsup, taxonomy: DataFrame | None = None, **litemset_options) -> Prepared:
    """Sort, large-itemset and transformation phase. Positions and encoded data are written once: every later pass
    reads the narrow, filtered form. taxonomy: edges (child, parent); sets of an item and its ancestor are left out."""
    return _from_positions(write_stage(build_positions(bought), "positions"), n, minsup, taxonomy, **litemset_options)


def _from_positions(positions: DataFrame, n: int, minsup, taxonomy: DataFrame | None = None, **litemset_options) -> Prepared:
    need = min_count(minsup, n)
    if taxonomy is None:
        sets = large_itemsets(positions, need, **litemset_options)
    else:
        sets = settle_lids(drop_redundant_sets(mine_litemsets(positions, need, **litemset_options), close_taxonomy(taxonomy)))
    encoded = write_stage(encode(positions, sets), "encoded")
    return Prepared(positions, n, need, sets, encoded)


def prepare(spark: SparkSession, sf_dir: str, workload: str, minsup, **litemset_options) -> Prepared:
    return prepare_purchases(purchases(spark, sf_dir, workload), customers(spark, sf_dir, workload).count(), minsup, **litemset_options)


def prepare_each(spark: SparkSession, sf_dir: str, workload: str, supports) -> Iterator[Prepared]:
    """``prepare`` of each support; customers are counted and purchases sorted once, neither depends on the support."""
    n, positions = customers(spark, sf_dir, workload).count(), write_stage(build_positions(purchases(spark, sf_dir, workload)), "positions")
    for minsup in supports:
        yield _from_positions(positions, n, minsup)
