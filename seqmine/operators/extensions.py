"""Extensions: categories above items, item constraints, and limits on the time between elements."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from seqmine.model import MiningStats
from seqmine.operators.miners import Mined
from seqmine.stages import Settled, settle, write_stage


def close_taxonomy(taxonomy: DataFrame, max_depth: int = 32) -> DataFrame:
    """(item, ancestor): all ancestors along edges (child, parent)."""
    edges = settle(taxonomy.select("child", "parent").where("child is not null and parent is not null").distinct(), "taxonomy")
    closed = settle(edges.df.select(F.col("child").alias("item"), F.col("parent").alias("ancestor")), "taxonomy")
    for _ in range(max_depth):
        up = closed.df.join(edges.df, closed.df["ancestor"] == edges.df["child"]).select("item", F.col("parent").alias("ancestor"))
        grown = settle(closed.df.unionByName(up).distinct(), "taxonomy")
        if grown.n == closed.n:
            return grown.df
        closed = grown
    raise ValueError(f"the taxonomy is deeper than {max_depth} or has a cycle")


def with_ancestors(purchases: DataFrame, taxonomy: DataFrame) -> DataFrame:
    """Every purchase also as each of its item's ancestors, so patterns can mix levels."""
    closed = settle(close_taxonomy(taxonomy), "taxonomy")
    up = purchases.join(closed.hinted(), "item").select("cid", "t", F.col("ancestor").alias("item"))
    return purchases.select("cid", "t", "item").unionByName(up).distinct()


def drop_redundant_sets(litemsets: DataFrame, closed_taxonomy: DataFrame) -> DataFrame:
    """Itemsets that hold an item together with its own ancestor say nothing more than without the ancestor. An edge
    from an item to itself makes it no ancestor."""
    pairs = litemsets.select("items", F.explode("items").alias("item")).join(closed_taxonomy, "item")
    bad = pairs.where(F.array_contains("items", F.col("ancestor")) & (F.col("item") != F.col("ancestor"))).select("items").distinct()
    return litemsets.join(bad, "items", "left_anti")


def require_items(patterns: DataFrame, items: list[str]) -> DataFrame:
    """Patterns (elements) that touch one of the items; not anti-monotone, so applied to the answer."""
    return patterns.where(F.arrays_overlap(F.flatten("elements"), F.array(*map(F.lit, items))))


def restrict_items(purchases: DataFrame, items: list[str]) -> DataFrame:
    """Only patterns made of these items: anti-monotone, so pushed down to the purchases."""
    return purchases.where(F.col("item").isin(items))


def mine_with_gaps(encoded_t: DataFrame, litemsets: Settled, min_count: int, min_gap=None, max_gap=None, max_len: int = 64) -> Mined:
    """Large sequences whose neighbouring elements lie at least ``min_gap`` and at most ``max_gap`` apart in ``t``
    (numbers, or days where t is a timestamp). encoded_t: (cid, pos, t, lid).

    An earliest match may break an upper limit, so every end position is kept; and only deletions at the ends keep
    all gaps legal, so a sequence grows only from large prefixes whose last elements form a large suffix."""
    events = encoded_t.select("cid", "pos", "t", "lid").distinct()
    if dict(events.dtypes)["t"].startswith("timestamp") or dict(events.dtypes)["t"] == "date":
        events = events.withColumn("t", F.unix_timestamp("t") / 86400.0)
    stats, levels = MiningStats("gap_count_all"), {}
    level = settle(litemsets.df.select(F.array(F.col("lid").cast("int")).alias("seq"), "support"), "gap-1")
    occ = events.join(level.hinted().select(F.col("seq")[0].alias("lid")), "lid", "left_semi").select("cid", F.array("lid").alias("seq"), "t", "pos")
    k = 1
    while level.n:
        levels[k] = level
        stats.add(phase="forward", k=k, n_candidates=level.n, counted=True, n_large=level.n)
        k += 1
        if k > max_len:
            raise ValueError(f"sequences longer than max_len={max_len} may be large")
        nxt = events.select("cid", F.col("t").alias("t2"), F.col("pos").alias("p2"), "lid")
        grown = occ.join(nxt, "cid").where(F.col("p2") > F.col("pos"))
        if min_gap is not None:
            grown = grown.where(F.col("t2") - F.col("t") >= min_gap)
        if max_gap is not None:
            grown = grown.where(F.col("t2") - F.col("t") <= max_gap)
        grown = grown.select("cid", F.concat("seq", F.array("lid")).alias("seq"), F.col("t2").alias("t"), F.col("p2").alias("pos"))
        tails = level.hinted().select("seq")
        grown = grown.join(tails.select(F.col("seq").alias("tail")), F.slice("seq", 2, k - 1) == F.col("tail"), "left_semi").distinct()
        occ = write_stage(grown, f"gap-occ-{k}")
        level = settle(occ.select("cid", "seq").distinct().groupBy("seq").agg(F.count("*").alias("support")).where(F.col("support") >= min_count), f"gap-{k}")
        if level.n:
            occ = occ.join(level.hinted().select("seq"), "seq", "left_semi")
    return Mined(levels, stats, True)
