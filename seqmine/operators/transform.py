"""Transformation: transactions become the ids of the large itemsets they hold."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from seqmine.stages import Settled, kept_stage, settled_rows, write_stage

#: Large items that are held as bits of one number a transaction, and sets that every transaction is compared with.
BITS, SETS = 62, 200


def basket_bits(positions: DataFrame, items: list[str]) -> DataFrame:
    """(cid, pos, bits) of transactions with any of ``items``; the n-th item is bit n."""
    bit = settled_rows(positions.sparkSession, [(x, 1 << n) for n, x in enumerate(items)], "item string, bit long")
    return positions.select("cid", "pos", "item").join(bit.hinted(), "item").groupBy("cid", "pos").agg(F.bit_or("bit").alias("bits"))


def encode(positions: DataFrame, litemsets: Settled | DataFrame, materialize: str = "lazy") -> DataFrame:
    """(cid, pos, lid) of every large itemset inside every transaction; empty transactions and customers vanish,
    the population does not. A few itemsets of few items are compared as bits, else each basket meets only the itemsets that
    begin with one of its items.

    materialize: 'lazy' recomputes on every pass, 'cache' persists, 'parquet' writes a stage file."""
    rows = litemsets.rows if isinstance(litemsets, Settled) else None
    items = sorted({x for r in rows or [] for x in r["items"]})
    if rows and len(rows) <= SETS and len(items) <= BITS:
        number = {x: n for n, x in enumerate(items)}
        wanted = settled_rows(positions.sparkSession, [(r["lid"], sum(1 << number[x] for x in r["items"])) for r in rows], "lid int, wanted long")
        held = basket_bits(positions, items).join(wanted.hinted(), F.col("bits").bitwiseAND(F.col("wanted")) == F.col("wanted"))
        return _materialized(held.select("cid", "pos", "lid"), materialize)
    sets = litemsets.hinted() if isinstance(litemsets, Settled) else litemsets
    baskets = positions.groupBy("cid", "pos").agg(F.collect_set("item").alias("basket"))
    first = baskets.select("cid", "pos", "basket", F.explode("basket").alias("first"))
    hits = first.join(sets.select("lid", "items", F.col("items")[0].alias("first")), "first").where((F.size("items") == 1) | (F.size(F.array_except("items", "basket")) == 0))
    return _materialized(hits.select("cid", "pos", "lid"), materialize)


def _materialized(out: DataFrame, materialize: str) -> DataFrame:
    if materialize == "parquet":
        return write_stage(out, "encoded")
    return out.persist() if materialize == "cache" else out


def repack(encoded: DataFrame) -> DataFrame:
    """Positions renumbered 1, 2, ... after empty transactions vanished; order, hence every result, is the same."""
    return encoded.select("cid", F.dense_rank().over(Window.partitionBy("cid").orderBy("pos")).alias("pos"), "lid")


def pack(encoded: DataFrame) -> DataFrame:
    """(cid, elems array<array<int>>): whole-customer form, for containment and for the trie. Rows are dealt and sorted by
    customer once, and the lists are cut from the sorted columns; a batch ends with a whole customer."""
    kind = T.StructType([encoded.schema["cid"], T.StructField("elems", T.ArrayType(T.ArrayType(T.IntegerType(), False), False), False)])

    def run(batches):
        held: list[pa.RecordBatch] = []
        for batch in batches:
            if not len(batch):
                continue
            held.append(batch)
            if held[0].column(0)[0] != batch.column(0)[-1]:
                rows = pa.concat_batches(held)
                last = int(np.flatnonzero(_changes(rows.column(0)))[-1])
                yield _lists(rows.slice(0, last))
                held = [rows.slice(last)]
        if held:
            yield _lists(pa.concat_batches(held))

    rows = encoded.select("cid", F.col("pos").cast("int").alias("pos"), F.col("lid").cast("int").alias("lid"))
    return rows.repartition("cid").sortWithinPartitions("cid", "pos", "lid").mapInArrow(run, kind)


def _changes(column: pa.Array) -> np.ndarray:
    """Whether each value differs from the one before; the first does."""
    return np.append(True, pc.not_equal(column.slice(1), column.slice(0, len(column) - 1)).to_numpy(zero_copy_only=False).astype(bool))


def _lists(rows: pa.RecordBatch) -> pa.RecordBatch:
    """One row a customer from rows sorted by customer, position and id; an id counts once a position."""
    customer = _changes(rows.column(0))
    element = customer | _changes(rows.column(1))
    kept = element | _changes(rows.column(2))
    starts = np.flatnonzero(element[kept])
    ids = pa.ListArray.from_arrays(pa.array(np.append(starts, np.count_nonzero(kept)), pa.int32()), rows.column(2).filter(pa.array(kept)))
    first = np.flatnonzero(customer[kept][starts])
    elems = pa.ListArray.from_arrays(pa.array(np.append(first, len(starts)), pa.int32()), ids)
    return pa.RecordBatch.from_arrays([rows.column(0).filter(pa.array(customer)), elems], ["cid", "elems"])


def packed_stage(encoded: DataFrame) -> DataFrame:
    """``pack`` of a frame, written once for all miners that are given the same frame."""
    return kept_stage(encoded, "packed", pack)
