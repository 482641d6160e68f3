"""All pairs of documents with alike spot signatures, wherever they stand in the table.

Fingerprints are dealt to bands of set size and, in a band, by their rarest signatures: a pair that is alike has a
rare one in common. Sizes and places in the lists settle most of what meets there; the rest is compared whole."""

from __future__ import annotations

import hashlib
import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from seqmine.llm.common import checked_broadcast, materialize, slices, table, tidy
from seqmine.llm.spotsigs import SpotSigs, likeness, likeness_at_least, size_bands

#: Likeness from which on two documents are reported.
ALIKE = 0.75
#: Cells of the table that says how frequent a signature is; only the order depends on it.
CELLS = 1 << 18
_EPS = 1e-9

PAIRS = "doc_id long, near_doc_id long, likeness double"


def prefixes(size: int, threshold: float) -> list[tuple[int, bool, int]]:
    """(band, own, n): a fingerprint's n rarest signatures go into this band's index. In its own band it meets all
    sizes that may be alike; in the next one, larger sets only, which takes fewer signatures or none."""
    own, above = size_bands(size, threshold)
    out = [(own, True, size - math.ceil(threshold * size - _EPS) + 1)]
    least = max(size, (1 - 1e-6) * threshold ** -(own + 1)) if threshold < 1 else size + 1
    if (n := size - math.ceil(threshold / (1 + threshold) * (size + least) - _EPS) + 1) > 0:
        out.append((above, False, n))
    return out


def _meeting(deal, size, at, id_, own, threshold):
    """Pairs of rows of one (band, signature), in order of size, that sizes and places let reach the threshold."""
    i = np.arange(len(deal))
    step = 0
    while len(i):
        step += 1
        i = i[i + step < len(deal)]
        j = i + step
        i = i[(deal[j] == deal[i]) & (size[j] * threshold <= size[i] + _EPS)]
        j = i + step
        need = np.ceil(threshold / (1 + threshold) * (size[i] + size[j]) - _EPS)
        reach = np.minimum(at[i], at[j]) + 1 + np.minimum(size[i] - at[i], size[j] - at[j]) - 1  # up to this place, and behind it
        ok = own[j] & (reach >= need)
        if ok.any():
            yield np.minimum(id_[i[ok]], id_[j[ok]]), np.maximum(id_[i[ok]], id_[j[ok]])


def near_pairs(docs: DataFrame, threshold: float = ALIKE, maker: SpotSigs | None = None) -> DataFrame:
    """(doc_id, near_doc_id, likeness) of all documents whose fingerprints reach ``threshold``.

    Documents with one fingerprint are a group: each is reported once, with the group's first document (least
    doc_id, null last) and 1.0. Groups are compared with one another, and each alike pair is reported by their first
    documents, so any two documents are alike exactly if they share the first one or their first ones are a row.
    Exact for any threshold above 0 up to 1. Null text counts as empty; empty fingerprints are one group; rows that
    repeat an id are documents of their own. Empty input: no rows.

    Families of many near copies have a row for each of their pairs of groups: that is the answer's own size."""
    if not 0 < threshold <= 1:
        raise ValueError("the threshold lies above 0 and is at most 1")
    spark = docs.sparkSession
    n = max(1, int(spark.conf.get("spark.sql.shuffle.partitions")), spark.sparkContext.defaultParallelism)
    spots = maker or SpotSigs()

    def fingerprint(batches):
        for batch in slices(batches):
            sets = [spots.signatures(t).astype("<u4").tobytes() for t in batch.column(1).to_pylist()]
            digests = [hashlib.blake2b(s, digest_size=16).digest() for s in sets]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(digests, pa.binary()), pa.array(sets, pa.binary())], ["doc_id", "digest", "sigs"])

    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    made = texts.mapInArrow(tidy(fingerprint), "doc_id long, digest binary, sigs binary")
    prints = materialize(made.withColumn("id", F.monotonically_increasing_id()), "spot-prints")

    order = F.struct(F.col("doc_id").isNull().alias("last"), "doc_id", "id")
    groups = materialize(prints.groupBy("digest").agg(F.min(order).alias("first"), F.count("*").alias("n")).select("digest", "first.doc_id", "first.id", "n"), "spot-groups")
    several = checked_broadcast(groups.where("n > 1").select("digest", F.col("doc_id").alias("head"), F.col("id").alias("head_id")))
    copies = prints.select("digest", "doc_id", "id").join(several, "digest").where("id <> head_id").select(F.col("head").alias("doc_id"), F.col("doc_id").alias("near_doc_id"), F.lit(1.0).alias("likeness"))
    # Groups beyond their first document are left out of the index, and so are empty fingerprints.
    later = prints.select("digest", "id").join(several, "digest").where("id <> head_id").select("id")
    firsts = prints.select("id", "doc_id", "sigs").where(F.length("sigs") > 0).join(checked_broadcast(materialize(later, "spot-later")), "id", "left_anti")

    def tally(batches):
        counts = np.zeros(CELLS, np.int64)
        for batch in batches:
            counts += np.bincount(np.frombuffer(b"".join(batch.column(0).to_pylist()), "<u4") % CELLS, minlength=CELLS)
        yield pa.RecordBatch.from_arrays([pa.array([counts.tobytes()], pa.binary())], ["counts"])

    def total(batches):
        counts = np.zeros(CELLS, np.int64)
        for batch in slices(batches, 8):
            for c in batch.column(0).to_pylist():
                counts += np.frombuffer(c, np.int64)
        yield pa.RecordBatch.from_arrays([pa.array([counts.tobytes()], pa.binary())], ["counts"])

    parts = firsts.select("sigs").mapInArrow(tidy(tally), "counts binary").repartition(min(n, 8)).mapInArrow(tidy(total), "counts binary")
    frequent = np.zeros(CELLS, np.int64)
    for row in parts.toLocalIterator():
        frequent += np.frombuffer(row["counts"], np.int64)
    frequent = np.minimum(frequent, 2**31 - 1).astype(np.int32)

    def index(batches):
        for batch in slices(batches):
            deal, size, at, ids, own = [], [], [], [], []
            for i, s in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                sigs = np.frombuffer(s, "<u4")
                rare = sigs[np.lexsort((sigs, frequent[sigs % CELLS]))].astype(np.int64)
                for band, home, many in prefixes(len(sigs), threshold):
                    deal.append(rare[:many] | band << 32)
                    at.append(np.arange(many, dtype=np.int32))
                    size.append(np.full(many, len(sigs), np.int32))
                    ids.append(np.full(many, i, np.int64))
                    own.append(np.full(many, home))
            if deal:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)) for c in (deal, size, at, ids, own)], ["deal", "size", "at", "id", "own"])

    def meet(batches):
        held = None
        for batch in batches:
            now = [batch.column(k).to_numpy(zero_copy_only=False) for k in range(5)]
            rows = now if held is None else [np.concatenate(c) for c in zip(held, now, strict=True)]
            cut = int(np.searchsorted(rows[0], rows[0][-1], "left")) if len(rows[0]) else 0
            held = [c[cut:] for c in rows]
            yield from _batches([c[:cut] for c in rows], threshold)
        if held is not None:
            yield from _batches(held, threshold)

    rows = firsts.select("id", "sigs").mapInArrow(tidy(index), "deal long, size int, at int, id long, own boolean")
    met = rows.repartition(n, "deal").sortWithinPartitions("deal", "size").mapInArrow(tidy(meet), "a long, b long")
    met = materialize(met.distinct(), "spot-meetings")

    def verify(batches):
        for batch in slices(batches):
            found = []
            for ia, da, sa, ib, db, sb in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                x, y = np.frombuffer(sa, "<u4"), np.frombuffer(sb, "<u4")
                if likeness_at_least(x, y, threshold):
                    (_, _, _, first), (_, _, _, second) = sorted([(da is None, da or 0, ia, da), (db is None, db or 0, ib, db)], key=lambda r: r[:3])
                    found.append((first, second, likeness(x, y)))
            if found:
                a, b, v = zip(*found, strict=True)
                yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64()), pa.array(v, pa.float64())], ["doc_id", "near_doc_id", "likeness"])

    some = materialize(met.select(F.col("a").alias("id")).unionByName(met.select(F.col("b").alias("id"))).distinct(), "spot-some")
    sets = firsts.join(checked_broadcast(some), "id", "left_semi")
    left, right = (sets.select(F.col("id").alias(s), F.col("doc_id").alias(f"doc_{s}"), F.col("sigs").alias(f"sigs_{s}")) for s in "ab")
    both = met.join(left, "a").join(right, "b").select("a", "doc_a", "sigs_a", "b", "doc_b", "sigs_b")
    return both.mapInArrow(tidy(verify), PAIRS).unionByName(copies)


def _batches(rows, threshold):
    for a, b in _meeting(*rows, threshold):
        yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], ["a", "b"])


def op9_spotsigs_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_pairs(table(spark, sf_dir, "documents"))
