"""Document fingerprints by spot signatures: chains of content words that follow common words.

Each occurrence of a common word (an anchor) and the next content words make one signature; a document's
fingerprint is the multiset of them. Likeness is the Jaccard value of two multisets. This module's operator compares
each document with its edited text and the next document; ``spot_pairs`` compares all, by ``size_bands``."""

from __future__ import annotations

import base64
import hashlib
import math
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from seqmine.llm.common import Memo, table, tidy

# Common words of four languages.
ANCHORS = (
    "the of and to in a is that it for on was be with as at by this are from or an not but "
    "der die und das den von zu mit sich des auf für ist im dem nicht ein eine als auch es "
    "le la les de des et en un une du que qui dans pour par sur au est pas avec plus "
    "el los las y del que se por con una su para es al lo como más"
).split()
#: Content words in a chain, and the step between them.
CHAIN, STEP = 2, 1
#: Words after an anchor from which on every word is one.
GAP = 8
#: Bytes of text in a range of ids, about, and ids sampled (over the whole table) to place the ranges.
RANGE_BYTES, SAMPLED_KEYS = 64 << 20, 500_000
_CONTENT = 1 << 32


class SpotSigs:
    def __init__(self, anchors=ANCHORS, chain: int = CHAIN, step: int = STEP):
        self.anchors, self.chain, self.step = frozenset(anchors), chain, step
        self.codes = Memo(self._code, 200_000)

    def _code(self, raw: str) -> int:
        """-1: no letters or digits; anchors are below 2**32, content words from there."""
        word = raw.lower()
        if not word.isalnum():
            word = "".join([c for c in word if c.isalnum()])
            if not word:
                return -1
        code = zlib.crc32(word.encode())
        return code if word in self.anchors else code | _CONTENT

    def signatures(self, text: str) -> np.ndarray:
        """Sorted distinct 32-bit numbers, one for each occurrence of a signature (equal ones are numbered). Words
        far behind the last anchor are anchors too, so tables and lists have signatures as prose has; a text
        without complete chains is anchored at every word; an empty one has none."""
        codes = np.array(list(map(self.codes.__getitem__, text.split())), np.int64)
        codes = codes[codes >= 0]
        content = codes >= _CONTENT
        words, place = codes[content].astype(np.uint64), np.arange(len(codes))
        since = place - np.maximum.accumulate(np.where(content, -1, place))
        anchors = np.flatnonzero(~content | (since > GAP))
        reach = (self.chain - 1) * self.step
        first = np.cumsum(content)[anchors]  # content words before the anchor: index of the next one
        ok = first + reach < len(words)
        first, heads = first[ok], codes[anchors[ok]].astype(np.uint64)
        if not len(first):
            if not len(codes):
                return np.zeros(0, np.uint32)
            words = codes.astype(np.uint64)
            first = np.arange(max(1, len(words) - reach))
            heads = np.zeros(len(first), np.uint64)
        mixed = heads * np.uint64(0x9E3779B97F4A7C15)
        for k in range(self.chain):
            at = first + k * self.step
            mixed = (mixed ^ words[np.minimum(at, len(words) - 1)]) * np.uint64(0xD6E8FEB86659FD93)
            mixed ^= mixed >> np.uint64(32)
        sigs = np.sort((mixed >> np.uint64(16)).astype(np.uint32))
        starts = np.flatnonzero(np.concatenate([[True], sigs[1:] != sigs[:-1]]))
        nth = np.arange(len(sigs)) - np.repeat(starts, np.diff(np.concatenate([starts, [len(sigs)]])))
        return np.unique((sigs.astype(np.uint64) + nth.astype(np.uint64) * np.uint64(0x85EBCA6B)).astype(np.uint32))


def render(signatures: np.ndarray) -> str:
    return base64.b64encode(signatures.astype("<u4").tobytes()).decode()


def parse(fingerprint: str) -> np.ndarray:
    return np.frombuffer(base64.b64decode(fingerprint), "<u4")


def likeness(a: np.ndarray, b: np.ndarray) -> float:
    """Jaccard value of two sorted signature sets; two empty ones are alike."""
    if not len(a) and not len(b):
        return 1.0
    both = len(np.intersect1d(a, b, assume_unique=True))
    return both / (len(a) + len(b) - both)


def likeness_at_least(a: np.ndarray, b: np.ndarray, threshold: float) -> bool:
    """Pruned test: sizes too far apart are settled without a comparison."""
    small, large = sorted((len(a), len(b)))
    return large * threshold <= small and likeness(a, b) >= threshold


def size_bands(size: int, threshold: float) -> list[int]:
    """Partitions of set sizes a fingerprint takes part in: alike ones differ by less than one band, so its own
    and the next band always hold both (rounding must not put a size on a band's edge below it)."""
    band = int(math.log(max(size, 1)) / -math.log(threshold) + 1e-9) if threshold < 1 else size
    return [band, band + 1]


def _next_texts(batches):
    """Rows in order (bucket, edge, key descending, packed): each own row with the row that follows it."""
    cur = None
    for batch in batches:
        for row in zip(*(c.to_pylist() for c in batch.columns), strict=True):
            if cur is not None:
                yield cur, row if row[0] == cur[0] else None
            cur = row
    if cur is not None:
        yield cur, None


OUT = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"
_NULL_ID = -(1 << 63)


def fingerprint_with_next(docs: DataFrame, maker: SpotSigs | None = None) -> DataFrame:
    """Each whole text's fingerprint, that of its edited text (the last third replaced by the next document's
    beginning, by descending doc_id, the first after the last), and the likenesses.

    Documents are dealt by ranges of doc_id, as many as the bytes ask for and each a partition of its own; the first of
    each range also goes to the range before it, so every text moves once (compressed) and no task holds more than a
    range. Null text counts as empty; null ids come
    last; rows that repeat an id follow one another by text. One document is its own next. Empty input: no rows."""
    spark = docs.sparkSession
    keys = docs.select(F.coalesce(F.col("doc_id").cast("long"), F.lit(_NULL_ID)).alias("key"), F.coalesce("text", F.lit("")).alias("text"), "doc_id")
    rows, size = keys.agg(F.count("*"), F.coalesce(F.sum(F.octet_length("text").cast("long")), F.lit(0))).first()
    n = max(1, int(spark.conf.get("spark.sql.shuffle.partitions")), spark.sparkContext.defaultParallelism, 1 + size // RANGE_BYTES)
    some = np.sort(keys.select("key").sample(min(1.0, SAMPLED_KEYS / max(1, rows)), 5).toArrow().column(0).to_numpy())
    cuts = np.unique(some[[len(some) * k // n for k in range(1, n)]]).tolist() if len(some) else []

    def place(batches):
        bounds = np.array(cuts, np.int64)
        for batch in batches:
            yield pa.RecordBatch.from_arrays([pa.array(np.searchsorted(bounds, batch.column(0).to_numpy(), "right"), pa.int32()), batch.column(0)], ["bucket", "key"])

    tops = {r["bucket"]: r["top"] for r in keys.select("key").mapInArrow(tidy(place), "bucket int, key long").groupBy("bucket").agg(F.max("key").alias("top")).collect()}  # a row a range
    order = sorted(tops, reverse=True)
    goes_to: dict[int, int] = {tops[b]: order[k - 1] for k, b in enumerate(order)}  # the last range is followed by the first document
    spots = maker or SpotSigs()

    def deal(batches):
        import zstandard

        bounds, pack = np.array(cuts, np.int64), zstandard.ZstdCompressor(level=1).compress
        for batch in batches:
            ks = batch.column(0).to_pylist()
            own = np.searchsorted(bounds, np.array(ks, np.int64), "right").tolist()
            packed = [pack(t.encode()) for t in batch.column(1).to_pylist()]
            extra = [k for k, key in enumerate(ks) if key in goes_to]
            rows = [*range(len(ks)), *extra]
            yield pa.RecordBatch.from_arrays(
                [pa.array(own + [goes_to[ks[k]] for k in extra], pa.int32()), pa.array([0] * len(ks) + [1] * len(extra), pa.int32()), pa.array([ks[k] for k in rows], pa.int64()), batch.column(2).cast(pa.int64()).take(pa.array(rows, pa.int64())), pa.array([packed[k] for k in rows], pa.binary())],
                ["bucket", "edge", "key", "doc_id", "packed"],
            )

    def compare(batches):
        import zstandard

        unpack = zstandard.ZstdDecompressor().decompress
        out: list[tuple] = []
        kept: tuple | None = None  # the row just read as "next", with its text and signatures

        def read(row):
            text = unpack(row[4]).decode()
            return row, text, spots.signatures(text)

        for row, after in _next_texts(batches):
            mine = kept if kept is not None and kept[0] is row else None
            kept = None
            if row[1]:
                continue
            _, text, sigs = mine or read(row)
            kept = read(after) if after is not None else (row, text, sigs)
            gone = len(text) // 3
            edited = text[: len(text) - gone] + kept[1][:gone]
            changed = spots.signatures(edited)
            out.append((row[3], len(text), hashlib.sha256(edited.encode()).hexdigest(), render(sigs), render(changed), likeness(sigs, changed), likeness(sigs, kept[2])))
            if len(out) >= 500:
                yield _batch(out)
                out = []
        if out:
            yield _batch(out)

    dealt = keys.mapInArrow(tidy(deal), "bucket int, edge int, key long, doc_id long, packed binary").repartitionById(n, "bucket")
    return dealt.sortWithinPartitions("bucket", "edge", F.desc("key"), "packed").mapInArrow(tidy(compare), OUT)


def _batch(rows: list[tuple]) -> pa.RecordBatch:
    kinds = (pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.float64(), pa.float64())
    names = [f.split()[0] for f in OUT.split(", ")]
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], names)


def op9_spotsigs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprint_with_next(table(spark, sf_dir, "documents"))
