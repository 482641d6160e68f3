"""Best-fit packing of tokenised documents into fixed-length sequences.

Only the number of pieces of each length matters to a packing, so the whole corpus is packed as a histogram
of at most ``capacity`` lengths on the driver, whatever the number of documents: dominance reduction first,
then best fit by decreasing length, both on counts. The plan's runs then go back to the pieces by their rank
within their length."""

from __future__ import annotations

import zlib
from bisect import bisect_left, bisect_right, insort
from collections import defaultdict

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from seqmine.llm.common import materialize, table, tidy

CAPACITY = 2048
#: Pieces of a length that are ranked together, about: the square root of their number, this many at least.
RANK_ROWS = 500
PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"


def cut_pieces(docs: DataFrame, capacity: int, tokenizer_path: str) -> DataFrame:
    """Tokenise each whole text (null: empty), end it with id 0 and cut only what is longer than ``capacity``."""

    def run(batches):
        from seqmine.llm.token_words import word_tokens

        tokens = word_tokens(tokenizer_path)
        for batch in batches:
            rows: list[list] = [[], [], [], [], []]
            for doc, ids in zip(batch.column(0).to_pylist(), tokens.ids([t or "" for t in batch.column(1).to_pylist()]), strict=True):
                ids += b"\0\0\0\0"
                for piece, at in enumerate(range(0, len(ids), 4 * capacity)):
                    part = ids[at : at + 4 * capacity]
                    for col, v in zip(rows, (doc, piece, at // 4, len(part) // 4, zlib.crc32(part)), strict=True):
                        col.append(v)
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(rows, (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64()), strict=True)], ["doc_id", "piece", "start", "length", "ids_crc32"])

    return docs.select("doc_id", "text").mapInArrow(tidy(run), PIECES)


class _Lengths:
    """Counts of pieces by length with the lengths in order."""

    def __init__(self, counts: dict[int, int]):
        self.n = {k: v for k, v in counts.items() if v > 0}
        self.order = sorted(self.n)

    def take(self, length: int, m: int) -> None:
        self.n[length] -= m
        if not self.n[length]:
            del self.n[length]
            self.order.pop(bisect_left(self.order, length))

    def fitting(self, room: int) -> int | None:
        at = bisect_right(self.order, room)
        return self.order[at - 1] if at else None

    def least(self, k: int) -> list[int]:
        out: list[int] = []
        for length in self.order[:k]:
            out += [length] * min(k - len(out), self.n[length])
        return out[:k]


def _best_pair(left: _Lengths, room: int) -> int:
    """The largest sum of two pieces that fits into ``room``, 0 if none."""
    best, lo, hi = 0, 0, len(left.order) - 1
    while lo <= hi:
        a, b = left.order[lo], left.order[hi]
        if a + b > room or (lo == hi and left.n[a] < 2):
            hi -= 1
        else:
            best = max(best, a + b)
            lo += 1
    return best


def reduce_dominated(left: _Lengths, capacity: int) -> list[tuple[tuple[int, ...], int]]:
    """Permanently fix the sets that provably dominate every other set holding their largest piece: the piece
    alone if nothing fits beside it; with its largest partner if they fill the sequence, if no two pieces fit
    beside it, or if at most two do and no such pair outweighs the partner. Many equal sets go in one step."""
    fixed = []
    for j in reversed(list(left.order)):
        while left.n.get(j):
            left.take(j, 1)
            room, k = capacity - j, left.fitting(capacity - j)
            if k is None:
                m = 1 + left.n.get(j, 0)
                fixed.append(((j,), m))
                if m > 1:
                    left.take(j, m - 1)
                break
            small = left.least(3)
            proven = k == room or len(small) < 2 or small[0] + small[1] > room
            if not proven and (len(small) < 3 or sum(small) > room):
                proven = _best_pair(left, room) <= k
                many = False
            else:
                many = True
            if not proven:
                insort(left.order, j) if j not in left.n else None
                left.n[j] = left.n.get(j, 0) + 1
                break
            m = 1
            if many and k != j:
                m += min(left.n.get(j, 0), left.n[k] - 1)
            elif many:
                m += (left.n[j] - 1) // 2
            fixed.append(((j, k), m))
            left.take(k, m)
            if m > 1:
                left.take(j, m - 1)
    return fixed


def best_fit(left: _Lengths, capacity: int) -> list[tuple[tuple[int, ...], int]]:
    """Best fit by decreasing length on counts: equal sequences are one group with a multiplicity."""
    open_bins: dict[int, list[tuple[tuple[int, ...], int]]] = defaultdict(list)
    rooms: list[int] = []

    def put(room: int, pattern: tuple[int, ...], m: int) -> None:
        if room not in open_bins:
            insort(rooms, room)
        open_bins[room].append((pattern, m))

    for length in reversed(left.order):
        n = left.n[length]
        while n and (at := bisect_left(rooms, length)) < len(rooms):
            room = rooms[at]
            pattern, m = open_bins[room].pop()
            if not open_bins[room]:
                del open_bins[room]
                rooms.pop(at)
            used = min(n, m)
            if used < m:
                put(room, pattern, m - used)
            put(room - length, (*pattern, length), used)
            n -= used
        if n:
            each = capacity // length
            if n // each:
                put(capacity - each * length, (length,) * each, n // each)
            if n % each:
                put(capacity - n % each * length, (length,) * (n % each), 1)
    return [x for room in rooms for x in open_bins[room]]


def plan(counts: dict[int, int], capacity: int = CAPACITY) -> list[tuple[tuple[int, ...], int]]:
    """(lengths in one sequence, number of such sequences)."""
    left = _Lengths(counts)
    fixed = reduce_dominated(left, capacity)
    return fixed + best_fit(left, capacity)


def plan_runs(counts: dict[int, int], capacity: int = CAPACITY) -> list[tuple[int, int, int, int, int]]:
    """(length, first rank, last rank, first sequence, offset): consecutive ranks go to consecutive sequences."""
    used: dict[int, int] = defaultdict(int)
    runs, first = [], 0
    for pattern, m in plan(counts, capacity):
        offset = 0
        for length in pattern:
            runs.append((length, used[length], used[length] + m - 1, first, offset))
            used[length] += m
            offset += length
        first += m
    return runs


def pack(pieces: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """Add sequence_id and offset to ``pieces`` (a stage file with doc_id, piece, length <= capacity).

    Ranks within a length are counted in hashed buckets, so a length that holds a third of all pieces is spread
    over as many tasks as it needs; rows that repeat a piece get places of their own. Empty input: no rows."""
    spark = pieces.sparkSession
    counts = {r["length"]: r["count"] for r in pieces.groupBy("length").count().collect()}  # at most `capacity` rows
    runs = spark.createDataFrame(plan_runs(counts, capacity), "length long, lo long, hi long, first long, offset long")
    split = spark.createDataFrame([(k, int(v // max(RANK_ROWS, v**0.5)) + 1) for k, v in counts.items()], "length long, buckets long")
    spread = pieces.join(F.broadcast(split), "length").withColumn("bucket", F.pmod(F.xxhash64("doc_id", "piece"), "buckets")).drop("buckets")
    before = (
        spread.groupBy("length", "bucket").count()
        .withColumn("before", F.sum("count").over(Window.partitionBy("length").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)))
        .select("length", "bucket", F.coalesce("before", F.lit(0)).alias("before"))
    )
    ranked = spread.withColumn("r", F.row_number().over(Window.partitionBy("length", "bucket").orderBy("doc_id", "piece")) - 1)
    ranked = ranked.join(before, ["length", "bucket"]).withColumn("rank", F.col("r") + F.col("before")).alias("p")
    return ranked.join(F.broadcast(runs).alias("q"), (F.col("p.length") == F.col("q.length")) & F.col("rank").between(F.col("lo"), F.col("hi"))).select(
        *[F.col(f"p.{c}") for c in pieces.columns], (F.col("first") + F.col("rank") - F.col("lo")).alias("sequence_id"), F.col("offset")
    )


def pack_documents(docs: DataFrame, capacity: int = CAPACITY, tokenizer_path: str | None = None) -> DataFrame:
    """Pieces of all documents with their places (see ``pack``); the pieces are tokenised once into a stage file.

    Null text counts as empty: one piece with the closing id only. Null ids stay null; rows that repeat are packed as
    often as they occur; very long texts are cut, never shortened; other columns are not read; an empty table gives
    no rows."""
    from seqmine import _tokenizer_assets

    path = tokenizer_path or _tokenizer_assets.path("word_bpe_49k.json")
    return pack(materialize(cut_pieces(docs, capacity, path), "packing-pieces"), capacity)


def op2_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack_documents(table(spark, sf_dir, "documents"))
