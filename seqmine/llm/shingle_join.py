"""N-gram Jaccard join by T-occurrence search: short inverted lists are merged and counted, long ones probed.

A pair of sets with Jaccard value t shares at least T elements. Elements are put in one global order, rare ones
first, by a fixed-size count sketch of the whole corpus. So a set's lists are split in short ones, those of its rarest
elements, and the rest, which are long; the split is made such that a partner has to occur ``depth`` times in the short
ones. Sets that meet too few lists leave, the other lists are merged by element among sets of alike size, and only
occurrences early enough that T can still be reached are counted for each pair. Pairs that occur often enough, and whose
bitmaps do not rule them out, go on. For those the remaining elements are looked up by binary search in the partner's
sorted set.

Equal sets are one set throughout. Where a list only decides which component a set belongs to, it is first
contracted: its sets are compared with one pivot, and only sets that are still in different components afterwards
are compared with one another. So a group of copies costs a multiple of its size, and no link between components
is lost."""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from seqmine.llm.common import checked_broadcast, components, discard, materialize, slices, table, tidy

#: Words in a shingle, and the similarity that links two documents, as a fraction.
WORDS, SIMILAR = 5, (75, 100)
#: The sketch has 2**bits counters: bits grow with the corpus between these bounds.
SKETCH_BITS = (16, 22)
#: 64-bit words of a set's bitmap: bits that one set has and another lacks are elements they do not share.
BITMAP = 24
#: Rows of lists that a task compares at once; rows of a list beyond which it is dealt to several tasks in blocks.
MERGED_ROWS, LIST_BLOCK = 32_000, 8_000
_ODD = np.array([0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93, 0xA0761D6478BD642F], np.uint64)


def shingles(text: str, words: int = WORDS) -> np.ndarray:
    """Sorted distinct 64-bit hashes of a text's word shingles (A-Z in lower case). With fewer words the whole
    sequence is one shingle; a text without words has none."""
    import xxhash

    parts = text.encode("utf-8", "replace").lower().split()
    if not parts:
        return np.zeros(0, np.uint64)
    if len(parts) < words:
        return np.array([xxhash.xxh3_64_intdigest(b" ".join(parts), seed=len(parts))], np.uint64)
    h = np.fromiter(map(xxhash.xxh3_64_intdigest, parts), np.uint64, len(parts))
    out = np.zeros(len(parts) - words + 1, np.uint64)
    for k in range(words):
        out = (out ^ (h[k : k + len(out)] * _ODD[k % 5])) * _ODD[(k + 1) % 5]
        out ^= out >> np.uint64(29)
    out.sort()
    return out[np.concatenate([[True], out[1:] != out[:-1]])]


def needed(a, b, similar: tuple[int, int] = SIMILAR):
    """Least overlap of linked sets of sizes a and b: the T of T-occurrence."""
    p, q = similar
    return -((-p * (a + b)) // (p + q))


def depth(n):
    """Occurrences in the short lists that a set of n elements asks of a partner (if T is not less); more for larger
    sets, where the lists this adds are few against those there are."""
    return 1 + n // 40


def short_lists(n: int, similar: tuple[int, int] = SIMILAR) -> int:
    """How many of a set's rarest elements are its short lists. Any partner shares T >= n * t elements, of which at
    most the others are missed, so ``depth(n)`` of them are met here; and the first ones that a pair shares are the
    first ones for both."""
    p, q = similar
    return min(n, n - -((-p * n) // q) + depth(n)) if n else 0


def _sketch(docs: DataFrame, bits: int) -> np.ndarray:
    """Hotness of each of 2**bits buckets, 0 to 255: eight steps for every doubling over the mean count.

    Tasks count in saturating bytes, their slices are summed by slice; the result is 2**bits bytes."""
    size = min(1 << bits, 1 << 14)

    def count(batches):
        total = np.zeros(1 << bits, np.uint32)
        held: list[np.ndarray] = []
        n = 0
        for batch in slices(batches):
            for text in batch.column(0).to_pylist():
                held.append((shingles(text or "") >> np.uint64(64 - bits)).astype(np.int32))
                n += len(held[-1])
            if 4 * n >= 1 << bits:
                total += np.bincount(np.concatenate(held), minlength=1 << bits).astype(np.uint32)
                held, n = [], 0
        if held:
            total += np.bincount(np.concatenate(held), minlength=1 << bits).astype(np.uint32)
        parts = [total[k : k + size] for k in range(0, len(total), size)]
        made = [(k, np.minimum(p, 65535).astype("<u2").tobytes()) for k, p in enumerate(parts) if p.any()]
        yield pa.RecordBatch.from_arrays([pa.array([k for k, _ in made], pa.int32()), pa.array([b for _, b in made], pa.binary())], ["slice", "counts"])

    def add(batches):
        sums: dict[int, np.ndarray] = {}
        for batch in batches:
            for k, raw in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                sums[k] = sums.get(k, 0) + np.frombuffer(raw, "<u2").astype(np.int64)
        yield pa.RecordBatch.from_arrays([pa.array(list(sums), pa.int32()), pa.array([v.tobytes() for v in sums.values()], pa.binary())], ["slice", "counts"])

    total = np.zeros(1 << bits, np.int64)
    sliced = docs.select("text").mapInArrow(tidy(count), "slice int, counts binary")
    for r in sliced.repartition((1 << bits) // size, "slice").mapInArrow(tidy(add), "slice int, counts binary").collect():  # 2**bits counters in all
        total[r["slice"] * size :][:size] += np.frombuffer(r["counts"], np.int64)
    return np.clip(8 * np.log2((total + 1) / (total.mean() + 1)), 0, 255).astype(np.uint8)


def _signed(docs: DataFrame, hotness: np.ndarray, bits: int, similar: tuple[int, int]) -> DataFrame:
    """doc_id, n, a 128-bit digest of the set, its short lists' elements, rarest first, and its bitmap."""
    shared = docs.sparkSession.sparkContext.broadcast(hotness)

    def run(batches):
        import xxhash

        hot = shared.value
        for batch in slices(batches, 1_000):
            n, s1, s2, prefix, bits_of = [], [], [], [], []
            for text in batch.column(1).to_pylist():
                s = shingles(text or "")
                digest = np.frombuffer(xxhash.xxh3_128_digest(s.tobytes()), "<i8")
                order = np.lexsort((s, hot[(s >> np.uint64(64 - bits)).astype(np.int64)]))[: short_lists(len(s), similar)]
                n.append(len(s))
                s1.append(int(digest[0]))
                s2.append(int(digest[1]))
                prefix.append(s[order].tobytes())
                bitmap = np.zeros(64 * BITMAP, np.uint8)
                bitmap[(s % np.uint64(64 * BITMAP)).astype(np.int64)] = 1
                bits_of.append(np.packbits(bitmap).view("<i8"))
            yield pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), pa.array(n, pa.int64()), pa.array(s1, pa.int64()), pa.array(s2, pa.int64()), pa.array(prefix, pa.binary()), pa.ListArray.from_arrays(pa.array(np.arange(len(n) + 1) * BITMAP, pa.int32()), pa.array(np.concatenate(bits_of)))], ["doc_id", "n", "s1", "s2", "prefix", "bits"])

    return docs.select("doc_id", "text").mapInArrow(tidy(run), "doc_id long, n long, s1 long, s2 long, prefix binary, bits array<long>")


def _postings(batches):
    """(key, meta, id) of every element of the short lists; meta holds the set's size and the element's position."""
    for batch in slices(batches, 1_000):
        ids, sizes, raw = batch.column(0).to_numpy(), batch.column(1).to_numpy(), batch.column(2).to_pylist()
        lengths = np.array([len(r) // 8 for r in raw], np.int64)
        total = int(lengths.sum())
        starts = np.cumsum(lengths) - lengths
        place = np.arange(total) - np.repeat(starts, lengths)
        keys, meta, owner = np.frombuffer(b"".join(raw), np.int64), (np.repeat(sizes, lengths) << 32) | place, np.repeat(ids, lengths)
        for k in range(0, total, 100_000):
            part = slice(k, k + 100_000)
            yield pa.RecordBatch.from_arrays([pa.array(keys[part]), pa.array(meta[part]), pa.array(owner[part])], ["key", "meta", "id"])


def _live_lists(batches):
    """Of postings sorted by key: those of keys that occur more than once."""
    held = None  # the last row of a batch waits for the next one
    before = None
    for batch in batches:
        if not batch.num_rows:
            continue
        cols = [c.to_numpy() for c in batch.columns]
        if held is not None:
            cols = [np.concatenate([h, c]) for h, c in zip(held, cols, strict=True)]
        key = cols[0]
        same = np.concatenate([[before is not None and key[0] == before], key[1:] == key[:-1]])
        twice = same.copy()
        twice[:-1] |= same[1:]
        keep = twice[:-1]
        yield pa.RecordBatch.from_arrays([pa.array(c[:-1][keep]) for c in cols], ["key", "meta", "id"])
        held, before = [c[-1:] for c in cols], key[-2] if len(key) > 1 else before
    if held is not None:
        keep = np.array([before is not None and held[0][0] == before])
        yield pa.RecordBatch.from_arrays([pa.array(c[keep]) for c in held], ["key", "meta", "id"])


_PLACE = (1 << 32) - 1


def _pivot_pairs(similar: tuple[int, int]):
    """Of live lists sorted by (key, place): each set with the pivot of its list, where sizes and places allow a link.
    The pivot is the set that has the fewest elements rarer than the list's: the plainest of a group of edited copies,
    and so the one that most of them are linked with. One set is held at a time."""

    def run(batches):
        key = pivot = pivot_n = pivot_at = None
        for batch in batches:
            found = set()
            for k, meta, i in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                n, at = meta >> 32, meta & _PLACE
                if k != key:
                    key, pivot, pivot_n, pivot_at = k, i, n, at
                elif i != pivot and min(n - at, pivot_n - pivot_at) >= needed(n, pivot_n, similar):
                    found.add((pivot, i) if pivot < i else (i, pivot))
            yield pa.RecordBatch.from_arrays([pa.array([a for a, _ in found], pa.int64()), pa.array([b for _, b in found], pa.int64())], ["a", "b"])

    return run


def _probe(similar: tuple[int, int]):
    """Exact test of candidate pairs: elements of the smaller set are looked up in the larger by binary search."""
    p, q = similar

    def run(batches):
        import zstandard

        unpack = zstandard.ZstdDecompressor().decompress
        recent: dict[int, np.ndarray] = {}

        def elements(i, packed):
            s = recent.get(i)
            if s is None:
                if len(recent) > 200:
                    recent.clear()
                s = recent[i] = shingles(unpack(packed).decode())
            return s

        for batch in slices(batches):
            ok = []
            for a, ta, b, tb in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                x, y = sorted((elements(a, ta), elements(b, tb)), key=len)
                both = int((y[np.minimum(np.searchsorted(y, x), len(y) - 1)] == x).sum()) if len(x) else 0
                ok.append(both > 0 and q * both >= p * (len(x) + len(y) - both))
            keep = pa.array(ok, pa.bool_())
            yield pa.RecordBatch.from_arrays([batch.column(0).filter(keep), batch.column(2).filter(keep)], ["a", "b"])

    return run


def _pack(batches):
    import zstandard

    pack = zstandard.ZstdCompressor(level=1).compress
    for batch in slices(batches):
        yield pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), pa.array([pack((t or "").encode("utf-8", "replace")) for t in batch.column(1).to_pylist()], pa.binary())], ["id", "packed"])


def verify(docs: DataFrame, pairs: DataFrame, similar: tuple[int, int] = SIMILAR) -> DataFrame:
    """The pairs (a, b) of ids whose sets are similar. Only texts named in a pair move, compressed."""
    pairs = materialize(pairs.distinct(), "join-candidates")
    named = materialize(pairs.select(F.explode(F.array("a", "b")).alias("doc_id")).distinct(), "join-named")
    texts = materialize(docs.select("doc_id", "text").join(checked_broadcast(named), "doc_id", "left_semi").mapInArrow(tidy(_pack), "id long, packed binary").dropDuplicates(["id"]), "join-texts")
    first = pairs.join(texts.select(F.col("id").alias("a"), F.col("packed").alias("ta")), "a")
    both = first.join(texts.select(F.col("id").alias("b"), F.col("packed").alias("tb")), "b")
    links = materialize(both.select("a", "ta", "b", "tb").mapInArrow(tidy(_probe(similar)), "a long, b long"), "join-links")
    for read in (pairs, named, texts):
        discard(read)
    return links


def _merge(similar: tuple[int, int]):
    """Of lists sorted by (key, cell, size): (a, b, enough, first) of pairs of different components that meet early enough.

    Of the elements that linked sets share, the first ``enough`` are met in these lists, and behind each of them both
    sets have the rest of T; ``first`` says that T can be reached from this one on. Rows are compared with the row d
    places on in their list for d = 1, 2, ... as long as sizes allow, all lists at once."""
    p, q = similar

    def met(key, cell, size, at, own, part, ids):
        left, part_of_one = size - at, (cell >> 20) == (cell & (1 << 20) - 1)
        rows, d = np.arange(len(key) - 1), 1
        found: list[tuple] = []
        held = 0
        while len(rows):
            rows = rows[: np.searchsorted(rows, len(key) - d)]
            y = rows + d
            on = (key[y] == key[rows]) & (cell[y] == cell[rows]) & (q * size[rows] >= p * size[y])
            rows, y = rows[on], y[on]
            both = size[rows] + size[y]
            enough = np.minimum(depth(size[rows]), needed(size[rows], size[y], similar))  # the smaller set comes first
            reach = np.minimum(left[rows], left[y])
            hit = ((p + q) * (reach + enough - 1) >= p * both) & (part[rows] != part[y]) & (part_of_one[rows] | (own[rows] != own[y]))
            if hit.any():
                x, z = ids[rows[hit]], ids[y[hit]]
                found.append((np.minimum(x, z), np.maximum(x, z), enough[hit], (p + q) * reach[hit] >= p * both[hit]))
                held += len(x)
            if held >= 100_000:
                yield found
                found, held = [], 0
            d += 1
        if found:
            yield found

    def run(batches):
        def out(cols):
            for found in met(*cols):
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)) for c in zip(*found, strict=True)], ["a", "b", "enough", "first"])

        held: list[list[np.ndarray]] = []
        size = 0
        for batch in batches:
            if not batch.num_rows:
                continue
            held.append([c.to_numpy() for c in batch.columns])
            size += batch.num_rows
            if size >= MERGED_ROWS:
                cols = [np.concatenate(c) for c in zip(*held, strict=True)]
                last = np.flatnonzero((cols[0] != cols[0][-1]) | (cols[1] != cols[1][-1]))
                cut = int(last[-1]) + 1 if len(last) else 0  # the last list may go on
                if cut:
                    yield from out([c[:cut] for c in cols])
                held, size = [[c[cut:] for c in cols]], 0
        if held:
            yield from out([np.concatenate(c) for c in zip(*held, strict=True)])

    return run


def _merged_lists(lists: DataFrame, similar: tuple[int, int]) -> DataFrame:
    """(a, b): pairs of different components that occur in enough short lists. ``lists``: key, meta, id, part, blocks.
    A list in several blocks is dealt to one cell for each two of them, so no list has to be merged by one task."""
    n_parts = int(lists.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    own = F.pmod(F.xxhash64("id"), F.col("blocks"))
    dealt = lists.withColumn("own", own).withColumn("other", F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1)))
    cell = F.shiftleft(F.least("own", "other"), 20) + F.greatest("own", "other")
    rows = dealt.select("key", cell.alias("cell"), F.shiftright("meta", 32).alias("size"), F.col("meta").bitwiseAND(F.lit(_PLACE)).alias("at"), "own", "part", "id")
    met = rows.repartition(n_parts, "key", "cell").sortWithinPartitions("key", "cell", "size").mapInArrow(tidy(_merge(similar)), "a long, b long, enough long, first boolean")
    return met.groupBy("a", "b").agg(F.count("*").alias("met"), F.first("enough").alias("enough"), F.bool_or("first").alias("first")).where("met >= enough and first").select("a", "b")


def _overlapping(pairs: DataFrame, sets: DataFrame, similar: tuple[int, int]) -> DataFrame:
    """The pairs whose bitmaps do not show that they lack too many of each other's elements. ``sets``: id, n, bits."""
    p, q = similar
    x, y = (sets.select(*(F.col(c).alias(f"{c}_{side}") for c in ("id", "n", "bits"))) for side in "xy")
    lacks = lambda a, b: sum((F.bit_count(F.col(a)[k].bitwiseAND(F.bitwise_not(F.col(b)[k]))) for k in range(BITMAP)), F.lit(0))
    most = F.least(F.col("n_x") - lacks("bits_x", "bits_y"), F.col("n_y") - lacks("bits_y", "bits_x"))
    both = pairs.join(x, F.col("a") == F.col("id_x")).join(y, F.col("b") == F.col("id_y"))
    return both.where((p + q) * most >= p * (F.col("n_x") + F.col("n_y"))).select("a", "b")


def linked_components(docs: DataFrame, similar: tuple[int, int] = SIMILAR) -> DataFrame:
    """doc_id, n_shingles, component_id of every row of ``docs`` (doc_id, text; others ignored).

    component_id is the smallest doc_id reachable by links. Null counts as empty; sets without elements are linked
    with nothing, not even one another; null ids keep a null component; rows that repeat an id agree."""
    docs = docs.select("doc_id", "text")
    bits = min(max(SKETCH_BITS[0], math.ceil(math.log2(4 * docs.count() + 1))), SKETCH_BITS[1])
    sets = materialize(_signed(docs, _sketch(docs, bits), bits, similar), "join-sets")
    groups = materialize(sets.where("n > 0 and doc_id is not null").groupBy("s1", "s2", "n").agg(F.min("doc_id").alias("rep"), F.count("*").alias("rows")).where("rows > 1").select("s1", "s2", "n", "rep"), "join-copies")
    with_rep = sets.where("n > 0 and doc_id is not null").join(checked_broadcast(groups), ["s1", "s2", "n"], "left")
    single = with_rep.where("rep is null or rep = doc_id").select("doc_id", "n", "prefix")
    lists = single.mapInArrow(tidy(_postings), "key long, meta long, id long")
    n_parts = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    live = materialize(lists.repartition(n_parts, "key").sortWithinPartitions("key").mapInArrow(tidy(_live_lists), "key long, meta long, id long"), "join-lists")
    placed_first = live.repartition(n_parts, "key").sortWithinPartitions("key", F.col("meta").bitwiseAND(F.lit(_PLACE)), "meta", "id")
    pivots = placed_first.select("key", "meta", "id").mapInArrow(tidy(_pivot_pairs(similar)), "a long, b long")
    links = verify(docs, pivots, similar)
    met = components(links, "join-components")
    # Lists whose sets are still apart: the pairs across components that sizes, places and bitmaps allow.
    placed = live.join(checked_broadcast(met), live["id"] == met["node"], "left").select("key", "meta", "id", F.coalesce("component", "id").alias("part"))
    apart = placed.groupBy("key").agg(F.min("part").alias("lo"), F.max("part").alias("hi"), F.ceil(F.count("*") / LIST_BLOCK).alias("blocks")).where("lo <> hi").select("key", "blocks")
    rest = materialize(placed.join(apart, "key"), "join-apart")
    discard(live)
    # A set's partners have at least its size times t, and meet it in as many of these lists as they or it ask for.
    p, q = similar
    least = F.ceil(p * F.col("n") / q)
    often = materialize(rest.groupBy("id").agg(F.count("*").alias("lists"), F.min(F.shiftright("meta", 32)).alias("n")).where(F.col("lists") >= F.least(1 + F.floor(least / 40), least)).select("id"), "join-often")
    alike = materialize(_merged_lists(rest.join(checked_broadcast(often), "id", "left_semi"), similar), "join-met")
    named = materialize(alike.select(F.explode(F.array("a", "b")).alias("id")).distinct(), "join-met-ids")
    few = materialize(sets.select(F.col("doc_id").alias("id"), "n", "bits").join(checked_broadcast(named), "id", "left_semi").dropDuplicates(["id"]), "join-bitmaps")
    more = verify(docs, _overlapping(alike, few, similar), similar)
    for read in (rest, often, alike, named, few):
        discard(read)
    final = materialize(components(links.unionByName(more), "join-components"), "join-final")
    narrow = sets.select("doc_id", "n", "s1", "s2").join(checked_broadcast(groups), ["s1", "s2", "n"], "left").withColumn("rep", F.when(F.col("doc_id").isNotNull(), F.coalesce("rep", "doc_id")))
    return narrow.join(checked_broadcast(final), F.col("rep") == F.col("node"), "left").select("doc_id", F.col("n").alias("n_shingles"), F.coalesce("component", "rep").alias("component_id"))


def drop_linked(docs: DataFrame) -> DataFrame:
    """One document of each component stays, the one with the smallest doc_id; all columns kept, whatever their names.
    Rows without a doc_id stay; rows that repeat one stay or go together; an empty table gives none."""
    gone = materialize(linked_components(docs).where("doc_id <> component_id").select("doc_id").distinct(), "join-gone")
    return docs.join(checked_broadcast(gone), "doc_id", "left_anti").select(*docs.columns)


def op10_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return linked_components(table(spark, sf_dir, "documents"))



OP10_SQL = r"""
WITH RECURSIVE w AS (
    SELECT doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS ws
    FROM documents),
s AS MATERIALIZED (
    SELECT DISTINCT doc_id, array_to_string(CASE WHEN len(ws) < 5 THEN ws ELSE ws[i:i + 4] END, ' ') AS shingle
    FROM (SELECT doc_id, ws, unnest(range(1, greatest(len(ws) - 3, 2))) AS i FROM w WHERE len(ws) > 0)),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
p AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS c FROM s a JOIN s b USING (shingle) WHERE a.doc_id < b.doc_id GROUP BY ALL),
l AS MATERIALIZED (SELECT a, b FROM p JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * c >= 75 * (x.n + y.n - c)),
r(node, reached) AS (
    SELECT doc_id, doc_id FROM documents
    UNION SELECT e.b, r.reached FROM r JOIN (SELECT a, b FROM l UNION SELECT b, a FROM l) e ON e.a = r.node)
SELECT d.doc_id, coalesce(n.n, 0) AS n_shingles, m.component_id
FROM documents d LEFT JOIN n USING (doc_id) JOIN (SELECT node, min(reached) AS component_id FROM r GROUP BY node) m ON m.node = d.doc_id
"""
