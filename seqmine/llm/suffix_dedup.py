"""Removal of long repeated passages: bytes covered by a 200-byte string that also starts elsewhere.

Windows of that length are dealt to places by content: each window belongs to the least hashed gram inside it (its
anchor), so equal windows have equal anchors at equal distances. A run of windows with one anchor is one record
with a hash of the bytes it spans. Equal records are repeats as they stand. Records that share the anchor only
(edited copies, passages with other surroundings) are compared as text: their strings form blocks whose common
prefixes come from interval expansion on a Burrows-Wheeler transform, bounded at the window length
(``suffix_intervals``). Strings of an anchor that very many share are cut into parts with longer anchors first, so
that no group has to fit into a task."""

from __future__ import annotations

import hashlib
from collections import Counter

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from seqmine.llm.common import Scratch, checked_broadcast, discard, free_names, materialize, slices, table, tidy

#: Bytes of a repeated string, and of the grams among which anchors are chosen.
LENGTH, GRAM = 200, 40
#: Bytes scanned together; strings a block of the transform holds, in bytes; strings of one anchor that go into blocks.
CHUNK, BLOCK, GROUP = 1 << 17, 1 << 18, 1_000
#: Windows in a part of a crowded anchor's strings, in turn; parts of one window have equal strings only.
STEPS = (40, 10, 1)
_POWERS = [np.uint64(1)]
for _ in range(GRAM):
    _POWERS.append(np.uint64(int(_POWERS[-1]) * 0x9E3779B97F4A7C15 % (1 << 64)))


def _gram_hashes(data: np.ndarray) -> np.ndarray:
    """Hash of the ``GRAM`` bytes from each place on (the last places are cut), by doubling."""
    h, width, parts = data.astype(np.uint64) + np.uint64(1), 1, []
    left = GRAM
    while True:
        if left & width:
            parts.append((width, h))
            left -= width
        if not left:
            break
        h = h[:-width] * _POWERS[width] + h[width:] if len(h) > width else h[:0]
        width *= 2
    parts.reverse()
    n = max(0, len(data) - GRAM + 1)
    out, at = np.zeros(n, np.uint64), 0
    for width, h in parts:
        out = out * _POWERS[width] + h[at : at + n]
        at += width
    out ^= out >> np.uint64(31)
    out *= np.uint64(0xBF58476D1CE4E5B9)
    return out ^ (out >> np.uint64(29))


def _anchored(data: bytes, starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(hash, place) of the anchor and first and last window of each run of windows inside the spans given."""
    raw = np.frombuffer(data, np.uint8)
    windows = len(raw) - LENGTH + 1
    empty = np.zeros(0, np.int64)
    if windows <= 0:
        return empty.astype(np.uint64), empty, empty, empty
    grams = _gram_hashes(raw)
    best = (grams & ~np.uint64((1 << 21) - 1)) | np.arange(len(grams), dtype=np.uint64)
    span, width = LENGTH - GRAM + 1, 1
    while 2 * width <= span:
        best = np.minimum(best[:-width], best[width:])
        width *= 2
    if span > width:
        best = np.minimum(best[: windows], best[span - width : span - width + windows])
    place = (best[:windows] & np.uint64((1 << 21) - 1)).astype(np.int64)
    change = np.zeros(len(raw) + 1, np.int64)
    np.add.at(change, starts, 1)
    np.add.at(change, np.maximum(ends - LENGTH + 1, starts), -1)
    inside = np.cumsum(change)[:windows] > 0
    new = np.ones(windows, bool)
    new[1:] = place[1:] != place[:-1]
    cut = starts[starts < windows]
    new[cut] = True
    begins = np.flatnonzero(inside & (new | ~np.concatenate([[False], inside[:-1]])))
    stops = np.flatnonzero(inside & np.concatenate([new[1:] | ~inside[1:], [True]]))
    return grams[place[begins]], place[begins], begins, stops


RECORD = "anchor long, span_hash long, row long, doc long, distance int, width int, starts array<long>"


def _records(batches):
    """Runs of windows of whole documents. Equal ones of a document are one record with all their places, so
    periodic texts are gathered before they are shuffled."""
    import xxhash

    hash_of = xxhash.xxh3_64_intdigest
    for batch in batches:
        rows, docs, texts = batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2)
        todo: list[tuple[int, int, bytes]] = []
        size = 0
        for k in range(len(rows)):
            data = (texts[k].as_py() or "").encode("utf-8", "replace")
            for at in range(0, max(1, len(data)), CHUNK):
                piece = data[at : at + CHUNK + LENGTH - 1]
                if len(piece) >= LENGTH:
                    todo.append((k, at, piece))
                    size += len(piece)
                if size >= CHUNK // 2:
                    yield from _chunk(todo, rows, docs, hash_of)
                    todo, size = [], 0
        yield from _chunk(todo, rows, docs, hash_of)


def _chunk(todo, rows, docs, hash_of):
    if not todo:
        return
    data = b"".join([p for _, _, p in todo])
    ends = np.cumsum([len(p) for _, _, p in todo])
    starts = np.concatenate([[0], ends[:-1]])
    anchors, places, first, last = _anchored(data, starts, ends)
    if not len(first):
        return
    owner = np.searchsorted(ends, first, "right")
    spans = np.fromiter([hash_of(data[a:b]) for a, b in zip(first.tolist(), (last + LENGTH).tolist(), strict=True)], np.uint64, len(first))
    doc = np.array([k for k, _, _ in todo])[owner]
    begin = first - starts[owner] + np.array([at for _, at, _ in todo])[owner]
    order = np.lexsort((begin, doc, spans, anchors))
    anchors, spans, doc, begin, first, last, places = (a[order] for a in (anchors, spans, doc, begin, first, last, places))
    new = np.concatenate([[True], (anchors[1:] != anchors[:-1]) | (spans[1:] != spans[:-1]) | (doc[1:] != doc[:-1])])
    at = np.flatnonzero(new)
    lists = pa.ListArray.from_arrays(pa.array(np.concatenate([at, [len(new)]]), pa.int32()), pa.array(begin, pa.int64()))
    yield pa.RecordBatch.from_arrays(
        [pa.array(anchors[at].view(np.int64)), pa.array(spans[at].view(np.int64)), pa.array([rows[k] for k in doc[at]], pa.int64()), pa.array([docs[k] for k in doc[at]], pa.int64()), pa.array((places - first)[at], pa.int32()), pa.array((last - first)[at], pa.int32()), lists],
        ["anchor", "span_hash", "row", "doc", "distance", "width", "starts"],
    )


def _fetch(batches):
    """The strings of the places asked for, from (row, doc, text, places)."""
    import zstandard

    unpack = zstandard.ZstdDecompressor().decompress
    for batch in slices(batches):
        out: list[tuple] = []
        for row, doc, text, places in zip(*(c.to_pylist() for c in batch.columns), strict=True):
            data = unpack(text)
            out += [(p["anchor"], row, doc, p["begin"], p["distance"], data[p["begin"] : p["begin"] + p["width"] + LENGTH]) for p in places]
            if len(out) >= 5_000:
                yield _strings(out)
                out = []
        yield _strings(out)


STRING = "anchor long, row long, doc long, begin long, distance int, string binary"


def _strings(rows: list[tuple]) -> pa.RecordBatch:
    cols = list(zip(*rows, strict=True)) or [[]] * 6
    kinds = (pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.binary())
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], [f.split()[0] for f in STRING.split(", ")])


def _compress(batches):
    import zstandard

    pack = zstandard.ZstdCompressor(level=1).compress
    for batch in batches:
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array([pack((t or "").encode("utf-8", "replace")) for t in batch.column(2).to_pylist()], pa.binary())], ["row", "doc", "text"])


def _cores(distance: int, s: bytes, step: int):
    """The windows of a string in parts of at most ``step``: first and last window, multiple of ``step`` and core.
    Windows in one part lie between the same two multiples of ``step`` from the anchor, and the core is what all windows
    there would share: equal windows of one anchor lie in parts with equal multiples and cores."""
    at, windows = 0, len(s) - LENGTH + 1
    while at < windows:
        low = (distance - at) // step * step
        last = min(windows - 1, distance - low)
        yield at, last, low, s[distance - low : distance - low - step + 1 + LENGTH]
        at = last + 1


def _shared(group: list[tuple]) -> list[tuple]:
    """Of one anchor's strings, the stretches whose cores another string has as well: no other window can repeat, so the
    rest needs no place in a block."""
    cut = [list(_cores(r[4], r[5], STEPS[0])) for r in group]
    times = Counter((low, core) for parts in cut for _, _, low, core in parts)
    out = []
    for (anchor, row, doc, begin, distance, s), parts in zip(group, cut, strict=True):
        start = end = 0  # of the stretch that is open, in windows
        for at, last, low, core in [*parts, (-1, -1, 0, b"")]:
            if at == end and end > start and times[low, core] > 1:
                end = last + 1
                continue
            if end > start:
                out.append((anchor, row, doc, begin + start, distance - start, s[start : end + LENGTH - 1]))
            start, end = (at, last + 1) if times[low, core] > 1 else (0, 0)
    return out


def _blocks(batches):
    """Strings sorted by anchor, whole groups to a block: the windows that start elsewhere, as spans. A block takes
    only what ``_shared`` leaves of a group."""
    from seqmine.llm.suffix_intervals import repeated_windows

    group: list[tuple] = []
    block: list[tuple] = []
    size = 0

    def settle(rows):
        out = []
        for (_, row, doc, begin, _, _), hit in zip(rows, repeated_windows([r[5] for r in rows], LENGTH), strict=True):
            edges = np.diff(np.concatenate([[0], hit.astype(np.int8), [0]]))
            out += [(row, doc, [begin + a], b - a + LENGTH - 1) for a, b in zip(np.flatnonzero(edges == 1).tolist(), np.flatnonzero(edges == -1).tolist(), strict=True)]
        return _spans(out)

    for batch in slices(batches):
        for r in zip(*(c.to_pylist() for c in batch.columns), strict=True):
            if group and r[0] != group[0][0]:
                kept = _shared(group)
                block += kept
                size += sum(len(k[5]) for k in kept)
                group = []
                if size >= BLOCK:
                    yield settle(block)
                    block, size = [], 0
            group.append(r)
    block += _shared(group)
    if block:
        yield settle(block)


SPAN = "row long, doc long, starts array<long>, length long"


def _spans(rows: list[tuple]) -> pa.RecordBatch:
    cols = list(zip(*rows, strict=True)) or [[]] * 4
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, (pa.int64(), pa.int64(), pa.list_(pa.int64()), pa.int64()), strict=True)], ["row", "doc", "starts", "length"])


PART = "anchor long, span_hash long, row long, doc long, begin long, distance int, string binary"


def _parts(step: int):
    """Strings of crowded anchors in parts of at most ``step`` windows. A part's core is its own anchor, so equal windows
    meet again."""

    def run(batches):
        import xxhash

        hash_of = xxhash.xxh3_64_intdigest
        names = [f.split()[0] for f in PART.split(", ")]
        for batch in slices(batches):
            out: list[tuple] = []
            for anchor, row, doc, begin, distance, s in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                for at, last, low, core in _cores(distance, s, step):
                    part = s[at : last + LENGTH]
                    out.append((hash_of(core, seed=(anchor ^ low * 0x9E3779B97F4A7C15) % 2**64) - 2**63, hash_of(part) - 2**63, row, doc, begin + at, distance - at, part))
            cols = list(zip(*out, strict=True)) or [[]] * 7
            kinds = (pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.binary())
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], names)

    return run


def _kinds(rows: DataFrame, begin: Column, *more: str) -> DataFrame:
    """(anchor, span_hash): how often, and one place. Combined in every task before it is shuffled, so a passage that
    a third of all documents hold is a row a task."""
    first = [F.first(c).alias(c) for c in ("row", "doc", *more)]
    return rows.withColumn("begin", begin).groupBy("anchor", "span_hash").agg(F.sum("times").alias("times"), F.first("begin").alias("begin"), *first)


def repeated_spans(docs: DataFrame) -> DataFrame:
    """(row, doc, starts, length): places of ``docs`` (row, doc, text) covered by repeated strings; they may overlap.

    Every kind of record that shares its anchor with another kind has one string in a block of the transform. An
    anchor with more than ``GROUP`` strings is cut into parts with longer anchors of their own, step by step down to
    single windows, and the parts go into blocks."""
    spark = docs.sparkSession
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    records = materialize(docs.mapInArrow(tidy(_records), RECORD), "repeats-records")
    live = records.groupBy("anchor").agg(F.sum(F.size("starts")).alias("times")).where("times > 1").select("anchor")
    alive = materialize(records.join(live, "anchor", "left_semi"), "repeats-live")
    discard(records)
    kinds = materialize(_kinds(alive.withColumn("times", F.size("starts")), F.col("starts")[0], "distance", "width"), "repeats-kinds")
    again = kinds.where("times > 1").select("anchor", "span_hash")
    spans = alive.join(again, ["anchor", "span_hash"], "left_semi").select("row", "doc", "starts", (F.col("width") + LENGTH).cast("long").alias("length"))
    several = kinds.groupBy("anchor").count().where(F.col("count") > 1).select("anchor")
    mixed = kinds.join(several, "anchor", "left_semi")
    places = materialize(mixed.groupBy("row", "doc").agg(F.collect_list(F.struct("anchor", "begin", "distance", "width")).alias("places")), "repeats-places")
    texts = docs.mapInArrow(tidy(_compress), "row long, doc long, text binary").join(places, ["row", "doc"])
    strings = materialize(texts.select("row", "doc", "text", "places").mapInArrow(tidy(_fetch), STRING), "repeats-strings")
    names = [f.split()[0] for f in STRING.split(", ")]
    for step in STEPS:
        crowded = materialize(strings.groupBy("anchor").count().where(F.col("count") > GROUP).select("anchor"), "repeats-crowded")
        calm = strings.join(checked_broadcast(crowded), "anchor", "left_anti").select(names)
        spans = spans.unionByName(calm.repartition(n, "anchor").sortWithinPartitions("anchor").mapInArrow(tidy(_blocks), SPAN))
        if crowded.isEmpty():
            break
        parts = materialize(strings.join(checked_broadcast(crowded), "anchor", "left_semi").select(names).mapInArrow(tidy(_parts(step)), PART), "repeats-parts")
        kept = _kinds(parts.withColumn("times", F.lit(1)), F.col("begin")).select("anchor", "span_hash", "times", *(F.col(c).alias(f"first_{c}") for c in ("row", "doc", "begin")))
        known = materialize(parts.join(kept, ["anchor", "span_hash"]), "repeats-known")
        spans = spans.unionByName(known.where("times > 1").select("row", "doc", F.array("begin").alias("starts"), F.length("string").cast("long").alias("length")))
        strings = known.where("row = first_row and doc = first_doc and begin = first_begin").select(names)
    return spans


def _merge(batches):
    """(row, doc, spans): overlapping and touching spans of a document become one; flat list lo, hi, lo, hi, ..."""
    for batch in slices(batches):
        out = []
        for found in batch.column(2).to_pylist():
            sizes = [len(f["starts"]) for f in found]
            lo = np.concatenate([np.array(f["starts"], np.int64) for f in found])
            hi = lo + np.repeat(np.array([f["length"] for f in found], np.int64), sizes)
            order = np.argsort(lo, kind="stable")
            lo, hi = lo[order], np.maximum.accumulate(hi[order])
            gap = np.flatnonzero(lo[1:] > hi[:-1])
            out.append(np.stack([lo[np.concatenate([[0], gap + 1])], hi[np.concatenate([gap, [len(hi) - 1]])]], 1).ravel().tolist())
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(out, pa.list_(pa.int64()))], ["row", "doc", "spans"])


def rows_with_spans(docs: DataFrame) -> tuple[DataFrame, str]:
    """``docs`` with one more column, and that column's name: a row's spans (null: nothing repeats). Rows that repeat
    with id and text count as repeats of one another and have the same spans."""
    row, doc, spans = free_names(docs, "repeats_row", "repeats_doc", "repeats_spans")
    keyed = docs.withColumn(row, F.xxhash64("doc_id", "text")).withColumn(doc, F.coalesce(F.col("doc_id").cast("long"), F.lit(-1)))
    with Scratch(docs.sparkSession) as scratch:
        found = repeated_spans(keyed.select(F.col(row).alias("row"), F.col(doc).alias("doc"), "text"))
        merged = scratch.keep(materialize(found.groupBy("row", "doc").agg(F.collect_list(F.struct("starts", "length")).alias("found")).mapInArrow(tidy(_merge), "row long, doc long, spans array<long>"), "repeats-spans"))
    small = checked_broadcast(merged.select(F.col("row").alias(row), F.col("doc").alias(doc), F.col("spans").alias(spans)))
    return keyed.join(small, [row, doc], "left").select(*docs.columns, spans), spans


def _cut(data: bytes, spans: list[int] | None) -> tuple[bytes, int]:
    if not spans:
        return data, 0
    kept, at = [], 0
    for lo, hi in zip(spans[::2], spans[1::2], strict=True):
        kept.append(data[at:lo])
        at = hi
    kept.append(data[at:])
    out = b"".join(kept)
    return out, len(data) - len(out)


OUT = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string"


def _digest(batches):
    for batch in batches:
        cols: list[list] = [[], [], [], []]
        for text, spans in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
            data = (text or "").encode("utf-8", "replace")
            kept, removed = _cut(data, spans)
            for col, v in zip(cols, (len(data), removed, len(spans or ()) // 2, hashlib.sha256(kept).hexdigest()), strict=True):
                col.append(v)
        yield pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64())] + [pa.array(c, pa.int64()) for c in cols[:3]] + [pa.array(cols[3], pa.string())], ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"])


def measure_repeats(docs: DataFrame) -> DataFrame:
    """Per row of ``docs``: doc_id, n_bytes, n_removed, n_spans, kept_sha256. Null text counts as empty; texts
    shorter than the window keep all; null ids are documents like others."""
    rows, spans = rows_with_spans(docs.select("doc_id", "text"))
    return rows.select("doc_id", "text", spans).mapInArrow(tidy(_digest), OUT)


def remove_repeats(docs: DataFrame) -> DataFrame:
    """``docs`` with the repeated bytes cut out of text (characters cut in two are dropped) and, where the column
    exists, n_chars brought up to date; all rows and columns stay, whatever their names. Null and short texts stay as
    they are; repeated rows lose the same bytes; an empty table gives none."""

    names = docs.columns
    rows, found = rows_with_spans(docs)

    def clean(batches):
        for batch in batches:
            texts = []
            for text, spans in zip(batch.column("text").to_pylist(), batch.column(found).to_pylist(), strict=True):
                texts.append(text if not spans else _cut(text.encode("utf-8", "replace"), spans)[0].decode("utf-8", "ignore"))
            yield pa.RecordBatch.from_arrays([pa.array(texts, pa.string()) if c == "text" else batch.column(c) for c in names], names)

    cleaned = rows.mapInArrow(tidy(clean), docs.schema)
    return cleaned.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType)) if "n_chars" in docs.columns else cleaned


def op6_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return measure_repeats(table(spark, sf_dir, "documents"))
