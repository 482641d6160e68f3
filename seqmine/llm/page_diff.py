"""Main text of web pages: nearest-URL page differencing on top of what the markup says.

Pages of a host are put in order of their URL paths, and each is paired with the nearest ones in turn; a pair's lines
are aligned by a longest common subsequence. Lines shared with several near pages are page furniture and go. The
markup protects lines inside an article or main element, where near pages may quote one another, and settles
furniture that no near page shares: menus, footers, adverts, comments and the like."""

from __future__ import annotations

import zlib
from collections.abc import Iterator, Sequence
from itertools import groupby

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from seqmine.llm.common import Scratch, checked_broadcast, materialize, slices, table, tidy
from seqmine.llm.html_blocks import Block

KEYED = "row long, page long, host string, path string, kind long, keys array<long>"
OUT = "page_id long, url string, text string, n_chars long, n_lines long, n_shared long, n_markup long, n_spared long"
#: Pages of the host looked at on either side; how many of them that share a line are enough; how many have to share a
#: line that is to go (fewer where fewer are there); pages of a cell that one task compares.
REACH, MEETINGS, VOTES, CELL = 64, 48, 2, 512


def split_url(url: str) -> tuple[str, str]:
    """(host, path) for ordering: without scheme, query, fragment, index endings and a closing slash."""
    rest = url.split("://", 1)[-1].split("#", 1)[0].split("?", 1)[0]
    host, _, path = rest.partition("/")
    path = path.rstrip("/")
    for end in (".html", ".htm", ".php"):
        path = path.removesuffix(end)
    return host.lower().split("@")[-1], path


def common_lines(a: Sequence[int], b: Sequence[int]) -> list[int]:
    """Positions in ``a`` of a longest common subsequence with ``b``, by bit vectors (one big integer a line)."""
    head = 0
    while head < len(a) and head < len(b) and a[head] == b[head]:
        head += 1
    tail = 0
    while tail < len(a) - head and tail < len(b) - head and a[-1 - tail] == b[-1 - tail]:
        tail += 1
    found = [*range(head), *range(len(a) - tail, len(a))]
    a_mid, b_mid = a[head : len(a) - tail], b[head : len(b) - tail]
    places: dict[int, int] = {}
    for k, v in enumerate(b_mid):
        places[v] = places.get(v, 0) | 1 << k
    full = (1 << len(b_mid)) - 1
    row, rows = full, []
    for v in a_mid:
        hit = row & places.get(v, 0)
        row = ((row + hit) | (row - hit)) & full
        rows.append(row)
    i, j = len(a_mid), len(b_mid)
    while i and j:
        if rows[i - 1] >> (j - 1) & 1:
            j -= 1
        else:
            i -= 1
            if not (i and not rows[i - 1] >> (j - 1) & 1):
                found.append(head + i)
                j -= 1
    return sorted(found)


def _keys(batches):
    """Hashed lines of each page, whatever they are, their hash in turn, and the page's place in URL order."""
    import xxhash

    from seqmine.llm.html_blocks import blocks

    for batch in batches:
        places, keys = [], []
        for url, page in zip(batch.column(2).to_pylist(), batch.column(3).to_pylist(), strict=True):
            places.append(split_url(url or ""))
            keys.append(np.array([zlib.crc32(b.text.encode("utf-8", "replace")) << 8 | len(b.text) & 255 for b in blocks(page or "")], np.int64))
        kinds = [xxhash.xxh3_64_intdigest(k.tobytes()) - 2**63 for k in keys]
        yield pa.RecordBatch.from_arrays(
            [batch.column(0), batch.column(1), pa.array([h for h, _ in places], pa.string()), pa.array([p for _, p in places], pa.string()), pa.array(kinds, pa.int64()), pa.array(keys, pa.list_(pa.int64()))],
            ["row", "page", "host", "path", "kind", "keys"],
        )


def _nearness(a: str, b: str) -> int:
    n = 0
    for x, y in zip(a, b, strict=False):
        if x != y:
            break
        n += 1
    return n


def outward(at: int, pages: list[tuple]) -> Iterator[int]:
    """Places of the pages of the same host from the nearest URL on: of the next page to the left and to the right the
    one whose path agrees longer comes first, the left one at a tie; at most ``REACH`` on either side."""
    _, host, path = pages[at][:3]
    left, right = at - 1, at + 1
    while True:
        has_left = left >= 0 and at - left <= REACH and pages[left][1] == host
        has_right = right < len(pages) and right - at <= REACH and pages[right][1] == host
        if not has_left and not has_right:
            return
        if has_left and (not has_right or _nearness(path, pages[left][2]) >= _nearness(path, pages[right][2])):
            yield left
            left -= 1
        else:
            yield right
            right += 1


def furniture(at: int, pages: list[tuple]) -> list[int]:
    """Line numbers of a page that enough of the nearest pages share. ``pages``: (place, host, path, kind, keys) in URL
    order, all of ``REACH`` places around included. Walks outward until ``MEETINGS`` pages had a line in common."""
    keys = pages[at][4]
    mine, votes, seen, met = set(keys), [0] * len(keys), 0, 0
    for j in outward(at, pages):
        seen += 1
        other = pages[j][4]
        if mine.isdisjoint(other):
            continue
        there = mine.intersection(other)
        places = [k for k, v in enumerate(keys) if v in there]
        for k in common_lines([keys[k] for k in places], [v for v in other if v in there]):
            votes[places[k]] += 1
        met += 1
        if met >= MEETINGS:
            break
    need = min(VOTES, seen)
    return [k for k, v in enumerate(votes) if v and v >= need]


def _differences(batches):
    """Rows sorted by (cell, place), the margins of the neighbour cells included: a cell at a time."""

    def rows():
        for batch in slices(batches):
            yield from zip(*(c.to_pylist() for c in batch.columns), strict=True)

    for _, cell in groupby(rows(), key=lambda r: r[0]):
        whole = list(cell)
        pages = [r[2:] for r in whole]
        out = [(pages[k][1], pages[k][3], found) for k, r in enumerate(whole) if r[1] and (found := furniture(k, pages))]
        cols = list(zip(*out, strict=True)) or [[]] * 3
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.string(), pa.int64(), pa.list_(pa.int32())), strict=True)], ["host", "kind", "shared"])


def shared_lines(keyed: DataFrame) -> DataFrame:
    """(host, kind, shared): the line numbers that pages with these lines share with the pages near them. ``keyed``:
    host, path, kind, keys.

    Pages of a host with equal lines are one page, at the least of their paths: a copy tells nothing. All pages are
    numbered in URL order and dealt by cells of ``CELL`` numbers; the ``REACH`` pages on either side of a cell go there
    as well. So every page meets its true neighbours, whatever the partitions, and a host of any size spreads."""
    spark = keyed.sparkSession
    n = max(1, spark.sparkContext.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions")))
    pages = keyed.groupBy("host", "kind").agg(F.min("path").alias("path"), F.first("keys").alias("keys"))
    order = pages.repartitionByRange(n, "host", "path", "kind").sortWithinPartitions("host", "path", "kind")
    numbered = materialize(order.withColumn("at", F.monotonically_increasing_id()), "pages-order")
    low = F.col("at").bitwiseAND(F.lit((1 << 33) - 1))
    sizes = sorted(numbered.groupBy(F.shiftright("at", 33).alias("part")).count().collect())  # a row a partition
    before = [(r["part"], sum(x["count"] for x in sizes[:k])) for k, r in enumerate(sizes)]
    placed = numbered.withColumn("part", F.shiftright("at", 33)).join(F.broadcast(spark.createDataFrame(before, "part long, before long")), "part")
    placed = placed.select((F.col("before") + low).alias("place"), "host", "path", "kind", "keys")
    own = F.floor(F.col("place") / CELL)
    cells = F.array_distinct(F.array(own, F.floor((F.col("place") - REACH) / CELL), F.floor((F.col("place") + REACH) / CELL)))
    dealt = placed.withColumn("cell", F.explode(cells)).select("cell", (F.col("cell") == own).alias("home"), "place", "host", "path", "kind", "keys")
    return dealt.repartition(n, "cell").sortWithinPartitions("cell", "place").mapInArrow(tidy(_differences), "host string, kind long, shared array<int>")


def decide(found: list[Block], gone: set[int]) -> tuple[list[str], int, int, int]:
    """(lines kept, deleted by differencing, deleted by markup alone, shared but kept as the article's)."""
    inside = any(b.content and not b.dropped for b in found)
    kept, shared, markup, spared = [], 0, 0, 0
    for i, b in enumerate(found):
        if b.content and not b.dropped:
            kept.append(b.text)
            spared += i in gone
        elif i in gone:
            shared += 1
        elif b.dropped or inside:
            markup += 1
        else:
            kept.append(b.text)
    return kept, shared, markup, spared


def _texts(batches):
    from seqmine.llm.html_blocks import blocks

    for batch in slices(batches):
        cols: list[list] = [[] for _ in range(6)]
        for page, shared in zip(batch.column(2).to_pylist(), batch.column(3).to_pylist(), strict=True):
            found = blocks(page or "")
            kept, *counts = decide(found, set(shared or ()))
            text = "\n".join(kept)
            for col, v in zip(cols, (text, len(text), len(found), *counts), strict=True):
                col.append(v)
        yield pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), batch.column(1), pa.array(cols[0], pa.string())] + [pa.array(c, pa.int64()) for c in cols[1:]], [f.split()[0] for f in OUT.split(", ")])


def extract_main_text(pages: DataFrame) -> DataFrame:
    """Per row of (page_id, url, html; other columns are ignored): page_id, url, text, n_chars; its lines, those that
    differencing deleted, those that markup alone deleted, and shared ones kept because they are the article's.

    Null html counts as empty (empty text); a null page_id stays null; a null or malformed url belongs to the host of
    its first part; a page without a neighbour shares nothing; whole pages of any length are read. Rows that repeat are
    one page to their neighbours and are all returned. Empty input: no rows."""
    rows = pages.select(F.xxhash64("page_id", "url", "html").alias("row"), F.coalesce(F.col("page_id").cast("long"), F.lit(-1)).alias("page"), "page_id", "url", "html")
    with Scratch(pages.sparkSession) as scratch:
        keyed = materialize(rows.select("row", "page", "url", "html").mapInArrow(tidy(_keys), KEYED), "pages-keys")
        shared = materialize(shared_lines(keyed.select("host", "path", "kind", "keys")), "pages-shared")
        of_row = scratch.keep(materialize(keyed.select("row", "page", "host", "kind").join(checked_broadcast(shared), ["host", "kind"]).select("row", "page", "shared").dropDuplicates(["row", "page"]), "pages-found"))
    joined = rows.join(checked_broadcast(of_row), ["row", "page"], "left")
    return joined.select("page_id", "url", "html", "shared").mapInArrow(tidy(_texts), OUT)


def op5_page_differencing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract_main_text(table(spark, sf_dir, "pages"))
