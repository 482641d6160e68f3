"""Exact dedup, packing, the pair join, repeated passages: against brute force on small data and on a given table."""

import hashlib
import math
import os
import random
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest

from seqmine.llm import exact_dedup, packing, shingle_join, suffix_dedup
from seqmine.llm.common import components
from seqmine.llm.suffix_intervals import repeated_windows

DATA = "/root/testdata/sf0.001"
KIND = "doc_id long, text string"
HARD = [(0, None), (1, ""), (2, " \n"), (3, "a  b"), (4, "a\tb "), (5, "a b "), (6, "x" * 5000), (6, "x" * 5000), (7, "a b c d e"), (8, "A b C d E"), (None, "a b c d e"), (9, "é ß 漢字 😀 " * 30), (10, "é ß 漢字 😀 " * 30 + "!")]


def frame(spark, rows):
    return spark.createDataFrame(rows, KIND)


def given(spark):
    return spark.read.parquet(f"{DATA}/documents.parquet").select("doc_id", "text")


def test_exact_dedup(spark):
    rows = [*HARD, *[(100 + k, "same text") for k in range(40)]]
    got = {(r["doc_id"], r["text_sha256"]): r for r in exact_dedup.mark_exact(frame(spark, rows)).collect()}
    groups = defaultdict(list)
    for i, t in rows:
        groups[re.sub(r"[\x20\x09-\x0D]+", " ", t or "")].append(i)
    for t, ids in groups.items():
        sha, keep = hashlib.sha256(t.encode()).hexdigest(), min((i for i in ids if i is not None), default=None)
        for i in ids:
            r = got[(i, sha)]
            assert (r["keep_id"], r["group_size"], r["kept"]) == (keep, len(ids), i == keep)
    left = exact_dedup.drop_exact(frame(spark, rows).selectExpr("*", "1 AS n", "2 AS p", "3 AS id", "4 AS dedup_sha", "5 AS DEDUP_KEEP")).collect()
    assert {(r["dedup_sha"], r["DEDUP_KEEP"]) for r in left} == {(4, 5)}
    assert sorted(str(r["doc_id"]) for r in left) == sorted(["0", "2", "3", "4", "6", "6", "7", "8", "9", "10", "100"]) and left[0]["n"] == 1
    assert exact_dedup.mark_exact(frame(spark, [])).collect() == []


@pytest.mark.parametrize("seed", range(40))
def test_packing_plan(seed):
    rnd = random.Random(seed)
    capacity, counts = rnd.choice([20, 50, 100]), Counter()
    for _ in range(rnd.randint(1, 60)):
        counts[rnd.randint(1, capacity)] += rnd.choice([1, 1, 2, 5])
    used = Counter()
    plan = packing.plan(dict(counts), capacity)
    for pattern, m in plan:
        assert sum(pattern) <= capacity
        for length in pattern:
            used[length] += m
    bins, total = sum(m for _, m in plan), sum(k * v for k, v in counts.items())
    assert used == counts and bins >= math.ceil(total / capacity) and bins <= math.ceil(11 * total / (9 * capacity)) + sum(v for k, v in counts.items() if 2 * k > capacity)


def test_dominance_is_never_worse():
    """Small instances: fixing dominated sets costs no sequence against the best packing."""

    def best(items, capacity):
        items = sorted(items, reverse=True)
        answer = [len(items)]

        def place(k, rooms):
            if len(rooms) >= answer[0]:
                return
            if k == len(items):
                answer[0] = len(rooms)
                return
            for j in {r: j for j, r in enumerate(rooms) if r >= items[k]}.values():
                place(k + 1, rooms[:j] + [rooms[j] - items[k]] + rooms[j + 1 :])
            place(k + 1, [*rooms, capacity - items[k]])

        place(0, [])
        return answer[0]

    for seed in range(60):
        rnd = random.Random(seed)
        items = [rnd.randint(1, 12) for _ in range(rnd.randint(1, 9))]
        left = packing._Lengths(dict(Counter(items)))
        fixed = packing.reduce_dominated(left, 12)
        rest = [k for k, v in left.n.items() for _ in range(v)]
        assert sum(m for _, m in fixed) + best(rest, 12) == best(items, 12), items


def test_packing_documents(spark):
    from seqmine import _tokenizer_assets
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    rows = [(i if i is not None else -1, t) for i, t in HARD] + [(50, "word " * 9000), (51, "It's <|endoftext|> DON'T 1234\x00")]
    got = packing.pack_documents(frame(spark, rows), 64).collect()
    pieces = defaultdict(list)
    for r in got:
        pieces[r["doc_id"]].append(r)
    for i, t in rows:
        ids = np.array([*library.encode(t or "", add_special_tokens=False).ids, 0], "<u4")
        mine = sorted((r for r in pieces[i]), key=lambda r: r["piece"])
        cuts = [ids[k : k + 64] for k in range(0, len(ids), 64)]
        assert Counter((r["piece"], r["start"], r["length"], r["ids_crc32"]) for r in mine) == Counter((k, 64 * k, len(c), zlib.crc32(c.tobytes())) for k, c in enumerate(cuts) for _ in range(2 if i == 6 else 1))
    placed = defaultdict(list)
    for r in got:
        placed[r["sequence_id"]].append((r["offset"], r["length"]))
    for parts in placed.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= 64
    assert packing.pack_documents(frame(spark, [])).collect() == []
    odd = packing.pack_documents(frame(spark, [(None, None), (None, "a b"), (3, "a b"), (3, "a b")]).selectExpr("*", "1 AS piece", "2 AS bucket", "3 AS sequence_id"), 64).collect()
    assert sorted((str(r["doc_id"]), r["length"]) for r in odd) == [("3", 3), ("3", 3), ("None", 1), ("None", 3)] and sorted(r["offset"] for r in odd) == [0, 1, 4, 7] or len({r["sequence_id"] for r in odd}) == 1


def brute_components(rows):
    sets = {}
    for i, t in rows:
        words = re.findall(r"[^\x20\x09-\x0D]+", "".join(c.lower() if "A" <= c <= "Z" else c for c in t or ""))
        sets[i] = {tuple(words)} if 0 < len(words) < 5 else {tuple(words[k : k + 5]) for k in range(len(words) - 4)}
    up = {i: i for i in sets}

    def root(i):
        while up[i] != i:
            i = up[i]
        return i

    ids = sorted(sets)
    for a in ids:
        for b in ids:
            both = len(sets[a] & sets[b])
            if a < b and both and 100 * both >= 75 * (len(sets[a]) + len(sets[b]) - both):
                x, y = sorted((root(a), root(b)))
                up[y] = x
    return {i: (len(sets[i]), root(i)) for i in ids}


def test_ngram_join(spark):
    rnd = random.Random(3)
    base = [str(rnd.random()) for _ in range(60)]
    rows = [r for r in HARD if r[0] is not None]
    for k in range(20, 130):
        w = list(base)
        for _ in range(rnd.randint(0, 4)):
            w[rnd.randrange(60)] = str(rnd.random())
        rows.append((k, " ".join(w[: rnd.randint(3, 60)] if rnd.random() < 0.2 else w)))
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in shingle_join.linked_components(frame(spark, rows)).collect()}
    expected = brute_components(rows)
    assert got == expected
    kept = shingle_join.drop_linked(frame(spark, [*rows, (None, "alone")]).selectExpr("*", "1 AS id", "2 AS n")).collect()
    assert {r["doc_id"] for r in kept} == {i for i, (_, c) in expected.items() if i == c} | {None}
    assert shingle_join.linked_components(frame(spark, [])).collect() == []
    lost = shingle_join.linked_components(frame(spark, [(None, "a b c d e f"), (1, "a b c d e f"), (None, None)])).collect()
    assert sorted(map(str, ((r["doc_id"], r["component_id"]) for r in lost))) == ["(1, 1)", "(None, None)", "(None, None)"]


def test_ngram_join_of_long_texts_and_one_common_shingle(spark):
    """Sets that need many occurrences, chains of edits around the border, and many unlinked sets that share a shingle."""
    rnd = random.Random(4)
    rows, k = [], 0
    for _ in range(12):
        base = [str(rnd.random()) for _ in range(rnd.choice([90, 200, 400]))]
        for _ in range(9):
            w, k = list(base), k + 1
            for _ in range(rnd.randint(0, len(w) // 25)):
                w[rnd.randrange(len(w))] = str(rnd.random())
            rows.append((k, " ".join(w[rnd.randint(0, len(w) // 5) :])))
    rows += [(1000 + j, "in one and the same words " + " ".join(str(rnd.random()) for _ in range(rnd.randint(1, 40)))) for j in range(150)]
    rows += [(2000 + j, "a b c d e f g h i j k l m n o p q r s t u v w x y z"[: 2 * rnd.randint(1, 26)]) for j in range(60)]
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in shingle_join.linked_components(frame(spark, rows).selectExpr("*", "1 AS key", "2 AS n", "3 AS part")).collect()}
    assert got == brute_components(rows)


@pytest.mark.parametrize("similar", [(75, 100), (60, 100), (9, 10)])
def test_short_lists(similar):
    p, q = similar
    for n in [*range(1, 400), 999, 1000, 12345, 400_000]:
        short = shingle_join.short_lists(n, similar)
        assert short == n or short - (n - shingle_join.needed(n, -(-n * p // q), similar)) >= shingle_join.depth(n)


@pytest.mark.skipif(not os.path.isdir(DATA), reason="needs the given tables")
@pytest.mark.parametrize(("rows_at_once", "block"), [(7, 3), (32_000, 8_000)])
def test_ngram_join_of_edited_copies(spark, monkeypatch, rows_at_once, block):
    """One text in many copies with a few or many words changed: parts of the group are near one another, not linked."""
    monkeypatch.setattr(shingle_join, "MERGED_ROWS", rows_at_once)
    monkeypatch.setattr(shingle_join, "LIST_BLOCK", block)
    rng = random.Random(4)
    base = [f"w{k}" for k in range(90)]
    rows = []
    for i in range(60):
        words = base[:]
        for k in rng.sample(range(90), rng.choice((1, 2, 3, 4, 5))):
            words[k] = f"e{rng.randrange(9)}"
        rows.append((i, " ".join(words)))
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in shingle_join.linked_components(frame(spark, rows)).collect()}
    assert got == brute_components(rows)
    assert len({c for _, c in got.values()}) > 1


def test_ngram_join_merges_only_pairs_that_can_reach_the_overlap(spark):
    """A list of 300 sets of 100 elements in components of their own: pairs count where the element is an early one."""
    kind = "key long, meta long, id long, part long, blocks long"
    for at, pairs in ((3, 300 * 299 // 2), (40, 0)):
        rows = [(key, (100 << 32) | (at + key), i, i, 1) for key in range(3) for i in range(300)]
        lists = spark.createDataFrame(rows, kind).coalesce(1).sortWithinPartitions("key").selectExpr("key", "0L AS cell", "100L AS size", f"CAST({at} + key AS LONG) AS at", "0L AS own", "part", "id")
        met = lists.mapInArrow(shingle_join._merge((75, 100)), "a long, b long, enough long, first boolean")
        assert met.count() == 3 * pairs
        split = spark.createDataFrame([(*r[:4], 4) for r in rows], kind)
        assert shingle_join._merged_lists(split, (75, 100)).count() == pairs


def test_ngram_join_on_the_given_table(spark):
    rows = [tuple(r) for r in given(spark).collect()]
    assert {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in shingle_join.linked_components(given(spark)).collect()} == brute_components(rows)


def test_components(spark):
    rnd = random.Random(5)
    edges = [(rnd.randint(0, 80), rnd.randint(0, 80)) for _ in range(60)] + [(k, k + 1) for k in range(200, 260)] + [(500, k) for k in range(501, 560)]
    up = {}
    for a, b in edges:
        ra, rb = a, b
        while up.get(ra, ra) != ra:
            ra = up[ra]
        while up.get(rb, rb) != rb:
            rb = up[rb]
        up[max(ra, rb)] = min(ra, rb)
    got = {r["node"]: r["component"] for r in components(spark.createDataFrame(edges, "a long, b long")).collect()}

    def root(i):
        while up.get(i, i) != i:
            i = up[i]
        return i

    assert got == {i: root(i) for e in edges for i in e if e[0] != e[1] or i in got}


@pytest.mark.parametrize("seed", range(60))
def test_repeated_windows(seed):
    rnd = random.Random(seed)
    letters, least = rnd.choice([b"ab", b"abc", bytes(range(256)), b"a", b"\0\xff"]), rnd.choice([2, 3, 5, 8, 20])
    strings = [bytes(rnd.choice(letters) for _ in range(rnd.randint(0, 40))) for _ in range(rnd.randint(1, 12))]
    strings += [s[: rnd.randint(0, len(s))] + s[3:] for s in strings[:4]]
    count = Counter(s[k : k + least] for s in strings for k in range(len(s) - least + 1))
    assert [w.tolist() for w in repeated_windows(strings, least)] == [[count[s[k : k + least]] > 1 for k in range(len(s) - least + 1)] for s in strings]


def brute_repeats(rows, least=200):
    data = [(i, (t or "").encode()) for i, t in rows]
    count = Counter(d[k : k + least] for _, d in data for k in range(len(d) - least + 1))
    out = []
    for i, d in data:
        hit = bytearray(len(d))
        for k in range(len(d) - least + 1):
            if count[d[k : k + least]] > 1:
                hit[k : k + least] = b"\1" * least
        kept = bytes(b for b, h in zip(d, hit, strict=True) if not h)
        out.append((i, len(d), sum(hit), sum(1 for k in range(len(hit)) if hit[k] and (k == 0 or not hit[k - 1])), hashlib.sha256(kept).hexdigest()))
    return sorted(out, key=str)


@pytest.mark.parametrize("crowded", [False, True])
def test_repeats(spark, monkeypatch, crowded):
    if crowded:
        monkeypatch.setattr(suffix_dedup, "GROUP", 5)
    rnd = random.Random(5)
    word = lambda n: "".join(rnd.choice("abcdeé fgh ") for _ in range(n))
    shared = [word(rnd.randint(150, 900)) for _ in range(8)]
    rows = [*HARD, (20, "a" * 199), (21, "a" * 5000), (22, "a" * 200), (23, "ab" * 3000), (24, "ab" * 300)]
    for k in range(30, 110):
        t = "".join(rnd.choice([word(rnd.randint(1, 300)), rnd.choice(shared), rnd.choice(shared)[rnd.randint(0, 50) :]]) for _ in range(rnd.randint(1, 6)))
        rows.append((k, t[:50] + "Z" + t[51:] if rnd.random() < 0.3 else t))
    rows += [(200, rows[20][1]), (200, rows[20][1])]
    assert sorted((tuple(r) for r in suffix_dedup.measure_repeats(frame(spark, rows)).collect()), key=str) == brute_repeats(rows)


def test_repeats_removed_from_documents(spark):
    passage = "".join(chr(97 + k * k % 26) + str(k) for k in range(120))
    rows = [(1, "left " + passage + " right", "en", 5), (2, "other " + passage, None, None), (3, None, "de", 0)]
    df = spark.createDataFrame(rows, "doc_id long, text string, row string, n_chars long").selectExpr("*", "7 AS repeats_row", "8 AS Repeats_Spans", "9 AS starts")
    got = {r["doc_id"]: r for r in suffix_dedup.remove_repeats(df).collect()}
    assert got[1]["text"] == "left right" or passage[:100] not in got[1]["text"]
    assert {tuple(r)[-3:] for r in got.values()} == {(7, 8, 9)}
    assert got[1]["n_chars"] == len(got[1]["text"]) and got[1]["row"] == "en" and got[3]["text"] is None
    assert suffix_dedup.measure_repeats(frame(spark, [])).collect() == []


def test_strings_before_the_transform():
    """Only stretches that share a core with another string of their anchor go into a block, and every repeat stays."""
    import pyarrow as pa

    from seqmine.llm import suffix_dedup as sd

    rnd = random.Random(3)
    letters = lambda n: bytes(rnd.choice(b"abcdefgh ") for _ in range(n))
    anchor = letters(sd.GRAM)
    rows = []
    for k in range(60):  # anchor in the middle; of three strings each two share a part of every length
        left, right = letters(160), letters(160)
        for j in range(3):
            a, b = (rnd.randrange(161), rnd.randrange(161)) if j else (160, 160)
            s = letters(160 - a) + left[160 - a :] + anchor + right[:b] + letters(160 - b)
            at = rnd.randrange(100)
            rows.append((k % 7, len(rows), len(rows), 5, 160 - at, s[at : 360 - rnd.randrange(100)]))
    rows.sort(key=lambda r: r[0])
    windows = {}
    for r in rows:
        for i in range(len(r[5]) - sd.LENGTH + 1):
            windows.setdefault(r[5][i : i + sd.LENGTH], []).append((r[1], i))
    want = {w for same in windows.values() if len(same) > 1 for w in same}
    kept = [x for g in range(7) for x in sd._shared([r for r in rows if r[0] == g])]
    inside = {(x[1], x[3] - 5 + i) for x in kept for i in range(len(x[5]) - sd.LENGTH + 1)}
    assert want and want <= inside and len(inside) < sum(len(r[5]) - sd.LENGTH + 1 for r in rows) * 0.7
    by_row = {r[1]: r for r in rows}
    assert all(x[5] == by_row[x[1]][5][x[3] - 5 :][: len(x[5])] and x[3] + x[4] == 5 + by_row[x[1]][4] for x in kept)
    found = {(r, b - 5 + i) for out in sd._blocks(iter([sd._strings(rows)])) for r, (b,), n in zip(*(out.column(c).to_pylist() for c in (0, 2, 3)), strict=True) for i in range(n - sd.LENGTH + 1)}
    assert found == want
    assert not any(out.num_rows for out in sd._blocks(iter([sd._strings([rows[0]]), pa.RecordBatch.from_arrays(sd._strings([]).columns, sd._strings([]).schema.names)])))


def test_places_in_order():
    from seqmine.llm.suffix_intervals import stable_order

    rnd = np.random.default_rng(1)
    for below in (1, 5, 1 << 40, (1 << 62) - 1):  # the last leaves no room for places
        keys = rnd.integers(0, below, 1000)
        assert (stable_order(keys, below) == np.argsort(keys, kind="stable")).all()
    assert not len(stable_order(np.zeros(0, np.int64), 1))
