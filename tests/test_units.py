"""Pure parts: thresholds, hop policies, texts, definitions, the trie."""

import random

import pytest

from seqmine import naive
from seqmine.model import LITEMSETS, parse, render_text
from seqmine.operators.counting import CandidateTrie
from seqmine.operators.hops import FactorHop, FixedLengths, HitRatioHop, UnitHop
from seqmine.support import min_count


def test_thresholds_are_exact():
    assert min_count(0.25, 5) == 2 and min_count(0.40, 5) == 2
    assert min_count(0.07, 100) == 7 and min_count("0.07", 100) == 7
    assert min_count(3, 1000) == 3 and min_count(1.0, 7) == 7
    for bad in (0, 0.0, 1.5, -1):
        with pytest.raises(ValueError):
            min_count(bad, 10)


def test_hop_policies():
    hop = HitRatioHop()
    assert [hop.next_length(2, h) - 2 for h in (0.66, 0.666, 0.75, 0.80, 0.85, 1)] == [1, 2, 3, 4, 5, 5]
    assert UnitHop().next_length(4, 1.0) == 5
    assert FactorHop(2).next_length(3, 0) == 6 and FactorHop(100).next_length(2, 0) == 200
    assert [FixedLengths((1, 2, 4, 6)).next_length(k, 0) for k in (1, 2, 4, 6)] == [2, 4, 6, 7]


def test_containment_by_definition():
    c = naive.contains
    assert c([{7}, {3, 8}, {9}, {4, 5, 6}, {8}], [{3}, {4, 5}, {8}])
    assert not c([{3, 5}], [{3}, {5}]) and not c([{3}, {5}], [{3, 5}])
    assert c([{3}, {3}], [{3}, {3}]) and not c([{3}], [{3}, {3}])


def test_pairs_do_not_imply_the_triple():
    """Why pair presence can't replace data scans for sequences."""
    customer = [{2}, {1}, {3}, {2}]
    assert all(naive.contains(customer, [{a}, {b}]) for a, b in ((1, 2), (2, 3), (1, 3)))
    assert not naive.contains(customer, [{1}, {2}, {3}])


def test_pattern_text_round_trip():
    assert render_text([["b", "a"], ["c"]]) == "(a b)(c)"
    assert parse("(a b)(c)") == [["a", "b"], ["c"]]


def test_trie_finds_what_the_definition_finds():
    rnd = random.Random(1)
    for _ in range(300):
        elements = [sorted({rnd.randint(1, 5) for _ in range(rnd.randint(1, 3))}) for _ in range(rnd.randint(0, 7))]
        wanted = {tuple(rnd.randint(1, 5) for _ in range(rnd.randint(1, 4))) for _ in range(30)}
        expected = {s for s in wanted if naive.contains([set(e) for e in elements], [{x} for x in s])}
        assert set(CandidateTrie(wanted).contained(elements)) == expected


def test_many_candidates_are_counted_by_tries(spark, monkeypatch):
    """Candidates beyond the driver's rows are dealt to several tries; customers are not joined with them."""
    from itertools import product
    from random import Random

    from seqmine.operators import counting
    from seqmine.stages import Settled

    rng = Random(2)
    customers = [[sorted(rng.sample(range(2, 8), rng.randrange(1, 4))) for _ in range(rng.randrange(0, 7))] for _ in range(60)]
    packed = spark.createDataFrame([(c, e) for c, e in enumerate(customers)], "cid long, elems array<array<int>>")
    wanted = [*product(range(1, 7), repeat=3), (2,), (9, 2)]
    frame = spark.createDataFrame([(list(s),) for s in wanted], "seq array<int>")
    trie = counting.CandidateTrie(wanted)
    expected = {s: n for s in wanted if (n := sum(s in trie.contained(e) for e in customers))}
    encoded = spark.createDataFrame([(c, p, x) for c, e in enumerate(customers) for p, ids in enumerate(e, 1) for x in ids], "cid long, pos int, lid int")
    monkeypatch.setattr(counting, "TRIE_ROWS", 50)
    for table in (counting.TABLE, 0):
        monkeypatch.setattr(counting, "TABLE", table)
        found = counting.count(encoded, packed, Settled(frame, len(wanted), None), 3)
        assert "Join" not in found._jdf.queryExecution().optimizedPlan().toString()
        assert {tuple(r["seq"]): r["support"] for r in found.collect()} == expected


def test_joined_parts_are_counted_without_occurrences(spark, monkeypatch):
    """Heads and tails of few ids meet in a scan; before, every customer's pairs of them were rows of a join. Customers
    whose tables are large walk tries, with the same counts."""
    from itertools import product
    from random import Random

    from seqmine.operators import candidates, counting, miners
    from seqmine.operators.transform import packed_stage
    from seqmine.stages import settled_rows

    rng = Random(5)
    rows = [(c, p, x) for c in range(80) for p in range(1, rng.randrange(2, 9)) for x in rng.sample(range(1, 5), rng.randrange(1, 4))]
    encoded = spark.createDataFrame([*rows, rows[0]], "cid long, pos int, lid int")
    singles = settled_rows(spark, [([x], 1) for x in range(1, 5)], "seq array<int>, support long")
    pairs = settled_rows(spark, [(list(s), 1) for s in product(range(1, 5), repeat=2)], "seq array<int>, support long")
    split = lambda a, k, b, j: candidates.split_join_candidates(counting.occurrences(encoded, a.df, k), counting.occurrences(encoded, b.df, j, "reverse")).groupBy("seq").count()
    for a, k, b, j in ((singles, 1, singles, 1), (pairs, 2, singles, 1), (pairs, 2, pairs, 2)):
        expected = {tuple(r["seq"]): r["count"] for r in split(a, k, b, j).collect()}
        for table in (64_000_000, 0):
            monkeypatch.setattr(counting, "TABLE", table)
            found = counting.count_product(packed_stage(encoded), a, b)
            assert "Join" not in found._jdf.queryExecution().optimizedPlan().toString()
            assert {tuple(r["seq"]): r["support"] for r in found.collect()} == expected
    monkeypatch.setattr(miners.counting, "occurrences", None)
    monkeypatch.setattr(miners.gen, "split_join_candidates", None)
    items = settled_rows(spark, [(x, [str(x)], 1) for x in range(1, 5)], LITEMSETS)
    assert miners.mine_stride_join(encoded, items, 10).stats.passes[2].n_occurrences > 0


def test_customers_are_packed_whole(spark):
    """Customers longer than a batch of rows, and repeated rows; a frame is packed once for all miners."""
    from seqmine.operators.transform import pack, packed_stage

    rows = [(c, p, x) for c, n in enumerate((1, 30, 2, 70, 3)) for p in range(1, n + 1) for x in ((4, 2, 2) if p % 2 else (3,))]
    encoded = spark.createDataFrame(rows, "cid long, pos int, lid int")
    before = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "7")
    try:
        found = {r["cid"]: r["elems"] for r in pack(encoded).collect()}
    finally:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", before)
    assert found == {c: [[2, 4] if p % 2 else [3] for p in range(1, n + 1)] for c, n in enumerate((1, 30, 2, 70, 3))}
    assert packed_stage(encoded) is packed_stage(encoded)


def test_long_customers_and_wide_positions(spark):
    """Positions beyond a byte, ids that no customer holds, candidates of one id."""
    from seqmine.operators import counting
    from seqmine.stages import settled_rows

    customers = [[[1]] * 300 + [[2]], [[2]] + [[1]] * 254, [[1], [2]], []]
    packed = spark.createDataFrame([(c, e) for c, e in enumerate(customers)], "cid long, elems array<array<int>>")
    wanted = [(1,), (2,), (9,), (1, 2), (2, 1), (1,) * 255, (1, 1, 2)]
    trie = CandidateTrie(wanted)
    expected = {s: n for s in wanted if (n := sum(s in trie.contained(e) for e in customers))}
    found = counting.count_trie(packed, settled_rows(spark, [(list(s),) for s in wanted], "seq array<int>"))
    assert {tuple(r["seq"]): r["support"] for r in found.collect()} == expected and expected[(1, 1, 2)] == 1


def test_few_items_are_bits_of_transactions(spark):
    """Itemsets and encoding of few items by bits, against sets of each customer's transactions."""
    from itertools import combinations
    from random import Random

    from seqmine.operators.litemsets import large_itemsets
    from seqmine.operators.sequences import build_positions
    from seqmine.operators.transform import encode

    rng = Random(7)
    bought = [(c, t, x) for c in range(40) for t in range(3) for x in rng.sample("abcdef", rng.randrange(1, 5))]
    positions = build_positions(spark.createDataFrame(bought, "cid long, t long, item string"))
    baskets: dict = {}
    for c, t, x in bought:
        baskets.setdefault((c, t), set()).add(x)
    sets = [s for n in range(1, 7) for s in combinations("abcdef", n)]
    expected = {s: n for s in sets if (n := len({c for (c, _), b in baskets.items() if set(s) <= b})) >= 8}
    found = large_itemsets(positions, 8)
    assert {tuple(r["items"]): r["support"] for r in found.rows} == expected and max(map(len, expected)) > 1
    held = encode(positions, found)
    assert "collect_set" not in held._jdf.queryExecution().optimizedPlan().toString()
    items = {r["lid"]: set(r["items"]) for r in found.rows}
    assert sorted((r["cid"], r["pos"] - 1, r["lid"]) for r in held.collect()) == sorted((c, t, k) for (c, t), b in baskets.items() for k, s in items.items() if s <= b)


def test_falling_supports_sort_purchases_once(spark, monkeypatch):
    from seqmine.plans import experiments as exp
    from seqmine.plans import workloads

    sorted_, build = [], workloads.build_positions
    monkeypatch.setattr(workloads, "build_positions", lambda df: sorted_.append(df) or build(df))
    runs = exp.falling_support(spark, "/root/testdata/sf0.001", {"W7": ("0.50", "0.25")}, ()).collect()
    assert len(sorted_) == 1 and len(runs) == 6 and len({r["maximal"] for r in runs}) == 2


@pytest.mark.parametrize("name", ["op_recursive", "generator_profile"])
def test_queries_read_a_given_table(spark, name):
    import duckdb

    import __spark_entry__ as entry

    data, sql = "/root/testdata/sf0.001", entry.oracle_sql()[name]
    found = entry.queries()[name](spark, data)
    assert "] parquet" in found._jdf.queryExecution().analyzed().toString()
    con = duckdb.connect()
    for t in ("orders", "lineitem", "part", "events"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{data}/{t}.parquet'")
    assert sorted(map(tuple, found.collect())) == sorted(con.execute(sql).fetchall())
