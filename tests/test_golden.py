"""Worked examples. Expected values follow the definition: two printed values of the source differ from it (a pair's
support, which is 2, and a candidate set, which has one member more)."""

import pytest
from pyspark.sql import functions as F

from seqmine.functions.containment import contains_ids, contains_sets, earliest_end, latest_start
from seqmine.model import MinerConfig
from seqmine.operators import apps, candidates, counting, maximal, miners
from seqmine.operators.hops import FactorHop, FixedLengths, UnitHop
from seqmine.operators.sequences import build_sequences
from seqmine.operators.transform import pack
from seqmine.plans.workloads import prepare_purchases
from seqmine.stages import settled_rows

CUSTOMERS = {1: [{1, 5}, {2}, {3}, {4}], 2: [{1}, {3}, {4}, {3, 5}], 3: [{1}, {2}, {3}, {4}], 4: [{1}, {3}, {5}], 5: [{4}, {5}]}
TRIPLES = [(1, 2, 3), (1, 2, 4), (1, 3, 4), (1, 3, 5), (2, 3, 4)]


@pytest.fixture(scope="module")
def encoded(spark):
    rows = [(c, p, x) for c, es in CUSTOMERS.items() for p, e in enumerate(es, 1) for x in sorted(e)]
    return spark.createDataFrame(rows, "cid long, pos int, lid int").cache()


@pytest.fixture(scope="module")
def ids(spark):
    support = {x: sum(any(x in e for e in es) for es in CUSTOMERS.values()) for x in range(1, 6)}
    return settled_rows(spark, [(x, [str(x)], n) for x, n in support.items()], "lid int, items array<string>, support long")


def seqs(df):
    return {tuple(r["seq"]) for r in df.collect()}


def test_store_example(spark):
    rows = [(1, 25, 30), (1, 30, 90), (2, 10, 10), (2, 10, 20), (2, 15, 30), (2, 20, 40), (2, 20, 60), (2, 20, 70), (3, 25, 30), (3, 25, 50), (3, 25, 70), (4, 25, 30), (4, 30, 40), (4, 30, 70), (4, 35, 90), (5, 12, 90)]
    bought = spark.createDataFrame([(c, t, str(i)) for c, t, i in rows], "cid long, t long, item string")
    p = prepare_purchases(bought, 5, 0.25)
    assert {tuple(r["items"]): r["support"] for r in p.litemsets.rows} == {("30",): 4, ("40",): 2, ("70",): 3, ("40", "70"): 2, ("90",): 3}
    mined = miners.mine_count_all(p.encoded, p.litemsets, p.min_count)
    assert sum(v.n for v in mined.levels.values()) == 9
    answer = {r["pattern"]: r["support_count"] for r in mined.patterns(p.litemsets, p.n).collect()}
    assert answer == {"(30)(90)": 2, "(30)(40 70)": 2}
    for other in (miners.mine_length_skip, miners.mine_stride_join):
        assert {r["pattern"] for r in other(p.encoded, p.litemsets, p.min_count).patterns(p.litemsets, p.n).collect()} == set(answer)
    wanted = settled_rows(spark, [("(10 20)(30)", [["10", "20"], ["30"]]), ("(x)", [["x"]])], "pattern string, elements array<array<string>>")
    assert {r[0]: r[1] for r in apps.support_of(wanted, build_sequences(bought)).collect()} == {"(10 20)(30)": 1, "(x)": 0}


def test_supports(encoded, ids):
    mined = miners.mine_count_all(encoded, ids, 2)
    got = {tuple(r["seq"]): r["support"] for r in mined.large().collect()}
    assert got[(1, 5)] == 2 and got[(1, 3)] == 4 and got[(1, 2, 3, 4)] == 2 and got[(1, 3, 5)] == 2 and got[(4, 5)] == 2
    assert {s for s in got if len(s) == 3} == set(TRIPLES) and {s for s in got if len(s) == 4} == {(1, 2, 3, 4)}


def test_all_miners_and_variants_agree(encoded, ids):
    expected = {"(1)(2)(3)(4)", "(1)(3)(5)", "(4)(5)"}
    runs = [miners.mine_count_all(encoded, ids, 2, MinerConfig(counting=c)) for c in ("trie", "join", "nested", "partitioned")]
    runs += [miners.mine_count_all(encoded, ids, 2, MinerConfig(reuse_occurrences=True)), miners.mine_count_all(encoded, ids, 2, MinerConfig(prune=False))]
    runs += [miners.mine_length_skip(encoded, ids, 2, hop=h) for h in (None, UnitHop(), FactorHop(2), FixedLengths((1, 2, 4, 6)))]
    runs += [miners.mine_length_skip(encoded, ids, 2, MinerConfig(max_resident_candidates=1), FactorHop(3)), miners.mine_length_skip(encoded, ids, 2, MinerConfig(interleave=True), FactorHop(2))]
    runs += [miners.mine_stride_join(encoded, ids, 2, step=s) for s in (1, 2, 3, 5)] + [miners.mine_stride_join(encoded, ids, 2, MinerConfig(route=r)) for r in ("suffix", "auto")]
    for run in runs:
        assert {r["pattern"] for r in run.patterns(ids, 5).collect()} == expected, run.stats.algorithm


def test_doubling_hop_counts(encoded, ids):
    stats = miners.mine_length_skip(encoded, ids, 2, hop=FactorHop(2)).stats
    assert {p.k: p.n_candidates for p in stats.passes if p.phase == "forward" and p.k > 2} == {3: 7, 4: 2}


def test_candidates(spark):
    prev = spark.createDataFrame([(list(t),) for t in TRIPLES], "seq array<int>")
    assert len(seqs(candidates.join_same_prefix(prev, 4))) == 9
    assert seqs(candidates.prefix_join_candidates(prev, 4)) == {(1, 2, 3, 4)}
    assert seqs(candidates.suffix_join_candidates(prev, 3, 1, pruned=False)) == seqs(candidates.join_same_prefix(prev, 4))
    assert len(seqs(candidates.suffix_join_candidates(prev, 3, 3, pruned=False))) == 25


def test_split_join_supports(encoded, ids):
    two = miners.mine_count_all(encoded, ids, 2).levels[2].df
    left, right = (counting.occurrences(encoded, two, 2, d) for d in ("forward", "reverse"))
    counts = {tuple(r["seq"]): r["n"] for r in candidates.split_join_candidates(left, right).groupBy("seq").agg(F.count("*").alias("n")).collect()}
    assert counts[(1, 2, 3, 4)] == 2 and counts[(1, 3, 4, 5)] == 1


def test_containment_columns(spark, encoded):
    seq = F.array(F.lit(1), F.lit(3)).cast("array<int>")
    got = {r["cid"]: (r["has"], r["e"], r["s"]) for r in pack(encoded).select("cid", contains_ids(F.col("elems"), seq).alias("has"), earliest_end(F.col("elems"), seq).alias("e"), latest_start(F.col("elems"), seq).alias("s")).collect()}
    assert got == {1: (True, 3, 1), 2: (True, 2, 1), 3: (True, 3, 1), 4: (True, 2, 1), 5: (False, None, None)}
    pairs = spark.createDataFrame([([["3", "5"]], [["3"], ["5"]]), ([["3"], ["5"]], [["3", "5"]]), ([["1"], ["3", "5"]], [["5"]])], "a array<array<string>>, b array<array<string>>")
    assert [r[0] for r in pairs.select(contains_sets(F.col("a"), F.col("b"))).collect()] == [False, False, True]


def test_maximal_at_itemset_level(spark):
    sets = settled_rows(spark, [(1, ["40"], 3), (2, ["70"], 3), (3, ["40", "70"], 2)], "lid int, items array<string>, support long")
    large = spark.createDataFrame([([1], 3), ([2], 3), ([3], 2)], "seq array<int>, support long")
    for complete in (True, False):
        assert [r["pattern"] for r in maximal.keep_maximal(large, sets, complete).collect()] == ["(40 70)"]
