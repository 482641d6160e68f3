"""Every published experiment at small size: what each measure has to show, whatever the clock says."""

import os

import pytest
from pyspark.sql import functions as F

from seqmine.model import MinerConfig
from seqmine.operators import miners
from seqmine.operators.hops import FactorHop
from seqmine.operators.transform import repack
from seqmine.plans import experiments as exp
from seqmine.plans.workloads import prepare
from seqmine.sources.generator import PRESETS
from seqmine.stages import numbered, settle

DATA = "/root/testdata/sf0.001"
pytestmark = pytest.mark.skipif(not os.path.isdir(DATA), reason="needs the given tables")


def by(df, *keys):
    return {tuple(r[k] for k in keys) if len(keys) > 1 else r[keys[0]]: r for r in df.collect()}


def test_falling_support(spark):
    """E1, E4: more patterns at lower supports, one answer for all, most candidates for the joining miner."""
    runs = exp.falling_support(spark, DATA, {"W7": ("0.50", "0.25", "0.10")}, ())
    got = by(runs, "minsup", "algorithm")
    for m in exp.MINERS:
        large = [got[s, m]["candidates"] for s in ("0.50", "0.25", "0.10")]
        assert large == sorted(large)
    assert all(len({got[s, m]["maximal"] for m in exp.MINERS}) == 1 for s in ("0.50", "0.25", "0.10"))
    side = {r["minsup"]: r for r in exp.candidates_by_algorithm(runs).collect()}
    assert all(side[s]["stride_join"] >= side[s]["count_all"] for s in side) and side["0.10"]["stride_join"] > side["0.10"]["count_all"]
    assert all(got[s, "length_skip"]["passes"] <= got[s, "count_all"]["passes"] + 1 for s in side)


def test_generated_data_and_scale_up(spark):
    """E1 and E2 on generated data, with the published pools; the fit has one row a support."""
    assert exp.CUSTOMERS == 250_000 and all((p.NS, p.NI, p.N) == (5_000, 25_000, 10_000) for p in PRESETS.values())
    runs = exp.falling_support(spark, DATA, {}, (exp.SCALE_UP,), ("0.01",), 800).collect()
    assert len({r["maximal"] for r in runs}) == 1 and runs[0]["maximal"] > 0
    runs, relative, fit = exp.customer_scaleup(spark, 400, (1, 2), ("0.015",))
    assert [r["size"] for r in runs.orderBy("size").collect()] == [1.0, 2.0]
    assert relative.where("size = 1").first()["relative"] == 1.0 and fit.count() == 1


def test_sequence_growth(spark):
    """E3: the database keeps its size while customers' sequences grow, by either way."""
    for per in ("transactions", "items"):
        rows = exp.sequence_growth(spark, 20_000, (8,), (10, 20), per).collect()
        assert [r["size"] for r in rows] == [10.0, 20.0] and all(r["maximal"] > 0 for r in rows)


def test_hop_policies(spark):
    """E5: the longer the hops the fewer the passes forward and the more candidates; always one answer."""
    got = by(exp.hop_policies(spark, DATA), "algorithm")
    assert len({r["maximal"] for r in got.values()}) == 1
    hundred, unit = got["length_skip:hundred"], got["length_skip:unit"]
    assert hundred["candidates"] > got["length_skip:double"]["candidates"] >= unit["candidates"] and hundred["forced_counts"] == 0


def test_hundredfold_hop_goes_down_from_the_longest(spark):
    p = prepare(spark, DATA, "W7", "0.25")
    mined = miners.mine_length_skip(p.encoded, p.litemsets, p.min_count, hop=FactorHop(100))
    forward = [x.k for x in mined.stats.passes if x.phase == "forward" and x.counted]
    backward = [x.k for x in mined.stats.passes if x.phase == "backward" and x.counted]
    assert forward == [2] and backward == sorted(backward, reverse=True) and max(backward) > 3 and mined.stats.forced_counts == 0
    other = miners.mine_count_all(p.encoded, p.litemsets, p.min_count)
    assert {r[0] for r in mined.patterns(p.litemsets, p.n).collect()} == {r[0] for r in other.patterns(p.litemsets, p.n).collect()}


def test_strides_and_materialisation(spark):
    """E6, E7: route, stride and form of the data change the work, not the answer."""
    rows = exp.strides(spark, DATA, "W7", "0.25").collect()
    assert len(rows) == 9 and len({r["maximal"] for r in rows}) == 1
    rows = exp.materialisation(spark, DATA, "W7", "0.25").collect()
    assert [r["algorithm"] for r in rows] == ["count_all:parquet", "count_all:cache", "count_all:lazy"] and len({(r["candidates"], r["maximal"]) for r in rows}) == 1


def test_prefix_ratios(spark):
    """E8: the miner that skips needs a pass more for the same ratios."""
    got = by(exp.prefix_ratios(spark, DATA), "algorithm")
    assert got["count_all"]["ratios"] == got["length_skip"]["ratios"] > 0
    assert (got["count_all"]["extra_passes"], got["length_skip"]["extra_passes"]) == (0, 1)


def test_small_memory(spark):
    """E9: a small budget makes the skipping miner count at once; the joining one cannot help exceeding it."""
    got = by(exp.small_memory(spark, DATA, budgets=(5, 20_000)), "algorithm")
    assert got["length_skip:5"]["forced_counts"] > got["length_skip:20000"]["forced_counts"] == 0
    assert got["stride_join:5"]["over_budget"] and not got["stride_join:20000"]["over_budget"]
    assert len({r["maximal"] for r in got.values()}) == 1


def test_wasted_work(spark):
    """C6: sums of the two kinds against the run's own totals."""
    p = prepare(spark, DATA, "W7", "0.10")
    mined = miners.mine_count_all(p.encoded, p.litemsets, p.min_count)
    rows = exp.pass_counts(spark, DATA, "W7", "0.10").collect()
    longer = {r["k"]: r["n_large"] - r["n_not_maximal"] for r in rows}
    answer = {r["k"]: r["n"] for r in mined.patterns(p.litemsets, p.n).groupBy("k").agg(F.count("*").alias("n")).collect()}
    assert {k: v for k, v in longer.items() if v} == {k: v for k, v in answer.items() if k > 1}
    assert all(r["n_small"] == r["n_candidates"] - r["n_large"] >= 0 for r in rows)


def test_interleaved_strides(spark):
    p = prepare(spark, DATA, "W7", "0.10")
    plain, mixed = (miners.mine_stride_join(p.encoded, p.litemsets, p.min_count, MinerConfig(interleave=i), step=3) for i in (False, True))
    assert {tuple(r) for r in plain.patterns(p.litemsets, p.n).collect()} == {tuple(r) for r in mixed.patterns(p.litemsets, p.n).collect()}


def test_numbers_and_frames(spark):
    df = spark.range(1000).select((F.col("id") * 7 % 1000).alias("x"))
    got = numbered(df, "nth", F.desc("x")).collect()
    assert sorted((r["nth"], r["x"]) for r in got) == [(k + 1, 999 - k) for k in range(1000)]
    few, many = settle(df.where("x < 5"), "few"), settle(spark.range(30_000).toDF("x"), "many")
    assert (few.n, len(few.rows), many.n, many.rows) == (5, 5, 30_000, None) and many.df.count() == 30_000
    gaps = spark.createDataFrame([(1, 2, 9), (1, 5, 9), (1, 5, 8), (2, 7, 9)], "cid long, pos int, lid int")
    assert sorted(tuple(r) for r in repack(gaps).collect()) == [(1, 1, 9), (1, 2, 8), (1, 2, 9), (2, 1, 9)]


def test_pattern_growth_agrees(spark):
    """An independent algorithm (Spark's own) finds the same large sequences with the same supports."""
    from seqmine.plans.catalogue import QUERIES

    mine = {(r["pattern"], r["support_count"]) for r in QUERIES["large_all_w7"](spark, DATA).collect()}
    assert mine == {(r["pattern"], r["support_count"]) for r in QUERIES["prefix_span_w7"](spark, DATA).collect()}
