"""The published experiments on the given tables and on generated data: rows of times, counts and relative times."""

from __future__ import annotations

import time
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from seqmine.model import MinerConfig
from seqmine.operators import miners
from seqmine.operators.apps import count_missing_prefixes, prefix_ratio
from seqmine.operators.hops import FactorHop, FixedLengths, HitRatioHop, UnitHop
from seqmine.operators.maximal import keep_maximal_atomic
from seqmine.operators.transform import encode, pack
from seqmine.plans.workloads import Prepared, prepare, prepare_each, prepare_purchases
from seqmine.sources.generator import PRESETS, Planted, generate
from seqmine.stats import linearity, normalise, wasted_work

MINERS = {"count_all": miners.mine_count_all, "length_skip": miners.mine_length_skip, "stride_join": miners.mine_stride_join}
RUNS = "algorithm string, dataset string, minsup string, size double, seconds double, candidates long, counted long, large long, maximal long, passes int, peak_resident long, forced_counts int, over_budget boolean"
#: Supports of each workload, falling.
FALLING = {"W1": ("0.90", "0.85", "0.80"), "W2": ("0.50", "0.45", "0.40"), "W5": ("0.95", "0.90", "0.85"), "W6": ("0.95", "0.80", "0.50"), "W7": ("0.50", "0.25", "0.10")}
#: The published settings: customers, falling supports of the relative runs, the scale-up's dataset and factors.
CUSTOMERS, SUPPORTS, SCALE_UP, FACTORS = 250_000, ("0.01", "0.0075", "0.005", "0.0033", "0.0025", "0.002"), "C10-T2.5-S4-I1.25", (1, 2, 5, 10)


def _run(name: str, dataset: str, minsup, size: float, p: Prepared, **kw) -> tuple:
    """One run. candidates: made in the forward phase; counted: candidates whose support was counted in any phase."""
    began = time.time()
    mined = MINERS[name.split(":")[0]](p.encoded, p.litemsets, p.min_count, **kw)
    n = mined.patterns(p.litemsets, p.n).count()
    s = mined.stats
    made, counted = sum(x.n_candidates for x in s.passes if x.phase != "backward"), sum(x.n_after_delete for x in s.passes if x.counted)
    return (name, dataset, str(minsup), float(size), time.time() - began, made, counted, sum(v.n for v in mined.levels.values()), n, s.data_passes, s.peak_resident, s.forced_counts, bool(s.over_budget))


def _generated(spark: SparkSession, p: Planted, minsup) -> Prepared:
    return prepare_purchases(generate(spark, p), p.D, minsup)


def falling_support(spark: SparkSession, sf_dir: str, workloads: dict = FALLING, presets=tuple(PRESETS), supports=SUPPORTS, customers: int = CUSTOMERS, algorithms=tuple(MINERS)) -> DataFrame:
    """All miners, datasets and falling supports: times, candidate counts, answers. By default what was published: the
    presets with their own pools at their number of customers, and the given tables' workloads."""
    rows = []
    for w, levels in workloads.items():
        for minsup, p in zip(levels, prepare_each(spark, sf_dir, w, levels)):
            rows += [_run(m, w, minsup, p.n, p) for m in algorithms]
    for name in presets:
        for minsup in supports:
            p = _generated(spark, replace(PRESETS[name], D=customers), minsup)
            rows += [_run(m, name, minsup, p.n, p) for m in algorithms]
    return spark.createDataFrame(rows, RUNS)


def customer_scaleup(spark: SparkSession, base: int = CUSTOMERS, factors=FACTORS, supports=("0.01", "0.005", "0.0033"), algorithm: str = "length_skip") -> tuple[DataFrame, DataFrame, DataFrame]:
    """(runs, relative times, linear fit) for growing numbers of customers."""
    rows = []
    for minsup in supports:
        for f in factors:
            rows.append(_run(algorithm, SCALE_UP, minsup, f, _generated(spark, replace(PRESETS[SCALE_UP], D=base * f), minsup)))
    runs = spark.createDataFrame(rows, RUNS)
    relative = normalise(runs)
    return runs, relative, linearity(relative)


def sequence_growth(spark: SparkSession, total: int = 25 * CUSTOMERS, absolute=(200, 100, 50), steps=(10, 20, 40), per: str = "transactions") -> DataFrame:
    """Constant database size (``total`` items) and absolute support while customers have more transactions (2.5 items
    each), or their ten transactions more items."""
    rows = []
    for need in absolute:
        for s in steps:
            base = PRESETS[SCALE_UP]
            p = replace(base, C=s, D=int(total / (s * 2.5))) if per == "transactions" else replace(base, C=10, T=s / 4, D=int(total / (10 * s / 4)))
            rows.append(_run("length_skip", per, need, s, _generated(spark, p, need)))
    return spark.createDataFrame(rows, RUNS)


def hop_policies(spark: SparkSession, sf_dir: str, workload: str = "W7", minsup: str = "0.10", budget: int | None = 20_000) -> DataFrame:
    """From counting every length to counting from the longest down."""
    p = prepare(spark, sf_dir, workload, minsup)
    hops = {"hit_ratio": HitRatioHop(), "unit": UnitHop(), "double": FactorHop(2), "hundred": FactorHop(100), "fixed": FixedLengths((1, 2, 4, 6))}
    return spark.createDataFrame([_run(f"length_skip:{n}", workload, minsup, p.n, p, hop=h, cfg=MinerConfig(max_resident_candidates=budget)) for n, h in hops.items()], RUNS)


def strides(spark: SparkSession, sf_dir: str, workload: str = "W7", minsup: str = "0.10") -> DataFrame:
    p = prepare(spark, sf_dir, workload, minsup)
    return spark.createDataFrame([_run(f"stride_join:{s}:{r}", workload, minsup, p.n, p, step=s, cfg=MinerConfig(route=r)) for s in (1, 2, 3) for r in ("split", "suffix", "auto")], RUNS)


def materialisation(spark: SparkSession, sf_dir: str, workload: str = "W1", minsup: str = "0.90") -> DataFrame:
    """The transformed data written once, cached, and computed anew in every pass."""
    p = prepare(spark, sf_dir, workload, minsup)
    rows = []
    for mode in ("parquet", "cache", "lazy"):
        encoded = encode(p.positions, p.litemsets, mode)
        rows.append(_run(f"count_all:{mode}", workload, minsup, p.n, replace(p, encoded=encoded)))
        if mode == "cache":
            encoded.unpersist()
    return spark.createDataFrame(rows, RUNS)


def prefix_ratios(spark: SparkSession, sf_dir: str, workload: str = "W7", minsup: str = "0.10") -> DataFrame:
    """Prefix ratios after a miner that has all supports and after one that skipped some, which costs a pass more."""
    p = prepare(spark, sf_dir, workload, minsup)
    rows = []
    for name in ("count_all", "length_skip"):
        began = time.time()
        mined = MINERS[name](p.encoded, p.litemsets, p.min_count)
        answer = keep_maximal_atomic(mined.levels).select("seq")
        known, extra = mined.large().select("seq", "support"), 0
        if not mined.complete:
            known, extra = count_missing_prefixes(answer, known, p.encoded, pack(p.encoded)), 1
        found = prefix_ratio(answer, known).count()
        rows.append((name, workload, minsup, found, mined.stats.data_passes, extra, time.time() - began))
    return spark.createDataFrame(rows, "algorithm string, dataset string, minsup string, ratios long, passes int, extra_passes int, seconds double")


def small_memory(spark: SparkSession, sf_dir: str, workload: str = "W5", minsup: str = "0.95", budgets=(5, 50, 20_000)) -> DataFrame:
    """The skipping miner counts earlier the less may wait; the joining one makes its candidates all at once."""
    p, rows = prepare(spark, sf_dir, workload, minsup), []
    for b in budgets:
        rows.append(_run(f"length_skip:{b}", workload, minsup, p.n, p, hop=FactorHop(2), cfg=MinerConfig(max_resident_candidates=b)))
        rows.append(_run(f"stride_join:{b}", workload, minsup, p.n, p, cfg=MinerConfig(max_resident_candidates=b)))
    return spark.createDataFrame(rows, RUNS)


def pass_counts(spark: SparkSession, sf_dir: str, workload: str, minsup: str) -> DataFrame:
    """Passes of the miner that counts every length: candidates, large ones, and wasted work of both kinds."""
    p = prepare(spark, sf_dir, workload, minsup)
    mined = miners.mine_count_all(p.encoded, p.litemsets, p.min_count)
    lengths = {r["k"]: r["n"] for r in mined.patterns(p.litemsets, p.n).groupBy("k").agg(F.count("*").alias("n")).collect()}
    made = {x.k: x for x in mined.stats.passes if x.counted}
    rows = [(k, made[k].n_candidates, made[k].n_large, unneeded, small) for k, unneeded, small in wasted_work(mined, mined, lengths) if made[k].n_candidates]
    return spark.createDataFrame(rows, "k int, n_candidates long, n_large long, n_not_maximal long, n_small long")


def candidates_by_algorithm(runs: DataFrame) -> DataFrame:
    """Candidate counts side by side, one column an algorithm."""
    return runs.groupBy("dataset", "minsup").pivot("algorithm", [*MINERS]).agg(F.first("candidates"))


#: Customers of the registered scale-up and growth runs (the published ones are the functions' defaults).
SMALL = 1_000


def queries() -> dict:
    """The experiments as queries: counts, which are stable, without seconds."""
    plain = lambda df: df.drop("seconds")
    answers = lambda w: lambda spark, d: falling_support(spark, d, {w: FALLING[w]}, ()).select("minsup", "algorithm", "maximal")
    growth = lambda per: lambda spark, d: plain(sequence_growth(spark, 25 * SMALL, (20,), (10, 20), per))
    return {
        **{f"exp_falling_support_{w.lower()}": answers(w) for w in FALLING},
        **{f"exp_passes_{w.lower()}": (lambda spark, d, w=w, s=s: pass_counts(spark, d, w, s)) for w, s in PASSES.items()},
        "exp_candidates_by_algorithm": lambda spark, d: candidates_by_algorithm(falling_support(spark, d, {"W7": FALLING["W7"]}, ())),
        "exp_falling_support_generated": lambda spark, d: plain(falling_support(spark, d, {}, (SCALE_UP,), ("0.01",), SMALL)),
        "exp_customer_scaleup": lambda spark, d: plain(customer_scaleup(spark, SMALL, (1, 2, 5, 10), ("0.01",))[0]),
        "exp_longer_sequences": growth("transactions"),
        "exp_larger_transactions": growth("items"),
        "exp_hop_policies": lambda spark, d: plain(hop_policies(spark, d)),
        "exp_strides": lambda spark, d: plain(strides(spark, d)),
        "exp_materialisation": lambda spark, d: plain(materialisation(spark, d)),
        "exp_prefix_ratios": lambda spark, d: plain(prefix_ratios(spark, d)),
        "exp_small_memory": lambda spark, d: plain(small_memory(spark, d)),
    }


#: Workloads and supports whose passes are checked against SQL.
PASSES = {"W6": "0.80", "W7": "0.10", "W5": "0.95"}


def oracles() -> dict[str, str]:
    from seqmine.plans.oracles import maximal, passes

    sizes = {"W1": (4, 4), "W2": (3, 3), "W5": (3, 10), "W6": (3, 6), "W7": (2, 9)}
    answers = lambda w: "\nUNION ALL ".join(f"SELECT '{s}' AS minsup, a.algorithm, (SELECT count(*) FROM ({maximal(w, s, *sizes[w])})) AS maximal FROM (VALUES ('count_all'), ('length_skip'), ('stride_join')) a(algorithm)" for s in FALLING[w])
    return {**{f"exp_falling_support_{w.lower()}": answers(w) for w in FALLING}, **{f"exp_passes_{w.lower()}": passes(w, s, *sizes[w]) for w, s in PASSES.items()}}
