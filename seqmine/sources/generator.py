"""Synthetic customers whose transactions mix corrupted copies of weighted potential sequences."""

from __future__ import annotations

from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


@dataclass(frozen=True)
class Planted:
    """D customers; C mean transactions a customer; T mean items a transaction; S mean elements of a potential
    sequence; I mean items of a potential itemset; NS, NI sizes of the pools; N items; corruption mean."""

    D: int = 1000
    C: float = 10
    T: float = 5
    S: float = 4
    I: float = 1.25
    NS: int = 5000
    NI: int = 25000
    N: int = 10000
    corruption: float = 0.25
    correlation: float = 0.25
    seed: int = 1


#: The settings of the published experiments, by their names.
PRESETS = {
    "C10-T5-S4-I1.25": Planted(C=10, T=5, S=4, I=1.25),
    "C10-T5-S4-I2.5": Planted(C=10, T=5, S=4, I=2.5),
    "C20-T2.5-S4-I1.25": Planted(C=20, T=2.5, S=4, I=1.25),
    "C20-T2.5-S8-I1.25": Planted(C=20, T=2.5, S=8, I=1.25),
    "C10-T2.5-S4-I1.25": Planted(C=10, T=2.5, S=4, I=1.25),
}
SCHEMA = "cid long, t long, item string"


class Pools:
    """Potential itemsets and sequences, drawn once from the seed (equal in every task)."""

    def __init__(self, p: Planted):
        rng = np.random.default_rng(p.seed)
        self.sets = [np.unique(rng.integers(0, p.N, max(1, rng.poisson(p.I)))) for _ in range(p.NI)]
        weights = rng.exponential(1.0, p.NI)
        self.set_weights = weights / weights.sum()
        self.sequences: list[np.ndarray] = []
        for _ in range(p.NS):
            size = max(1, rng.poisson(p.S))
            seq = rng.choice(p.NI, size, p=self.set_weights)
            if self.sequences:  # a share of the elements comes from the sequence before
                keep = min(size, len(self.sequences[-1]), int(round(min(1.0, rng.exponential(p.correlation)) * size)))
                seq[:keep] = self.sequences[-1][:keep]
            self.sequences.append(seq)
        weights = rng.exponential(1.0, p.NS)
        self.weights = np.cumsum(weights / weights.sum())
        self.corruption = np.clip(rng.normal(p.corruption, 0.1, p.NS), 0, 1) if p.corruption > 0 else np.zeros(p.NS)


def customer(p: Planted, pools: Pools, cid: int) -> list[tuple[int, int, str]]:
    """Rows (cid, t, item) of one customer; its own seed, so any task can make it again."""
    rng = np.random.default_rng((p.seed, cid))
    n = max(1, rng.poisson(p.C))
    baskets: list[set[int]] = [set() for _ in range(n)]
    room = [max(1, int(r)) for r in rng.poisson(p.T, n)]
    held, wanted = 0, sum(room)
    for _ in range(8 * n):
        if held >= wanted:
            break
        k = min(int(np.searchsorted(pools.weights, rng.random())), p.NS - 1)
        lost = pools.corruption[k]
        seq = pools.sequences[k][rng.random(len(pools.sequences[k])) >= lost] if lost > 0 else pools.sequences[k]
        if not len(seq) or len(seq) > n:
            continue
        for at, s in zip(sorted(rng.choice(n, len(seq), replace=False)), seq, strict=True):
            if len(baskets[at]) < room[at] or rng.random() < 0.5:
                items = pools.sets[s]
                before = len(baskets[at])
                baskets[at].update((items[rng.random(len(items)) >= lost] if lost > 0 else items).tolist())
                held += len(baskets[at]) - before
    return [(cid, t, f"i{i}") for t, b in enumerate(baskets, 1) for i in sorted(b)]


def generate(spark: SparkSession, p: Planted, partitions: int | None = None) -> DataFrame:
    """(cid, t, item) of ``p.D`` customers, made where they are needed from the pools' seed."""

    def run(batches):
        pools = Pools(p)
        for batch in batches:
            rows = [r for cid in batch.column(0).to_pylist() for r in customer(p, pools, cid)]
            cols = list(zip(*rows, strict=True)) or [[], [], []]
            yield pa.RecordBatch.from_arrays([pa.array(cols[0], pa.int64()), pa.array(cols[1], pa.int64()), pa.array(cols[2], pa.string())], ["cid", "t", "item"])

    return spark.range(1, p.D + 1, 1, partitions or spark.sparkContext.defaultParallelism).mapInArrow(run, SCHEMA)


class _Range(InputPartition):
    def __init__(self, lo: int, hi: int):
        self.lo, self.hi = lo, hi


class PlantedSource(DataSource):
    """spark.read.format('planted_sequences').option('preset', ...).option('customers', ...).load()"""

    @classmethod
    def name(cls) -> str:
        return "planted_sequences"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> DataSourceReader:
        return _PlantedReader(dict(self.options))


class _PlantedReader(DataSourceReader):
    def __init__(self, options: dict):
        base = PRESETS[options.get("preset", "C10-T2.5-S4-I1.25")]
        small = {k: int(options[k.lower()]) for k in ("NS", "NI", "N") if k.lower() in options}
        self.p = replace(base, D=int(options.get("customers", 1000)), seed=int(options.get("seed", 1)), **small)
        self.parts = int(options.get("partitions", 8))

    def partitions(self):
        cuts = [1 + self.p.D * k // self.parts for k in range(self.parts + 1)]
        return [_Range(a, b) for a, b in zip(cuts, cuts[1:], strict=False) if a < b]

    def read(self, partition):
        pools = Pools(self.p)
        for cid in range(partition.lo, partition.hi):
            yield from customer(self.p, pools, cid)
