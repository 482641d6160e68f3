"""Schemas, miner settings and the canonical text of a pattern."""

from __future__ import annotations

import re
from dataclasses import dataclass, field

from pyspark.sql import Column, types as T
from pyspark.sql import functions as F

PURCHASES = T.StructType([T.StructField("cid", T.LongType()), T.StructField("t", T.TimestampType()), T.StructField("item", T.StringType())])
SEQ = T.ArrayType(T.IntegerType(), False)
CANDIDATES = T.StructType([T.StructField("seq", SEQ, False)])
LITEMSETS = "lid int, items array<string>, support long"


@dataclass
class MinerConfig:
    """Settings that all miners share.

    counting: auto, trie, join, nested or partitioned. max_len: a longer sequence that may be large raises.
    max_resident_candidates: candidates that may wait uncounted before the newest length is counted; a forward phase that
    makes more at once than that, which counting cannot help, is over budget. interleave: settle a gap as soon as its upper end is counted.
    literal_first_hop: apply the hop policy from length 1 on instead of always counting length 2. route: how
    StrideJoin's forward phase counts (split, suffix, auto)."""

    counting: str = "auto"
    max_len: int = 64
    max_resident_candidates: int | None = 20_000
    interleave: bool = False
    literal_first_hop: bool = False
    route: str = "split"
    prune: bool = True
    reuse_occurrences: bool = False


@dataclass
class PassStats:
    phase: str
    k: int
    n_candidates: int = 0
    n_after_delete: int = 0
    counted: bool = False
    n_large: int = 0
    n_occurrences: int = 0
    resident_candidates: int = 0
    seconds: float = 0.0

    @property
    def hit_ratio(self) -> float | None:
        return self.n_large / self.n_candidates if self.counted and self.n_candidates else None


@dataclass
class MiningStats:
    """What each pass generated, counted and found; one row a pass."""

    algorithm: str
    passes: list[PassStats] = field(default_factory=list)
    forced_counts: int = 0
    over_budget: bool = False

    def add(self, **kw) -> PassStats:
        self.passes.append(PassStats(**kw))
        return self.passes[-1]

    @property
    def data_passes(self) -> int:
        return sum(p.counted for p in self.passes)

    @property
    def peak_resident(self) -> int:
        return max((p.resident_candidates for p in self.passes), default=0)

    SCHEMA = "algorithm string, pass int, phase string, k int, n_candidates long, n_after_delete long, counted boolean, n_large long, hit_ratio double, n_occurrences long, resident_candidates long, seconds double"

    def frame(self, spark):
        rows = [(self.algorithm, i, p.phase, p.k, p.n_candidates, p.n_after_delete, p.counted, p.n_large, p.hit_ratio, p.n_occurrences, p.resident_candidates, p.seconds) for i, p in enumerate(self.passes)]
        return spark.createDataFrame(rows, self.SCHEMA)


def render(elements: Column) -> Column:
    """Canonical text of array<array<string>>: (a b)(c)."""
    return F.array_join(F.transform(elements, lambda e: F.concat(F.lit("("), F.array_join(e, " "), F.lit(")"))), "")


def parse(pattern: str) -> list[list[str]]:
    return [part.split(" ") for part in re.findall(r"\(([^()]*)\)", pattern)]


def render_text(elements: list[list[str]]) -> str:
    return "".join("(" + " ".join(sorted(e)) + ")" for e in elements)
