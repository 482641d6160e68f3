"""The three sequence-phase miners: CountAll, LengthSkip and StrideJoin. All give the same maximal answer."""

from __future__ import annotations

import time
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, Row
from pyspark.sql import functions as F

from seqmine.model import CANDIDATES, MinerConfig, MiningStats
from seqmine.operators import candidates as gen
from seqmine.operators import counting
from seqmine.operators.hops import HitRatioHop, Hop
from seqmine.operators.maximal import cover_below, drop_contained, keep_maximal, maximal_on_driver
from seqmine.operators.transform import packed_stage
from seqmine.plans.planner import choose_route
from seqmine.stages import LOCAL_ROWS, Settled, settle, settled_rows, write_stage

COUNTED = "seq array<int>, support long"


@dataclass
class Mined:
    """Large sequences by length (seq, support). complete: every large sequence is there, not only what the answer needs."""

    levels: dict[int, Settled]
    stats: MiningStats
    complete: bool
    n_customers: int | None = None

    def large(self) -> DataFrame:
        out = None
        for k in sorted(self.levels):
            level = self.levels[k].df.select(F.lit(k).alias("k"), "seq", "support")
            out = level if out is None else out.unionByName(level)
        return out

    def patterns(self, litemsets: Settled, n_customers: int) -> DataFrame:
        """(pattern, k, n_items, support_count, support): the maximal answer."""
        few = maximal_on_driver(self.levels, litemsets, self.complete)
        found = few.df if few is not None else keep_maximal(self.large(), litemsets, self.complete)
        return found.select("pattern", "k", "n_items", "support_count", F.round(F.col("support_count") / n_customers, 6).alias("support"))


@dataclass
class _Data:
    """What every pass reads: encoded events and, on demand, whole customers, each written once for all miners."""

    encoded: DataFrame
    min_count: int
    cfg: MinerConfig
    _packed: DataFrame | None = field(default=None)

    @property
    def packed(self) -> DataFrame:
        if self._packed is None:
            self._packed = packed_stage(self.encoded)
        return self._packed

    def count(self, candidates: Settled, k: int) -> Settled:
        spark = self.encoded.sparkSession
        if not candidates.n:
            return settled_rows(spark, [], COUNTED)
        counted = counting.count(self.encoded, self.packed, candidates, k, self.cfg.counting)
        return settle(counted.where(F.col("support") >= self.min_count).select("seq", "support"), f"large-{k}", candidates.n)

    def longest(self) -> int:
        return self.packed.agg(F.coalesce(F.max(F.size("elems")), F.lit(0))).first()[0]

    def pairs(self, first: Settled) -> Settled:
        """Large 2-sequences: of few ids by a scan of whole customers, else from each customer's pairs."""
        if counting.can_product(first, first):
            counted = counting.count_product(self.packed, first, first).where(F.col("support") >= self.min_count)
        else:
            counted = counting.count_pairs(self.encoded, self.min_count)
        return settle(counted, "large-2", first.n**2)


def _first_level(litemsets: Settled) -> Settled:
    if litemsets.rows is not None:
        return settled_rows(litemsets.df.sparkSession, [([r["lid"]], r["support"]) for r in litemsets.rows], COUNTED)
    return settle(litemsets.df.select(F.array(F.col("lid").cast("int")).alias("seq"), "support"), "large-1", litemsets.n)


def _generate(prev: Settled, k: int, cfg: MinerConfig) -> Settled:
    """Candidates of length k: on the driver while the level and the result are small, else by joins."""
    if prev.rows is not None:
        found = gen.join_on_driver([tuple(r["seq"]) for r in prev.rows], k, cfg.prune, LOCAL_ROWS)
        if found is not None:
            return settled_rows(prev.df.sparkSession, [Row(seq=list(c)) for c in found], CANDIDATES)
    return settle(gen.prefix_join_candidates(prev.df.select("seq"), k, cfg.prune), f"candidates-{k}")


def _longer_than(cfg: MinerConfig, k: int) -> None:
    if k > cfg.max_len:
        raise ValueError(f"sequences longer than max_len={cfg.max_len} may be large")


def mine_count_all(encoded: DataFrame, litemsets: Settled, min_count: int, cfg: MinerConfig | None = None) -> Mined:
    """Count every length: candidates from the large sequences one shorter, one pass over the data each."""
    cfg = cfg or MinerConfig()
    data, stats = _Data(encoded, min_count, cfg), MiningStats("count_all")
    levels = {1: _first_level(litemsets)}
    stats.add(phase="forward", k=1, n_candidates=levels[1].n, counted=False, n_large=levels[1].n)
    k, occ = 2, None
    while levels[k - 1].n:
        _longer_than(cfg, k)
        began = time.time()
        if k == 2 and cfg.counting == "auto" and not cfg.reuse_occurrences:
            n, large = levels[1].n ** 2, data.pairs(levels[1])
        else:
            cands = _generate(levels[k - 1], k, cfg)
            n = cands.n
            if cfg.reuse_occurrences:
                before = occ if occ is not None else counting.occurrences(encoded, levels[1].df, 1)
                occ = write_stage(counting.extend_occurrences(encoded, before, cands.hinted(), k), f"occ-{k}")
                counted = occ.groupBy("seq").agg(F.count("*").alias("support")).where(F.col("support") >= min_count)
                large = settle(counted, f"large-{k}", n)
                occ = occ.join(large.hinted().select("seq"), "seq", "left_semi")
            else:
                large = data.count(cands, k)
        stats.add(phase="forward", k=k, n_candidates=n, n_after_delete=n, counted=True, n_large=large.n, resident_candidates=n, seconds=time.time() - began)
        if not large.n:
            break
        levels[k] = large
        k += 1
    return Mined({k: v for k, v in levels.items() if v.n or k == 1}, stats, True)


class _Backward:
    """Descending over lengths: sequences inside longer large ones are dropped, the rest of the skipped ones counted.

    What the longer ones contain at the present length is a set on the driver while it is small, else a frame."""

    def __init__(self, data: _Data, stats: MiningStats, levels: dict[int, Settled]):
        self.data, self.stats, self.levels = data, stats, levels
        self.answer: dict[int, Settled] = {}
        self.cover: set[tuple[int, ...]] | Settled = set()
        self.cover_k = 0

    @property
    def _spark(self):
        return self.data.encoded.sparkSession

    def _frame(self) -> DataFrame:
        return settled_rows(self._spark, [(list(s),) for s in self.cover], CANDIDATES).df if isinstance(self.cover, set) else self.cover.df

    def _step_down(self) -> None:
        if isinstance(self.cover, set):
            below = {s[:d] + s[d + 1 :] for s in self.cover for d in range(len(s))}
            self.cover = below if len(below) <= LOCAL_ROWS else Settled(settled_rows(self._spark, [(list(s),) for s in below], CANDIDATES).df, len(below), None)
        else:
            self.cover = settle(cover_below(self.cover.df, self.cover_k), "cover")
        self.cover_k -= 1

    def _outside(self, source: Settled, k: int) -> Settled:
        if not source.n or (isinstance(self.cover, set) and not self.cover):
            return source
        if isinstance(self.cover, set) and source.rows is not None:
            return settled_rows(self._spark, [r for r in source.rows if tuple(r["seq"]) not in self.cover], source.df.schema)
        cover = self.cover.hinted() if isinstance(self.cover, Settled) else F.broadcast(self._frame())
        return settle(drop_contained(source.df, cover), f"left-{k}", source.n)

    def add(self, large: Settled, k: int) -> None:
        if not large.n:
            return
        while self.cover_k > k:
            self._step_down()
        if isinstance(self.cover, set) and large.rows is not None:
            self.cover |= {tuple(r["seq"]) for r in large.rows}
        else:
            self.cover = settle(large.df.select("seq").unionByName(self._frame()).distinct(), "cover")
        self.cover_k = k

    def visit(self, k: int, candidates: Settled | None) -> None:
        """``candidates``: generated and uncounted sequences of length k, or None if k was counted."""
        began = time.time()
        while self.cover_k > k:  # pass what is contained down to this length
            self._step_down()
        source = self.levels[k] if candidates is None else candidates
        left = self._outside(source, k)
        large = left if candidates is None else self.data.count(left, k)
        self.stats.add(phase="backward", k=k, n_candidates=source.n, n_after_delete=left.n, counted=candidates is not None and left.n > 0, n_large=large.n, resident_candidates=left.n, seconds=time.time() - began)
        if large.n:
            self.answer[k] = large
        self.add(large, k)


def mine_length_skip(encoded: DataFrame, litemsets: Settled, min_count: int, cfg: MinerConfig | None = None, hop: Hop | None = None) -> Mined:
    """Generate every length, count only those the hop policy picks, then settle the skipped ones from the longest
    down. Candidates grown from uncounted ones are supersets, so nothing is lost.

    No sequence is longer than the longest customer, so a hop beyond that ends in counting from there downwards.
    If more candidates wait than ``max_resident_candidates``, the newest length is counted at once. With ``interleave`` a
    gap is settled as soon as its upper end is counted, which frees its candidates."""
    cfg, hop = cfg or MinerConfig(), hop or HitRatioHop()
    data, stats = _Data(encoded, min_count, cfg), MiningStats("length_skip")
    levels: dict[int, Settled] = {1: _first_level(litemsets)}
    waiting: dict[int, Settled] = {}
    stats.add(phase="forward", k=1, n_candidates=levels[1].n, counted=False, n_large=levels[1].n)
    last, hit, k, top, longest = 1, 1.0, 2, 1, None
    while levels[last].n:
        _longer_than(cfg, k)
        began = time.time()
        pick = hop.next_length(last, hit) if last > 1 or cfg.literal_first_hop else 2
        if pick > k and longest is None:
            longest = data.longest()
        if longest is not None and k > longest:
            break
        seed = levels.get(k - 1) or waiting[k - 1]
        if k == 2 and pick == 2 and cfg.counting == "auto":
            n, cands, large = levels[1].n ** 2, None, data.pairs(levels[1])
        else:
            cands = _generate(seed, k, cfg)
            n, large = cands.n, None
        if not n:
            break
        top = k
        resident = sum(c.n for c in waiting.values()) + n
        forced = cfg.max_resident_candidates is not None and resident > cfg.max_resident_candidates and k < pick
        stats.forced_counts += forced
        if k >= pick or forced:
            if large is None:
                large = data.count(cands, k)
            levels[k], hit = large, large.n / n
            gap_from, last = last, k
            if cfg.interleave and large.n and waiting:
                _settle_gap(data, stats, levels, waiting, gap_from, k)
        else:
            waiting[k] = cands
        stats.add(phase="forward", k=k, n_candidates=n, n_after_delete=n, counted=k in levels, n_large=levels[k].n if k in levels else 0, resident_candidates=resident, seconds=time.time() - began)
        k += 1
    backward = _Backward(data, stats, levels)
    for length in range(top, 0, -1):
        if length in levels or length in waiting:
            backward.visit(length, waiting.get(length))
    return Mined(backward.answer or {1: levels[1]}, stats, False)


def _settle_gap(data: _Data, stats: MiningStats, levels: dict, waiting: dict, low: int, high: int) -> None:
    """Count the skipped lengths between two counted ones, longest first, without those inside longer large ones."""
    step = _Backward(data, stats, levels)
    step.add(levels[high], high)
    for k in range(high - 1, low, -1):
        if k in waiting:
            step.visit(k, waiting.pop(k))
            levels[k] = step.answer.get(k) or settled_rows(data.encoded.sparkSession, [], COUNTED)


def mine_stride_join(encoded: DataFrame, litemsets: Settled, min_count: int, cfg: MinerConfig | None = None, step: int = 2) -> Mined:
    """Count lengths 1 to ``step``; jump from k to k+step by joining, per customer, large k-sequences with large
    step-sequences that start after they end; generate the lengths between upwards and settle them downwards.

    The number of customers that emit a joined sequence is its support. Parts of few ids are joined and their customers
    counted in one scan, and no occurrence is written; others meet as rows. cfg.route 'suffix' generates candidates by the
    suffix join and counts them instead, 'auto' takes the route with less to make."""
    cfg = cfg or MinerConfig()
    if step < 1:
        raise ValueError("step must be at least 1")
    data, stats = _Data(encoded, min_count, cfg), MiningStats("stride_join")
    spark = encoded.sparkSession
    levels: dict[int, Settled] = {1: _first_level(litemsets)}
    stats.add(phase="init", k=1, n_candidates=levels[1].n, counted=False, n_large=levels[1].n)
    for k in range(2, step + 1):
        if not levels[k - 1].n:
            break
        cands = None if k == 2 and cfg.counting == "auto" else _generate(levels[k - 1], k, cfg)
        n = levels[1].n ** 2 if cands is None else cands.n
        levels[k] = data.pairs(levels[1]) if cands is None else data.count(cands, k)
        stats.add(phase="init", k=k, n_candidates=n, n_after_delete=n, counted=True, n_large=levels[k].n, resident_candidates=n)
    levels = {k: v for k, v in levels.items() if v.n}
    waiting: dict[int, Settled] = {}
    top = max(levels, default=0)
    if step in levels:
        k, left, left_k, right = step, None, 0, None
        while True:
            _longer_than(cfg, k + step)
            began = time.time()
            route = cfg.route
            if route != "split":
                joined = settle(gen.suffix_join_candidates(levels[k].df.select("seq"), k, step), f"candidates-{k + step}", levels[k].n ** 2)
                route = choose_route(levels[k].n, levels[step].n, joined.n) if route == "auto" else route
            n_occ = 0
            if route == "split" and cfg.counting == "auto" and counting.can_product(levels[k], levels[step]):
                counted = write_stage(counting.count_product(data.packed, levels[k], levels[step]), "split")
            elif route == "split":
                if right is None:
                    right = write_stage(counting.occurrences(encoded, levels[step].df, step, "reverse"), "occ-rev")
                left = write_stage(counting.occurrences(encoded, levels[k].df, k, base=(left, left_k) if left is not None else None), f"occ-{k}")
                left_k = k
                emitted = gen.split_join_candidates(left, right).groupBy("seq").agg(F.count("*").alias("support"))
                counted = write_stage(emitted, "split")
            if route == "split":
                n, n_occ = counted.agg(F.count("*"), F.coalesce(F.sum("support"), F.lit(0))).first()
                large = settle(counted.where(F.col("support") >= min_count), f"large-{k + step}", n)
            else:
                n, large = joined.n, data.count(joined, k + step)
            stats.over_budget |= cfg.max_resident_candidates is not None and n > cfg.max_resident_candidates
            stats.add(phase="forward", k=k + step, n_candidates=n, n_after_delete=n, counted=True, n_large=large.n, n_occurrences=n_occ, resident_candidates=n, seconds=time.time() - began)
            if not large.n:
                top = k + step - 1
                break
            k += step
            levels[k] = large
            top = k
        for low in sorted(levels, reverse=True):  # gaps, the topmost first, each generated upwards
            if low < step:
                continue
            seed = levels[low]
            for length in range(low + 1, min(low + step, top + 1)):
                if length in levels:
                    break
                seed = _generate(seed, length, cfg)
                if not seed.n:
                    break
                waiting[length] = seed
                stats.add(phase="intermediate", k=length, n_candidates=seed.n, resident_candidates=sum(c.n for c in waiting.values()))
            if cfg.interleave and low + step in levels:
                _settle_gap(data, stats, levels, waiting, low, low + step)
    backward = _Backward(data, stats, levels)
    for length in range(top, 0, -1):
        if length in levels or length in waiting:
            backward.visit(length, waiting.get(length))
    return Mined(backward.answer or {1: settled_rows(spark, [], COUNTED)}, stats, False)
