"""Support counting: five interchangeable strategies, occurrences, and candidate-free pairs."""

from __future__ import annotations

from bisect import bisect_right

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from seqmine.functions.containment import contains_ids
from seqmine.stages import Settled

COUNTED = "seq array<int>, support long"


class CandidateTrie:
    """Prefix tree over candidate sequences: one walk along a customer finds every candidate inside."""

    def __init__(self, sequences):
        self.root: dict = {}
        for seq in sequences:
            node = self.root
            for lid in seq:
                node = node.setdefault(lid, {})
            node[None] = tuple(seq)

    def contained(self, elements) -> list[tuple]:
        """Candidates that a customer's elements (lists of ids) contain; each prefix is matched as early as possible."""
        places: dict[int, list[int]] = {}
        for at, ids in enumerate(elements):
            for lid in ids:
                places.setdefault(lid, []).append(at)
        found, todo = [], [(self.root, -1)]
        while todo:
            node, at = todo.pop()
            for lid, child in node.items() if len(node) <= len(places) else [(x, node[x]) for x in places if x in node] + ([(None, node[None])] if None in node else []):
                if lid is None:
                    found.append(child)
                elif (p := places.get(lid)) and p[-1] > at:
                    todo.append((child, p[bisect_right(p, at)]))
        return found


#: Candidates in one trie, bytes of the tables by which many customers are counted at once, customers taken together at
#: most, and ids up to which candidates of any number are counted in one scan.
TRIE_ROWS, TABLE, TOGETHER, FEW_IDS = 20_000, 64_000_000, 32_768, 256


class Halves:
    """Candidates as pairs of a head and a tail. A customer holds one exactly if the head's earliest end lies before the
    tail's latest start, so heads and tails are walked once for all candidates that share them."""

    def __init__(self, heads: list[tuple], tails: list[tuple], head: np.ndarray, tail: np.ndarray):
        self.heads, self.tails, self.head, self.tail = heads, tails, head, tail

    @classmethod
    def of(cls, sequences: list) -> Halves:
        heads, tails = {}, {}
        head = [heads.setdefault(tuple(s[: len(s) // 2]), len(heads)) for s in sequences]
        tail = [tails.setdefault(tuple(s[len(s) // 2 :]), len(tails)) for s in sequences]
        return cls([*heads], [*tails], np.array(head, np.int32), np.array(tail, np.int32))

    @classmethod
    def product(cls, heads: list, tails: list) -> Halves:
        """Every head with every tail."""
        n, m = len(heads), len(tails)
        return cls([*map(tuple, heads)], [*map(tuple, tails)], np.repeat(np.arange(n, dtype=np.int32), m), np.tile(np.arange(m, dtype=np.int32), n))

    def __len__(self) -> int:
        return len(self.head)

    def sequence(self, k: int) -> tuple:
        return self.heads[self.head[k]] + self.tails[self.tail[k]]

    def lids(self) -> list[int]:
        return sorted({x for part in (self.heads, self.tails) for s in part for x in s})


def _next_and_last(lids: list[int], elems: pa.Array, longest: int) -> tuple[np.ndarray, np.ndarray]:
    """By id, position (from 1) and customer: where the id comes next after the position, longest + 1 if nowhere, and
    where it came last before it, 0 if nowhere."""
    per_customer, flat = elems.value_lengths().to_numpy(), elems.flatten()
    per_element, ids = flat.value_lengths().to_numpy(), flat.flatten().to_numpy()
    customer = np.repeat(np.repeat(np.arange(len(elems)), per_customer), per_element)
    place = np.repeat(np.arange(len(flat)) - np.repeat(np.cumsum(per_customer) - per_customer, per_customer), per_element) + 1
    column = np.searchsorted(lids, ids)
    known = np.array(lids)[np.minimum(column, len(lids) - 1)] == ids
    customer, place, column = customer[known], place[known], column[known]
    order = np.argsort(place, kind="stable")
    customer, place, column = customer[order], place[order], column[order]
    cuts = np.searchsorted(place, np.arange(longest + 2))
    at = lambda p: (column[cuts[p] : cuts[p + 1]], p, customer[cuts[p] : cuts[p + 1]])
    after = np.full((len(lids), longest + 2, len(elems)), longest + 1, _width(longest))
    before = np.zeros_like(after)
    for p in range(longest, 0, -1):
        after[:, p - 1] = after[:, p]
        ids, _, rows = at(p)
        after[ids, p - 1, rows] = p
    for p in range(1, longest + 1):
        before[:, p + 1] = before[:, p]
        ids, _, rows = at(p)
        before[ids, p + 1, rows] = p
    return after, before


def _width(longest: int):
    return np.uint8 if longest < 255 else np.uint16 if longest < 65_535 else np.int32


def _count_together(halves: Halves, lids: list[int], elems: pa.Array, longest: int, groups: list, counts: np.ndarray) -> None:
    """Add the candidates' counts in these customers, all of which walk heads and tails at once."""
    after, before = _next_and_last(lids, elems, longest)
    n, number = len(elems), {lid: k for k, lid in enumerate(lids)}
    row = np.arange(n)
    ends: dict[tuple, np.ndarray] = {(): np.zeros(n, after.dtype)}
    starts: dict[tuple, np.ndarray] = {(): np.full(n, longest + 1, after.dtype)}

    def end(s: tuple) -> np.ndarray:
        if s not in ends:
            ends[s] = after[number[s[-1]]].ravel().take(end(s[:-1]) * np.intp(n) + row)
        return ends[s]

    def start(s: tuple) -> np.ndarray:
        if s not in starts:
            starts[s] = before[number[s[0]]].ravel().take(start(s[1:]) * np.intp(n) + row)
        return starts[s]

    tails, on = [start(s) for s in halves.tails], np.empty(n, bool)
    for h, of_tails, numbers in groups:
        e = end(halves.heads[h])
        for t, k in zip(of_tails, numbers):
            np.less(e, tails[t], out=on)
            counts[k] += np.count_nonzero(on)


def _gathered(batches):
    """Whole customers of several batches as one array."""
    held, n = [], 0
    for batch in batches:
        held.append(batch.column(0))
        n += len(held[-1])
        if n >= TOGETHER:
            yield pa.concat_arrays(held)
            held, n = [], 0
    if n:
        yield pa.concat_arrays(held)


def count_halves(packed: DataFrame, halves: Halves) -> DataFrame:
    """(seq, support) of the candidates that occur: one scan of the customers, sums by candidate's number leave it. Where
    long customers of many ids make the tables large, each customer walks a trie by itself."""

    def run(batches):
        lids, counts, tries = halves.lids(), np.zeros(len(halves), np.int64), []
        nodes = len({s[:k] for s in halves.heads for k in range(len(s) + 1)}) + len({s[k:] for s in halves.tails for k in range(len(s) + 1)})
        order = np.argsort(halves.head, kind="stable")
        cuts = np.searchsorted(halves.head[order], np.arange(len(halves.heads) + 1))
        groups = [(h, halves.tail[order[a:b]].tolist(), order[a:b].tolist()) for h, (a, b) in enumerate(zip(cuts[:-1].tolist(), cuts[1:].tolist()))]
        for elems in _gathered(batches):
            longest = int(elems.value_lengths().to_numpy().max(initial=0))
            together = TABLE // ((2 * (longest + 2) * len(lids) + nodes) * np.dtype(_width(longest)).itemsize)
            if not lids or not longest:
                continue
            if together >= 500:
                for k in range(0, len(elems), together):
                    _count_together(halves, lids, elems.slice(k, together), longest, groups, counts)
                continue
            if not tries:
                number = {halves.sequence(k): k for k in range(len(halves))}
                tries = [CandidateTrie([*number][k : k + TRIE_ROWS]) for k in range(0, len(number), TRIE_ROWS)]
            for elements in elems.to_pylist():
                for trie in tries:
                    for seq in trie.contained(elements):
                        counts[number[seq]] += 1
        found = np.flatnonzero(counts)
        yield pa.RecordBatch.from_arrays([pa.array(found, pa.int32()), pa.array(counts[found], pa.int64())], ["number", "support"])

    def name(batches):
        for batch in batches:
            sequences = pa.array([halves.sequence(k) for k in batch.column(0).to_numpy()], pa.list_(pa.int32()))
            yield pa.RecordBatch.from_arrays([sequences, batch.column(1)], ["seq", "support"])

    counted = packed.select("elems").mapInArrow(run, "number int, support long").groupBy("number").agg(F.sum("support").alias("support"))
    return counted.mapInArrow(name, COUNTED)


def count_trie(packed: DataFrame, candidates: Settled) -> DataFrame:
    """A scan of the customers with the candidates in every task; sums leave it. More than ``TRIE_ROWS`` candidates of many
    ids take several scans, and still nothing a customer holds is written."""
    if candidates.rows is not None:
        sequences = pa.array(sorted(r["seq"] for r in candidates.rows), pa.list_(pa.int32()))
    else:
        sequences = candidates.df.select("seq").sort("seq").toArrow().column(0).combine_chunks()
    few = len(np.unique(sequences.flatten().to_numpy())) <= FEW_IDS
    out, step = None, max(1, len(sequences)) if few else TRIE_ROWS
    for k in range(0, max(1, len(sequences)), step):
        part = count_halves(packed, Halves.of(sequences.slice(k, step).to_pylist()))
        out = part if out is None else out.unionByName(part)
    return out


def can_product(heads: Settled, tails: Settled) -> bool:
    """Whether every head with every tail can be counted in one scan: few ids, and no more than tries count."""
    from seqmine.plans.planner import choose_counting

    if heads.rows is None or tails.rows is None or choose_counting(heads.n * tails.n) != "trie":
        return False
    return len({x for part in (heads, tails) for r in part.rows for x in r["seq"]}) <= FEW_IDS


def count_product(packed: DataFrame, heads: Settled, tails: Settled) -> DataFrame:
    """(seq, support) of every concatenation of a head and a tail that some customer holds."""
    return count_halves(packed, Halves.product([r["seq"] for r in heads.rows], [r["seq"] for r in tails.rows]))


def count_nested(packed: DataFrame, candidates: Settled) -> DataFrame:
    """Reference: every customer against every candidate, which are broadcast if their number allows and dealt by their
    first id otherwise, so that no customer meets candidates it cannot hold."""
    if candidates.rows is None:
        return count_partitioned(packed, candidates)
    return packed.crossJoin(candidates.hinted()).where(contains_ids(F.col("elems"), F.col("seq"))).groupBy("seq").agg(F.count("*").alias("support"))


def count_partitioned(packed: DataFrame, candidates: Settled) -> DataFrame:
    """Candidates beyond memory: dealt by their first id; a customer goes where the ids it holds are."""
    routed = packed.select("elems", F.explode(F.array_distinct(F.flatten("elems"))).alias("first"))
    return routed.join(candidates.df.select("seq", F.col("seq")[0].alias("first")), "first").where(contains_ids(F.col("elems"), F.col("seq"))).groupBy("seq").agg(F.count("*").alias("support"))


def occurrences(encoded: DataFrame, sequences: DataFrame, k: int, direction: str = "forward", base: tuple[DataFrame, int] | None = None) -> DataFrame:
    """(cid, seq, pos_end): earliest end of each k-sequence in each customer; (cid, seq, pos_start), its latest start,
    for direction 'reverse'. Grown one element at a time over distinct prefixes (suffixes); JVM only. ``base``: forward
    occurrences of all prefixes of some length, and that length, to start from."""
    ahead = direction == "forward"
    best = F.min if ahead else F.max
    part = (lambda n: F.slice("seq", 1, n)) if ahead else (lambda n: F.slice("seq", k - n + 1, n))
    events = encoded.select("cid", "pos", "lid").distinct()
    first = sequences.select(part(1)[0].alias("lid")).distinct()
    done = 1
    if base is not None:
        occ, done = base[0].withColumnRenamed("pos_end", "at"), base[1]
    else:
        occ = _single(events, first, best)
    for n in range(done + 1, k + 1):
        grown = sequences.select(part(n).alias("new")).distinct()
        grown = grown.select("new", (F.slice("new", 1, n - 1) if ahead else F.slice("new", 2, n - 1)).alias("seq"), (F.element_at("new", -1) if ahead else F.col("new")[0]).alias("lid"))
        reach = occ.join(grown, "seq").join(events, ["cid", "lid"])
        occ = reach.where(F.col("pos") > F.col("at") if ahead else F.col("pos") < F.col("at")).groupBy("cid", F.col("new").alias("seq")).agg(best("pos").alias("at"))
    return occ.withColumnRenamed("at", "pos_end" if ahead else "pos_start")


def _single(events: DataFrame, first: DataFrame, best) -> DataFrame:
    return events.join(first, "lid", "left_semi").groupBy("cid", "lid").agg(best("pos").alias("at")).select("cid", F.array("lid").alias("seq"), "at")


def count_join(encoded: DataFrame, candidates: DataFrame, k: int) -> DataFrame:
    """Supports by joins alone: a customer holds a candidate if the walk over its prefixes reaches the end."""
    return occurrences(encoded, candidates, k).groupBy("seq").agg(F.count("*").alias("support"))


def extend_occurrences(encoded: DataFrame, occ: DataFrame, candidates: DataFrame, k: int) -> DataFrame:
    """Earliest ends of k-candidates from those of the (k-1)-sequences: a pass that extends by one element only."""
    grown = candidates.select("seq", F.slice("seq", 1, k - 1).alias("head"), F.element_at("seq", -1).alias("lid"))
    reach = occ.withColumnRenamed("seq", "head").join(grown, "head").join(encoded.select("cid", "pos", "lid").distinct(), ["cid", "lid"])
    return reach.where("pos > pos_end").groupBy("cid", "seq").agg(F.min("pos").alias("pos_end"))


def count_pairs(encoded: DataFrame, min_count: int = 1) -> DataFrame:
    """All 2-sequences with their support and no candidates: x before y in a customer if x first occurs before y
    last does. The square of the number of ids is never made, only the pairs of a customer."""
    ends = encoded.groupBy("cid", "lid").agg(F.min("pos").alias("first"), F.max("pos").alias("last"))
    a, b = ends.select("cid", F.col("lid").alias("x"), "first"), ends.select("cid", F.col("lid").alias("y"), "last")
    counted = a.join(b, "cid").where("first < last").groupBy("x", "y").agg(F.count("*").alias("support"))
    return counted.where(F.col("support") >= min_count).select(F.array("x", "y").alias("seq"), "support")


def count(encoded: DataFrame, packed: DataFrame, candidates: Settled, k: int, strategy: str = "auto") -> DataFrame:
    """(seq, support) of candidates that occur. 'auto' asks the planner."""
    from seqmine.plans.planner import choose_counting

    if strategy == "auto":
        strategy = choose_counting(candidates.n)
    if strategy == "trie":
        return count_trie(packed, candidates)
    if strategy == "nested":
        return count_nested(packed, candidates)
    if strategy == "partitioned":
        return count_partitioned(packed, candidates)
    return count_join(encoded, candidates.df, k)

