"""Reference by definition, for tests and small data only: no pruning, no Spark."""

from __future__ import annotations

from itertools import combinations


def contains(a: list, b: list) -> bool:
    """Greedy leftmost containment of sequences of sets."""
    at = 0
    for wanted in b:
        while at < len(a) and not set(wanted) <= set(a[at]):
            at += 1
        if at == len(a):
            return False
        at += 1
    return True


def subsequences(customer: list[set]) -> set[tuple[frozenset, ...]]:
    """Every non-empty sequence of non-empty sets that a customer contains."""
    found: set[tuple[frozenset, ...]] = {()}
    for element in customer:
        subsets = [frozenset(c) for n in range(1, len(element) + 1) for c in combinations(sorted(element), n)]
        found |= {(*s, x) for s in found for x in subsets}
    return found - {()}


def enumerate_large(customers: list[list[set]], min_count: int) -> dict[tuple[frozenset, ...], int]:
    counts: dict = {}
    for customer in customers:
        for s in subsequences(customer):
            counts[s] = counts.get(s, 0) + 1
    return {s: n for s, n in counts.items() if n >= min_count}


def maximal(large) -> set:
    return {s for s in large if not any(s != o and contains(o, s) for o in large)}
