"""Run-time choices between equivalent plans."""

from __future__ import annotations

#: Candidates that are counted by tries; the driver holds them and deals them to scans.
TRIE_CANDIDATES = 1_000_000


def choose_counting(n_candidates: int) -> str:
    """Tries, which write nothing a customer holds, unless candidates are too many for the driver; then joins that spill."""
    return "trie" if n_candidates <= TRIE_CANDIDATES else "join"


def choose_route(n_left: int, n_right: int, n_suffix_join: int) -> str:
    """StrideJoin's forward phase: generate per customer if the parts are fewer than the suffix join's candidates."""
    return "split" if n_left + n_right < n_suffix_join else "suffix"
