"""Which length LengthSkip counts next."""

from __future__ import annotations

from bisect import bisect_right
from dataclasses import dataclass
from typing import Protocol


class Hop(Protocol):
    def next_length(self, last: int, hit: float) -> int: ...


@dataclass(frozen=True)
class HitRatioHop:
    """Longer steps the larger the share of counted candidates that proved large; a break belongs to the longer step."""

    breaks: tuple[float, ...] = (0.666, 0.75, 0.80, 0.85)

    def next_length(self, last: int, hit: float) -> int:
        return last + 1 + bisect_right(self.breaks, hit)


@dataclass(frozen=True)
class UnitHop:
    def next_length(self, last: int, hit: float) -> int:
        return last + 1


@dataclass(frozen=True)
class FactorHop:
    factor: int = 2

    def next_length(self, last: int, hit: float) -> int:
        return max(last + 1, last * self.factor)


@dataclass(frozen=True)
class FixedLengths:
    """Counts the lengths listed, then every length."""

    lengths: tuple[int, ...]

    def next_length(self, last: int, hit: float) -> int:
        return min((k for k in self.lengths if k > last), default=last + 1)
