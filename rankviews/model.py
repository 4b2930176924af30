"""Value types: ranked queries, ranked views, relations, access reports."""

from __future__ import annotations

from dataclasses import dataclass, field
from typing import NamedTuple

import numpy as np
from pyspark.sql import DataFrame


class NotMonotone(ValueError):
    """A score weight is negative, or no weight is positive."""


class Unanswerable(RuntimeError):
    """The given views cannot certify the answer."""


def check_monotone(weights: dict[str, float]) -> None:
    if any(not w >= 0 for w in weights.values()) or not any(w > 0 for w in weights.values()):
        raise NotMonotone(f"weights must be non-negative and not all zero: {weights}")


@dataclass(frozen=True)
class RankQuery:
    """The k best rows inside a box. ties: 'canonical' orders by score, then tid, and stops only when no unread row
    can tie; 'any' stops as soon as no unread row can be better."""

    weights: dict[str, float]
    k: int
    ranges: dict[str, tuple[float, float]] | None = None
    ties: str = "canonical"

    def validate(self, attrs) -> None:
        check_monotone(self.weights)
        unknown = {*self.weights, *(self.ranges or {})} - set(attrs)
        if unknown:
            raise KeyError(f"unknown attributes: {sorted(unknown)}")
        if self.k < 1:
            raise ValueError("k must be at least 1")
        if self.ties not in ("canonical", "any"):
            raise ValueError(self.ties)
        for lo, hi in (self.ranges or {}).values():
            if lo > hi:
                raise ValueError("empty interval")


class Block(NamedTuple):
    """One step of a view's score ladder: rows of a storage block (a file), in rank order."""

    block_id: int
    first_rank: int
    last_rank: int
    max_score: float
    min_score: float
    file: str = ""


@dataclass(frozen=True)
class View:
    """A materialised ranked view; rows are (rank, tid, score[, attributes])."""

    view_id: str
    weights: dict[str, float]
    path: str
    n_rows: int
    complete: bool
    k_limit: int | None = None
    ranges: dict[str, tuple[float, float]] | None = None
    covering: bool = False
    kind: str = "view"
    ladder: tuple[Block, ...] = field(default=(), compare=False, repr=False)

    def covers(self, ranges) -> bool:
        """Whether every interval of the view contains that of the query (a missing one is the whole domain)."""
        for a, (lo, hi) in (self.ranges or {}).items():
            if a not in (ranges or {}) or ranges[a][0] < lo or ranges[a][1] > hi:
                return False
        return True


@dataclass
class Relation:
    """Rows (tid, attributes as doubles) with the closed domain of each attribute.

    blocks: (first tid, last tid, file) of each file, in order of tid, where the rows are stored sorted by tid."""

    df: DataFrame
    attrs: tuple[str, ...]
    domains: dict[str, tuple[float, float]]
    n: int
    name: str = "relation"
    blocks: tuple[tuple[int, int, str], ...] = field(default=(), repr=False)

    def vector(self, weights: dict[str, float]) -> np.ndarray:
        return np.array([float(weights.get(a, 0.0)) for a in self.attrs])

    def box(self, ranges=None) -> tuple[np.ndarray, np.ndarray]:
        lo = np.array([max(self.domains[a][0], (ranges or {}).get(a, self.domains[a])[0]) for a in self.attrs])
        hi = np.array([min(self.domains[a][1], (ranges or {}).get(a, self.domains[a])[1]) for a in self.attrs])
        return lo, hi


@dataclass
class AccessReport:
    """What a run read. sorted, random and depth are logical: what the row-wise algorithm would have read."""

    algorithm: str
    k: int
    views: int
    depth: int = 0
    sorted: int = 0
    random: int = 0
    lp_calls: int = 0
    lp_seconds: float = 0.0
    seconds: float = 0.0
    physical_rows: int = 0
    jobs: int = 0
    exhausted: bool = False
    ceiling: float = float("nan")
    kth: float = float("nan")
    duals: tuple[float, ...] = ()

    @property
    def total(self) -> int:
        return self.sorted + self.random

    @property
    def lp_share(self) -> float:
        return self.lp_seconds / self.seconds if self.seconds else 0.0
