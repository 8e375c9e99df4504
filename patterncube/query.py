"""Iceberg queries and what they require of sampled answers."""

from __future__ import annotations

import math
from dataclasses import dataclass

from .template import PatternTemplate


@dataclass(frozen=True)
class Requirement:
    """Threshold sigma, significance theta, error tolerance epsilon, confidence alpha.

    Cells of at least sigma are icebergs. A threshold that is no integer counts as
    its ceiling for COUNT.
    """

    sigma: float
    theta: float = 0.95
    epsilon: float = 0.1
    alpha: float = 0.95

    def __post_init__(self) -> None:
        if not self.sigma > 0:
            raise ValueError("sigma must be positive")
        if not 0.5 < self.theta < 1:
            raise ValueError("theta must lie between 0.5 and 1, or the two tests could both fire")
        if not 0 < self.epsilon < 1:
            raise ValueError("epsilon must lie between 0 and 1")
        if not 0 <= self.alpha <= 1:
            raise ValueError("alpha must lie between 0 and 1")

    @property
    def count_sigma(self) -> int:
        return math.ceil(self.sigma)

    @classmethod
    def from_selectivity(cls, xi: float, n: int, **rest: float) -> Requirement:
        """sigma = ceil(xi * N)."""
        return cls(math.ceil(xi * n - 1e-9), **rest)

    def selectivity(self, n: int) -> float:
        return self.sigma / n


#: Ways to answer, and the aggregates each can compute. ``auto`` lets the planner choose.
EXACT = ("count", "sum", "avg", "min", "max", "stddev")
STRATEGIES = {"scan": EXACT, "lists": EXACT, "synopsis": ("count", "sum", "avg"), "progressive": ("count",), "auto": EXACT}


@dataclass(frozen=True)
class IcebergQuery:
    """Template, aggregate and requirement."""

    template: PatternTemplate
    requirement: Requirement
    agg: str = "count"
    strategy: str = "synopsis"

    def __post_init__(self) -> None:
        if self.agg not in EXACT:
            raise ValueError(f"unknown aggregate {self.agg}")
        if self.strategy not in STRATEGIES:
            raise ValueError(f"unknown strategy {self.strategy}")
        if self.agg not in STRATEGIES[self.strategy]:
            raise ValueError(f"{self.strategy} has no plan for {self.agg}")
