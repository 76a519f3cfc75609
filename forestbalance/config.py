"""Parameters of a repartitioning run."""

from __future__ import annotations

from dataclasses import dataclass, replace


@dataclass(frozen=True)
class RepartitionConfig:
    """``alpha`` weighs moved leaves and ``beta`` squared load deviations against cut edges; ``eps`` is the load tolerance.

    ``balance_scale``: raw squares of loads, or relative to the mean load. ``capacity``: share of the total load that each
    part may hold, equal parts if None. Graphs of more than ``coordinator_cap`` vertices and edges are searched in batches.
    """

    p: int = 4
    alpha: float = 0.1
    beta: float = 0.8
    eps: float = 0.01
    passes: int = 8
    max_uphill: int = 50
    min_vertices: int | None = None
    max_levels: int = 20
    balance_scale: str = "raw"
    capacity: tuple[float, ...] | None = None
    adjacent_only: bool = False
    contraction: bool = True
    matching: str = "heavy"
    engine: str = "inherit"
    threshold: float = 0.05
    coordinator_cap: int = 2_000_000
    max_rounds: int = 30

    def with_(self, **changes) -> RepartitionConfig:
        return replace(self, **changes)

    def coarsest(self) -> int:
        return self.min_vertices if self.min_vertices is not None else max(4 * self.p, 64)

    def shares(self) -> list[float]:
        """Share of the total load meant for each part."""
        if self.capacity is None:
            return [1.0 / self.p] * self.p
        if len(self.capacity) != self.p or min(self.capacity) < 0 or sum(self.capacity) <= 0:
            raise ValueError("capacity needs one non-negative number for each part, not all zero")
        return [c / sum(self.capacity) for c in self.capacity]
