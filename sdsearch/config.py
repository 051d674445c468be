"""All parameters of a search in one place."""

from __future__ import annotations

from dataclasses import asdict, dataclass


@dataclass(frozen=True)
class SearchConfig:
    """sigma: largest distance of an answer. strict: below sigma instead of at most. lam: what a graph without a near
    fragment counts as in weights, in sigmas. eps: fragments of at most this weight are dropped (None: none is).
    disjoint: what chosen fragments may not share. algo: how the partition is chosen. The distance is the index's."""

    sigma: float
    strict: bool = False
    lam: float = 1.0
    eps: float | None = None
    disjoint: str = "vertex"
    algo: str = "greedy"
    k: int = 2
    min_edges: int = 1
    max_edges: int = 4
    features: str = "all_up_to"
    index_kind: str | None = None
    planner: str = "exact"
    verify: str = "search"
    max_steps: int | None = None
    seed: int = 42

    def __post_init__(self):
        if self.disjoint not in ("vertex", "edge"):
            raise ValueError("disjoint is vertex or edge")
        if self.lam < 0 or self.min_edges < 1 or self.max_edges < self.min_edges:
            raise ValueError("lam, min_edges or max_edges out of range")

    def within(self, d):
        """The test of a distance, for numbers and for columns."""
        return d < self.sigma if self.strict else d <= self.sigma

    def echo(self) -> dict:
        return {k: str(v) for k, v in asdict(self).items()}
