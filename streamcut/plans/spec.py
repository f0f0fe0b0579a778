"""What to place: number of partitions, heuristic, penalty, slack and tie rule."""

from __future__ import annotations

from dataclasses import dataclass, replace

HEURISTICS = (
    "balanced", "chunking", "hashing", "greedy", "random_greedy", "triangles", "balance_big", "prefer_big", "avoid_big", "nibble",
)


@dataclass(frozen=True)
class BigRule:
    """When a degree counts as high: above x times the mean, above x times the mean of the
    arrivals so far (which a loader knows in one pass), a quantile, or a fixed number."""

    kind: str = "mean"
    x: float = 2.0

    def __post_init__(self):
        if self.kind not in ("mean", "running_mean", "quantile", "fixed"):
            raise ValueError(f"no rule named {self.kind}")


@dataclass(frozen=True)
class Spec:
    k: int
    heuristic: str = "greedy"
    weight: str = "linear"
    slack_pct: int = 5
    balance: str = "vertices"
    seed: int = 42
    ties: str = "seeded"
    power: float = 2.0
    degenerate: str = "greedy"
    buffer: int | None = None
    big: BigRule = BigRule()
    phi: float = 0.1
    steps: int = 50
    tries: int = 20
    hash_fn: str = "mod"

    def __post_init__(self):
        if self.k < 1:
            raise ValueError("at least one partition is needed")
        if self.heuristic not in HEURISTICS:
            raise ValueError(f"no heuristic named {self.heuristic}")

    def capacity(self, n: int) -> int:
        """Vertices a partition may hold: the share with slack, never under an even share."""
        return max(-(-n // self.k), n * (100 + self.slack_pct) // (100 * self.k))

    def edge_capacity(self, arcs: int) -> int:
        return arcs * (100 + self.slack_pct) // (100 * self.k)

    def with_(self, **changes) -> Spec:
        return replace(self, **changes)


#: Short names of the compared heuristics.
NAMED = {
    "avoid_big": ("avoid_big", "none"),
    "balanced": ("balanced", "none"),
    "prefer_big": ("prefer_big", "none"),
    "chunking": ("chunking", "none"),
    "dg": ("greedy", "none"),
    "edg": ("greedy", "exp"),
    "erg": ("random_greedy", "exp"),
    "et": ("triangles", "exp"),
    "nibble": ("nibble", "none"),
    "hashing": ("hashing", "none"),
    "ldg": ("greedy", "linear"),
    "lrg": ("random_greedy", "linear"),
    "lt": ("triangles", "linear"),
    "rg": ("random_greedy", "none"),
    "balance_big": ("balance_big", "none"),
    "t": ("triangles", "none"),
}


def named(name: str, k: int, **more) -> Spec:
    if name.startswith("hashing_"):
        return Spec(k=k, heuristic="hashing", weight="none", hash_fn=name.removeprefix("hashing_"), **more)
    heuristic, weight = NAMED[name]
    return Spec(k=k, heuristic=heuristic, weight=weight, **more)
