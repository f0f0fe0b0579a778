"""The choice of a partition for one arriving vertex.

Candidates are the partitions with room.  They compare by score, then by smaller size, then
by a seeded draw keyed by size and partition, then by lower index; with no attraction at all
this is the balanced rule, so ties and unattached vertices need no case of their own.
"""

from __future__ import annotations

import math

from ..functions.rng import draw
from ..plans.spec import Spec


class Bigness:
    """Whether an arrival's degree is high; asked once per arrival, in order."""

    def __init__(self, spec: Spec, threshold: float, arrived: int = 0, degrees: int = 0):
        self.running, self.x, self.threshold = spec.big.kind == "running_mean", spec.big.x, threshold
        self.arrived, self.degrees = arrived, degrees

    def __call__(self, deg: int) -> bool:
        if not self.running:
            return deg > self.threshold
        self.arrived += 1
        self.degrees += deg
        return deg * self.arrived > self.x * self.degrees


class State:
    """Sizes and loads of the partitions, and the rule that picks one."""

    def __init__(self, spec: Spec, capacity: int, edge_capacity: int = 0, sizes=None, loads=None, room=None):
        self.spec, self.k, self.capacity, self.edge_capacity = spec, spec.k, capacity, edge_capacity
        self.sizes = list(sizes or [0] * spec.k)
        self.loads = list(loads or [0] * spec.k)
        self.room = None if room is None else list(room)
        self.overflow = 0
        self.drawn: dict[tuple[int, int], int] = {}

    def tie(self, i: int) -> int:
        if self.spec.ties == "lowest":
            return 0
        key = (self.sizes[i], i)
        got = self.drawn.get(key)
        if got is None:
            got = self.drawn[key] = draw(self.spec.seed, "tie", *key)
        return got

    def has_room(self, i: int, deg: int) -> bool:
        if self.room is not None:
            return self.room[i] > 0
        if self.spec.balance == "edges":
            return self.loads[i] + deg <= self.edge_capacity
        return self.sizes[i] < self.capacity

    def open(self, deg: int) -> list[int]:
        if self.room is not None:
            return [i for i in range(self.k) if self.room[i] > 0]
        if self.spec.balance == "edges":
            return [i for i in range(self.k) if self.loads[i] + deg <= self.edge_capacity]
        return [i for i in range(self.k) if self.sizes[i] < self.capacity]

    def take(self, i: int, deg: int) -> int:
        self.sizes[i] += 1
        self.loads[i] += deg
        if self.room is not None:
            self.room[i] -= 1
        return i

    def weight(self, i: int) -> float:
        size, c = self.sizes[i], self.capacity
        kind = self.spec.weight
        if kind == "linear":
            return (c - size) / c
        if kind == "exp":
            return 1.0 - math.exp(size - c)
        if kind == "power":
            return 1.0 - (size / c) ** self.spec.power
        return 1.0

    def attraction(self, i: int, count: int):
        """Greedy score; whole numbers where the penalty allows, so no rounding decides."""
        if self.spec.weight == "none" or not count:
            return count
        if self.spec.weight == "linear":
            if self.spec.balance == "edges":
                return count * (self.edge_capacity - self.loads[i])
            return count * (self.capacity - self.sizes[i])
        return count * self.weight(i)

    def best(self, scores, deg: int) -> int:
        """Largest of (score, -load, -size, draw, -index) among partitions with room."""
        ready = self.open(deg)
        edge = self.spec.balance == "edges"
        if not ready:
            if self.room is not None:
                return -1
            self.overflow += 1
            ready, scores = list(range(self.k)), [0] * self.k
        top = max((scores[i], -self.loads[i] if edge else 0, -self.sizes[i]) for i in ready)
        same = [i for i in ready if (scores[i], -self.loads[i] if edge else 0, -self.sizes[i]) == top]
        if len(same) > 1:
            return max(same, key=lambda i: (self.tie(i), -i))
        return same[0]

    def balanced(self, deg: int) -> int:
        return self.best([0] * self.k, deg)

    def greedy(self, counts, deg: int) -> int:
        return self.best([self.attraction(i, counts[i]) for i in range(self.k)], deg)

    def greedy_near(self, near: dict[int, int], deg: int) -> int:
        """`greedy` from the partitions that hold neighbours alone: with room left every penalty
        is positive, so any of these beats all others."""
        edge, top, same = self.spec.balance == "edges", None, []
        for i, count in near.items():
            if self.has_room(i, deg):
                key = (self.attraction(i, count), -self.loads[i] if edge else 0, -self.sizes[i])
                if top is None or key > top:
                    top, same = key, [i]
                elif key == top:
                    same.append(i)
        if top is None or not top[0] > 0:
            return self.balanced(deg)
        return same[0] if len(same) == 1 else max(same, key=lambda i: (self.tie(i), -i))

    def random_greedy(self, counts, deg: int, t: int) -> int:
        ready = set(self.open(deg))
        scores = [self.attraction(i, counts[i]) if i in ready else 0 for i in range(self.k)]
        total = sum(scores)
        if not total > 0:
            return self.balanced(deg)
        mark, upto = draw(self.spec.seed, "rg", t) * total, 0
        for i in range(self.k):
            upto += scores[i]
            if upto * 4294967296 > mark:
                return i
        return max(ready)

    def triangles(self, counts, closed, deg: int) -> int:
        scores = []
        for i, (c, e) in enumerate(zip(counts, closed)):
            ratio = 2.0 * e / (c * (c - 1)) if c > 1 else 0.0
            score = ratio * self.weight(i)
            scores.append((score, self.attraction(i, c) if self.spec.degenerate == "greedy" else 0))
        return self.best(scores, deg) if self.open(deg) else self.balanced(deg)

    def choose(self, counts, deg: int, t: int, closed=None, big: bool = False) -> int:
        h = self.spec.heuristic
        if h == "balanced" or (h == "balance_big" and big):
            return self.balanced(deg)
        if h == "random_greedy":
            return self.random_greedy(counts, deg, t)
        if h == "triangles":
            return self.triangles(counts, closed or [0] * self.k, deg)
        return self.greedy(counts, deg)
