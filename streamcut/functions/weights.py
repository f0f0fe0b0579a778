"""Capacity penalties: how much a partition of a given size still attracts."""

from __future__ import annotations

import math


def w_none(size: int, capacity: int) -> float:
    return 1.0


def w_linear(size: int, capacity: int) -> float:
    return (capacity - size) / capacity


def w_exp(size: int, capacity: int) -> float:
    """1 - e^(size - capacity): 1 in double precision until about 37 places are left."""
    return 1.0 - math.exp(size - capacity)


def w_power(size: int, capacity: int, p: float = 2.0) -> float:
    """The continuum between linear (p = 1) and no penalty (p to infinity)."""
    return 1.0 - (size / capacity) ** p


WEIGHTS = {"none": w_none, "linear": w_linear, "exp": w_exp, "power": w_power}
