"""Which operator to run next: random, fewest groups, lowest entropy, or entropy scaled by bytes."""

from __future__ import annotations

import math
import random
from collections.abc import Callable, Sequence
from decimal import Decimal


def entropy(weights: Sequence[float | Decimal]) -> float:
    """-sum f log2 f over the fractions of the groups."""
    total = float(sum(weights))
    return -sum(f * math.log2(f) for f in (float(w) / total for w in weights) if f > 0) + 0.0


def group_weight(group: list, weight: str) -> float:
    """Of a group of reps: how many reps, how many mappings, or how much mass."""
    return {"reps": float(len(group)), "members": float(sum(len(r.members) for r in group)), "mass": float(sum(r.probability for r in group))}[weight]


def pick(candidates: list[int], groups: Callable[[int], list[list]], strategy: str = "sef", weight: str = "reps", rng: random.Random | None = None, cost: Callable[[int], float] | None = None) -> int:
    """The operator to run; ties go to the smaller number."""
    if strategy == "random":
        return (rng or random).choice(candidates)
    if strategy == "snf":
        return min(candidates, key=lambda k: (len(groups(k)), k))
    if strategy == "sef":
        return min(candidates, key=lambda k: (round(entropy([group_weight(g, weight) for g in groups(k)]), 12), k))
    if strategy == "sef_cost":
        return min(candidates, key=lambda k: ((1 + entropy([group_weight(g, weight) for g in groups(k)])) * (cost(k) if cost else 1.0), k))
    raise ValueError(f"unknown strategy {strategy}")
