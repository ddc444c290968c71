"""Closed forms: what combining and mirroring are expected to save."""

from __future__ import annotations

import math


def sibling_share(degree: float, workers: int) -> float:
    """Lower bound of the share of messages that have a sibling from the same worker."""
    return 1 - math.exp(-degree / workers)


def removed_share(degree: float, workers: int) -> float:
    """Share of messages that combining takes away, with Poisson groups of siblings."""
    x = degree / workers
    return 1 - (1 - math.exp(-x)) / x if x else 0.0


def mirror_threshold(degree: float, workers: int) -> int:
    """Least degree at which a copy on every worker sends less than combined messages would."""
    return math.ceil(workers * math.exp(degree / workers))


def replication(degree: float, parts: int) -> float:
    """Expected copies of a vertex in a random vertex cut."""
    return parts * (1 - (1 - 1 / parts) ** degree)
