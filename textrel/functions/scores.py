"""Scores of literals, conjunctions and supports."""

from __future__ import annotations

from functools import reduce
from itertools import product
from operator import mul

from pyspark.sql import Column
from pyspark.sql import functions as F


def clamp(score: Column | str) -> Column:
    """Keep rounding from lifting a cosine above 1."""
    return F.least(F.lit(1.0), score)


def conjunction(*scores: Column) -> Column:
    """Return the product of literal scores."""
    return reduce(mul, scores)


def noisy_or(score: Column | str) -> Column:
    """Aggregate a support's scores: one less the product of their complements."""
    score = F.col(score) if isinstance(score, str) else score
    return 1 - F.product(1 - score)


def possible_worlds(supports: list[list[float]]) -> float:
    """Sum the probability of all worlds in which some conjunction of independent events holds.

    Each support is the list of its literals' probabilities. Exponential: for tests.
    """
    events = [p for s in supports for p in s]
    total = 0.0
    for world in product((True, False), repeat=len(events)):
        at, holds = 0, False
        for s in supports:
            holds |= all(world[at : at + len(s)])
            at += len(s)
        if holds:
            total += reduce(mul, (p if w else 1 - p for p, w in zip(events, world)), 1.0)
    return total
