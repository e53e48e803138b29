"""Segment layout, substring windows and bounds on how many segments match."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

WINDOWS = ("position_aware", "shift_k", "all")


def segment_count(n: Column, k: int, q: int) -> Column:
    return F.greatest(F.lit(k + 1), F.floor(n / q).cast("int"))


def segment_layout(n: Column, k: int, q: int, parts: Column | None = None) -> Column:
    """Segments (x, start, size), 1-based, as even as can be with the longer ones last; null for strings shorter than k + 1."""
    m = segment_count(n, k, q) if parts is None else parts
    base = F.floor(n / m).cast("int")
    short = m - (n - base * m)  # so many segments have the base size

    def one(x: Column) -> Column:
        before = (x - 1) * base + F.greatest(x - 1 - short, F.lit(0))
        return F.struct(x.cast("int").alias("x"), (before + 1).cast("int").alias("start"), (base + (x > short).cast("int")).cast("int").alias("size"))

    return F.when(n >= m, F.transform(F.sequence(F.lit(1), m), one))


def window_starts(start: Column, size: Column, own: Column, other: Column, k: int, window: str) -> Column:
    """Starts in a string of length ``own`` at which a segment (start, size) of one of length ``other`` is looked for.

    position_aware: with d = own - other, from start - (k - d) // 2 to start + (k + d) // 2; shift_k: start - k to
    start + k; all: everywhere. Clipped to where the segment fits; an empty array where it fits nowhere.
    """
    if window == "position_aware":
        low, high = start - F.floor((k - (own - other)) / 2), start + F.floor((k + (own - other)) / 2)
    elif window == "shift_k":
        low, high = start - k, start + k
    elif window == "all":
        low, high = F.lit(1), own
    else:
        raise ValueError(f"window must be one of {WINDOWS}")
    low = F.greatest(low.cast("int"), F.lit(1))
    high = F.least(high.cast("int"), own - size + 1)
    return F.when(low <= high, F.sequence(low, high)).otherwise(F.array().cast("array<int>"))


def at_least_one(alphas: Column) -> Column:
    """Probability that at least one of independent events happens."""
    return F.lit(1.0) - F.aggregate(alphas, F.lit(1.0), lambda p, a: p * (1 - a))


def at_least(alphas: Column, need: Column) -> Column:
    """Probability that at least ``need`` of independent events happen.

    Only the states below ``need`` are kept (their number falls to need), and the complement is taken: O(m * need).
    """
    zero = F.transform(F.sequence(F.lit(0), F.greatest(need, F.lit(1)) - 1), lambda j: F.when(j == 0, F.lit(1.0)).otherwise(F.lit(0.0)))
    step = lambda state, a: F.transform(state, lambda v, j: v * (1 - a) + F.when(j > 0, F.get(state, j - 1)).otherwise(F.lit(0.0)) * a)
    below = F.aggregate(F.aggregate(alphas, zero, step), F.lit(0.0), lambda t, v: t + v)
    return F.when(need <= 0, F.lit(1.0)).otherwise(F.greatest(F.lit(0.0), 1 - below))


def count_distribution(alphas: Column) -> Column:
    """P(exactly j of independent events happen) for j = 0 .. their number."""
    start = F.array(F.lit(1.0))

    def step(state: Column, a: Column) -> Column:
        stay = F.transform(F.concat(state, F.array(F.lit(0.0))), lambda v: v * (1 - a))
        move = F.transform(F.concat(F.array(F.lit(0.0)), state), lambda v: v * a)
        return F.zip_with(stay, move, lambda x, y: x + y)

    return F.aggregate(alphas, start, step)


def at_least_any_dependence(alphas: Column, need: Column) -> Column:
    """A bound on P(at least ``need`` events) that holds however the events depend on each other.

    For each j < need: leave out the j largest; the others' sum over need - j bounds the probability.
    """
    asc = F.sort_array(alphas)
    n = F.size(alphas)
    head = lambda j: F.aggregate(F.slice(asc, 1, F.greatest(n - j, F.lit(0))), F.lit(0.0), lambda t, a: t + a)
    options = F.transform(F.sequence(F.lit(0), F.greatest(need, F.lit(1)) - 1), lambda j: head(j) / (need - j))
    return F.when(need <= 0, F.lit(1.0)).when(n == 0, F.lit(0.0)).otherwise(F.least(F.lit(1.0), F.array_min(options)))
