"""Supports, gains and bounds over utility histograms (columns h0..hR), all in exact integers."""

from __future__ import annotations

from fractions import Fraction
from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F


def ratio(x: float | str | Fraction) -> Fraction:
    """A threshold as an exact ratio of its decimal notation: 0.07 is 7/100, not the nearest double."""
    return x if isinstance(x, Fraction) else Fraction(str(x))


def least_count(sigma: float | str | Fraction, n: int) -> int:
    """ceil(sigma * n)."""
    return -((-ratio(sigma) * n) // 1)


def mu_of(sigma1, sigma2, n: int, mode: str = "paper") -> int:
    """Cases that any actionable model holds at least: from sigma2, or ("tight") from sigma1 too, since a base lies in its model."""
    low = least_count(sigma2, n)
    return max(1, low, least_count(sigma1, n)) if mode == "tight" else max(1, low)


def hist_columns(levels: int, prefix: str = "h") -> list[str]:
    return [f"{prefix}{v}" for v in range(levels)]


def level_sums(levels: int, prefix: str = "h", when: Column | None = None, weight: str = "w", u: str = "u") -> list[Column]:
    """Aggregates that build the histogram from rows (u, w)."""
    hit = lambda v: (F.col(u) == v) if when is None else (F.col(u) == v) & when
    return [F.sum(F.when(hit(v), F.col(weight)).otherwise(F.lit(0))).cast("long").alias(f"{prefix}{v}") for v in range(levels)]


def count_of(hist: list[Column]) -> Column:
    return reduce(lambda a, b: a + b, hist)


def sum_of(hist: list[Column]) -> Column:
    return reduce(lambda a, b: a + b, [h * F.lit(v) for v, h in enumerate(hist)])


def top_mu_sum(hist: list[Column], mu: int) -> Column:
    """Sum of the mu largest utilities: from the top level down, as many as are still wanted."""
    total, above = F.lit(0).cast("long"), F.lit(0).cast("long")
    for v in range(len(hist) - 1, -1, -1):
        total = total + F.lit(v) * F.least(hist[v], F.greatest(F.lit(mu).cast("long") - above, F.lit(0).cast("long")))
        above = above + hist[v]
    return total


def max_level(hist: list[Column]) -> Column:
    """The largest utility that occurs: the loose form of the bound."""
    return F.greatest(*[F.when(h > 0, F.lit(v)).otherwise(F.lit(-1)) for v, h in enumerate(hist)])


def gain(util_sum: Column, count: Column, u: Column) -> Column:
    """Actionability degree, from integers so that equal ratios give equal doubles."""
    return (util_sum - u * count).cast("double") / count.cast("double")


def reaches(util_sum: Column, count: Column, u: Column, sigma3: Fraction) -> Column:
    """gain >= sigma3 without division."""
    return F.lit(sigma3.denominator) * (util_sum - u * count) >= F.lit(sigma3.numerator) * count


def base_aware_sum(hist: list[int] | tuple, u: int, mu: int, s1: int) -> float:
    """Upper bound of the gain of any actionable descendant of a model with this histogram, for base utility u.

    A descendant's model has n >= mu cases and holds its base: at least s1 cases of utility exactly u, of excess 0.
    The other n - s1 are at best the largest that are left. That mean, as n grows, peaks at the smallest n or where a
    level is used up. It is the mean of some n >= mu cases of the model, so never above the mean of the mu best.
    """
    lowest = max(mu, s1, 1)
    room = lowest - s1
    rest = list(hist)
    rest[u] = max(0, rest[u] - s1)
    need, total = room, 0
    for v in range(len(rest) - 1, -1, -1):
        take = min(need, rest[v])
        total, need = total + take * (v - u), need - take
    best, size, total = total / lowest, 0, 0
    for v in range(len(rest) - 1, u, -1):
        size, total = size + rest[v], total + rest[v] * (v - u)
        if size >= room:
            best = max(best, total / (size + s1))
    return best


def base_aware_mean(hist: list[Column], u: int, mu: int, s1: int) -> Column:
    """``base_aware_sum`` as one expression over the histogram's columns."""
    lowest = max(mu, s1, 1)
    zero, room = F.lit(0).cast("long"), F.lit(lowest - s1).cast("long")
    rest = [F.greatest(h - s1, zero) if v == u else h for v, h in enumerate(hist)]
    total, above = zero, zero
    for v in range(len(rest) - 1, -1, -1):
        total = total + F.least(rest[v], F.greatest(room - above, zero)) * (v - u)
        above = above + rest[v]
    means, size, sums = [total.cast("double") / F.lit(float(lowest))], zero, zero
    for v in range(len(rest) - 1, u, -1):
        size, sums = size + rest[v], sums + rest[v] * (v - u)
        means.append(F.when((size >= room) & (size + s1 > 0), sums.cast("double") / (size + s1).cast("double")))
    return F.greatest(*means) if len(means) > 1 else means[0]
