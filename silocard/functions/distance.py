"""Distances of filters, and how likely a reference and its dummy fall within a radius."""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F


def hamming_words(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: F.bit_count(x.bitwiseXOR(y))), F.lit(0), lambda s, x: s + x)


def hamming(a: Column, b: Column) -> Column:
    """Of set positions."""
    return F.size(F.array_except(a, b)) + F.size(F.array_except(b, a))


def bit_euclid(a: Column, b: Column) -> Column:
    return F.sqrt(hamming(a, b).cast("double"))


def jaccard(a: Column, b: Column) -> Column:
    shared = F.size(F.array_intersect(a, b))
    total = F.size(a) + F.size(b) - shared
    return F.when(total > 0, shared / total).otherwise(F.lit(1.0))


def dice(a: Column, b: Column) -> Column:
    total = F.size(a) + F.size(b)
    return F.when(total > 0, 2 * F.size(F.array_intersect(a, b)) / total).otherwise(F.lit(1.0))


def sq_dist(positions: Column, vec: Column, norm2: Column) -> Column:
    """Squared distance of a filter to a dense centroid, over the filter's set bits only."""
    dot = F.aggregate(positions, F.lit(0.0), lambda s, p: s + F.element_at(vec, (p + 1).cast("int")))
    return F.size(positions) - 2 * dot + norm2


#: A rational approximation of the error function, good to 1.5e-7.
ERF = (0.3275911, (0.254829592, -0.284496736, 1.421413741, -1.453152027, 1.061405429))


def erf(x: Column) -> Column:
    p, coefficients = ERF
    t = 1 / (1 + p * F.abs(x))
    poly = F.lit(0.0)
    for c in reversed(coefficients):
        poly = (poly + c) * t
    return F.signum(x) * (1 - poly * F.exp(-x * x))


def within_radius_prob(radius: Column, length: int, p: Column) -> Column:
    """Normal approximation of the chance that ``length`` bits flipped with ``p`` stay within ``radius``."""
    spread = F.sqrt(2 * length * p * (1 - p))
    z = (radius * radius - length * p) / F.when(spread > 0, spread)
    return F.when(spread > 0, 0.5 + 0.5 * erf(z)).otherwise((radius * radius >= length * p).cast("double"))


def within_radius_exact(radius: float, length: int, p: float) -> float:
    """The binomial tail itself."""
    if not 0 <= radius <= math.sqrt(length):
        raise ValueError("a radius lies between 0 and the square root of the length")
    most = int(radius * radius + 1e-9)
    if p in (0.0, 1.0):
        return float(p * length <= most)
    logs = [math.lgamma(length + 1) - math.lgamma(i + 1) - math.lgamma(length - i + 1) + i * math.log(p) + (length - i) * math.log1p(-p) for i in range(most + 1)]
    return min(1.0, math.fsum(map(math.exp, logs)))


def within_radius_exact_col(radius: Column, length: int, p: Column) -> Column:
    """The binomial tail as a column: a sum of products of ratios, in log space."""
    most = F.floor(radius * radius + 1e-9).cast("int")
    steps = F.sequence(F.lit(1), F.greatest(most, F.lit(1)))
    start = F.struct((length * F.log(1 - p)).alias("term"), F.exp(length * F.log(1 - p)).alias("sum"))
    summed = F.aggregate(
        steps, start,
        lambda s, i: F.struct(
            (s["term"] + F.log((length - i + 1) / i) + F.log(p / (1 - p))).alias("term"),
            (s["sum"] + F.when(i <= most, F.exp(s["term"] + F.log((length - i + 1) / i) + F.log(p / (1 - p)))).otherwise(0.0)).alias("sum"),
        ),
    )
    return summed["sum"]


def separability(p: float, length: int, distance: float) -> tuple[float, float]:
    """Expected Hamming distance after noise: of two copies of one person, and of two people ``distance`` apart."""
    same = 2 * p * (1 - p) * length
    return same, distance * (1 - 2 * p) ** 2 + same


def calibrated_flip_p(ldp_p: float, typo_rate: float = 0.0) -> float:
    """A dummy flip probability that puts dummies as far off as a second noisy copy, plus typos (a hypothesis to test)."""
    return min(0.5, 2 * ldp_p * (1 - ldp_p) + typo_rate)
