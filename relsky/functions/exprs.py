"""Dominance, geometry and probability as unrolled Column expressions.

Points and box sides are lists with one Column per dimension, so every predicate is a flat
expression that whole-stage code generation takes in.
"""

from __future__ import annotations

import math
from functools import reduce
from operator import and_, or_

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F


def dims(prefix: str, d: int, of: str = "") -> list[Column]:
    return [F.col(f"{of + '.' if of else ''}{prefix}_{i}") for i in range(d)]


def literals(q) -> list[Column]:
    return [F.lit(float(x)) for x in q]


def every(conditions) -> Column:
    return reduce(and_, conditions)


def some(conditions) -> Column:
    return reduce(or_, conditions)


def dominates(a: list[Column], b: list[Column], ties: str = "strict") -> Column:
    """a is no larger anywhere; with strict ties also smaller somewhere."""
    weak = every(x <= y for x, y in zip(a, b, strict=True))
    if ties == "weak":
        return weak
    if ties != "strict":
        raise ValueError("ties is 'weak' or 'strict'")
    return weak & some(x < y for x, y in zip(a, b, strict=True))


def distances(p: list[Column], u: list[Column], mapping=None) -> list[Column]:
    """Coordinates of p relative to u: absolute differences, or the given functions of (p, u)."""
    if mapping is None:
        return [F.abs(x - y) for x, y in zip(p, u, strict=True)]
    return [f(p, u) for f in mapping]


def rel_dominates(p, q, u, ties: str = "weak", mapping=None) -> Column:
    """p is at least as close to u as q is, in every relative coordinate."""
    return dominates(distances(p, u, mapping), distances(q, u, mapping), ties)


def global_dominates(a, b, q) -> Column:
    """a and b lie on one side of q in every dimension, and a is closer."""
    side = every((x >= z) & (y >= z) | (x <= z) & (y <= z) for x, y, z in zip(a, b, q, strict=True))
    return side & dominates(distances(a, q), distances(b, q), "strict")


def sides(lo, hi, qlo, qhi, edge: str = "open") -> list[Column]:
    """1 where the box is above the query, 0 where it is below, null where it is neither."""
    if edge not in ("open", "closed"):
        raise ValueError("edge is 'open' or 'closed'")
    above = (lambda a, b: a < b) if edge == "open" else (lambda a, b: a <= b)
    return [
        F.when(above(b, x), 1).when(above(y, a), 0)
        for x, y, a, b in zip(lo, hi, qlo, qhi, strict=True)
    ]


def orthant(lo, hi, qlo, qhi, edge: str = "open") -> Column:
    """One bit per dimension; null for a box that is on no side in some dimension."""
    return reduce(lambda a, b: a + b, (F.shiftleft(s, i) for i, s in enumerate(sides(lo, hi, qlo, qhi, edge))))


def straddles(lo, hi, q) -> Column:
    return some(q_.between(x, y) for x, y, q_ in zip(lo, hi, q, strict=True))


def far_point(lo, hi, q) -> list[Column]:
    """The end of the box that is farther from the query, per dimension."""
    return [F.when(F.abs(y - z) >= F.abs(x - z), y).otherwise(x) for x, y, z in zip(lo, hi, q, strict=True)]


def corner(lo, hi, qlo, qhi, edge: str = "open") -> list[Column]:
    """Where the object's shadow begins: halfway from the query's near face to the object's far point."""
    return [
        F.when(s == 1, (b + y) / 2).when(s == 0, (a + x) / 2)
        for s, x, y, a, b in zip(sides(lo, hi, qlo, qhi, edge), lo, hi, qlo, qhi, strict=True)
    ]


def in_shadow(lo, hi, m, bits: Column, ties: str = "weak") -> Column:
    """The box lies in the shadow with corner m on the sides that the bits name."""
    up = [F.shiftright(bits, i).bitwiseAND(1) == 1 for i in range(len(lo))]
    inside = every(F.when(u, x >= c).otherwise(y <= c) for u, x, y, c in zip(up, lo, hi, m, strict=True))
    if ties == "weak":
        return inside
    return inside & some(F.when(u, x > c).otherwise(y < c) for u, x, y, c in zip(up, lo, hi, m, strict=True))


def reach_box(lo, hi, qlo, qhi) -> tuple[list[Column], list[Column]]:
    """Outside of this box nothing can be closer to the object than the query is."""
    low = [F.least(a, 2 * x - b) for x, a, b in zip(lo, qlo, qhi, strict=True)]
    high = [F.greatest(b, 2 * y - a) for y, a, b in zip(hi, qlo, qhi, strict=True)]
    return low, high


def overlaps(alo, ahi, blo, bhi) -> Column:
    return every((x <= w) & (y >= v) for x, y, v, w in zip(alo, ahi, blo, bhi, strict=True))


def contains(alo, ahi, blo, bhi) -> Column:
    return every((x <= v) & (w <= y) for x, y, v, w in zip(alo, ahi, blo, bhi, strict=True))


def dom_prob_box(lo, hi, u, q) -> Column:
    """Chance that a point uniform in the box is at least as close to u as q, dimensions independent."""
    return dom_prob_cdf(lo, hi, u, q, uniform_cdf)


def uniform_cdf(x: Column, lo: Column, hi: Column) -> Column:
    return F.when(hi <= lo, (x >= lo).cast("double")).otherwise(F.least(F.lit(1.0), F.greatest(F.lit(0.0), (x - lo) / F.nullif(hi - lo, F.lit(0.0)))))


uniform_cdf.unit = lambda t: t  # the same margin on arrays, as a function of the place within the side


def triangular_cdf(x: Column, lo: Column, hi: Column) -> Column:
    t = uniform_cdf(x, lo, hi)
    return F.when(hi <= lo, t).when(t < 0.5, 2 * t * t).otherwise(1 - 2 * (1 - t) * (1 - t))


triangular_cdf.unit = lambda t: np.where(t < 0.5, 2 * t * t, 1 - 2 * (1 - t) * (1 - t))


def erf(x: Column) -> Column:
    """The error function by a rational approximation, off by less than 2e-7."""
    # fixed values: formula 7.1.26 of the Handbook of Mathematical Functions
    p, a = 0.3275911, (0.254829592, -0.284496736, 1.421413741, -1.453152027, 1.061405429)
    t = 1 / (1 + F.lit(p) * F.abs(x))
    poly = reduce(lambda acc, c: acc * t + F.lit(c), reversed(a[:-1]), F.lit(a[-1])) * t
    return F.signum(x) * (1 - poly * F.exp(-x * x))


def normal_cdf(x: Column, lo: Column, hi: Column, width: float = 2.0) -> Column:
    """A normal margin about the centre, cut off at the ends, which lie ``width`` deviations away."""
    z = (uniform_cdf(x, lo, hi) * 2 - 1) * width
    edge = math.erf(width / math.sqrt(2.0))
    return F.when(hi <= lo, uniform_cdf(x, lo, hi)).otherwise(F.least(F.lit(1.0), F.greatest(F.lit(0.0), (erf(z / math.sqrt(2.0)) / edge + 1) / 2)))


def _normal_unit(t, width: float = 2.0):
    z = (2 * t - 1) * width / math.sqrt(2.0)
    # fixed values: formula 7.1.26 of the Handbook of Mathematical Functions
    p, a = 0.3275911, (0.254829592, -0.284496736, 1.421413741, -1.453152027, 1.061405429)
    s = 1 / (1 + p * np.abs(z))
    poly = ((((a[4] * s + a[3]) * s + a[2]) * s + a[1]) * s + a[0]) * s
    return np.clip((np.sign(z) * (1 - poly * np.exp(-z * z)) / math.erf(width / math.sqrt(2.0)) + 1) / 2, 0.0, 1.0)


normal_cdf.unit = _normal_unit


def histogram_cdf(masses: list[float]):
    """The margin with the given masses in equal parts of the side."""
    n, total = len(masses), float(sum(masses))
    below = [sum(masses[:k]) / total for k in range(n)]

    def cdf(x: Column, lo: Column, hi: Column) -> Column:
        t = uniform_cdf(x, lo, hi) * n
        out = F.lit(1.0)
        for k in reversed(range(n)):
            out = F.when(t < k + 1, F.lit(below[k]) + (t - k) * (masses[k] / total)).otherwise(out)
        return F.when(hi <= lo, uniform_cdf(x, lo, hi)).otherwise(out)

    edges, heights = np.linspace(0, 1, n + 1), np.array([*below, 1.0])
    cdf.unit = lambda t: np.interp(t, edges, heights)
    return cdf


def dom_prob_cdf(lo, hi, u, q, cdf) -> Column:
    """The same for any continuous margin, given as ``cdf(x, lo, hi)``; a box without width is a point."""
    parts = []
    for x, y, c, z in zip(lo, hi, u, q, strict=True):
        a, b = F.least(z, 2 * c - z), F.greatest(z, 2 * c - z)
        parts.append(F.when(y <= x, ((x >= a) & (x <= b)).cast("double")).otherwise(cdf(b, x, y) - cdf(a, x, y)))
    return reduce(lambda p, r: p * r, parts)


def morton_key(cells: list[Column], bits: int) -> Column:
    """Interleaved bits of cell numbers."""
    d, key = len(cells), F.lit(0).cast("long")
    for b in range(bits):
        for i, c in enumerate(cells):
            key = key.bitwiseOR(F.shiftleft(F.shiftright(c.cast("long"), b).bitwiseAND(1), b * d + i))
    return key


def hash_uniform(key: Column, salt: str) -> Column:
    """A number in [0, 1) from the digest of ``key:salt``; other engines can compute the same one."""
    digits = F.substring(F.md5(F.concat_ws(":", key.cast("string"), F.lit(salt))), 1, 8)
    return F.conv(digits, 16, 10).cast("double") / F.lit(4294967296.0)
