"""Costs of a level vector as Column expressions.

``levels`` is an array of levels, ``vols`` the volume paths, one for each term.
Entropies and local costs are added up as whole numbers of 10**-12, as in the
kernels, so that the order of terms does not matter. Thresholds are tested on products
as doubles: up to 2**53 they are exact, and what is larger is larger than any t up to
2**53, so that the test is exact for such t; ``domain_size`` itself is rounded beyond
2**53 and stops at ``CEILING``.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

UNIT = 1e12
CEILING = 1e300


def picked(levels: Column, vols: Column) -> Column:
    """Volume of each term's chosen node."""
    return F.zip_with(levels, vols, lambda l, v: F.get(v, l))


def domain_size(volumes: Column) -> Column:
    return F.aggregate(volumes, F.lit(1.0), lambda a, v: F.least(a * v, F.lit(CEILING)))


def entropies(volumes: Column) -> Column:
    return F.transform(volumes, lambda v: F.log2(v.cast("double")))


def text_entropy(volumes: Column) -> Column:
    return F.aggregate(volumes, F.lit(0.0), lambda a, v: a + F.log2(v.cast("double")))


def cost_global(volumes: Column, t: Column, alpha: Column) -> Column:
    m = F.size(volumes)
    return alpha / (m * m) * F.pow(text_entropy(volumes) - F.log2(t.cast("double")), F.lit(2.0))


def cost_local(volumes: Column, t: Column, alpha: Column) -> Column:
    m = F.size(volumes)
    mean = F.log2(t.cast("double")) / m
    return (1 - alpha) / m * F.aggregate(volumes, F.lit(0.0), lambda a, v: a + F.pow(F.log2(v.cast("double")) - mean, F.lit(2.0)))


def units(x: Column) -> Column:
    """A number as a whole number of 10**-12."""
    return F.floor(x * UNIT + 0.5)


def total_units(volumes: Column) -> Column:
    return F.aggregate(volumes, F.lit(0).cast("bigint"), lambda a, v: a + units(F.log2(v.cast("double"))))


def local_units(volumes: Column, t: Column, alpha: Column) -> Column:
    m = F.size(volumes)
    mean = F.log2(t.cast("double")) / m
    return F.aggregate(volumes, F.lit(0).cast("bigint"), lambda a, v: a + units((1 - alpha) / m * F.pow(F.log2(v.cast("double")) - mean, F.lit(2.0))))


def wide(h: Column, t: Column, alpha: Column, m: Column) -> Column:
    return alpha / (m * m) * F.pow(h / UNIT - F.log2(t.cast("double")), F.lit(2.0))


def rated(h: Column, q: Column, t: Column, alpha: Column, m: Column) -> Column:
    """Rounded cost of a total entropy and a local cost in units."""
    return F.round(wide(h, t, alpha, m) + q / UNIT, 9)


def least_upper(vols: Column, t: Column) -> Column:
    """Least level of each term whose volume reaches t ** (1/m); the root where none does."""
    m = F.size(vols)
    level = lambda v: F.array_position(F.transform(v, lambda x: F.pow(x.cast("double"), m.cast("double")) >= t), True)
    return F.transform(vols, lambda v: F.when(level(v) > 0, level(v) - 1).otherwise(F.size(v) - 1).cast("int"))


def saturated(vols: Column, t: Column) -> Column:
    """Terms whose whole path stays below t ** (1/m)."""
    m = F.size(vols)
    return F.size(F.filter(vols, lambda v: F.pow(F.element_at(v, -1).cast("double"), m.cast("double")) < t))


def as_text(levels: Column) -> Column:
    return F.array_join(F.transform(levels, lambda l: l.cast("string")), ",")
