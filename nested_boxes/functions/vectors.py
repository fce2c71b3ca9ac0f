"""Column forms: distances, gaps and box measures on array columns (left folds, so that other engines give the same bits)."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def _sum(values: Column) -> Column:
    return F.aggregate(values, F.lit(0.0), lambda a, v: a + v)


def dist_l1(a: Column, b: Column) -> Column:
    return _sum(F.zip_with(a, b, lambda x, y: F.abs(x - y)))


def dist_l2(a: Column, b: Column) -> Column:
    return F.sqrt(_sum(F.zip_with(a, b, lambda x, y: (x - y) * (x - y))))


def dist_lp(a: Column, b: Column, p: float) -> Column:
    return F.pow(_sum(F.zip_with(a, b, lambda x, y: F.pow(F.abs(x - y), F.lit(p)))), F.lit(1.0 / p))


def dist_linf(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: F.abs(x - y)), F.lit(0.0), lambda m, v: F.greatest(m, v))


def dot(a: Column, b: Column) -> Column:
    return _sum(F.zip_with(a, b, lambda x, y: x * y))


def cosine(a: Column, b: Column) -> Column:
    return dot(a, b) / (F.sqrt(dot(a, a)) * F.sqrt(dot(b, b)))


def segmental_l1(a: Column, b: Column, dims: Column) -> Column:
    """Mean absolute offset over the given (0-based) dimensions."""
    return _sum(F.transform(dims, lambda i: F.abs(F.get(a, i) - F.get(b, i)))) / F.size(dims)


def box_gap(q: Column, bounds: Column, p: float = 2.0) -> Column:
    """Least distance from q to a box, an array of (dim, low, up); 0 for a box without dimensions."""
    def miss(b: Column) -> Column:
        return F.greatest(b["low"] - F.get(q, b["dim"]), F.get(q, b["dim"]) - b["up"], F.lit(0.0))

    if p == float("inf"):
        return F.aggregate(F.transform(bounds, miss), F.lit(0.0), lambda m, v: F.greatest(m, v))
    if p == 2.0:
        return F.sqrt(_sum(F.transform(bounds, lambda b: miss(b) * miss(b))))
    return F.pow(_sum(F.transform(bounds, lambda b: F.pow(miss(b), F.lit(p)))), F.lit(1.0 / p))


def inside(v: Column, bounds: Column) -> Column:
    return F.forall(bounds, lambda b: F.get(v, b["dim"]).between(b["low"], b["up"]))


def box_margin(bounds: Column) -> Column:
    return _sum(F.transform(bounds, lambda b: b["up"] - b["low"]))


def box_volume_log(bounds: Column, floor: float = 1e-9) -> Column:
    return _sum(F.transform(bounds, lambda b: F.ln(b["up"] - b["low"] + F.lit(floor))))


def box_growth(v: Column, bounds: Column, floor: float = 1e-9) -> Column:
    """Volume ratio of a box with and without v."""
    def ratio(b: Column) -> Column:
        x = F.get(v, b["dim"])
        return F.ln((F.greatest(b["up"], x) - F.least(b["low"], x) + F.lit(floor)) / (b["up"] - b["low"] + F.lit(floor)))

    return F.exp(_sum(F.transform(bounds, ratio)))
