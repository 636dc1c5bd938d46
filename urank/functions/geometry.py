"""Distances between points, boxes and balls as column expressions.

For few dimensions the sums are unrolled, which keeps them inside generated code; for many they run over the arrays.
"""

from __future__ import annotations

from functools import reduce
from operator import add

from pyspark.sql import Column
from pyspark.sql import functions as F

UNROLLED = 8
METRICS = ("l2", "l1", "linf", "cosine")


def _sum_of(terms: list[Column]) -> Column:
    return reduce(add, terms)


def _combine(parts: list[Column], metric: str) -> Column:
    """Length of a vector of non-negative differences, already squared for l2."""
    if metric == "linf":
        return F.greatest(*parts) if len(parts) > 1 else parts[0]
    total = _sum_of(parts)
    return F.sqrt(total) if metric == "l2" else total


def _fold(a: Column, b: Column, term, metric: str) -> Column:
    parts = F.zip_with(a, b, term)
    if metric == "linf":
        return F.array_max(parts)
    total = F.aggregate(parts, F.lit(0.0), lambda s, x: s + x)
    return F.sqrt(total) if metric == "l2" else total


def _shape(x: Column, metric: str) -> Column:
    return x * x if metric == "l2" else F.abs(x)


def distance(a: Column, b: Column, dim: int, metric: str = "l2") -> Column:
    """Distance of two points given as arrays."""
    if metric not in METRICS:
        raise ValueError(f"metric {metric} is none of {METRICS}")
    if metric == "cosine":
        dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda p, q: p * q), F.lit(0.0), lambda s, v: s + v)
        return F.lit(1.0) - F.try_divide(dot(a, b), F.sqrt(dot(a, a)) * F.sqrt(dot(b, b)))
    if dim <= UNROLLED:
        return _combine([_shape(a[i] - b[i], metric) for i in range(dim)], metric)
    return _fold(a, b, lambda x, y: _shape(x - y, metric), metric)


def box_distance(lo: Column, hi: Column, q: Column, dim: int, metric: str = "l2") -> tuple[Column, Column]:
    """Least and greatest distance from a point to a box."""
    return box_box_distance(lo, hi, q, q, dim, metric)


def box_box_distance(lo: Column, hi: Column, qlo: Column, qhi: Column, dim: int, metric: str = "l2") -> tuple[Column, Column]:
    """Least and greatest distance between the points of two boxes."""
    if metric == "cosine":
        raise ValueError("boxes bound no angle")
    if dim <= UNROLLED:
        gaps = [F.greatest(lo[i] - qhi[i], qlo[i] - hi[i], F.lit(0.0)) for i in range(dim)]
        spans = [F.greatest(hi[i] - qlo[i], qhi[i] - lo[i]) for i in range(dim)]
        return _combine([_shape(g, metric) for g in gaps], metric), _combine([_shape(s, metric) for s in spans], metric)
    far = F.arrays_zip(hi.alias("hi"), qhi.alias("qhi"))
    near = F.arrays_zip(lo.alias("lo"), qlo.alias("qlo"))
    least = _fold(near, far, lambda n, f: _shape(F.greatest(n["lo"] - f["qhi"], n["qlo"] - f["hi"], F.lit(0.0)), metric), metric)
    most = _fold(near, far, lambda n, f: _shape(F.greatest(f["hi"] - n["qlo"], f["qhi"] - n["lo"]), metric), metric)
    return least, most


def ball_distance(centre: Column, radius: Column, q: Column, dim: int) -> tuple[Column, Column]:
    """Least and greatest distance from a point to a ball."""
    d = distance(centre, q, dim)
    return F.greatest(d - radius, F.lit(0.0)), d + radius


def morton(coords: Column, lo: Column, hi: Column, dim: int, bits: int = 10) -> Column:
    """Interleaved bits of the first three coordinates at most, scaled to a box: nearby points get nearby numbers."""
    used = min(dim, 3)
    key = F.lit(0).cast("long")
    for i in range(used):
        width = hi[i] - lo[i]
        share = F.when(width > 0, (coords[i] - lo[i]) / width).otherwise(F.lit(0.0))
        cell = F.least(F.floor(share * (1 << bits)), F.lit((1 << bits) - 1)).cast("long")
        for b in range(bits):
            key = key.bitwiseOR(F.shiftleft(F.shiftright(cell, b).bitwiseAND(F.lit(1).cast("long")), b * used + i))
    return key


def hash_uniform(*parts: Column) -> Column:
    """A number in [0, 1) from the md5 of the parts joined by colons; the same in any engine that has md5."""
    key = F.concat_ws(":", *(p.cast("string") for p in parts))
    return F.conv(F.substring(F.md5(key.cast("binary")), 1, 13), 16, 10).cast("long") / F.lit(float(1 << 52))
