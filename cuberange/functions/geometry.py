"""Boxes, covered shares and curve keys as column expressions."""

from __future__ import annotations

from functools import reduce
from operator import and_, or_

import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F


def _c(name: str) -> Column:
    return F.col(name)


def disjoint(d: int, lo: str = "lo", hi: str = "hi", l: str = "l", h: str = "h") -> Column:
    return reduce(or_, [(_c(f"{hi}{j}") < _c(f"{l}{j}")) | (_c(f"{lo}{j}") > _c(f"{h}{j}")) for j in range(d)])


def inclusive(d: int, lo: str = "lo", hi: str = "hi", l: str = "l", h: str = "h") -> Column:
    """The box lies within the query."""
    return reduce(and_, [(_c(f"{lo}{j}") >= _c(f"{l}{j}")) & (_c(f"{hi}{j}") <= _c(f"{h}{j}")) for j in range(d)])


def box_relation(d: int, lo: str = "lo", hi: str = "hi", l: str = "l", h: str = "h") -> Column:
    """disjoint, inclusive or intersecting; a query strictly within a box intersects it."""
    return (F.when(disjoint(d, lo, hi, l, h), "disjoint").when(inclusive(d, lo, hi, l, h), "inclusive").otherwise("intersecting"))


def axis_share(lo: Column, hi: Column, l: Column, h: Column) -> Column:
    """Share of the cells of [lo, hi] that [l, h] covers."""
    size = (hi - lo + 1).cast("double")
    return (F.least(hi, h) - F.greatest(lo, l) + 1).cast("double") / size


def stretched_axis_share(lo: Column, hi: Column, l: Column, h: Column, moment: Column, weight: Column) -> Column:
    """Covered share after stretching the axis so that the mean position splits it in halves.  The mean is taken half a
    cell back, so evenly spread weight leaves the axis as it is; a mean outside the box does so too."""
    size = (hi - lo + 1).cast("double")
    raw = moment.cast("double") / F.when(weight != 0, weight).cast("double") - lo.cast("double") + F.lit(0.5)
    mean = F.when((raw > 0) & (raw < size), raw).otherwise(size / 2)

    def g(t: Column) -> Column:
        return F.when(t <= mean, t / mean).otherwise(1 + (t - mean) / (size - mean)) / 2

    a = (F.greatest(lo, l) - lo).cast("double")
    b = (F.least(hi, h) - lo + 1).cast("double")
    return g(b) - g(a)


def plain_share(d: int) -> Column:
    return reduce(lambda x, y: x * y, [axis_share(_c(f"lo{j}"), _c(f"hi{j}"), _c(f"l{j}"), _c(f"h{j}")) for j in range(d)])


def stretched_share(d: int) -> Column:
    return reduce(lambda x, y: x * y, [stretched_axis_share(
        _c(f"lo{j}"), _c(f"hi{j}"), _c(f"l{j}"), _c(f"h{j}"), _c(f"mom{j}"), _c("wsum")) for j in range(d)])


def morton_key(columns: list[str], bits: int) -> Column:
    """Interleaved bits of the coordinates, most significant first, axis 0 leading."""
    d = len(columns)
    parts = []
    for b in range(bits):
        for j, c in enumerate(columns):
            bit = F.shiftright(F.col(c).cast("long"), b).bitwiseAND(F.lit(1).cast("long"))
            parts.append(F.shiftleft(bit, b * d + (d - 1 - j)))
    return reduce(lambda x, y: x.bitwiseOR(y), parts)


def hilbert_index(point: list[int], bits: int) -> int:
    """Position of a point on the d-dimensional Hilbert curve, by the transpose method of J. Skilling (2004)."""
    x, d = list(point), len(point)
    q = 1 << (bits - 1)
    while q > 1:
        p = q - 1
        for i in range(d):
            if x[i] & q:
                x[0] ^= p
            else:
                t = (x[0] ^ x[i]) & p
                x[0] ^= t
                x[i] ^= t
        q >>= 1
    for i in range(1, d):
        x[i] ^= x[i - 1]
    t, q = 0, 1 << (bits - 1)
    while q > 1:
        if x[d - 1] & q:
            t ^= q - 1
        q >>= 1
    out = 0
    for b in range(bits - 1, -1, -1):
        for i in range(d):
            out = out << 1 | ((x[i] ^ t) >> b & 1)
    return out


def hilbert_key(columns: list[str], bits: int) -> Column:
    """Arrow-batched: the curve's state turns with every digit, which no built-in expression has."""
    @F.pandas_udf("long")
    def key(points: pd.DataFrame) -> pd.Series:
        return pd.Series([hilbert_index([int(v) for v in row], bits) for row in points.itertuples(index=False)], dtype="int64")

    return key(F.struct(*columns))
