"""Histogram predictors as column expressions, for relations of (query, mask) rows."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def convolve(x: Column, y: Column) -> Column:
    """Discrete convolution of two arrays of doubles, by nested higher-order functions."""
    def cell(i):
        lo, hi = F.greatest(F.lit(0), i - F.size(y) + 1), F.least(i, F.size(x) - 1)
        return F.aggregate(F.sequence(lo, hi), F.lit(0.0), lambda a, j: a + F.get(x, j) * F.get(y, i - j))

    return F.transform(F.sequence(F.lit(0), F.size(x) + F.size(y) - 2), cell)


def truncate(hist: Column, high_u: Column, n_cells: int) -> Column:
    """Cells up to the one that ``high_u`` falls into."""
    return F.slice(hist, 1, F.greatest(F.lit(1), F.ceil(high_u * n_cells / 1_000_000).cast("int")))


def normalise(hist: Column) -> Column:
    total = F.aggregate(hist, F.lit(0.0), lambda a, x: a + x)
    return F.transform(hist, lambda x: x / total)


def tail(freq: Column, t: int, delta_u: Column, n_cells: int) -> Column:
    """Mass of the cells whose value (i + t) / n exceeds delta."""
    first = F.floor(delta_u * n_cells / 1_000_000).cast("int") - t + 1
    return F.aggregate(F.transform(freq, lambda x, i: F.when(i >= first, x).otherwise(0.0)), F.lit(0.0), lambda a, x: a + x)
