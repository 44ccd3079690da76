"""Correlation of windows: column expressions, SQL text and the matrix kernel share one definition.

For windows x, y of m values: (m Sxy - Sx Sy) / (sqrt(m Sxx - Sx Sx) sqrt(m Syy - Sy Sy)); 0 (or null) where either
is flat. Values scaled to integers make every sum exact, so all engines agree before the one division.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

#: Digits that correlations are rounded to before ties are broken.
DIGITS = 6


def array_sum(a: Column) -> Column:
    return F.aggregate(a, F.lit(0.0), lambda s, x: s + x.cast("double"))


def dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("double") * y.cast("double")), F.lit(0.0), lambda s, x: s + x)


def corr_from_sums(m: int | Column, sx: Column, sy: Column, sxx: Column, syy: Column, sxy: Column, flat: str = "zero") -> Column:
    size = F.lit(float(m)) if isinstance(m, int) else m.cast("double")
    dx, dy = size * sxx - sx * sx, size * syy - sy * sy
    value = (size * sxy - sx * sy) / (F.sqrt(dx) * F.sqrt(dy))
    return F.when((dx > 0) & (dy > 0), value).otherwise(F.lit(0.0 if flat == "zero" else None))


def corr(a: Column, b: Column, flat: str = "zero") -> Column:
    """Correlation of two array columns of equal length."""
    return corr_from_sums(F.size(a), array_sum(a), array_sum(b), dot(a, a), dot(b, b), dot(a, b), flat)


def corr_to_dist(c: Column, m: int) -> Column:
    """Euclidean distance of the z-normalised windows."""
    return F.sqrt(F.lit(2.0 * m) * F.greatest(F.lit(1.0) - c, F.lit(0.0)))


def dist_to_corr(d: Column, m: int) -> Column:
    return F.lit(1.0) - d * d / F.lit(2.0 * m)


def znorm(a: Column, flat: str = "zero") -> Column:
    """The array with mean 0 and standard deviation 1 (population); zeros or null for a flat one."""
    n = F.size(a).cast("double")
    s, ss = array_sum(a), dot(a, a)
    var = n * ss - s * s
    return F.when(var > 0, F.transform(a, lambda x: (n * x.cast("double") - s) / F.sqrt(var))).otherwise(F.transform(a, lambda x: F.lit(0.0)) if flat == "zero" else F.lit(None))


def corr_sql(a: str, b: str, m: int) -> str:
    """DuckDB text of ``corr`` for two list expressions of m doubles."""
    dx, dy = (f"({m} * list_inner_product({x}, {x}) - list_sum({x}) * list_sum({x}))" for x in (a, b))
    return f"CASE WHEN {dx} > 0 AND {dy} > 0 THEN ({m} * list_inner_product({a}, {b}) - list_sum({a}) * list_sum({b})) / (sqrt({dx}) * sqrt({dy})) ELSE 0.0 END"


# Matrix kernel


def sliding(vals: np.ndarray, m: int) -> np.ndarray:
    """All windows of m values, one a row."""
    if len(vals) < m:
        return np.zeros((0, m))
    return np.ascontiguousarray(np.lib.stride_tricks.sliding_window_view(np.asarray(vals, float), m))


def moments(w: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Sum, and sqrt(m Sxx - Sx Sx), of every row."""
    s = w.sum(axis=1)
    return s, np.sqrt(np.maximum(w.shape[1] * np.einsum("ij,ij->i", w, w) - s * s, 0.0))


def correlations(a: np.ndarray, b: np.ndarray, of_a=None, of_b=None) -> np.ndarray:
    """Correlation of every row of a with every row of b, as one matrix product."""
    (sa, da), (sb, db) = of_a or moments(a), of_b or moments(b)
    top = a.shape[1] * (a @ b.T) - sa[:, None] * sb[None, :]
    scale = da[:, None] * db[None, :]
    return np.divide(top, scale, out=np.zeros_like(top), where=scale > 0)


def unit(w: np.ndarray) -> np.ndarray:
    """Rows with mean 0 and length 1, so that a product of two is their correlation; flat rows are zeros."""
    s, d = moments(w)
    m = w.shape[1]
    return np.divide(w * m - s[:, None], d[:, None] * np.sqrt(m), out=np.zeros(w.shape), where=d[:, None] > 0)


def best_of(c: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Largest value of each row, rounded, and the first place whose rounded value is that."""
    value = np.round(c.max(axis=1), DIGITS)
    return value, (c >= (value - 0.5 * 10.0**-DIGITS)[:, None]).argmax(axis=1)


def improved(c: np.ndarray, best: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """As ``best_of``, for the rows alone whose value is above ``best``: (rows, values, places)."""
    value = np.round(c.max(axis=1), DIGITS)
    rows = np.flatnonzero(value > best)
    value = value[rows]
    some = c if len(rows) == len(c) else c[rows]
    return rows, value, (some >= (value - 0.5 * 10.0**-DIGITS)[:, None]).argmax(axis=1) if len(rows) else rows


def any_above(a: np.ndarray, b: np.ndarray, d: float, of_a: np.ndarray | None = None, of_b: np.ndarray | None = None) -> np.ndarray:
    """For every row of a, whether it correlates above d (strictly) with any row of b.

    Products of unit rows decide all but the pairs within rounding of d, which the exact sums decide.
    """
    c = (unit(a) if of_a is None else of_a) @ (unit(b) if of_b is None else of_b).T
    out = (c > d + 1e-9).any(axis=1)
    for i, j in zip(*np.nonzero(np.abs(c - d) <= 1e-9)):
        if not out[i]:
            out[i] = correlations(a[i : i + 1], b[j : j + 1])[0, 0] > d
    return out
