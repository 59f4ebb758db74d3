"""Packed upper triangles and vector arithmetic as column expressions."""

from __future__ import annotations

from functools import cache

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F


def at(i: int, j: int, d: int) -> int:
    """Zero-based place of (i, j) in the packed upper triangle of a d x d matrix."""
    i, j = min(i, j), max(i, j)
    return i * d - i * (i - 1) // 2 + (j - i)


def pairs(d: int) -> list[tuple[int, int]]:
    return [(i, j) for i in range(d) for j in range(i, d)]


@cache
def triu(d: int) -> tuple[np.ndarray, np.ndarray]:
    return np.triu_indices(d)


def unpack(sc: np.ndarray, d: int) -> np.ndarray:
    """Symmetric matrices of shape (..., d, d)."""
    out = np.empty((*sc.shape[:-1], d, d))
    i, j = triu(d)
    out[..., i, j] = sc
    out[..., j, i] = sc
    return out


def pack(m: np.ndarray) -> np.ndarray:
    return m[..., *triu(m.shape[-1])]


def squared_distance(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: (x - y) * (x - y)), F.lit(0.0), lambda s, x: s + x)


def dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)
