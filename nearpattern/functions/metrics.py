"""Distance functions, as Spark columns over arrays and as numpy blocks."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F


def _total(parts: Column) -> Column:
    return F.aggregate(parts, F.lit(0.0), lambda t, x: t + x)


def _doubles(a: Column) -> Column:
    return F.transform(a, lambda x: x.cast("double"))


def l2(a: Column, b: Column) -> Column:
    return F.sqrt(_total(F.zip_with(_doubles(a), _doubles(b), lambda x, y: (x - y) * (x - y))))


def l1(a: Column, b: Column) -> Column:
    return _total(F.zip_with(_doubles(a), _doubles(b), lambda x, y: F.abs(x - y)))


def dot(a: Column, b: Column) -> Column:
    return _total(F.zip_with(_doubles(a), _doubles(b), lambda x, y: x * y))


def cosine(a: Column, b: Column) -> Column:
    return 1 - dot(a, b) / F.sqrt(dot(a, a) * dot(b, b))


def jaccard(a: Column, b: Column) -> Column:
    """1 - |a and b| / |a or b| of two sets given as arrays."""
    return 1 - F.size(F.array_intersect(a, b)) / F.size(F.array_union(a, b))


def is_near(neighbours: Column, y: Column, k: int) -> Column:
    """Is y among the first k of a packed list?"""
    return F.array_position(neighbours, y).between(1, k)


def _l2_block(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Squared distances by differences: exact on whole numbers, no cancellation on others."""
    out = np.zeros((len(a), len(b)))
    for j in range(a.shape[1]):
        d = a[:, j, None] - b[None, :, j]
        out += d * d
    return out


def _l1_block(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    out = np.zeros((len(a), len(b)))
    for j in range(a.shape[1]):
        out += np.abs(a[:, j, None] - b[None, :, j])
    return out


def _cosine_block(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    norm = np.sqrt((a * a).sum(axis=1))[:, None] * np.sqrt((b * b).sum(axis=1))[None, :]
    return 1 - (a @ b.T) / np.where(norm == 0, 1, norm)


def _trivial_block(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """0 between equal vectors, 1 between others."""
    return (_l1_block(a, b) > 0).astype(float)


#: Name to (block function, whether its values are squares of the distance).
METRICS: dict[str, tuple[Callable[[np.ndarray, np.ndarray], np.ndarray], bool]] = {
    "l2": (_l2_block, True),
    "l1": (_l1_block, False),
    "cosine": (_cosine_block, False),
    "trivial": (_trivial_block, False),
}
