"""Deterministic randomness: the same values on any layout, and in DuckDB SQL.

A uniform is the first 12 hexadecimal digits of an md5 over 2**48. Seeds and group ids are part of the hashed text.
"""

from __future__ import annotations

import hashlib

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F


def uniform(*parts: Column | str | int) -> Column:
    """In [0, 1), from the parts joined by ``:``. Plain strings and numbers are literals."""
    texts = [p.cast("string") if isinstance(p, Column) else F.lit(str(p)) for p in parts]
    return F.conv(F.substring(F.md5(F.concat_ws(":", *texts)), 1, 12), 16, 10).cast("double") / float(1 << 48)


def uniform_py(*parts) -> float:
    """The same value in Python."""
    return int(hashlib.md5(":".join(map(str, parts)).encode()).hexdigest()[:12], 16) / float(1 << 48)


def order_key(seed: int | str, column: Column) -> Column:
    """Sorting by it is a random order of ``column``."""
    return F.md5(F.concat_ws(":", F.lit(str(seed)), column.cast("string")))


def is_test(column: Column, share: float = 0.25, seed: int | str = 0) -> Column:
    """Hash holdout: true for about ``share`` of the ids."""
    return uniform("holdout", seed, column) < share


def block_uniforms(secret: str, group_id: str, rows: int, axes: int, rng: str) -> np.ndarray:
    """(rows, axes) uniforms of one group. ``md5`` equals :func:`uniform` of (secret, group, ordinal, axis); ``philox`` is
    a counter-based generator keyed by the same secret and group, for groups drawn inside a task."""
    if rng == "md5":
        return np.array([[uniform_py(secret, group_id, o, a) for a in range(1, axes + 1)] for o in range(1, rows + 1)]).reshape(rows, axes)
    key = int.from_bytes(hashlib.md5(f"{secret}:{group_id}".encode()).digest(), "big")
    return np.random.Generator(np.random.Philox(key=key)).random((rows, axes))
