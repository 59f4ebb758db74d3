"""Eigen systems and halving of groups, as Arrow functions over columns."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from anonspark.operators import kernels

_HALF = "array<struct<side int, n long, fs array<double>, sc array<double>>>"


def decompose(n: Column | str = "n", fs: Column | str = "fs", sc: Column | str = "sc") -> Column:
    """struct(lambda, axes): eigenvalues in non-increasing order and unit axes with canonical signs."""

    @F.pandas_udf("lambda array<double>, axes array<array<double>>")
    def run(n: pd.Series, fs: pd.Series, sc: pd.Series) -> pd.DataFrame:
        if not len(n):
            return pd.DataFrame({"lambda": [], "axes": []})
        values, axes = kernels.decompose(kernels.covariance(n.to_numpy(), np.stack(fs.to_list()), np.stack(sc.to_list())))
        return pd.DataFrame({"lambda": values.tolist(), "axes": axes.tolist()})

    return run(n, fs, sc)


def decompose_2d(a: Column, b: Column, c: Column) -> dict[str, Column]:
    """Closed form for [[a, b], [b, c]]: l1, l2 and the first axis (x, y); built-in functions only."""
    h, r = (a + c) / 2, F.sqrt(F.pow((a - c) / 2, 2) + b * b)
    l1 = h + r
    x, y = b, l1 - a
    norm = F.sqrt(x * x + y * y)
    flat = b == 0
    ux, uy = F.when(flat, F.when(a >= c, 1.0).otherwise(0.0)).otherwise(x / norm), F.when(flat, F.when(a >= c, 0.0).otherwise(1.0)).otherwise(y / norm)
    sign = F.when(F.abs(ux) >= F.abs(uy) - 1e-12, F.signum(ux)).otherwise(F.signum(uy))
    return {"l1": l1, "l2": F.greatest(h - r, F.lit(0.0)), "x": ux * sign, "y": uy * sign}


def halve(groups: DataFrame, keep: list[str], n1: Column | None = None) -> DataFrame:
    """keep..., side, n, fs, sc: two rows for each group. ``n1``: records of the first half, else half of them."""

    @F.pandas_udf(_HALF)
    def run(n: pd.Series, fs: pd.Series, sc: pd.Series, n1: pd.Series) -> pd.Series:
        out = []
        for a, b, c, m in zip(n, fs, sc, n1, strict=True):
            out.append([{"side": i, "n": int(x), "fs": y.tolist(), "sc": z.tolist()} for i, (x, y, z) in enumerate(kernels.halve(int(a), np.array(b), np.array(c), int(m)))])
        return pd.Series(out, dtype=object)

    first = (n1 if n1 is not None else F.floor(F.col("n") / 2)).cast("long")
    return groups.select(*keep, F.inline(run("n", "fs", "sc", first)))
