"""SQL functions: gm_mean, gm_cov, gm_lambda, gm_halve, and the table function gm_draw."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from anonspark.functions.hashing import block_uniforms
from anonspark.operators import kernels

HALF = "array<struct<n: bigint, fs: array<double>, sc: array<double>>>"


def _stacked(n: pd.Series, fs: pd.Series, sc: pd.Series) -> np.ndarray:
    return kernels.covariance(n.to_numpy(), np.stack(fs.to_list()), np.stack(sc.to_list()))


def register(spark: SparkSession) -> None:
    @F.pandas_udf("array<double>")
    def mean(n: pd.Series, fs: pd.Series) -> pd.Series:
        return pd.Series([(np.asarray(f) / m).tolist() for m, f in zip(n, fs, strict=True)])

    @F.pandas_udf("array<double>")
    def cov(n: pd.Series, fs: pd.Series, sc: pd.Series) -> pd.Series:
        return pd.Series(kernels.pack(_stacked(n, fs, sc)).tolist())

    @F.pandas_udf("array<double>")
    def eigenvalues(n: pd.Series, fs: pd.Series, sc: pd.Series) -> pd.Series:
        return pd.Series(kernels.decompose(_stacked(n, fs, sc))[0].tolist())

    @F.pandas_udf(HALF)
    def halve(n: pd.Series, fs: pd.Series, sc: pd.Series) -> pd.Series:
        return pd.Series([[{"n": int(a), "fs": b.tolist(), "sc": c.tolist()} for a, b, c in kernels.halve(int(m), np.array(f), np.array(s))] for m, f, s in zip(n, fs, sc, strict=True)], dtype=object)

    class Draw:
        def eval(self, group_id: str, n: int, fs: list, sc: list, secret: str):
            u = block_uniforms(secret, group_id, n, len(fs), "md5")
            for i, x in enumerate(kernels.draw(n, np.array(fs), np.array(sc), u)):
                yield i + 1, x.tolist()

    for name, f in (("gm_mean", mean), ("gm_cov", cov), ("gm_lambda", eigenvalues), ("gm_halve", halve)):
        spark.udf.register(name, f)
    spark.udtf.register("gm_draw", F.udtf(Draw, returnType="ord: bigint, vec: array<double>"))
