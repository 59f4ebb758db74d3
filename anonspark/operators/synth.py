"""Pseudo-records from group statistics: independent uniforms along each eigenvector."""

from __future__ import annotations


import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from anonspark.functions.hashing import block_uniforms, uniform
from anonspark.operators import kernels

#: About so many numbers of drawn rows are given on at a time.
LOT = 1_000_000


def draw(groups: DataFrame, secret: str, keep: tuple[str, ...] = ("label",), dist: str = "uniform", rng: str = "md5", diagonal: bool = False, exact_moments: bool = False) -> DataFrame:
    """group_id, ord, keep..., vec: n rows for each group; no shuffle. Draw a published group once: redraws let a reader
    average the noise away."""
    fields = {c: t for c, t in groups.dtypes}
    keep = tuple(c for c in keep if c in fields)

    def run(frames):
        for frame in frames:
            first, drawn, held = 0, [], 0
            for i, (name, n, fs, sc) in enumerate(zip(frame.group_id, frame.n, frame.fs, frame.sc, strict=True)):
                fs, sc, n = np.array(fs), np.array(sc), int(n)
                d = len(fs)
                u = block_uniforms(secret, name, n, 2 * d if dist == "gaussian" else d, rng)
                drawn.append(kernels.draw(n, fs, sc, u, dist, diagonal, exact_moments))
                held += n * d
                if i + 1 == len(frame) or held > LOT:
                    some, counts = frame.iloc[first : i + 1], [len(x) for x in drawn]
                    told = {c: np.repeat(some[c].to_numpy(), counts) for c in ("group_id", *keep)}
                    yield pd.DataFrame({"group_id": told.pop("group_id"), "ord": np.concatenate([np.arange(1, m + 1) for m in counts]), **told, "vec": list(np.concatenate(drawn))})
                    first, drawn, held = i + 1, [], 0

    shape = "group_id string, ord long" + "".join(f", {c} {fields[c]}" for c in keep) + ", vec array<double>"
    return groups.select(F.col("group_id").cast("string").alias("group_id"), *keep, "n", "fs", "sc").mapInPandas(run, shape)


def draw_with_axes(groups: DataFrame, secret: str) -> DataFrame:
    """The same from decomposed groups (columns eig, fs, n) with built-in functions: explode the ordinals, sum over the axes."""
    rows = groups.select("group_id", F.explode(F.sequence(F.lit(1), F.col("n").cast("int"))).alias("ord"), "n", "fs", "eig")

    def along(j: Column) -> Column:
        return (uniform(secret, F.col("group_id"), F.col("ord"), j) - 0.5) * F.sqrt(12 * F.get(F.col("eig")["lambda"], j - 1))

    width = F.transform(F.sequence(F.lit(1), F.size("fs")), along)
    start = F.transform("fs", lambda s: s / F.col("n"))
    moved = F.aggregate(
        F.zip_with(width, F.col("eig")["axes"], lambda w, axis: F.transform(axis, lambda a: a * w)), start, lambda acc, step: F.zip_with(acc, step, lambda p, q: p + q)
    )
    return rows.select("group_id", F.col("ord").cast("long").alias("ord"), moved.alias("vec"))


def uniform_along(secret: str, group: Column, ordinal: Column, axis: int, variance: Column) -> Column:
    """One axis's offset; for SQL-expressible draws in one or two dimensions."""
    return (uniform(secret, group, ordinal, axis) - 0.5) * F.sqrt(F.lit(12.0) * variance)
