"""What the methods are compared with on the same rows."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from anonspark.operators import moments, nearest, noise, synth


def original(train: DataFrame, test: DataFrame, k: int = 1) -> DataFrame:
    """The same classifier on the original rows."""
    return nearest.classify(train, test, k)


def majority(train: DataFrame, test: DataFrame) -> DataFrame:
    """The commonest label for every test row."""
    best = train.groupBy("label").agg(F.count("*").alias("n")).agg(F.min_by("label", F.struct(-F.col("n"), "label")).alias("predicted"))
    return test.select(F.col("id").alias("test_id")).crossJoin(F.broadcast(best))


def global_group(points: DataFrame, d: int) -> DataFrame:
    """One group of all records of a class."""
    g = moments.group_moments(points, ["label"], d)
    return g.select(F.concat(F.coalesce("label", F.lit("")), F.lit("/all")).alias("group_id"), F.lit("").alias("cell"), "label", "n", "fs", "sc")


def independent_columns(groups: DataFrame, secret: str, rng: str = "md5") -> DataFrame:
    """Synthesis that ignores correlations: each attribute by its own mean and variance."""
    return synth.draw(groups, secret, rng=rng, diagonal=True)


def perturbed_neighbours(train: DataFrame, test: DataFrame, d: int, dist: str, scale: float, seed: int | str = 0, k: int = 1) -> DataFrame:
    """The nearest-neighbour classifier on rows perturbed attribute by attribute."""
    return nearest.classify(noise.perturb_points(train, d, dist, scale, seed), test, k)
