"""k-anonymity by generalization hierarchies: lift values until every combination has at least k rows."""

from __future__ import annotations

from itertools import product

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def lift(df: DataFrame, hierarchies: dict[str, DataFrame], levels: dict[str, int]) -> DataFrame:
    """Replaces each attribute by its value at a level. A hierarchy is a small table (value, level, general)."""
    for column, level in levels.items():
        if level:
            h = hierarchies[column].filter(F.col("level") == level).select(F.col("value").alias(column), F.col("general").alias("_general"))
            df = df.join(h, column, "left").withColumn(column, F.col("_general")).drop("_general")
    return df


def generalize(df: DataFrame, hierarchies: dict[str, DataFrame], levels: dict[str, int], k: int, suppress: bool = True) -> DataFrame:
    """The combinations of lifted values with their numbers of rows; those of fewer than k are left out or raise."""
    lifted = lift(df, hierarchies, levels)
    classes = lifted.groupBy(*levels).agg(F.count("*").alias("n"))
    if not suppress and not classes.filter(F.col("n") < k).isEmpty():
        raise ValueError(f"a class has fewer than {k} rows at levels {levels}")
    return classes.filter(F.col("n") >= k)


def lowest_levels(df: DataFrame, hierarchies: dict[str, DataFrame], tops: dict[str, int], k: int, loss: float = 0.0) -> dict[str, int] | None:
    """The least lifted levels at which at most a share ``loss`` of the rows is suppressed. The lattice is walked by total
    height; counts come from the classes of the unlifted values, counted once."""
    base = df.groupBy(*tops).agg(F.count("*").alias("rows")).persist()
    total = base.agg(F.sum("rows")).first()[0] or 0
    try:
        for levels in sorted(product(*(range(t + 1) for t in tops.values())), key=lambda v: (sum(v), v)):
            at = dict(zip(tops, levels, strict=True))
            n = lift(base, hierarchies, at).groupBy(*tops).agg(F.sum("rows").alias("n"))
            kept = n.filter(F.col("n") >= k).agg(F.sum("n")).first()[0] or 0
            if total - kept <= loss * total:
                return at
    finally:
        base.unpersist()
    return None
