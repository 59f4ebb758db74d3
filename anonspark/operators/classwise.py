"""Anonymization by class: the class joins the grouping key, so all classes run in one plan."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from anonspark.operators import dynamic, static, synth


def groups(points: DataFrame, k: int, method: str = "static", seed: int | str = 0, order_by: tuple[str, ...] = ("arrival",), **options) -> DataFrame:
    if method == "static":
        return static.form_groups(points, k, seed, **options)
    if method == "dynamic":
        rows = points if set(order_by) <= set(points.columns) else points.withColumn("arrival", F.md5(F.concat_ws(":", F.lit(f"arrival/{seed}"), F.col("id").cast("string"))))
        return dynamic.absorb(rows, k, order_by, **options)
    raise ValueError(f"no method {method}")


def anonymize(points: DataFrame, k: int, secret: str, method: str = "static", seed: int | str = 0, exact_moments: bool = False, rng: str = "philox", dist: str = "uniform", **options) -> DataFrame:
    """group_id, ord, label, vec: each class has as many synthetic rows as records."""
    return synth.draw(groups(points, k, method, seed, **options), secret, ("label",), dist, rng, exact_moments=exact_moments)


def with_target(points: DataFrame) -> DataFrame:
    """Joint mode for regression: the target becomes the last dimension."""
    return points.withColumn("vec", F.concat("vec", F.array("target")))


def split_target(synthetic: DataFrame) -> DataFrame:
    return synthetic.withColumns({"target": F.element_at("vec", -1), "vec": F.slice("vec", F.lit(1), F.size("vec") - 1)})


def as_train(synthetic: DataFrame) -> DataFrame:
    """id, vec, label, target, group_id of synthetic rows; no key of an original record."""
    out = synthetic.withColumn("id", F.concat_ws("#", "group_id", "ord"))
    return out if "target" in out.columns else out.withColumn("target", F.lit(None).cast("double"))
