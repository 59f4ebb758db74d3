"""Whole anonymization in one plan: scale, form groups, decompose and draw in the same task, scale back."""

from __future__ import annotations

from pyspark.sql import DataFrame

from anonspark.functions.features import check, fit_scaler
from anonspark.operators import static


def anonymize(points: DataFrame, k: int, secret: str, scaler: str = "zscore", **options) -> DataFrame:
    """group_id, ord, label, vec: as many synthetic rows as records, in the original units. One shuffle of the records;
    no statistics of a group leave its task. ``options`` are those of :func:`static.form_groups`."""
    d = check(points)
    scale = fit_scaler(points, scaler, d)
    return scale.inverse(static.form_groups(scale.transform(points), k, emit="synthetic", secret=secret, **options))
