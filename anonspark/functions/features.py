"""Feature assembly, checks and scaling: from tables to points (id, vec, label, target)."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class FeatureSpec:
    """Which columns make a point. ``nulls``: what to do with rows whose vector or label has a null or a non-finite value."""

    id: str | tuple[str, ...]
    features: tuple[str, ...]
    label: str | None = None
    target: str | None = None
    nulls: str = "error"


class BadValues(ValueError):
    """Rows that the engine does not take, with their number."""


def points(df: DataFrame, spec: FeatureSpec) -> DataFrame:
    """id, vec (array of doubles), label, target. One of the features may itself be an array column."""
    ids = (spec.id,) if isinstance(spec.id, str) else spec.id
    key = F.col(ids[0]) if len(ids) == 1 else F.concat_ws("|", *(F.col(c).cast("string") for c in ids))
    types = dict(df.dtypes)
    parts = [F.col(c).cast("array<double>") if types[c].startswith("array") else F.array(F.col(c).cast("double")) for c in spec.features]
    out = df.select(
        key.alias("id"),
        (parts[0] if len(parts) == 1 else F.concat(*parts)).alias("vec"),
        (F.col(spec.label).cast("string") if spec.label else F.lit(None).cast("string")).alias("label"),
        (F.col(spec.target).cast("double") if spec.target else F.lit(None).cast("double")).alias("target"),
    )
    bad = F.col("vec").isNull() | F.exists("vec", lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    if spec.label:
        bad = bad | F.col("label").isNull()
    if spec.nulls == "drop":
        return out.filter(~bad)
    return out


def check(df: DataFrame) -> int:
    """The vectors' common length; raises :class:`BadValues` for ragged, null or non-finite vectors, naming their number."""
    n, lo, hi, bad = df.agg(
        F.count("*"), F.min(F.size("vec")), F.max(F.size("vec")), F.count_if(F.col("vec").isNull() | F.exists("vec", lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf"))))
    ).first()
    if bad:
        raise BadValues(f"vec: {bad} of {n} rows have a null or non-finite value")
    if lo != hi:
        raise BadValues(f"vec: lengths from {lo} to {hi}")
    return lo or 0


@dataclass(frozen=True)
class Scaler:
    """x -> (x - shift) / scale, by dimension."""

    shift: tuple[float, ...]
    scale: tuple[float, ...]

    def _literals(self) -> tuple[Column, Column]:
        return F.array(*map(F.lit, self.shift)), F.array(*map(F.lit, self.scale))

    def transform(self, df: DataFrame) -> DataFrame:
        shift, scale = self._literals()
        return df.withColumn("vec", F.zip_with(F.zip_with("vec", shift, lambda x, s: x - s), scale, lambda x, s: x / s))

    def inverse(self, df: DataFrame) -> DataFrame:
        shift, scale = self._literals()
        return df.withColumn("vec", F.zip_with(F.zip_with("vec", scale, lambda x, s: x * s), shift, lambda x, s: x + s))


def fit_scaler(df: DataFrame, kind: str = "zscore", d: int | None = None) -> Scaler:
    """One aggregate over the points. Constant dimensions get scale 1."""
    d = d if d is not None else check(df)
    if kind == "none" or not d:
        return Scaler((0.0,) * d, (1.0,) * d)
    v = [F.get("vec", i) for i in range(d)]
    if kind == "zscore":
        row = df.agg(*[F.avg(x) for x in v], *[F.stddev_pop(x) for x in v]).first()
    elif kind == "minmax":
        row = df.agg(*[F.min(x) for x in v], *[F.max(x) - F.min(x) for x in v]).first()
    else:
        raise ValueError(f"no scaler {kind}")
    return Scaler(tuple(x or 0.0 for x in row[:d]), tuple(x or 1.0 for x in row[d:]))


def text_features(text: Column, n_chars: Column) -> dict[str, Column]:
    """Six numbers of a text: length, tokens, and shares of distinct tokens, digits, capitals and printable characters."""
    n = F.greatest(n_chars.cast("double"), F.lit(1.0))
    tokens = F.split(text, " ")
    left = lambda pattern: F.length(F.regexp_replace(text, pattern, ""))
    return {
        "f_chars": n_chars.cast("double"),
        "f_tokens": F.size(tokens).cast("double"),
        "f_distinct": F.size(F.array_distinct(tokens)).cast("double") / F.size(tokens),
        "f_digits": left("[^0-9]") / n,
        "f_capitals": left("[^A-Z]") / n,
        "f_printable": left("[^ -~]") / n,
    }
