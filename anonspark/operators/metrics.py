"""Accuracy, covariance compatibility, privacy and locality of a synthetic table."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from anonspark.operators import moments


def accuracy(pred: DataFrame, truth: DataFrame) -> DataFrame:
    """n, accuracy. pred: test_id, predicted; truth: id, label."""
    joined = pred.join(truth.select(F.col("id").alias("test_id"), "label"), "test_id")
    return joined.agg(F.count("*").alias("n"), F.avg((F.col("predicted") == F.col("label")).cast("double")).alias("accuracy"))


def confusion(pred: DataFrame, truth: DataFrame) -> DataFrame:
    return pred.join(truth.select(F.col("id").alias("test_id"), "label"), "test_id").groupBy("label", "predicted").agg(F.count("*").alias("n"))


def recalls(found: DataFrame) -> DataFrame:
    """label, n, recall from a confusion table; their mean is the balanced accuracy."""
    return found.groupBy("label").agg(F.sum("n").alias("n"), (F.sum(F.when(F.col("predicted") == F.col("label"), F.col("n")).otherwise(0)) / F.sum("n")).alias("recall"))


def balanced_accuracy(found: DataFrame) -> DataFrame:
    return recalls(found).agg(F.avg("recall").alias("balanced_accuracy"))


def tolerance_accuracy(pred: DataFrame, truth: DataFrame, tolerance: float = 1.0) -> DataFrame:
    """Shares of test rows within the tolerance: strict and not, raw and rounded to whole targets."""
    j = pred.join(truth.select(F.col("id").alias("test_id"), "target"), "test_id")
    gap, whole = F.abs(F.col("predicted") - F.col("target")), F.abs(F.round("predicted") - F.col("target"))
    share = lambda c: F.avg(c.cast("double"))
    return j.agg(
        F.count("*").alias("n"), share(gap < tolerance).alias("strict"), share(gap <= tolerance).alias("within"), share(whole < tolerance).alias("rounded_strict"), share(whole <= tolerance).alias("rounded_within")
    )


def covariance_compatibility(original: DataFrame, synthetic: DataFrame, d: int, which: str = "upper") -> DataFrame:
    """mu: correlation of the two tables' covariance entries over attribute pairs; null where it is undefined.

    ``upper`` takes i <= j, ``offdiag`` i < j, ``full`` both (i, j) and (j, i). One aggregate over both tables."""
    both = original.select("vec", F.lit("o").alias("side")).unionAll(synthetic.select("vec", F.lit("p").alias("side")))
    entries = moments.covariance_entries(moments.group_moments(both, ["side"], d), d, ["side"])
    o = entries.filter("side = 'o'").select("i", "j", F.col("cov").alias("o"))
    p = entries.filter("side = 'p'").select("i", "j", F.col("cov").alias("p"))
    joined = o.join(p, ["i", "j"])
    weight = F.lit(1)
    if which == "offdiag":
        joined = joined.filter("i < j")
    elif which == "full":
        weight = F.when(F.col("i") < F.col("j"), 2).otherwise(1)
    elif which != "upper":
        raise ValueError(f"no pairs {which}")
    joined = joined.select("o", "p", F.explode(F.sequence(F.lit(1), weight)).alias("w"))
    return joined.agg(F.try_divide(F.covar_pop("o", "p"), F.sqrt(F.var_pop("o") * F.var_pop("p"))).alias("mu"))


def privacy_profile(groups: DataFrame) -> DataFrame:
    """groups, records, least, most and average group size: the least is the indistinguishability level reached."""
    return groups.agg(F.count("*").alias("groups"), F.sum("n").alias("records"), F.min("n").alias("least"), F.max("n").alias("most"), F.avg("n").alias("average"))


def size_histogram(groups: DataFrame) -> DataFrame:
    return groups.groupBy("n").agg(F.count("*").alias("groups"))


def trace(d: int) -> Column:
    return sum((moments.entry(i, i, d) for i in range(d)), F.lit(0.0))


def locality(groups: DataFrame, d: int) -> DataFrame:
    """within: sum of n times trace C; total: the same of all records as one group; share: their quotient (information lost)."""
    one = moments.merge(groups.withColumn("all", F.lit(1)), ["all"], d)
    return groups.agg(F.sum(F.col("n") * trace(d)).alias("within")).crossJoin(one.select((F.col("n") * trace(d)).alias("total"))).withColumn("share", F.try_divide("within", "total"))


def moment_error(original: DataFrame, synthetic: DataFrame, d: int) -> DataFrame:
    """Relative errors of the mean vector and, in the Frobenius norm, of the covariance matrix."""
    both = original.select("vec", F.lit("o").alias("side")).unionAll(synthetic.select("vec", F.lit("p").alias("side")))
    g = moments.group_moments(both, ["side"], d)
    m = g.select("side", F.posexplode(moments.mean("fs", "n")).alias("i", "m"))
    a = m.filter("side = 'o'").select("i", F.col("m").alias("o")).join(m.filter("side = 'p'").select("i", F.col("m").alias("p")), "i")
    mean = a.agg(F.try_divide(F.sqrt(F.sum(F.pow(F.col("o") - F.col("p"), 2))), F.sqrt(F.sum(F.col("o") * F.col("o")))).alias("mean_error"))
    e = moments.covariance_entries(g, d, ["side"])
    w = F.when(F.col("i") < F.col("j"), 2.0).otherwise(1.0)
    b = e.filter("side = 'o'").select("i", "j", F.col("cov").alias("o")).join(e.filter("side = 'p'").select("i", "j", F.col("cov").alias("p")), ["i", "j"])
    cov = b.agg(F.try_divide(F.sqrt(F.sum(w * F.pow(F.col("o") - F.col("p"), 2))), F.sqrt(F.sum(w * F.col("o") * F.col("o")))).alias("covariance_error"))
    return mean.crossJoin(cov)


def delta(method: DataFrame, base: DataFrame) -> DataFrame:
    """Accuracy of a method less that of the original-data classifier; both one-row tables of :func:`accuracy`."""
    return method.select(F.col("accuracy").alias("method")).crossJoin(base.select(F.col("accuracy").alias("original"))).withColumn("delta", F.col("method") - F.col("original"))


