"""The experiments on the given tables: accuracy and covariance compatibility against group size."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from anonspark.functions.features import check, fit_scaler
from anonspark.functions.hashing import is_test, uniform
from anonspark.operators import baselines, classwise, downstream, metrics, nearest, noise, static
from anonspark.plans import blocks
from anonspark.sources import tables

#: Rows of a class that one task takes in order of arrival; those of more are dealt to cells, each of which is replayed in order.
WHOLE = 16_384
SIZES = (1, 2, 5, 10, 15, 20, 25, 30, 40, 50)

#: name -> (points, is the measure of accuracy a tolerance on a target)
WORKLOADS = {
    "w1_embeddings": (lambda s, d: tables.embeddings_two_class(s, d), False),
    "w1_embeddings16": (lambda s, d: tables.embeddings_two_class(s, d, 16), False),
    "w2_language": (lambda s, d: tables.documents_by_lang(s, d), False),
    "w3_quality": (lambda s, d: tables.documents_by(s, d, "quality"), False),
    "w3_toxic": (lambda s, d: tables.documents_by(s, d, "toxic"), False),
    "w4_orders": (lambda s, d: tables.customer_orders(s, d), True),
}
SHAPE = "workload string, method string, k int, seed int, measure string, value double"


def _one(df: DataFrame, column: str) -> float | None:
    return df.first()[column]


def prepared(points: DataFrame, seed: int, test_share: float = 0.25, scaler: str = "zscore"):
    """(train, test, d): hash holdout, scaled by the training rows."""
    mark = points.withColumn("_test", is_test(F.col("id"), test_share, seed)).persist()
    train, test = mark.filter("not _test").drop("_test"), mark.filter("_test").drop("_test")
    d = check(train)
    scale = fit_scaler(train, scaler, d)
    return scale.transform(train).persist(), scale.transform(test).persist(), d


def flip_labels(train: DataFrame, share: float, seed: int) -> DataFrame:
    """Label noise: a hash-chosen share of the training rows gets the next class."""
    classes = sorted(r[0] for r in train.select("label").distinct().collect())
    following = F.lit(None).cast("string")
    for a, b in zip(classes, [*classes[1:], classes[0]], strict=True):
        following = F.when(F.col("label") == a, b).otherwise(following)
    return train.withColumn("label", F.when(uniform("flip", seed, F.col("id")) < share, following).otherwise(F.col("label")))


def synthesize(train: DataFrame, k: int, method: str, seed: int, target: bool, small: str = "pool") -> DataFrame:
    """Synthetic training rows by class, or with the target as one more dimension."""
    rows = classwise.with_target(train) if target else train
    mode = {"mode": "auto"} if method == "static" else {}
    if method == "dynamic" and (rows.groupBy("label").count().agg(F.max("count")).first()[0] or 0) > WHOLE:
        rows = static.located(static.check_sizes(rows, k, small), k, "blocked", blocks.BLOCK_ROWS, seed)
    out = classwise.anonymize(rows, k, f"secret/{seed}", method, seed, small=small, **mode)
    return classwise.as_train(classwise.split_target(out) if target else out)


def measure(train: DataFrame, test: DataFrame, rows: DataFrame, d: int, target: bool, neighbors: int = 1) -> dict[str, float | None]:
    """Accuracy on original test rows and mu against the original training rows."""
    if target:
        found = metrics.tolerance_accuracy(nearest.regress(rows, test, neighbors), test).first().asDict()
        out = {c: found[c] for c in ("strict", "within", "rounded_strict", "rounded_within")}
    else:
        pred = nearest.classify(rows, test, neighbors).persist()
        out = {"accuracy": _one(metrics.accuracy(pred, test), "accuracy"), "balanced": _one(metrics.balanced_accuracy(metrics.confusion(pred, test)), "balanced_accuracy")}
        pred.unpersist()
    for which in ("upper", "offdiag"):
        out[f"mu_{which}"] = _one(metrics.covariance_compatibility(train, rows, d, which), "mu")
    return out


def sweep(spark: SparkSession, sf_dir: str, names=("w3_quality",), sizes=SIZES, methods=("original", "static", "dynamic"), seeds=(0,), neighbors: int = 1, flip: float = 0.0, small: str = "pool") -> DataFrame:
    """workload, method, k, seed, measure, value. The driver loops over settings only; their rows stay distributed."""
    out = []
    for name in names:
        load, target = WORKLOADS[name]
        for seed in seeds:
            train, test, d = prepared(load(spark, sf_dir), seed)
            if flip and not target:
                train = flip_labels(train, flip, seed).persist()
            for method in methods:
                for k in sizes if method != "original" else (1,):
                    rows = train if method == "original" else synthesize(train, k, method, seed, target, small).persist()
                    out += [(name, method, k, seed, m, None if v is None else float(v)) for m, v in measure(train, test, rows, d, target, neighbors).items()]
                    if method != "original":
                        rows.unpersist()
            if not target:
                out.append((name, "majority", 1, seed, "accuracy", float(_one(metrics.accuracy(baselines.majority(train, test), test), "accuracy"))))
            train.unpersist()
            test.unpersist()
    return spark.createDataFrame(out, SHAPE)


def perturbation(spark: SparkSession, sf_dir: str, scales=(0.25, 0.5, 1.0, 2.0), name: str = "w3_quality", seed: int = 0, dist: str = "uniform") -> DataFrame:
    """The same measures for rows perturbed attribute by attribute, at several noise scales (of unit-variance attributes)."""
    load, target = WORKLOADS[name]
    train, test, d = prepared(load(spark, sf_dir), seed)
    out = []
    for scale in scales:
        rows = noise.perturb_points(train, d, dist, scale, seed).persist()
        out += [(name, f"noise {scale}", 1, seed, m, None if v is None else float(v)) for m, v in measure(train, test, rows, d, target).items()]
        rows.unpersist()
    return spark.createDataFrame(out, SHAPE)


def data_size(spark: SparkSession, sf_dir: str, k: int = 30, counts=(100, 1_000, 10_000), seed: int = 0) -> DataFrame:
    """Fixed k, growing number of records: mu and the share of variance inside groups."""
    points = tables.lineitem(spark, sf_dir).withColumn("label", F.lit("all"))
    d, out = 5, []
    for n in counts:
        part = points.orderBy(F.md5(F.concat_ws(":", F.lit(str(seed)), "id"))).limit(n).persist()
        scaled = fit_scaler(part, "zscore", d).transform(part).persist()
        g = static.form_groups(scaled, k, seed, "exact").persist()
        syn = classwise.anonymize(scaled, k, "secret", seed=seed, mode="exact")
        out += [("w8_size", "static", k, n, "share_within", float(_one(metrics.locality(g, d), "share"))), ("w8_size", "static", k, n, "mu_upper", _one(metrics.covariance_compatibility(scaled, syn, d), "mu"))]
        for x in (part, scaled, g):
            x.unpersist()
    return spark.createDataFrame(out, SHAPE.replace("seed", "rows"))


def regression_on_synthetic(spark: SparkSession, sf_dir: str, name: str = "w4_orders", k: int = 10, seed: int = 0) -> DataFrame:
    """A known regression, trained on original and on synthetic rows."""
    load, _ = WORKLOADS[name]
    train, test, d = prepared(load(spark, sf_dir), seed)
    out = []
    for method in ("original", "static", "dynamic"):
        rows = train if method == "original" else synthesize(train, k, method, seed, True)
        found = metrics.tolerance_accuracy(downstream.regress(rows, test), test).first().asDict()
        out += [(name, f"line on {method}", k, seed, c, float(found[c])) for c in ("strict", "within")]
    train.unpersist()
    test.unpersist()
    return spark.createDataFrame(out, SHAPE)


def downstream_accuracy(spark: SparkSession, sf_dir: str, name: str = "w3_quality", k: int = 10, seed: int = 0) -> DataFrame:
    """Known classifiers, trained on original and on synthetic rows, and k-means costs."""
    load, _ = WORKLOADS[name]
    train, test, _ = prepared(load(spark, sf_dir), seed)
    syn = synthesize(train, k, "static", seed, False).persist()
    out = []
    for method, rows in (("original", train), ("static", syn)):
        for algorithm in ("tree", "forest", "logistic"):
            out.append((name, f"{algorithm} on {method}", k, seed, "accuracy", float(_one(metrics.accuracy(downstream.classify(rows, test, algorithm), test), "accuracy"))))
        out.append((name, f"kmeans on {method}", k, seed, "cost", float(downstream.cluster_cost(rows, train, 5))))
    return spark.createDataFrame(out, SHAPE)


