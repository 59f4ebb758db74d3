"""Known mining algorithms, unchanged, on synthetic rows."""

from __future__ import annotations

from pyspark.ml.functions import array_to_vector
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def _prepared(points: DataFrame, classes: list[str]) -> DataFrame:
    index = F.lit(-1.0)
    for i, c in enumerate(classes):
        index = F.when(F.col("label") == c, float(i)).otherwise(index)
    return points.select("id", array_to_vector("vec").alias("features"), index.alias("y"), "label")


def classify(train: DataFrame, test: DataFrame, algorithm: str = "tree", seed: int = 0) -> DataFrame:
    """test_id, predicted by one of MLlib's classifiers."""
    from pyspark.ml.classification import DecisionTreeClassifier, LogisticRegression, RandomForestClassifier

    classes = sorted(r[0] for r in train.select("label").distinct().collect())
    kinds = {
        "tree": lambda: DecisionTreeClassifier(labelCol="y", seed=seed),
        "forest": lambda: RandomForestClassifier(labelCol="y", seed=seed, numTrees=20),
        "logistic": lambda: LogisticRegression(labelCol="y", maxIter=50),
    }
    model = kinds[algorithm]().fit(_prepared(train, classes))
    name = F.array(*map(F.lit, classes))
    return model.transform(_prepared(test, classes)).select(F.col("id").alias("test_id"), F.get(name, F.col("prediction").cast("int")).alias("predicted"))


def regress(train: DataFrame, test: DataFrame) -> DataFrame:
    from pyspark.ml.regression import LinearRegression

    shape = lambda p: p.select("id", array_to_vector("vec").alias("features"), F.col("target").alias("y"))
    model = LinearRegression(labelCol="y", maxIter=50).fit(shape(train))
    return model.transform(shape(test)).select(F.col("id").alias("test_id"), F.col("prediction").alias("predicted"))


def cluster_cost(train: DataFrame, points: DataFrame, clusters: int, seed: int = 0) -> float:
    """Mean squared distance of ``points`` to the centres that k-means finds on ``train``."""
    from pyspark.ml.clustering import KMeans

    model = KMeans(k=clusters, seed=seed).fit(train.select(array_to_vector("vec").alias("features")))
    centres = [c.tolist() for c in model.clusterCenters()]
    from anonspark.functions.packed import squared_distance

    nearest = F.array_min(F.array(*[squared_distance(F.col("vec"), F.array(*map(F.lit, c))) for c in centres]))
    return points.agg(F.avg(nearest)).first()[0]
