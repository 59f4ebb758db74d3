"""The given tables, and the point sets that the experiments use."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from anonspark.functions.features import FeatureSpec, points, text_features

T6 = ("f_chars", "f_tokens", "f_distinct", "f_digits", "f_capitals", "f_printable")
SPEND = ("spend_sum", "spend_avg", "spend_max", "spend_min", "c_acctbal")
LINE_ID = ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_shipdate")
LINE = ("l_quantity", "l_extendedprice", "l_discount", "l_tax", "net")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read(spark: SparkSession, path: str, fmt: str = "parquet", schema: str | None = None, **options) -> DataFrame:
    """A user's own table in any of Spark's formats; csv and json want a schema, so that they are read once."""
    reader = spark.read.format(fmt).options(**options)
    if fmt in ("csv", "json") and schema is None:
        raise ValueError(f"{fmt} needs a schema")
    return (reader.schema(schema) if schema else reader).load(path)


def write(df: DataFrame, path: str, by: tuple[str, ...] = (), fmt: str = "parquet", mode: str = "errorifexists") -> None:
    """Groups or synthetic rows; partitioned by label, so that readers prune the classes they don't want."""
    df.write.format(fmt).mode(mode).partitionBy(*by).save(path)


def embeddings_two_class(spark: SparkSession, sf_dir: str, dims: int | None = None) -> DataFrame:
    e = table(spark, sf_dir, "embeddings").withColumn("half", F.when(F.col("label") < 5, "low").otherwise("high"))
    if dims:
        e = e.withColumn("embedding", F.slice("embedding", 1, dims))
    return points(e, FeatureSpec("vec_id", ("embedding",), "half"))


def documents_with_features(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = table(spark, sf_dir, "documents")
    return d.select("doc_id", "lang", *[c.alias(n) for n, c in text_features(F.col("text"), F.col("n_chars")).items()])


def documents_by_lang(spark: SparkSession, sf_dir: str) -> DataFrame:
    return points(documents_with_features(spark, sf_dir), FeatureSpec("doc_id", T6, "lang"))


def documents_by(spark: SparkSession, sf_dir: str, label: str = "quality") -> DataFrame:
    """Six text features of labelled documents; class = quality or toxic."""
    return points(documents_with_features(spark, sf_dir).join(table(spark, sf_dir, "labels"), "doc_id"), FeatureSpec("doc_id", T6, label))


def customer_features(spark: SparkSession, sf_dir: str) -> DataFrame:
    o = table(spark, sf_dir, "orders").groupBy(F.col("o_custkey").alias("c_custkey")).agg(
        F.sum("o_totalprice").alias("spend_sum"), F.avg("o_totalprice").alias("spend_avg"), F.max("o_totalprice").alias("spend_max"), F.min("o_totalprice").alias("spend_min"), F.count("*").alias("n_orders")
    )
    return table(spark, sf_dir, "customer").join(o, "c_custkey")


def customer_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Spend features; target = number of orders."""
    return points(customer_features(spark, sf_dir), FeatureSpec("c_custkey", SPEND, None, "n_orders"))


def event_features(spark: SparkSession, sf_dir: str) -> DataFrame:
    """value, hour, json number, seconds since the user's previous event; with ts and event_id for the order."""
    by_user = Window.partitionBy("user_id").orderBy("ts", "event_id")
    e = table(spark, sf_dir, "events")
    return e.select(
        "event_id", "ts", "user_id", "event_type", "value", F.hour("ts").cast("double").alias("hour"),
        F.coalesce(F.get_json_object("props", "$.k").cast("double"), F.lit(0.0)).alias("k"),
        F.coalesce((F.unix_timestamp("ts") - F.unix_timestamp(F.lag("ts").over(by_user))).cast("double"), F.lit(0.0)).alias("gap"),
    )


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Points of the stream with ts as an extra column."""
    e = event_features(spark, sf_dir)
    return points(e, FeatureSpec("event_id", ("value", "hour", "k", "gap"), "event_type")).join(e.select(F.col("event_id").alias("id"), "ts"), "id")


def lineitem(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "lineitem").withColumn("net", F.col("l_extendedprice") * (1 - F.col("l_discount")))
    return points(rows, FeatureSpec(LINE_ID, LINE, "l_returnflag"))


def supplier(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = table(spark, sf_dir, "supplier").withColumn("bal", F.col("s_acctbal") / 1000)
    return points(s, FeatureSpec("s_suppkey", ("bal", "s_nationkey")))
