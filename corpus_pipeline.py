"""A corpus pipeline: each stage calls one training-data operator, is written as Parquet and read again by the next.

A stage takes (spark, docs, sf_dir); all but the last return the columns of documents, and no other column that ``docs`` has.
Each judges rows, not identifiers: rows of a null or a repeated doc_id are treated one by one. An empty table stays empty.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from anonspark.llm import decontamination, line_dedup, near_dup, sentence_pieces, toxicity
from anonspark.llm.common import written
from anonspark.llm.queries import tokenizer_file

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def reject_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier predicts to be toxic go. Null and empty texts are scored like any and stay unless the model
    rejects an empty text; without labels every document stays; rows with equal texts share one verdict."""
    model = toxicity.train(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return toxicity.score(docs.select(*COLUMNS), model).filter("predicted = 0").select(*COLUMNS)


def drop_repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines of repeated three-line windows go; so does a document of which nothing but white space is left by that, and so each
    later one of equal rows. Null, empty and short texts stay as they are; n_chars follows the text."""
    found = line_dedup.dedup_lines(docs.select(*COLUMNS))
    return found.filter((F.col("n_removed") == 0) | (F.trim(F.regexp_replace("text", r"\s+", " ")) != "")).select(*COLUMNS)


def keep_one_of_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each near-duplicate class one row stays, that of the smallest doc_id, a null one last; of rows that tie any one. Rows
    without words are like nothing and stay."""
    rows = written(docs.select(*COLUMNS, F.monotonically_increasing_id().alias("row")), "rows")
    found = near_dup.near_duplicates(spark, rows.select(F.col("row").alias("doc_id"), "text")).select(F.col("doc_id").alias("row"), "component_id")
    member = written(rows.select("row", "doc_id").join(found, "row").select("row", "component_id", F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "row").alias("rank")), "members")
    first = written(member.groupBy("component_id").agg(F.min("rank").alias("first"), F.count("*").alias("n")).filter("n > 1").select("component_id", F.col("first.row").alias("first")), "first")
    gone = written(member.join(first, "component_id").filter("row <> first").select("row"), "gone")
    return rows.join(gone, "row", "left_anti").select(*COLUMNS)


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a benchmark passage go. Null and empty texts are clean; without benchmark items every document stays."""
    found = decontamination.contamination(spark, docs.select(*COLUMNS), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
    return found.filter("not contaminated").select(*COLUMNS)


def encode_pieces(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, lang, source, ids and n_pieces of what is left; a null text has null ids and 0 pieces, an empty one none."""
    found = sentence_pieces.encode(spark, docs.select("doc_id", "text", "lang", "source"), tokenizer_file("piece_bpe_32k.model"))
    return found.select("doc_id", "lang", "source", "ids", F.greatest(F.size("ids"), F.lit(0)).cast("long").alias("n_pieces"))


STAGES = [
    ("toxicity", reject_toxic),
    ("line_dedup", drop_repeated_lines),
    ("near_dup", keep_one_of_near_duplicates),
    ("decontamination", drop_contaminated),
    ("sentence_pieces", encode_pieces),
]

#: The toxicity classifier is a numerical fit, which SQL can't express; tests hold the stages against brute-force versions.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        docs = written(stage(spark, docs, sf_dir), name)
    return docs
