"""Line deduplication by overlapping three-line windows; DataFrame functions only.

Every three consecutive lines are hashed to 128 bits. A window that occurs more than once anywhere is kept where it
occurs first, by (doc_id, position); the lines that its later occurrences cover are removed, overlapping ones as one
stretch. Within one document a later occurrence doesn't take lines of the first one that it overlaps.

Defined results: null text stays null; texts of fewer than three lines have no window and stay as they are; a text all
of whose lines go is empty; of rows that repeat a doc_id and a text one counts as the first, and the windows of the others
are all later occurrences; rows of a null doc_id come after all others; other columns are kept, whatever their names, but for
n_lines and n_removed, which are replaced; n_chars is counted anew if there is one.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from anonspark.llm.common import written

LINES = 3


def _windows(lines: Column, size: int = LINES) -> Column:
    """An array of (position, two 64-bit hashes) for every window of ``size`` lines. Shifted copies of the lines are zipped, so
    that the text is split a fixed number of times and not once for each window."""
    count = F.size(lines) - (size - 1)
    zipped = F.arrays_zip(*[F.slice(lines, j + 1, count).alias(f"l{j}") for j in range(size)])

    def one(z: Column, i: Column) -> Column:
        parts = [z[f"l{j}"] for j in range(size)]
        return F.struct(i.alias("at"), F.xxhash64(*parts).alias("h1"), F.xxhash64(F.lit(size), *reversed(parts)).alias("h2"))

    return F.when(count > 0, F.transform(zipped, one))


def removed_lines(docs: DataFrame, size: int = LINES) -> DataFrame:
    """row_key, lines: the positions to remove of each row that loses any. ``docs`` has row_key (orderable) and text."""
    windows = docs.select("row_key", F.explode(_windows(F.split("text", "\n", -1), size)).alias("w")).select("row_key", "w.*")
    windows = written(windows, "windows")
    # Written before the join, so that both sides are dealt by the hash alone and a window on very many documents can be split.
    first = written(windows.groupBy("h1", "h2").agg(F.min(F.struct("row_key", "at")).alias("first"), F.count("*").alias("n")).filter("n > 1").select("h1", "h2", "first"), "repeated")
    later = windows.join(first, ["h1", "h2"]).filter((F.col("row_key") != F.col("first.row_key")) | (F.col("at") != F.col("first.at")))
    begin = F.when(F.col("row_key") == F.col("first.row_key"), F.greatest("at", F.col("first.at") + size)).otherwise(F.col("at"))
    covered = later.select("row_key", begin.alias("lo"), (F.col("at") + size - 1).alias("hi")).filter("lo <= hi")
    # One bounded row per document: stretches are merged by taking the set of the positions they cover.
    return covered.select("row_key", F.explode(F.sequence("lo", "hi")).alias("line")).groupBy("row_key").agg(F.collect_set("line").alias("lines"))


def dedup_lines(docs: DataFrame, size: int = LINES) -> DataFrame:
    """``docs`` with a new text, and n_lines and n_removed."""
    names = [c for c in docs.columns if c.lower() not in ("n_lines", "n_removed")]
    key = F.struct(F.col("doc_id").isNull().alias("none"), F.col("doc_id").alias("id"), F.xxhash64("text").alias("tie"))
    # The caller's columns travel in one, so that no name of theirs meets one of these. Written, so that a row's number stays its own.
    keyed = written(docs.select(key.alias("row_key"), F.monotonically_increasing_id().alias("number"), F.struct(*names).alias("doc")), "rows")
    gone = removed_lines(keyed.select("row_key", F.col("doc.text").alias("text")), size)
    repeated = keyed.select("row_key", "number").groupBy("row_key").agg(F.min("number").alias("kept"), F.count("*").alias("n")).filter("n > 1").drop("n")
    gone = gone.join(repeated, "row_key", "full")
    # The lines are split below the join, where they are evaluated once and not once for each line.
    joined = keyed.withColumn("split", F.split("doc.text", "\n", -1)).join(gone, "row_key", "left")
    every = F.sequence(F.lit(0), F.size("split") - 1)
    again = (F.col("number") != F.col("kept")) & (F.size("split") >= size)
    out = joined.withColumn("lines", F.when(again, every).otherwise(F.col("lines")))
    stay = F.array_except(every, F.coalesce("lines", F.expr("array()").cast("array<int>")))
    text = F.array_join(F.when(F.col("lines").isNull(), F.col("split")).otherwise(F.transform(stay, lambda i: F.get("split", i))), "\n")
    out = out.select("doc", text.alias("text"), F.greatest(F.size("split"), F.lit(0)).cast("long").alias("n_lines"), F.greatest(F.size("lines"), F.lit(0)).cast("long").alias("n_removed"))
    new = {"text": F.col("text"), "n_chars": F.length("text").cast("long")}
    return out.select(*[new.get(c.lower(), F.col("doc")[c]).alias(c) for c in names], "n_lines", "n_removed")
