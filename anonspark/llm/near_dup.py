"""MinHash near-duplicate classes: min-max signatures, banding, exact confirmation, connected components.

Each of 110 permutations gives both its minimum and its maximum, so 220 signature values cost 110 hash evaluations a
shingle. 44 bands of 5 values find a pair of similarity 0.75 but for a chance of 7e-6. A bucket is never expanded into
its pairs: first each member is compared with the bucket's smallest member, then only pairs of members that are still
in different components.

Defined results: null or empty text, or text without words, has no shingles, links with nothing and keeps itself; rows
that repeat a doc_id share one result by the smallest id as any other row; a null doc_id never links and is returned
as its own row; extra columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from anonspark.llm.common import _MULT, constants, mix, slices, text_bytes, words_of, written

WORDS = 5
BANDS, ROWS = 44, 5
PERMUTATIONS = BANDS * ROWS // 2
#: 64-bit words of a set's parity sketch.
PARITY = 16
#: Links have 100 * intersection >= SHARE * union.
SHARE = 75
#: Ids that may be broadcast to pick candidate texts (8 bytes each); more are joined by a shuffle.
BROADCAST_IDS = 1_000_000


def shingle_sets(texts: list[bytes], words: int = WORDS) -> list[np.ndarray]:
    """Sorted distinct 64-bit shingle hashes of each text; a text with fewer words has its whole sequence as one."""
    with np.errstate(over="ignore"):
        word, count = words_of(texts)
        ends = np.cumsum(count)
        rolled = np.zeros(max(0, len(word) - words + 1), dtype=np.uint64)
        factor = constants(words, 23) | np.uint64(1)
        for j in range(words):
            rolled += word[j : j + len(rolled)] * factor[j]
        rolled = mix(rolled)
        out = []
        for end, n in zip(ends.tolist(), count.tolist(), strict=True):
            if n >= words:
                out.append(np.unique(rolled[end - n : end - words + 1]))
            elif n:
                out.append(mix(np.array([(word[end - n : end] * factor[:n]).sum() + np.uint64(n) * _MULT], dtype=np.uint64)))
            else:
                out.append(np.empty(0, dtype=np.uint64))
        return out


def signatures(sets: list[np.ndarray], permutations: int = PERMUTATIONS) -> np.ndarray:
    """Minimum and maximum of each set under each permutation: shape (sets, 2 * permutations). Sets must not be empty."""
    with np.errstate(over="ignore"):
        flat = np.concatenate(sets)
        starts = np.concatenate(([0], np.cumsum([len(s) for s in sets])[:-1])).astype(np.int64)
        a, b = constants(permutations, 41) | np.uint64(1), constants(permutations, 43)
        out = np.empty((len(sets), 2 * permutations), dtype=np.uint64)
        for p in range(permutations):
            x = (flat ^ b[p]) * a[p]
            x ^= x >> np.uint64(32)
            x *= a[p]
            out[:, p] = np.minimum.reduceat(x, starts)
            out[:, permutations + p] = np.maximum.reduceat(x, starts)
        return out


def band_keys(signature: np.ndarray, bands: int = BANDS, rows: int = ROWS) -> np.ndarray:
    """One 64-bit key for each band; a band holds minima only or maxima only, so its values are of distinct permutations."""
    with np.errstate(over="ignore"):
        parts = signature.reshape(len(signature), bands, rows)
        key = np.zeros(parts.shape[:2], dtype=np.uint64) + constants(bands, 47)[None, :]
        for j in range(rows):
            key = mix(key * _MULT + parts[:, :, j])
        return key


def parity(shingles: np.ndarray) -> np.ndarray:
    """Odd sketch: each of 64 * PARITY bits is the parity of how many shingles fall on it. Two sketches differ in at most as many
    bits as the sets differ in shingles, which refutes most pairs that are not similar enough without reading the sets."""
    bits = np.bincount((mix(shingles + np.uint64(77)) >> np.uint64(64 - (64 * PARITY - 1).bit_length())).astype(np.int64), minlength=64 * PARITY) & 1
    return np.packbits(bits.astype(np.uint8), bitorder="little").view(np.int64)


def _sketch_batches(bands: int, rows: int):
    def run(batches):
        with np.errstate(over="ignore"):
            for batch in batches:
                texts, ids = text_bytes(batch.column("text")), batch.column("doc_id")
                for lo, hi in slices(texts):
                    sets = shingle_sets(texts[lo:hi])
                    full = [i for i, s in enumerate(sets) if len(s)]
                    keys = iter(band_keys(signatures([sets[i] for i in full], bands * rows // 2), bands, rows).view(np.int64)) if full else iter(())
                    n = [len(s) for s in sets]
                    yield pa.RecordBatch.from_arrays(
                        [
                            ids.slice(lo, hi - lo),
                            pa.array(n, pa.int64()),
                            pa.array(np.array([mix(s ^ _MULT).sum(dtype=np.uint64) for s in sets], dtype=np.uint64).view(np.int64)),
                            pa.array(np.array([mix(s + _MULT).sum(dtype=np.uint64) for s in sets], dtype=np.uint64).view(np.int64)),
                            pa.array([parity(s) for s in sets], pa.list_(pa.int64())),
                            pa.array([next(keys) if k else None for k in n], pa.list_(pa.int64())),
                        ],
                        names=["doc_id", "n_shingles", "digest_a", "digest_b", "parity", "bands"],
                    )

    return run


def sketches(docs: DataFrame, bands: int = BANDS, rows: int = ROWS) -> DataFrame:
    """doc_id, size of the shingle set, its 128-bit digest, its parity sketch and band keys: nothing of the text."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(
        _sketch_batches(bands, rows), "doc_id long, n_shingles long, digest_a long, digest_b long, parity array<long>, bands array<long>"
    )


def _set_batches(batches):
    for batch in batches:
        texts, ids = text_bytes(batch.column("text")), batch.column("doc_id")
        for lo, hi in slices(texts):
            yield pa.RecordBatch.from_arrays([ids.slice(lo, hi - lo), pa.array([s.tobytes() for s in shingle_sets(texts[lo:hi])], pa.binary())], names=["doc_id", "shingles"])


def _common_batches(batches):
    """Keeps the pairs whose full sets are similar enough."""
    for batch in batches:
        keep = []
        for x, y in zip(batch.column("set_a"), batch.column("set_b"), strict=True):
            x, y = np.frombuffer(x.as_buffer(), dtype=np.uint64), np.frombuffer(y.as_buffer(), dtype=np.uint64)
            both = np.intersect1d(x, y, assume_unique=True).size
            keep.append(100 * both >= SHARE * (len(x) + len(y) - both))
        yield batch.select(["a", "b"]).filter(pa.array(keep, pa.bool_()))


def confirmed(docs: DataFrame, pairs: DataFrame) -> DataFrame:
    """The pairs (a, b) of ``pairs`` whose full shingle sets are similar enough. Only texts named in a pair are read into sets."""
    ids = pairs.select(F.explode(F.array("a", "b")).alias("doc_id")).distinct()
    if ids.count() <= BROADCAST_IDS:
        ids = F.broadcast(ids)
    sets = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(ids, "doc_id", "left_semi").mapInArrow(_set_batches, "doc_id long, shingles binary")
    with_b = pairs.join(sets.select(F.col("doc_id").alias("b"), F.col("shingles").alias("set_b")), "b")
    return with_b.join(sets.select(F.col("doc_id").alias("a"), F.col("shingles").alias("set_a")), "a").select("a", "b", "set_a", "set_b").mapInArrow(_common_batches, "a long, b long")


def components(edges: DataFrame) -> DataFrame:
    """(id, component): the smallest id reachable over the undirected edges (a, b). Labels spread along edges and are
    then followed one step further each round, so long chains need few rounds."""
    both = written(edges.select("a", "b").union(edges.select("b", "a")).distinct(), "edges")
    labels = written(both.groupBy(F.col("a").alias("id")).agg(F.min(F.least("a", "b")).alias("component")), "labels")
    while True:
        near = both.join(labels.select(F.col("id").alias("b"), "component"), "b").groupBy(F.col("a").alias("id")).agg(F.min("component").alias("near"))
        step = labels.join(near, "id").select("id", F.col("component").alias("old"), F.least("component", "near").alias("component"))
        jump = labels.select(F.col("id").alias("component"), F.col("component").alias("further"))
        following = written(step.join(jump, "component").select("id", "old", F.least("component", "further").alias("component")), "labels")
        if following.filter("old <> component").isEmpty():
            return following.select("id", "component")
        labels = following.select("id", "component")


def near_duplicates(spark: SparkSession, docs: DataFrame, bands: int = BANDS, rows: int = ROWS) -> DataFrame:
    """doc_id, n_shingles, component_id (smallest doc_id reachable over links of at least SHARE percent), kept."""
    sketch = written(sketches(docs, bands, rows), "sketches")
    same = ["n_shingles", "digest_a", "digest_b"]
    # Aggregates are written before they are joined: both sides of a join are then dealt by its key alone, and hot keys can be split.
    classes = written(sketch.filter("n_shingles > 0 and doc_id is not null").groupBy(*same).agg(F.min("doc_id").alias("first_id")), "classes")
    member = written(sketch.select("doc_id", *same).join(classes, same, "left").select("doc_id", "n_shingles", "first_id"), "members")
    # Equal sets are one class; only its first document goes on. A doc_id on several different texts stands for each of them.
    banded = written(
        sketch.join(classes.withColumnRenamed("first_id", "doc_id"), [*same, "doc_id"], "left_semi").dropDuplicates([*same, "doc_id"]).select("doc_id", F.col("n_shingles").alias("n"), F.explode("bands").alias("key")),
        "bands",
    )
    shared = written(banded.groupBy("key").agg(F.min("doc_id").alias("hub"), F.count("*").alias("m")).filter("m > 1").select("key", "hub"), "hubs")
    stars = written(banded.join(shared, "key").filter("doc_id <> hub").select(F.col("hub").alias("a"), F.col("doc_id").alias("b")).distinct(), "stars")
    links = written(confirmed(docs, stars), "links")
    first = components(links)
    # Members of a bucket that still are in different components: each such pair is compared, once.
    labelled = banded.join(first.withColumnRenamed("id", "doc_id"), "doc_id", "left").select("key", "doc_id", "n", F.coalesce("component", "doc_id").alias("component"))
    labelled = written(labelled.join(shared.select("key"), "key", "left_semi"), "labelled")
    sizes = written(labelled.groupBy("key", "component").agg(F.count("*").alias("m")), "sizes")
    # The bucket's largest component is met by the others; its own members are not compared with each other.
    split = sizes.groupBy("key").agg(F.max_by("component", F.struct("m", "component")).alias("main"), F.count("*").alias("c")).filter("c > 1").select("key", "main")
    # A doc_id on several texts of one size has a row for each sketch: a pair is refuted only if all of them refute it.
    bits = sketch.select("doc_id", F.col("n_shingles").alias("n"), "parity").distinct()
    open_ = labelled.join(written(split, "split"), "key").join(bits, ["doc_id", "n"])
    open_ = written(open_.select("key", "doc_id", "n", "component", "main", *[F.get("parity", i).alias(f"p{i}") for i in range(PARITY)]), "open")
    rename = lambda df, side: df.select("key", *[F.col(c).alias(f"{c}_{side}") for c in df.columns if c != "key"])
    x, y = rename(open_.filter("component <> main"), "x"), rename(open_, "y")
    differ = sum((F.bit_count(F.col(f"p{i}_x").bitwiseXOR(F.col(f"p{i}_y"))) for i in range(PARITY)), F.lit(0))
    both = F.col("n_x") + F.col("n_y")
    rest = (
        x.join(y, "key")
        .filter((F.col("component_x") != F.col("component_y")) & ((F.col("component_y") == F.col("main_y")) | (F.col("doc_id_x") < F.col("doc_id_y"))))
        .filter(100 * F.least("n_x", "n_y") >= SHARE * F.greatest("n_x", "n_y"))
        # Similar enough sets have at least SHARE / (100 + SHARE) of both sizes in common, so differ in no more than the remainder.
        .filter(differ <= both - 2 * F.ceil(SHARE * both / (100 + SHARE)))
        .select(F.least("doc_id_x", "doc_id_y").alias("a"), F.greatest("doc_id_x", "doc_id_y").alias("b"))
        .distinct()
    )
    rest = written(rest.join(stars.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")), ["a", "b"], "left_anti"), "rest")
    more = written(confirmed(docs, rest), "links")
    final = first if more.isEmpty() else components(links.union(more))
    found = member.join(final.withColumnRenamed("id", "first_id"), "first_id", "left")
    return found.select(
        "doc_id",
        "n_shingles",
        F.coalesce("component", "first_id", "doc_id").alias("component_id"),
        F.coalesce(F.col("doc_id") == F.coalesce("component", "first_id", "doc_id"), F.lit(True)).alias("kept"),
    )
