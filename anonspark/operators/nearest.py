"""Nearest-neighbour classification and regression, run unchanged on original or synthetic rows."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from anonspark.functions.packed import squared_distance
from anonspark.operators import kernels, moments
from anonspark.plans import blocks

#: Test rows that may be broadcast; more are dealt to the cells of a tree, as the training rows are.
BLOCK_TEST = 20_000
#: Rows that meet as one matrix.
TILE = 2_048


def _rows(table, column: str = "vec") -> np.ndarray:
    v = table.column(column)
    v = v.combine_chunks() if isinstance(v, pa.ChunkedArray) else v
    return v.flatten().to_numpy(zero_copy_only=False).reshape(len(table), -1) if len(table) else np.empty((0, 0))


def _tie(digits: int | None) -> float:
    """How far apart two distances of one tie may be."""
    return 0.0 if digits is None else 10.0**-digits


class _Best:
    """The k nearest training rows so far of some test rows; ties, of distances equal to so many ``digits``, by id."""

    def __init__(self, ids: list, t: np.ndarray, k: int, digits: int | None = None):
        self.ids, self.t, self.k, self.digits, self.square = ids, t, k, digits, (t**2).sum(1)
        self.kept: list[list[tuple]] = [[] for _ in ids]

    def meet(self, x: np.ndarray, name: list, label: list, target: list) -> None:
        if not len(x):
            return
        size, m = (x**2).sum(1), min(self.k, len(x))
        order = (lambda r: (r[0], r[1])) if self.digits is None else (lambda r: (np.rint(r[0] * 10.0**self.digits), r[1]))
        for lo in range(0, len(self.t), TILE):
            t, square = self.t[lo : lo + TILE], self.square[lo : lo + TILE]
            rough = square[:, None] + size[None, :] - 2 * t @ x.T
            cut = np.partition(rough, m - 1, axis=1)[:, m - 1]
            slack = 1e-9 * (square + size.max()) + 1e-12 + _tie(self.digits)
            for i in range(len(t)):
                # The rough distances only choose whom to measure exactly.
                near = np.flatnonzero(rough[i] <= cut[i] + slack[i])
                exact = ((x[near] - t[i]) ** 2).sum(1)
                self.kept[lo + i] = sorted([*self.kept[lo + i], *((float(e), name[j], label[j], target[j]) for e, j in zip(exact, near, strict=True))], key=order)[: self.k]

    def columns(self, shape) -> list[pa.Array]:
        from pyspark.sql.pandas.types import to_arrow_type

        rows = [(self.ids[i], r[1], r[2], r[3], r[0]) for i, list_ in enumerate(self.kept) for r in list_]
        return [pa.array([r[c] for r in rows], to_arrow_type(f.dataType)) for c, f in enumerate(shape.fields)]


def neighbours(train: DataFrame, test: DataFrame, k: int = 1, digits: int | None = None) -> DataFrame:
    """test_id, id, label, target, dist, rank: the k nearest training rows; ties by id. Distances that are equal to so many ``digits``
    are ties.

    Test rows of a checked number are broadcast to the training partitions; each keeps its own k best for each test row, so that
    the shuffle carries k rows a test row and partition, not all pairs. More go by :func:`neighbours_by_cell`."""
    from pyspark.sql.types import StructType

    train = train.select("id", "vec", F.col("label").cast("string").alias("label"), F.col("target").cast("double").alias("target"))
    test = test.select(F.col("id").alias("test_id"), "vec")
    shape = StructType.fromDDL(f"test_id {dict(test.dtypes)['test_id']}, id {dict(train.dtypes)['id']}, label string, target double, dist double")
    part = test.limit(BLOCK_TEST + 1).toPandas()
    if len(part) > BLOCK_TEST:
        found = neighbours_by_cell(train, test, k, shape, digits=digits)
    elif not len(part):
        found = train.sparkSession.createDataFrame([], shape)
    else:
        shared = train.sparkSession.sparkContext.broadcast((part.test_id.tolist(), np.stack(part.vec.to_list()).astype(float)))

        def best(batches):
            kept = _Best(*shared.value, k, digits)
            for batch in batches:
                kept.meet(_rows(batch), *(batch.column(c).to_pylist() for c in ("id", "label", "target")))
            yield pa.RecordBatch.from_arrays(kept.columns(shape), names=shape.names)

        found = train.mapInArrow(best, shape)
    order = Window.partitionBy("test_id").orderBy("dist" if digits is None else F.rint(F.col("dist") * 10.0**digits), "id")
    return found.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= k)


def neighbours_by_cell(train: DataFrame, test: DataFrame, k: int, shape, block_rows: int = blocks.BLOCK_ROWS, digits: int | None = None) -> DataFrame:
    """Each test row's k best of every cell that can hold one of its k nearest. Both tables are dealt to the cells of a tree: a test
    row meets its own cell first, whose k-th distance bounds the search, then the cells whose box of training rows lies within.
    What is broadcast is the boxes, at most MAX_LEAVES of them."""
    spark = train.sparkSession
    tree = blocks.fit_tree(train, train.count(), block_rows)
    there, here = blocks.assign(train, tree), blocks.assign(test, tree)
    first = there.select("vec").first()
    if first is None:
        return spark.createDataFrame([], shape)
    d = len(first[0])
    box = there.groupBy("cell").agg(*[f(F.get("vec", i)).alias(f"{n}{i}") for i in range(d) for n, f in (("a", F.min), ("b", F.max))]).collect()
    shared = spark.sparkContext.broadcast(([r.cell for r in box], np.array([[r[f"a{i}"] for i in range(d)] for r in box]), np.array([[r[f"b{i}"] for i in range(d)] for r in box])))

    def meet(left: pa.Table, right: pa.Table) -> pa.Table:
        if not len(left) or not len(right):
            return pa.table({"test_id": left.column("test_id").slice(0, 0), **{c: right.column(c).slice(0, 0) for c in ("id", "label", "target")}, "dist": pa.array([], pa.float64())})
        right = right.sort_by("id").combine_chunks()  # of equally near ones the smaller id
        index, far = kernels.nearest_rows(_rows(right), _rows(left.combine_chunks()), k, digits)
        near = right.select(["id", "label", "target"]).take(pa.array(index.ravel()))
        row = np.repeat(np.arange(len(left)), index.shape[1])
        return pa.table([left.column("test_id").take(pa.array(row)), *near.columns, pa.array(far.ravel())], names=shape.names)

    def further(batches):
        names, low, high = shared.value
        for batch in batches:
            x, own = _rows(batch), batch.column("cell").to_pylist()
            reach = np.array([np.inf if r is None else r for r in batch.column("reach").to_pylist()])
            row, cell = [], []
            for lo in range(0, len(x), 256):
                gap = np.zeros((len(x[lo : lo + 256]), len(names)))
                for i in range(d):
                    v = x[lo : lo + 256, i, None]
                    gap += np.maximum(np.maximum(low[None, :, i] - v, v - high[None, :, i]), 0) ** 2
                for i, j in zip(*np.nonzero(gap <= reach[lo : lo + 256, None] * (1 + 1e-9) + 1e-12 + _tie(digits)), strict=True):
                    if names[j] != own[lo + i]:
                        row.append(lo + int(i))
                        cell.append(names[j])
            yield pa.RecordBatch.from_arrays([batch.column("test_id").take(pa.array(row, pa.int64())), batch.column("vec").take(pa.array(row, pa.int64())), pa.array(cell, pa.string())], names=["test_id", "vec", "cell"])

    near = here.groupBy("cell").cogroup(there.groupBy("cell")).applyInArrow(meet, shape)
    reach = near.groupBy("test_id").agg(F.when(F.count("*") >= k, F.max("dist")).alias("reach"))
    types = dict(here.dtypes)
    wider = here.join(reach, "test_id", "left").select("test_id", "vec", "cell", "reach").mapInArrow(further, f"test_id {types['test_id']}, vec array<double>, cell string")
    return near.unionAll(wider.groupBy("cell").cogroup(there.groupBy("cell")).applyInArrow(meet, shape))


def neighbours_sql(train: DataFrame, test: DataFrame, k: int = 1, digits: int | None = None) -> DataFrame:
    """The same as a plain plan, for small test sets: broadcast test rows, all distances, a ranked window. Distances that are equal
    to so many ``digits`` are ties."""
    t = F.broadcast(test.select(F.col("id").alias("test_id"), F.col("vec").alias("test_vec")))
    pairs = train.select("id", "vec", "label", "target").crossJoin(t).withColumn("dist", squared_distance(F.col("vec"), F.col("test_vec")))
    order = Window.partitionBy("test_id").orderBy("dist" if digits is None else F.rint(F.col("dist") * 10.0**digits), "id")
    return pairs.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= k).select("test_id", "id", "label", "target", "dist", "rank")


def vote(near: DataFrame) -> DataFrame:
    """test_id, predicted: the commonest label; of equals the one with the nearer neighbour, then the smaller label."""
    counts = near.groupBy("test_id", "label").agg(F.count("*").alias("n"), F.min("dist").alias("first"))
    return counts.groupBy("test_id").agg(F.min_by("label", F.struct(-F.col("n"), "first", "label")).alias("predicted"))


def classify(train: DataFrame, test: DataFrame, k: int = 1) -> DataFrame:
    return vote(neighbours(train, test, k))


def regress(train: DataFrame, test: DataFrame, k: int = 1) -> DataFrame:
    """test_id, predicted: mean target of the nearest."""
    return neighbours(train, test, k).groupBy("test_id").agg(F.avg("target").alias("predicted"))


def pruned(train: DataFrame, groups: DataFrame, test: DataFrame, d: int) -> DataFrame:
    """test_id, id, label, dist of the nearest synthetic row, reading only groups that can hold it: every synthetic row of a
    group is within sqrt(3 trace C) of its centroid. ``train`` has group_id. Exact. The test rows are broadcast; more than
    BLOCK_TEST of them go by cells, whose boxes prune as the balls do."""
    if test.limit(BLOCK_TEST + 1).count() > BLOCK_TEST:
        return neighbours(train.withColumn("target", F.lit(None).cast("double")), test).select("test_id", "id", "label", "dist")
    trace = sum((F.greatest(moments.entry(i, i, d), F.lit(0.0)) for i in range(d)), F.lit(0.0))
    balls = groups.select("group_id", moments.mean("fs", "n").alias("centroid"), (F.sqrt(3 * trace) * (1 + 1e-9) + 1e-9).alias("radius"))
    t = F.broadcast(test.select(F.col("id").alias("test_id"), F.col("vec").alias("test_vec")))
    far = balls.crossJoin(t).withColumn("gap", F.sqrt(squared_distance(F.col("centroid"), F.col("test_vec"))))
    reach = far.groupBy("test_id").agg(F.min(F.col("gap") + F.col("radius")).alias("reach"))
    open_ = far.join(reach, "test_id").filter(F.col("gap") - F.col("radius") <= F.col("reach")).select("test_id", "test_vec", "group_id")
    pairs = train.select("id", "vec", "label", "group_id").join(open_, "group_id").withColumn("dist", squared_distance(F.col("vec"), F.col("test_vec")))
    order = Window.partitionBy("test_id").orderBy("dist", "id")
    return pairs.withColumn("rank", F.row_number().over(order)).filter("rank = 1").select("test_id", "id", "label", "dist")
