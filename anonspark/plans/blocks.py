"""Balanced space partitioning: a tree of median cuts fitted on a sample, cells big enough for every class, and slabs of cells
that are too large for one task."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from anonspark.functions.hashing import order_key

SAMPLE = 1_000_000
BLOCK_ROWS = 10_000
#: Cells whose counts may be looked at on the driver or broadcast; a tree never has more leaves.
MAX_LEAVES = 1 << 16


@dataclass(frozen=True)
class Tree:
    """Median cuts: axis (-1 at a leaf), threshold, children; the leaf's path of 0 and 1 is its name."""

    axis: np.ndarray
    threshold: np.ndarray
    left: np.ndarray
    right: np.ndarray
    path: tuple[str, ...]

    def leaf(self, x: np.ndarray) -> np.ndarray:
        node = np.zeros(len(x), dtype=np.int64)
        while len(open_ := np.flatnonzero(self.axis[node] >= 0)):
            at = node[open_]
            go = x[open_, self.axis[at]] > self.threshold[at]
            node[open_] = np.where(go, self.right[at], self.left[at])
        return node


def fit_tree(points: DataFrame, rows: int, block_rows: int = BLOCK_ROWS, sample: int = SAMPLE, seed: int | str = 0, uneven: float = 0.0) -> Tree:
    """Cut the widest axis at its median until a cell is expected to hold at most ``block_rows`` of ``rows`` records. ``uneven``
    moves each cut from the median by up to so large a share of the records, so that another seed cuts elsewhere."""
    places = np.random.default_rng(list(f"{seed}".encode()))
    share = min(1.0, 1.2 * sample / max(1, rows))
    picked = points.select("id", "vec")
    if share < 1:
        picked = picked.filter(F.pmod(F.xxhash64(F.lit(str(seed)), "id"), F.lit(1 << 30)) < int(share * (1 << 30)))
    data = picked.orderBy(order_key(seed, F.col("id"))).limit(sample).select("vec").toPandas()
    x = np.stack(data.vec.to_list()) if len(data) else np.zeros((0, 1))
    axis, threshold, left, right, path = [], [], [], [], []

    def build(part: np.ndarray, name: str) -> int:
        node = len(axis)
        for a, v in ((axis, -1), (threshold, 0.0), (left, -1), (right, -1), (path, name)):
            a.append(v)
        expected = rows * len(part) / max(1, len(x))
        if expected <= block_rows or len(part) < 8 or len(axis) >= MAX_LEAVES:
            return node
        best = int(part.var(0).argmax())
        cut = float(np.quantile(part[:, best], 0.5 + uneven * places.uniform(-1, 1))) if uneven else float(np.median(part[:, best]))
        low = part[:, best] <= cut
        if low.all() or not low.any():
            below = part[:, best][part[:, best] < cut]
            if not len(below):
                return node
            cut = float(below.max())
            low = part[:, best] <= cut
        axis[node], threshold[node] = best, cut
        left[node] = build(part[low], name + "0")
        right[node] = build(part[~low], name + "1")
        return node

    build(x, "")
    return Tree(np.array(axis), np.array(threshold), np.array(left), np.array(right), tuple(path))


def boxes(tree: Tree, d: int) -> dict[str, tuple[np.ndarray, np.ndarray]]:
    """(low, high) of each leaf by its path: records of a leaf are above low and at most high; infinite where nothing cuts."""
    out, stack = {}, [(0, np.full(d, -np.inf), np.full(d, np.inf))]
    while stack:
        node, low, high = stack.pop()
        a = int(tree.axis[node])
        if a < 0:
            out[tree.path[node]] = (low, high)
            continue
        below, above = high.copy(), low.copy()
        below[a] = above[a] = tree.threshold[node]
        stack += [(int(tree.left[node]), low, below), (int(tree.right[node]), above, high)]
    return out


def assign(points: DataFrame, tree: Tree) -> DataFrame:
    """Adds ``cell``, the leaf's path; the tree is broadcast (at most MAX_LEAVES leaves)."""
    shared = points.sparkSession.sparkContext.broadcast(tree)
    columns = [c for c in points.columns if c != "cell"]
    from pyspark.sql.types import StringType, StructField, StructType

    def run(batches):
        names = np.array(shared.value.path, dtype=object)
        for batch in batches:
            v = batch.column("vec")
            x = v.flatten().to_numpy(zero_copy_only=False).reshape(len(batch), -1) if len(batch) else np.zeros((0, 1))
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in columns), pa.array(names[shared.value.leaf(x)], pa.string())], names=[*columns, "cell"])

    plain = points.select(*columns)
    return plain.mapInArrow(run, StructType([*plain.schema.fields, StructField("cell", StringType())]))


def joined_cells(counts: dict[str, int], k: int) -> dict[str, str]:
    """Of one class the cells that are moved: cell -> the cell that takes its records, so that each cell left has k or more.

    From the leaves up, records of a side that holds fewer than k go to the cell of the other side that lies next to the cut;
    sides that both hold fewer wait together. A cell takes fewer than k records for each cut above it and is never joined whole
    with another that has k."""
    leaves = sorted(counts)
    moved: dict[str, str] = {}

    def below(lo: int, hi: int, depth: int) -> tuple[list[str], list[str]]:
        """(cells of k or more in order, cells that wait) among leaves[lo:hi], which share a path of this length."""
        if hi - lo == 1:
            leaf = leaves[lo]
            return ([leaf], []) if counts[leaf] >= k else ([], [leaf])
        cut = next((i for i in range(lo, hi) if leaves[i][depth : depth + 1] == "1"), hi)
        if cut in (lo, hi):
            return below(lo, hi, depth + 1)
        (full_l, wait_l), (full_r, wait_r) = below(lo, cut, depth + 1), below(cut, hi, depth + 1)
        if full_l and wait_r:
            moved.update(dict.fromkeys(wait_r, full_l[-1]))
            wait_r = []
        elif full_r and wait_l:
            moved.update(dict.fromkeys(wait_l, full_r[0]))
            wait_l = []
        full, wait = full_l + full_r, wait_l + wait_r
        if not full and sum(counts[c] for c in wait) >= k:
            largest = max(wait, key=lambda c: counts[c])
            moved.update({c: largest for c in wait if c != largest})
            return [largest], []
        return full, wait

    _, wait = below(0, len(leaves), 0) if leaves else ([], [])
    moved.update(dict.fromkeys(wait[1:], wait[0] if wait else ""))  # a class of fewer than k records is one cell

    def last(cell: str) -> str:
        while cell in moved:
            cell = moved[cell]
        return cell

    return {c: last(c) for c in moved}


def safe_cells(located: DataFrame, k: int) -> DataFrame:
    """Replaces ``cell`` of the records of a class that are fewer than k in it by a cell beside it that has k. Counts by (label,
    leaf) are few, at most MAX_LEAVES for each class, and what is moved is fewer still."""
    counts = located.groupBy("label", "cell").agg(F.count("*").alias("n"))

    def move(table: pa.Table) -> pa.Table:
        found = joined_cells(dict(zip(table.column("cell").to_pylist(), table.column("n").to_pylist(), strict=True)), k)
        label = table.column("label")
        return pa.table({"_label": pa.array([label[0].as_py()] * len(found), label.type), "_cell": pa.array(list(found), pa.string()), "merged": pa.array(list(found.values()), pa.string())})

    label = dict(located.dtypes)["label"]
    known = counts.groupBy("label").applyInArrow(move, f"_label {label}, _cell string, merged string")
    joined = located.join(known, F.col("label").eqNullSafe(F.col("_label")) & (F.col("cell") == F.col("_cell")), "left")
    return joined.withColumn("cell", F.coalesce("merged", "cell")).drop("merged", "_label", "_cell")


def slabs(located: DataFrame, d: int, most: int, ways: int = 32) -> DataFrame:
    """Cuts each (label, cell) of more than ``most`` records, along its widest axis, at quantiles into slabs of about half as many at
    least, ``ways`` of them at a time, until none is left that can be cut. Only counts, variances and quantiles are aggregated,
    so that a cell is never in one task before it is small enough. Slabs have records enough for any k up to a quarter of
    ``most``; what ties leave smaller is moved by :func:`safe_cells` afterwards."""
    while True:
        axes = [F.var_pop(F.get("vec", i)).alias(f"v{i}") for i in range(d)]
        wide = located.groupBy("label", "cell").agg(F.count("*").alias("n"), *axes).filter((F.col("n") > most) & (F.greatest(*[f"v{i}" for i in range(d)], F.lit(0.0)) > 0))
        axis = F.array_position(F.array(*[f"v{i}" for i in range(d)]), F.greatest(*[f"v{i}" for i in range(d)], F.lit(0.0))).cast("int") - 1
        wide = wide.select(F.col("label").alias("_label"), F.col("cell").alias("_cell"), axis.alias("_axis"), F.least(F.lit(ways), F.ceil(2 * F.col("n") / most)).cast("int").alias("_ways"))
        same = F.col("label").eqNullSafe(F.col("_label")) & (F.col("cell") == F.col("_cell"))
        at = F.array(*[F.lit((i + 1) / ways) for i in range(ways - 1)])
        cuts = located.join(wide, same).groupBy("_label", "_cell", "_axis", "_ways").agg(F.percentile_approx(F.get("vec", F.col("_axis")), at, 10_000).alias("_all"))
        few = F.transform(F.sequence(F.lit(1), F.col("_ways") - 1), lambda i: F.get("_all", F.least(F.lit(ways - 2), F.floor(i * ways / F.col("_ways")).cast("int") - 1)))
        cuts = cuts.select("_label", "_cell", "_axis", F.array_distinct(few).alias("_cuts")).persist()
        if cuts.isEmpty():
            cuts.unpersist()
            return located
        value = F.get("vec", F.col("_axis"))
        place = F.size(F.filter("_cuts", lambda c: c < value))
        # Names of one length sort as the slabs lie.
        bits = F.lpad(F.bin(place.cast("long")), max(1, (ways - 1).bit_length()), "0")
        cut = located.join(cuts, same, "left").withColumn("cell", F.when(F.col("_cell").isNull(), F.col("cell")).otherwise(F.concat("cell", bits)))
        before, located = located, cut.drop("_label", "_cell", "_axis", "_cuts").checkpoint()
        more = located.select("label", "cell").distinct().count() > before.select("label", "cell").distinct().count()
        cuts.unpersist()
        if not more:
            return located
