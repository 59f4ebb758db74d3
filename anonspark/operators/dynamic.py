"""Groups kept up to date as records arrive, from their moments alone.

``sequential`` replays each cell's arrivals in order, exactly one at a time. ``microbatch`` sends a whole batch to the
nearest centroids as they stand, adds moments, and halves until every group is below 2k. Order inside a cell is the
order given; cells don't see each other, which is the method's price for running in parallel. Arrivals of a class and cell
without groups start some once they are k; until then they wait, or the small policy holds for them.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from anonspark.operators import kernels, moments, static

#: Parts that the arrivals of one cell are dealt to.
SALTS = 16
GROUP_SHAPE = "group_id string, cell string, label string, n long, fs array<double>, sc array<double>"


def start_cell(rows: np.ndarray, k: int, split: str = "corrected", init: int | None = None) -> tuple[kernels.Cell, int]:
    """A cell from its first arrivals: static groups of the first ``init`` rows (the first k if none is given). Returns the cell and
    how many rows it took; none if there are fewer than k."""
    d = rows.shape[1] if rows.ndim == 2 and len(rows) else 0
    cell = kernels.Cell(d, k, split)
    init = max(k, init or k)
    if len(rows) < min(init, k):
        return cell, 0
    take = min(init, len(rows))
    g = kernels.form_groups(rows[:take], k, np.arange(take))
    for i in range(g.max() + 1):
        n, fs, sc = kernels.moments(rows[:take][g == i])
        cell.add(f"r{i}", n, fs, sc)
        if n >= 2 * k:
            raise AssertionError("static groups hold fewer than 2k rows")
    return cell, take


def absorb(arrivals: DataFrame, k: int, order_by: tuple[str, ...], groups: DataFrame | None = None, init: int | None = None, split: str = "corrected", small: str = "error") -> DataFrame:
    """Sequential replay: groups after all arrivals. ``arrivals`` has vec, label, cell (or none) and the order columns;
    ``groups`` are the ones to start from, else each cell starts from its first arrivals. The policy ``small`` holds for classes,
    and for cells without groups, of fewer than k arrivals; cells are not pooled but raise."""
    if "cell" not in arrivals.columns:
        arrivals = arrivals.withColumn("cell", F.lit(""))
    if groups is None:
        arrivals = static.check_sizes(arrivals, k, small)
    _, ready, waiting = parted(arrivals, groups, k)
    few = waiting.select("label", "cell").distinct().limit(20).collect()
    if few and small != "suppress":
        raise static.TooFewRecords(f"cells with fewer than {k} records: {sorted((str(r.label), str(r.cell)) for r in few)}")
    if few:
        arrivals = ready if groups is None else _of_cells(arrivals, waiting, "left_anti")
    return _replayed(arrivals, k, order_by, groups, init, split)


def _of_cells(points: DataFrame, cells: DataFrame, how: str) -> DataFrame:
    """Points whose class and cell are (left_semi) or aren't (left_anti) those of ``cells``."""
    c = cells.select(F.col("label").alias("_l"), F.col("cell").alias("_c")).distinct()
    return points.join(c, points.label.eqNullSafe(c["_l"]) & points.cell.eqNullSafe(c["_c"]), how)


def parted(arrivals: DataFrame, groups: DataFrame | None, k: int) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Arrivals whose class and cell have groups, those that are k or more without, and fewer than k."""
    known, new = (arrivals.limit(0), arrivals) if groups is None else (_of_cells(arrivals, groups, "left_semi"), _of_cells(arrivals, groups, "left_anti"))
    sizes = new.groupBy("label", "cell").agg(F.count("*").alias("n"))
    low = sizes.filter(F.col("n") < k)
    return known, _of_cells(new, low, "left_anti"), _of_cells(new, low, "left_semi")


def _replayed(arrivals: DataFrame, k: int, order_by: tuple[str, ...], groups: DataFrame | None, init: int | None, split: str) -> DataFrame:
    rows = arrivals.select("label", "cell", "vec", *order_by)

    def replay(key: tuple, old: pa.Table | None, new: pa.Table) -> pa.Table:
        label, name = (v.as_py() for v in key)
        if len(new):
            in_order = pc.sort_indices(new.select(order_by), [(c, "ascending") for c in order_by])
            d = pc.list_value_length(new.column("vec"))[0].as_py()
            x = pc.list_flatten(new.column("vec")).to_numpy().reshape(len(new), d)[in_order.to_numpy()]
        else:
            x = np.zeros((0, 1))
        if old is not None and len(old):
            cell, took = kernels.Cell(len(old.column("fs")[0]), k, split), 0
            for r in old.sort_by("group_id").to_pylist():
                cell.add(r["group_id"].rsplit("/", 1)[1], r["n"], np.array(r["fs"]), np.array(r["sc"]))
        else:
            cell, took = start_cell(x, k, split, init)
        cell.absorb_all(x[took:])
        found = list(cell.rows())
        arrays = [pa.array([r[i].tolist() for r in found], pa.list_(pa.float64())) for i in (2, 3)]
        return pa.table([pa.array([f"{label}/{name}/{r[0]}" for r in found], pa.string()), pa.array([name] * len(found), pa.string()), pa.array([label] * len(found), pa.string()), pa.array([r[1] for r in found], pa.int64()), *arrays], names=["group_id", "cell", "label", "n", "fs", "sc"])

    if groups is None:
        return rows.groupBy("label", "cell").applyInArrow(lambda key, new: replay(key, None, new), GROUP_SHAPE)

    def both(key: tuple, old: pa.Table, new: pa.Table) -> pa.Table:
        return replay(key, old, new)

    return groups.groupBy("label", "cell").cogroup(rows.groupBy("label", "cell")).applyInArrow(both, GROUP_SHAPE)


def split_until_small(groups: DataFrame, k: int) -> DataFrame:
    """Halves every group of 2k or more, and the halves, until none is left; in its row's task."""

    def run(frames):
        for frame in frames:
            out = []
            for r in frame.itertuples():
                todo = [(r.group_id, int(r.n), np.array(r.fs), np.array(r.sc))]
                while todo:
                    name, n, fs, sc = todo.pop()
                    if n < 2 * k:
                        out.append({"group_id": name, "cell": r.cell, "label": r.label, "n": n, "fs": fs, "sc": sc})
                    else:
                        todo += [(f"{name}.{i}", *part) for i, part in enumerate(kernels.halve(n, fs, sc, n // 2))]
            yield pd.DataFrame(out, columns=["group_id", "cell", "label", "n", "fs", "sc"])

    return groups.select("group_id", "cell", "label", "n", "fs", "sc").mapInPandas(run, GROUP_SHAPE)


def nearest_centroid(points: DataFrame, groups: DataFrame, d: int) -> DataFrame:
    """id, label, cell, group_id, vec: within the class and cell. One row a point, whether or not ids are repeated; points of a class and
    cell without groups have none. Points of a cell are salted and its groups, which are few beside them, go to each salt; there a
    point meets those that can be its nearest."""
    point = ["id", "label", "cell", "vec"]
    types = dict(points.dtypes)
    left = points.select(*point, F.pmod(F.xxhash64("id"), F.lit(SALTS)).cast("int").alias("salt"))
    right = groups.select("label", "cell", "group_id", moments.mean("fs", "n").alias("centroid")).withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))

    def meet(a: pa.Table, b: pa.Table) -> pa.Table:
        if not len(b) or not len(a):
            return pa.table({"id": a.column("id").slice(0, 0), "label": a.column("label").slice(0, 0), "cell": a.column("cell").slice(0, 0), "group_id": pa.array([], pa.string()), "vec": a.column("vec").slice(0, 0)})
        b = b.sort_by("group_id").combine_chunks()  # of equally near ones the smaller id
        names = b.column("group_id").to_numpy()
        c = pc.list_flatten(b.column("centroid")).to_numpy().reshape(len(b), d)
        x = pc.list_flatten(a.column("vec")).to_numpy().reshape(len(a), d)
        index, _ = kernels.nearest_rows(c, x, 1)
        return pa.table({"id": a.column("id"), "label": a.column("label"), "cell": a.column("cell"), "group_id": pa.array(names[index[:, 0]].tolist(), pa.string()), "vec": a.column("vec")})

    keys = ["label", "cell", "salt"]
    return left.groupBy(*keys).cogroup(right.groupBy(*keys)).applyInArrow(meet, f"id {types['id']}, label {types['label']}, cell string, group_id string, vec array<double>")


def absorb_waiting(groups: DataFrame | None, arrivals: DataFrame, k: int, d: int, order_by: tuple[str, ...] = ("id",)) -> tuple[DataFrame, DataFrame]:
    """(groups, pending) after a micro-batch: nearest centroids as they stand, one sum of moments, then halving. A class and cell
    without groups starts with its first k or more arrivals, in order; fewer are pending, to be given again with the next batch."""
    if "cell" not in arrivals.columns:
        arrivals = arrivals.withColumn("cell", F.lit(""))
    known, ready, pending = parted(arrivals.select(*dict.fromkeys(["id", "label", "cell", "vec", *order_by])), groups, k)
    keys = ["group_id", "cell", "label"]
    started = _replayed(ready, k, order_by, None, None, "corrected").select(*keys, "n", "fs", "sc")
    if groups is None:
        return started, pending
    added = moments.group_moments(nearest_centroid(known, groups, d), keys, d)
    whole = moments.merge(groups.select(*keys, "n", "fs", "sc").unionByName(added.select(*keys, "n", "fs", "sc")), keys, d)
    return split_until_small(whole, k).unionByName(started), pending


def absorb_batch(groups: DataFrame, arrivals: DataFrame, k: int, d: int) -> DataFrame:
    """Groups after one micro-batch that leaves nothing pending; else it raises."""
    now, pending = absorb_waiting(groups, arrivals, k, d)
    few = pending.select("label", "cell").distinct().limit(20).collect()
    if few:
        raise static.TooFewRecords(f"cells without groups and with fewer than {k} records: {sorted((str(r.label), str(r.cell)) for r in few)}")
    return now
