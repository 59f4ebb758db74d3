"""Groups maintained over Structured Streaming: keyed state per (label, cell), upserts out.

State holds group moments only, and the raw rows of a cell that has seen fewer than k arrivals; those are never emitted,
so the checkpoint folder needs the access rules of the raw data. Arrival order is batch order, and inside a batch the
order columns. Each upsert has a version; a replaced group is emitted once more with alive = false.
"""

from __future__ import annotations

import pickle
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from anonspark.operators import dynamic, kernels, moments

OUT = "group_id string, cell string, label string, n long, fs array<double>, sc array<double>, version long, alive boolean"


def _step(k: int, order_by: tuple[str, ...], init: int | None, split: str):
    def run(key, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        label, name = key
        blob = pickle.loads(bytes(state.get[0])) if state.exists else {"cell": None, "buffer": [], "version": 0}
        new = pd.concat(list(frames), ignore_index=True).sort_values(list(order_by), kind="stable")
        rows = [np.array(v, dtype=float) for v in new.vec]
        before: dict[str, int] = {}
        cell = None
        if blob["cell"] is not None:  # plain values in the state, so that it outlives changes of the code
            cell = kernels.Cell(blob["d"], k, split)
            for row in blob["cell"]:
                cell.add(*row)
        if cell is None:
            rows = [*blob["buffer"], *rows]
            cell, took = dynamic.start_cell(np.stack(rows), k, split, init) if len(rows) >= max(k, init or k) else (None, 0)
            blob["buffer"], rows = ([], rows[took:]) if cell is not None else (rows, [])
        else:
            before = {p: n for p, n, _, _ in cell.rows()}
        if cell is not None:
            cell.absorb_all(np.array(rows).reshape(len(rows), cell.d))
        blob["version"] += 1
        blob["cell"], blob["d"] = (None, 0) if cell is None else (list(cell.rows()), cell.d)
        state.update((pickle.dumps(blob),))
        if cell is None:
            return
        now = list(cell.rows())
        out = [(f"{label}/{name}/{p}", name, label, n, fs, sc, blob["version"], True) for p, n, fs, sc in now if before.get(p) != n]
        gone = set(before) - {p for p, *_ in now}
        out += [(f"{label}/{name}/{p}", name, label, 0, None, None, blob["version"], False) for p in sorted(gone)]
        yield pd.DataFrame(out, columns=["group_id", "cell", "label", "n", "fs", "sc", "version", "alive"])

    return run


def maintain(arrivals: DataFrame, k: int, order_by: tuple[str, ...] = ("ts", "id"), init: int | None = None, split: str = "corrected") -> DataFrame:
    """Upserts of groups from a streaming DataFrame with label, cell (or none), vec and the order columns."""
    if "cell" not in arrivals.columns:
        arrivals = arrivals.withColumn("cell", F.lit(""))
    rows = arrivals.select("label", "cell", "vec", *order_by)
    return rows.groupBy("label", "cell").applyInPandasWithState(_step(k, order_by, init, split), OUT, "blob binary", "update", "NoTimeout")


def prepare(arrivals: DataFrame, watermark: str | None = None, late: str = "absorb", key: str = "id", ts: str = "ts") -> DataFrame:
    """Absorb an arrival once: repeated keys are dropped within the watermark. ``late``: absorb keeps late rows, the method being
    order-dependent but not bound to time; drop leaves them out."""
    if watermark is None:
        return arrivals
    marked = arrivals.withWatermark(ts, watermark)
    if late == "drop":
        return marked.dropDuplicatesWithinWatermark([key])
    if late != "absorb":
        raise ValueError(f"no policy {late}")
    return marked.dropDuplicates([key])


def snapshot(upserts: DataFrame) -> DataFrame:
    """The groups alive after all upserts: of each the last version."""
    last = upserts.groupBy("group_id").agg(F.max_by(F.struct("cell", "label", "n", "fs", "sc", "alive"), F.struct("version", F.col("alive").cast("int"))).alias("g"))
    return last.select("group_id", "g.*").filter("alive").drop("alive")


def snapshot_as_of(upserts: DataFrame, times: DataFrame) -> DataFrame:
    """For each time (column version) the groups as they stood: the last upsert not after it."""
    paired = upserts.join(times.select(F.col("version").alias("as_of")).distinct(), F.col("version") <= F.col("as_of"))
    last = paired.groupBy("as_of", "group_id").agg(F.max_by(F.struct("n", "alive"), F.struct("version", F.col("alive").cast("int"))).alias("g"))
    return last.select("as_of", "group_id", "g.*").filter("alive").drop("alive")


def microbatch(stream: DataFrame, path: str, k: int, d: int, checkpoint: str) -> StreamingQuery:
    """foreachBatch maintenance: groups live as versioned Parquet folders under ``path``; a batch that runs again writes its own
    version again, so the result is the same. Arrivals of a class and cell that has no group and fewer than k of them wait, as raw
    rows, in versioned folders under ``path``-pending, which needs the access rules of the raw data."""

    def step(batch: DataFrame, batch_id: int) -> None:
        spark = batch.sparkSession
        if "cell" not in batch.columns:
            batch = batch.withColumn("cell", F.lit(""))
        batch, before = batch.select("id", "ts", "label", "cell", "vec"), None
        if batch_id:
            before = spark.read.schema(dynamic.GROUP_SHAPE).parquet(f"{path}/version={batch_id - 1}")
            batch = batch.unionByName(spark.read.schema(batch.schema).parquet(f"{path}-pending/version={batch_id - 1}"))
        now, pending = dynamic.absorb_waiting(before, batch, k, d, ("ts", "id"))
        pending.write.mode("overwrite").parquet(f"{path}-pending/version={batch_id}")
        now.write.mode("overwrite").parquet(f"{path}/version={batch_id}")

    return stream.writeStream.foreachBatch(step).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def windowed_moments(points: DataFrame, d: int, ts: str = "ts", size: str = "1 hour", slide: str | None = None, session: str | None = None, watermark: str | None = None) -> DataFrame:
    """Moments by tumbling, sliding or session window, to watch for drift; batch or streaming."""
    if watermark:
        points = points.withWatermark(ts, watermark)
    w = F.session_window(ts, session) if session else F.window(ts, size, slide) if slide else F.window(ts, size)
    out = moments.group_moments(points.withColumn("w", w), ["w"], d)
    return out.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n", "fs", "sc")
