"""Static group formation: from a whole table to groups of at least k records.

Modes: ``exact`` forms each class in one task (small classes only); ``blocked`` cuts space into cells of bounded size and
forms groups inside each, one shuffle by (class, cell); ``auto`` is exact, or blocked where a class is too large for that; ``rounds`` keeps in each round seeds
whose neighbourhoods don't overlap, as each lies within its cell, which is one of the sequential procedure's possible outcomes.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from anonspark.functions.hashing import block_uniforms, order_key
from anonspark.functions.packed import squared_distance
from anonspark.functions.shared import set_checkpoint_dir
from anonspark.operators import kernels
from anonspark.plans import blocks

#: Rows of a class that ``exact`` takes in one task.
EXACT_ROWS = 200_000


class TooFewRecords(ValueError):
    """A class has fewer than k records, so no group of it can be published."""


def check_sizes(points: DataFrame, k: int, small: str = "error", pool: str = "pooled") -> DataFrame:
    """Applies the policy for classes of fewer than k records: raise, suppress them, or pool them in one class."""
    sizes = points.groupBy("label").agg(F.count("*").alias("n"))
    low = sizes.filter(F.col("n") < k).select("label")
    few = low.limit(20).collect()
    if not few:
        return points
    if small == "error":
        raise TooFewRecords(f"classes with fewer than {k} records: {sorted(str(r.label) for r in few)}")
    mark = low.select(F.col("label").alias("_low"))
    joined = points.join(mark, points.label.eqNullSafe(mark["_low"]), "left_anti" if small == "suppress" else "left")
    if small == "suppress":
        return joined
    if small != "pool":
        raise ValueError(f"no policy {small}")
    out = joined.withColumn("label", F.when(F.col("_low").isNotNull() | F.col("label").isNull(), pool).otherwise(F.col("label"))).drop("_low")
    return check_sizes(out, k, "error")


def _seed_order(ids: list, seed) -> np.ndarray:
    import hashlib

    return np.argsort(np.array([hashlib.md5(f"{seed}:{i}".encode()).hexdigest() for i in ids]), kind="stable")


def _parts(x: np.ndarray, limit: int):
    """Rows of sub-cells of at most ``limit``, by median cuts; a pile of copies is cut in the middle."""
    stack = [np.arange(len(x))]
    while stack:
        rows = stack.pop()
        if len(rows) <= limit:
            yield rows
            continue
        a = int(x[rows].var(0).argmax())
        rows = rows[np.argsort(x[rows, a], kind="stable")]
        stack += [rows[len(rows) // 2 :], rows[: len(rows) // 2]]


def _form(k: int, seed, emit: str, limit: int, leftover: str, seed_order: str, secret: str, rng: str, dist: str, exact_moments: bool):
    """The task's side: one class of one cell. emit: members, groups or synthetic."""

    def run(key: tuple, frame: pd.DataFrame) -> pd.DataFrame:
        label, cell = key
        frame = frame.sort_values("id", kind="stable")
        x = np.stack(frame.vec.to_list()).astype(float)
        ids, out = frame.id.to_numpy(), []
        for s, rows in enumerate(_parts(x, max(limit, 2 * k))):
            rows = np.sort(rows)
            g = kernels.form_groups(x[rows], k, _seed_order(ids[rows], seed), leftover, seed_order)
            names = f"{label}/{cell}/{s}/"
            if emit == "members":
                out.append(pd.DataFrame({"id": ids[rows], "group_id": [f"{names}{i}" for i in g], "label": label}))
                continue
            order = np.argsort(g, kind="stable")
            parts = [kernels.moments(y) for y in np.split(x[rows][order], np.flatnonzero(np.diff(g[order])) + 1)]
            ids_of = [f"{names}{i}" for i in range(len(parts))]
            if emit == "groups":
                out.append(pd.DataFrame({"group_id": ids_of, "cell": cell, "label": label, "n": [p[0] for p in parts], "fs": [p[1] for p in parts], "sc": [p[2] for p in parts]}))
            else:
                drawn = [
                    kernels.draw(n, fs, sc, block_uniforms(secret, name, n, len(fs) * (2 if dist == "gaussian" else 1), rng), dist, exact=exact_moments)
                    for name, (n, fs, sc) in zip(ids_of, parts, strict=True)
                ]
                sizes = [p[0] for p in parts]
                out.append(pd.DataFrame({"group_id": np.repeat(ids_of, sizes), "ord": np.concatenate([np.arange(1, n + 1) for n in sizes]), "label": label, "vec": list(np.concatenate(drawn))}))
        return pd.concat(out, ignore_index=True)

    return run


def located(points: DataFrame, k: int, mode: str, block_rows: int, seed, tree: blocks.Tree | None = None) -> DataFrame:
    if mode == "exact":
        return points.withColumn("cell", F.lit(""))
    if mode != "blocked":
        raise ValueError(f"no mode {mode}")
    rows = points.count()
    at = blocks.assign(points, tree or blocks.fit_tree(points, rows, block_rows, seed=seed))
    if rows > blocks.MAX_LEAVES * block_rows:  # more than a tree's cells hold
        set_checkpoint_dir(points.sparkSession)
        at = blocks.slabs(at, len(points.select("vec").first()[0]), 4 * block_rows)
    return blocks.safe_cells(at, k)


def form_groups(
    points: DataFrame, k: int, seed: int | str = 0, mode: str = "blocked", emit: str = "groups", leftover: str = "frozen", small: str = "error", seed_order: str = "random",
    block_rows: int = blocks.BLOCK_ROWS, secret: str = "", rng: str = "philox", dist: str = "uniform", exact_moments: bool = False, tree: blocks.Tree | None = None,
) -> DataFrame:
    """Groups (group_id, cell, label, n, fs, sc), or with ``emit`` their members (tests only: never publish them) or, fused
    in the same task, synthetic rows (group_id, ord, label, vec)."""
    points = check_sizes(points, k, small)
    most = (points.groupBy("label").count().agg(F.max("count")).first()[0] or 0) if mode in ("exact", "auto") else 0
    if mode == "auto":
        mode = "exact" if most <= EXACT_ROWS else "blocked"
    if mode == "exact" and most > EXACT_ROWS:
        raise ValueError(f"a class has {most} rows; exact mode takes {EXACT_ROWS} in a task, use blocked")
    if k == 1 and mode == "exact" and emit == "synthetic":
        name = F.sha2(F.concat_ws(":", F.lit(secret), F.lit("alone"), F.col("id").cast("string")), 256)  # no key of a record is told
        return points.select(name.alias("group_id"), F.lit(1).cast("long").alias("ord"), "label", "vec")
    at = located(points, k, mode, block_rows, seed, tree).select("id", "vec", "label", "cell")
    id_type = dict(points.dtypes)["id"]
    shape = {
        "members": f"id {id_type}, group_id string, label string",
        "groups": "group_id string, cell string, label string, n long, fs array<double>, sc array<double>",
        "synthetic": "group_id string, ord long, label string, vec array<double>",
    }[emit]
    limit = EXACT_ROWS if mode == "exact" else 2 * block_rows
    return at.groupBy("label", "cell").applyInPandas(_form(k, seed, emit, limit, leftover, seed_order, secret, rng, dist, exact_moments), shape)


def first_group(points: DataFrame, k: int, seed: int | str = 0) -> DataFrame:
    """The first step of the procedure as a plan: the first seed and its k - 1 nearest records. id, dist."""
    start = points.orderBy(order_key(seed, F.col("id"))).limit(1).select(F.col("id").alias("seed_id"), F.col("vec").alias("seed_vec"))
    near = points.crossJoin(F.broadcast(start)).select("id", "vec", squared_distance(F.col("vec"), F.col("seed_vec")).alias("dist"), (F.col("id") != F.col("seed_id")).alias("other"))
    return near.orderBy("other", "dist", "id").limit(k).select("id", "vec", "dist")


def _inner(x: np.ndarray, low: np.ndarray, high: np.ndarray, k: int, order: np.ndarray) -> np.ndarray:
    """Group ordinal of each row of a cell, or -1. Rows come sorted by id. In the given order each live row is a seed if its k - 1
    nearest live rows of the cell are nearer than the cell's sides, so that no row of another cell can be nearer."""
    group, live, m = np.full(len(x), -1), np.arange(len(x)), 0
    clear = (np.minimum(x - low, high - x).min(1)) ** 2
    xs = x
    for seed in order:
        if len(live) < k:
            break
        if group[seed] >= 0:
            continue
        distance = ((xs - x[seed]) ** 2).sum(1)
        distance[np.searchsorted(live, seed)] = -1.0  # a copy of the seed with a smaller id doesn't displace it
        near = kernels.nearest_first(distance, k)
        # Copies of a row are in its own cell, also on a side.
        if 0 < distance[near].max() >= clear[seed]:
            continue
        group[live[near]] = m
        m += 1
        keep = np.ones(len(live), dtype=bool)
        keep[near] = False
        live, xs = live[keep], xs[keep]
    return group


def _cut(x: np.ndarray, low: np.ndarray, high: np.ndarray, limit: int):
    """(rows, low, high) of parts of a cell of at most ``limit`` rows, or of copies of one row."""
    stack = [(np.arange(len(x)), low, high)]
    while stack:
        rows, low, high = stack.pop()
        a = int(x[rows].var(0).argmax()) if len(rows) else 0
        v = x[rows, a]
        if len(rows) <= limit or v.min() == v.max():
            yield rows, low, high
            continue
        at = np.median(v)
        at = at if at < v.max() else v[v < at].max()
        below, above = high.copy(), low.copy()
        below[a] = above[a] = at
        stack += [(rows[v > at], above, high), (rows[v <= at], low, below)]


def _round(points: DataFrame, n: int, k: int, seed: int | str, r: int, block_rows: int) -> DataFrame:
    """id, vec, group_id of round r; group_id is null for rows that stay live."""
    d = len(points.select("vec").first()[0])
    tree = blocks.fit_tree(points, n, block_rows, sample=min(blocks.SAMPLE, max(20_000, 64 * n // block_rows)), seed=f"{seed}/{r}", uneven=0.25)
    shared = points.sparkSession.sparkContext.broadcast(blocks.boxes(tree, d))

    def form(key: tuple, frame: pd.DataFrame) -> pd.DataFrame:
        frame = frame.sort_values("id", kind="stable")
        x = np.stack(frame.vec.to_list()).astype(float)
        ids, names = frame.id.to_numpy(), np.full(len(x), None, dtype=object)
        for s, (rows, low, high) in enumerate(_cut(x, *shared.value[key[0]], 2 * block_rows)):
            copies = len(rows) > 2 * block_rows
            g = np.where(np.arange(len(rows)) < len(rows) // k * k, np.arange(len(rows)) // k, -1) if copies else _inner(x[rows], low, high, k, _seed_order(ids[rows], f"{seed}/{r}"))
            names[rows] = [f"{r}:{key[0]}/{s}/{i}" if i >= 0 else None for i in g]
        return pd.DataFrame({"id": ids, "vec": frame.vec.to_list(), "group_id": names})

    return blocks.assign(points, tree).groupBy("cell").applyInPandas(form, f"id {dict(points.dtypes)['id']}, vec array<double>, group_id string")


def rounds(points: DataFrame, k: int, seed: int | str = 0, seeds: int = 64) -> DataFrame:
    """id, group_id, vec of all groups by rounds of conflict-free seeds. A round cuts space into cells of up to about 2 * k * ``seeds``
    live records, elsewhere each time; every cell forms the groups that lie within it, which no other cell can disturb, so that a round is
    a run of the sequential procedure. Where few lie within, as in many dimensions, cells grow, up to the table; at last few records
    are one cell without sides."""
    spark = points.sparkSession
    set_checkpoint_dir(spark)
    live, done, r, block_rows = points.select("id", F.col("vec").cast("array<double>").alias("vec")).checkpoint(), None, 0, 2 * k * seeds
    n = live.count()
    while n >= k:
        alone = n <= 2 * block_rows
        found = _round(live, n, k, seed, r, n if alone else block_rows).checkpoint()
        took = found.filter("group_id IS NOT NULL").select("id", "group_id", "vec")
        done = took if done is None else done.unionAll(took)
        live = found.filter("group_id IS NULL").select("id", "vec")
        before, n, r = n, live.count(), r + 1
        if 10 * n > 7 * before:
            block_rows *= 2
    if done is None:
        raise TooFewRecords(f"fewer than {k} records")
    if n:
        d = len(points.select("vec").first()[0])
        centroids = done.groupBy("group_id").agg(*[F.avg(F.get("vec", i)).alias(f"c{i}") for i in range(d)]).select("group_id", F.array(*[f"c{i}" for i in range(d)]).alias("c"))
        # Fewer than k rows are left: the broadcast side.
        near = centroids.crossJoin(F.broadcast(live)).groupBy("id").agg(F.min_by("group_id", F.struct(squared_distance(F.col("vec"), F.col("c")), "group_id")).alias("group_id"), F.first("vec").alias("vec"))
        done = done.unionByName(near)
    return done
