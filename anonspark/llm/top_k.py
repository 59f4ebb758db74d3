"""Exact top-k inner-product search by pivot-table elimination.

Pivots are queries that lie far from each other. Every vector is written once with its distances to them. By the triangle inequality the largest difference of two
vectors' pivot distances is a lower bound of their own distance, so an upper bound of their inner product; a query takes
candidates in the order of their bounds and stops where no bound can reach its k-th best score. All arithmetic that
decides is exact: components are integers, and bounds are widened by more than their rounding error.

A round of queries meets Arrow batches of candidates as matrices, never all pairs as rows.

Defined results: vectors that are null, empty or hold null or non-finite components take no part, nor do rows of a null
id; vectors meet those of the same length only; rows that repeat an id are candidates one by one, none of them to a query of
that id; each row of a repeated query id is a query with ranks of its own; ties go to the smaller id; components are taken as
exact below 2**20 in size.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from anonspark.llm.common import constants, written

SCALE = 256
#: Queries of one round (their components are broadcast), pivots, and queries that these are chosen from.
ROUND_QUERIES, PIVOTS, PIVOT_QUERIES = 16_384, 48, 2_000
#: Candidates evaluated at a time in bound order.
STEP = 128


def scaled(df: DataFrame, vector: str = "embedding", scale: int = SCALE) -> DataFrame:
    """vec_id, x: integer components; only vectors that take part."""
    x = F.transform(vector, lambda v: F.floor(F.lit(scale) * v.cast("double")).cast("double"))
    fine = F.col("vec_id").isNotNull() & (F.size(vector) > 0) & ~F.exists(vector, lambda v: v.isNull() | F.isnan(v.cast("double")) | (F.abs(v.cast("double")) == float("inf")))
    return df.filter(fine).select(F.col("vec_id").cast("long").alias("vec_id"), x.alias("x"))


def pivots(dim: int, n: int = PIVOTS, size: float = float(SCALE)) -> np.ndarray:
    """Fixed directions scaled to about the vectors' length; any pivots give exact results."""
    with np.errstate(over="ignore"):
        bits = (constants(n * dim, 59) >> np.uint64(63)).astype(float).reshape(n, dim) * 2 - 1
    return bits * (size / np.sqrt(dim))


def far_apart(x: np.ndarray, n: int = PIVOTS) -> np.ndarray:
    """Up to n of some vectors, each the farthest from those before."""
    near = distances(x, x.mean(0, keepdims=True))[:, 0] if len(x) else np.empty(0)
    out: list[int] = []
    while len(out) < min(n, len(x)) and near.max() > 0:
        out.append(int(near.argmax()))
        away = distances(x, x[out[-1:]])[:, 0]
        near = away if len(out) == 1 else np.minimum(near, away)
    return x[out] if out else pivots(x.shape[1], 1)


def distances(x: np.ndarray, p: np.ndarray) -> np.ndarray:
    square = (x**2).sum(1)[:, None] + (p**2).sum(1)[None, :] - 2 * x @ p.T
    return np.sqrt(np.maximum(square, 0))


def search_block(queries: np.ndarray, qids: np.ndarray, cands: np.ndarray, cids: np.ndarray, k: int, best: list, stats: list | None = None, known: tuple | None = None) -> None:
    """Update ``best`` (for each query a list of (-score, vec_id), ascending, k at most) with one block of candidates. known:
    the distances of queries and of candidates to the pivots."""
    if known is None:
        p = pivots(queries.shape[1])
        known = distances(queries, p), distances(cands, p)
    dq, dc = known
    nq, nc = (queries**2).sum(1), (cands**2).sum(1)
    for i in range(len(queries)):
        lower = np.abs(dc - dq[i]).max(1)
        slack = 1e-6 * (nq[i] + nc) + 1.0
        bound = np.minimum((nq[i] + nc - np.maximum(lower - 1e-3, 0) ** 2) / 2, np.sqrt(nq[i] * nc)) + slack
        kth = -best[i][-1][0] if len(best[i]) == k else -np.inf
        order = np.flatnonzero(bound >= kth)
        order = order[np.argsort(-bound[order], kind="stable")]
        for s in range(0, len(order), STEP):
            part = order[s : s + STEP]
            if len(best[i]) == k and bound[part[0]] < -best[i][-1][0]:
                break
            if stats is not None:
                stats.append(len(part))
            score = cands[part] @ queries[i]
            own = cids[part] != qids[i]
            part, score = part[own], score[own]
            if len(best[i]) == k:
                good = score >= -best[i][-1][0]
                part, score = part[good], score[good]
            if len(part) > k:
                top = np.lexsort((cids[part], -score))[:k]
                part, score = part[top], score[top]
            if len(part):
                best[i] = sorted([*best[i], *zip((-score).tolist(), cids[part].tolist(), strict=True)])[:k]


def _blocks(batch, columns=("x",)):
    """(dim, rows, matrices of the columns) of the vectors of each length."""
    dims = np.diff(batch.column("x").offsets.to_numpy())
    for dim in np.unique(dims).tolist():
        part = batch.take(pa.array(np.flatnonzero(dims == dim)))
        yield dim, part.column("vec_id").to_numpy(zero_copy_only=False), [part.column(c).flatten().to_numpy(zero_copy_only=False).reshape(len(part), -1) for c in columns]


def with_distances(rows: DataFrame, chosen: dict[int, np.ndarray]) -> DataFrame:
    """vec_id, x, d: distances to the pivots of the vector's length; vectors of a length without pivots are left out, as no query
    meets them."""
    shared = rows.sparkSession.sparkContext.broadcast(chosen)

    def run(batches):
        for batch in batches:
            for dim, ids, (x,) in _blocks(batch):
                if dim in shared.value:
                    yield pa.RecordBatch.from_arrays(
                        [pa.array(ids, pa.int64()), *(pa.ListArray.from_arrays(pa.array(np.arange(len(m) + 1) * m.shape[1], pa.int32()), pa.array(m.ravel())) for m in (x, distances(x, shared.value[dim])))], schema=schema
                    )

    schema = pa.schema([("vec_id", pa.int64()), ("x", pa.list_(pa.float64())), ("d", pa.list_(pa.float64()))])
    return rows.mapInArrow(run, "vec_id long, x array<double>, d array<double>")


def _found_batches(table, k: int):
    schema = pa.schema([("number", pa.int64()), ("query_id", pa.int64()), ("vec_id", pa.int64()), ("score", pa.int64())])

    def run(batches):
        best = {dim: [[] for _ in ids] for dim, (_, ids, _, _) in table.value.items()}
        for batch in batches:
            for dim, ids, (x, d) in _blocks(batch, ("x", "d")):
                if dim in best:
                    _, qids, q, dq = table.value[dim]
                    search_block(q, qids, x, ids, k, best[dim], None, (dq, d))
        for dim, lists in best.items():
            rows = [(n, q, v, int(-s)) for n, q, found in zip(*(a.tolist() for a in table.value[dim][:2]), lists, strict=True) for s, v in found]
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*rows, strict=True)], schema=schema)

    return run


def top_k(spark: SparkSession, vectors: DataFrame, every: int = 50, k: int = 5, round_queries: int = ROUND_QUERIES) -> DataFrame:
    """query_id, rank, vec_id, score: the k best for each row whose id is divisible by ``every``, against every other row.

    Queries go in rounds of about ``round_queries``; a round's queries are broadcast, which bounds what a task holds, and
    its best by task are written, so a lost executor costs a task of one round."""
    rows = scaled(vectors)
    queries = rows.filter(F.col("vec_id") % every == 0).select("*", F.xxhash64("vec_id").alias("h"), F.size("x").alias("dim"))
    sizes = {r.dim: r.n for r in queries.groupBy("dim").agg(F.count("*").alias("n")).collect()}
    rounds, chosen = max(1, -(-sum(sizes.values()) // round_queries)), {}
    for dim, n in sizes.items():
        some = queries.filter(F.col("dim") == dim).filter(F.pmod("h", F.lit(1 << 20)) < int((1 << 20) * min(1.0, 2 * PIVOT_QUERIES / n)))
        sample = some.orderBy("h", "x").limit(PIVOT_QUERIES).select("x").collect()
        chosen[dim] = far_apart(np.array([q.x for q in sample], dtype=float).reshape(-1, dim)) if sample else pivots(dim)
    kept, found, number = written(with_distances(rows, chosen), "distances"), None, 0
    for r in range(rounds):
        by_dim: dict[int, tuple[list, list, list]] = {}
        for q in queries.filter(F.pmod("h", F.lit(rounds)) == r).orderBy("vec_id", "x").collect():
            numbers, ids, x = by_dim.setdefault(q.dim, ([], [], []))
            numbers.append(number := number + 1)
            ids.append(q.vec_id)
            x.append(q.x)
        arrays = {d: (np.array(numbers, dtype=np.int64), np.array(ids, dtype=np.int64), np.array(x)) for d, (numbers, ids, x) in by_dim.items()}
        table = spark.sparkContext.broadcast({d: (*a, distances(a[2], chosen[d])) for d, a in arrays.items()})
        part = written(kept.mapInArrow(_found_batches(table, k), "number long, query_id long, vec_id long, score long"), "best")
        table.unpersist()
        found = part if found is None else found.unionAll(part)
    order = Window.partitionBy("number").orderBy(F.col("score").desc(), "vec_id")
    return found.select("query_id", F.row_number().over(order).alias("rank"), "vec_id", "score").filter(F.col("rank") <= k)
