"""Group statistics: count, first-order sums, and second-order product sums as a packed upper triangle."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from anonspark.functions.packed import at, pairs

#: Up to so many dimensions the sums are one generated-code aggregate; beyond, blocks of rows are multiplied in Arrow tasks.
WIDE = 6
#: Numbers that a task's partial sums hold at most before they are handed on.
HELD = 4_000_000


def group_moments(points: DataFrame, by: list[str], d: int) -> DataFrame:
    """by..., n, fs, sc from points with ``vec`` of length d. Partial sums are made before the one shuffle."""
    if d <= WIDE:
        flat = points.select(*by, *[F.get("vec", i).alias(f"_x{i}") for i in range(d)])
        sums = [F.sum(f"_x{i}").alias(f"s{i}") for i in range(d)] + [F.sum(F.col(f"_x{i}") * F.col(f"_x{j}")).alias(f"p{i}_{j}") for i, j in pairs(d)]
        out = flat.groupBy(*by).agg(F.count("*").alias("n"), *sums)
        return out.select(*by, "n", F.array(*[f"s{i}" for i in range(d)]).alias("fs"), F.array(*[f"p{i}_{j}" for i, j in pairs(d)]).alias("sc"))
    keys = points.select(*by, "vec")
    fields = ", ".join(f"`{c}` {t}" for c, t in keys.drop("vec").dtypes)
    key_types = [keys.schema[c].dataType for c in by]

    def partial(batches):
        from pyspark.sql.pandas.types import to_arrow_type

        total: dict[tuple, np.ndarray] = {}
        triu = np.triu_indices(d)

        def handed():
            columns = [pa.array([k[i] for k in total], to_arrow_type(t)) for i, t in enumerate(key_types)]
            return pa.RecordBatch.from_arrays([*columns, pa.array([v.tolist() for v in total.values()], pa.list_(pa.float64()))], names=[*by, "part"])

        for batch in batches:
            x = batch.column("vec").flatten().to_numpy(zero_copy_only=False).reshape(-1, d)
            key = list(zip(*(batch.column(c).to_pylist() for c in by), strict=True)) if by else [()] * len(x)
            rows: dict[tuple, list[int]] = {}
            for i, k in enumerate(key):
                rows.setdefault(k, []).append(i)
            for k, r in rows.items():
                y = x[r]
                part = np.concatenate(([len(y)], y.sum(0), (y.T @ y)[triu]))
                total[k] = total[k] + part if k in total else part
                if len(total) * len(part) >= HELD:
                    yield handed()
                    total.clear()
        if total:
            yield handed()

    parts = keys.mapInArrow(partial, f"{fields}{', ' if fields else ''}part array<double>")
    size = 1 + d + d * (d + 1) // 2
    # Element sums of arrays, as one long table of (place, value): combined before the shuffle, any length of array.
    long = parts.select(*by, F.posexplode("part").alias("place", "v")).groupBy(*by, "place").agg(F.sum("v").alias("v"))
    whole = long.groupBy(*by).agg(F.transform(F.array_sort(F.collect_list(F.struct("place", "v"))), lambda x: x["v"]).alias("a"))
    return whole.select(*by, F.get("a", 0).cast("long").alias("n"), F.slice("a", 2, d).alias("fs"), F.slice("a", d + 2, size - d - 1).alias("sc"))


def merge(groups: DataFrame, by: list[str], d: int) -> DataFrame:
    """Moments of unions of groups: their sums."""
    m = d * (d + 1) // 2
    if d > WIDE:
        long = groups.select(*by, F.posexplode(F.concat(F.array(F.col("n").cast("double")), "fs", "sc")).alias("place", "v")).groupBy(*by, "place").agg(F.sum("v").alias("v"))
        whole = long.groupBy(*by).agg(F.transform(F.array_sort(F.collect_list(F.struct("place", "v"))), lambda x: x["v"]).alias("a"))
        return whole.select(*by, F.get("a", 0).cast("long").alias("n"), F.slice("a", 2, d).alias("fs"), F.slice("a", d + 2, m).alias("sc"))
    sums = [F.sum(F.get("fs", i)).alias(f"s{i}") for i in range(d)] + [F.sum(F.get("sc", i)).alias(f"p{i}") for i in range(m)]
    out = groups.groupBy(*by).agg(F.sum("n").alias("n"), *sums)
    return out.select(*by, "n", F.array(*[f"s{i}" for i in range(d)]).alias("fs"), F.array(*[f"p{i}" for i in range(m)]).alias("sc"))


def mean(fs: Column | str = "fs", n: Column | str = "n") -> Column:
    n = F.col(n) if isinstance(n, str) else n
    return F.transform(fs, lambda x: x / n)


def entry(i: int, j: int, d: int, fs: str = "fs", sc: str = "sc", n: str = "n") -> Column:
    """Population covariance of two attributes."""
    return F.get(sc, at(i, j, d)) / F.col(n) - F.get(fs, i) * F.get(fs, j) / (F.col(n) * F.col(n))


def covariance(d: int) -> Column:
    """Population covariance as a packed upper triangle, for few dimensions; :func:`covariance_entries` takes any number."""
    return F.array(*[entry(i, j, d) for i, j in pairs(d)])


def covariance_entries(groups: DataFrame, d: int, by: list[str]) -> DataFrame:
    """by..., i, j, cov with i <= j: one row a place of the packed sums, so the plan doesn't grow with d."""
    place = groups.sparkSession.createDataFrame([(n, i, j) for n, (i, j) in enumerate(pairs(d))], "_place int, i int, j int")
    rows = groups.select(*by, F.col("n").alias("_n"), F.col("fs").alias("_fs"), F.posexplode("sc").alias("_place", "_p"))
    cov = F.col("_p") / F.col("_n") - F.get("_fs", F.col("i")) * F.get("_fs", F.col("j")) / (F.col("_n") * F.col("_n"))
    return rows.join(F.broadcast(place), "_place").select(*by, "i", "j", cov.alias("cov"))
