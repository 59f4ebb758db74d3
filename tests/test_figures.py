"""Cells with strays, cells too large for a task, and the experiments' figures."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from anonspark.functions import shared
from anonspark.operators import classwise, dynamic, nearest, static
from anonspark.plans import blocks, figures


def test_strays_do_not_join_cells(spark):
    """A class of 4,000 rows on one side of every other cut, and three rows far away."""
    rng = np.random.default_rng(5)
    x = np.concatenate((rng.normal(0, 1, (4000, 2)), rng.normal(50, 1, (3, 2)), rng.normal(50, 1, (4000, 2))))
    label = ["a"] * 4003 + ["b"] * 4000
    p = spark.createDataFrame([(i, v.tolist(), c) for i, (v, c) in enumerate(zip(x, label, strict=True))], "id long, vec array<double>, label string")
    at = blocks.safe_cells(blocks.assign(p, blocks.fit_tree(p, 8003, 250)), 20)
    sizes = {(r.label, r.cell): r["count"] for r in at.groupBy("label", "cell").count().collect()}
    assert sum(sizes.values()) == 8003 and min(sizes.values()) >= 20
    assert max(sizes.values()) <= 250 + 16 * 20 and len(sizes) >= 30


def test_joined_cells_against_all_cases():
    rng = np.random.default_rng(8)
    for _ in range(300):
        leaves = [""]
        for _ in range(rng.integers(0, 12)):
            leaf = leaves.pop(rng.integers(len(leaves)))
            leaves += [leaf + "0", leaf + "1"]
        counts = {c: int(rng.integers(0, 9)) for c in leaves}
        counts = {c: n for c, n in counts.items() if n}
        k = int(rng.integers(1, 12))
        moved = blocks.joined_cells(counts, k)
        after: dict[str, int] = {}
        for c, n in counts.items():
            after[moved.get(c, c)] = after.get(moved.get(c, c), 0) + n
        assert sum(after.values()) == sum(counts.values())
        if sum(counts.values()) >= k:
            assert all(n >= k for n in after.values())
            assert all(counts[c] < k for c in moved)  # a cell that is full is never moved
        else:
            assert len(after) <= 1


def test_slabs_bound_every_cell(spark):
    shared.set_checkpoint_dir(spark)
    rng = np.random.default_rng(6)
    x = np.concatenate((rng.normal(0, 1, (6000, 2)), np.zeros((50, 2))))
    p = spark.createDataFrame([(i, v.tolist(), None if i % 2 else "b") for i, v in enumerate(x)], "id long, vec array<double>, label string").withColumn("cell", F.lit(""))
    at = blocks.safe_cells(blocks.slabs(p, 2, 400, ways=4), 10)
    sizes = [r["count"] for r in at.groupBy("label", "cell").count().collect()]
    assert sum(sizes) == 6050 and max(sizes) <= 420 and min(sizes) >= 10
    same = spark.createDataFrame([(i, [1.0, 1.0], "a") for i in range(50)], "id long, vec array<double>, label string").withColumn("cell", F.lit("0"))
    assert blocks.slabs(same, 2, 10).select("cell").distinct().count() == 1


def test_k_one_tells_no_key(spark):
    p = spark.createDataFrame([(i, [float(i)], "a") for i in range(1000, 1010)], "id long, vec array<double>, label string")
    names = {r.group_id for r in static.form_groups(p, 1, mode="exact", emit="synthetic", secret="s").collect()}
    assert len(names) == 10 and not names & {str(i) for i in range(1000, 1010)}


@pytest.fixture(scope="module")
def two_class(spark, sf):
    rows = figures.grid(spark, sf, "w3_quality", (1, 2, 10, 20), seeds=(0, 1)).collect()
    return {(r.method, r.k, r.seed, r.neighbors, r.measure): r.value for r in rows}


def test_figures_start_at_the_original(two_class):
    for seed in (0, 1):
        for n in (1, 5):
            assert two_class["static", 1, seed, n, "accuracy"] == two_class["original", 1, seed, n, "accuracy"]
        assert two_class["static", 1, seed, 0, "mu_upper"] == pytest.approx(1)
        assert two_class["dynamic", 1, seed, 0, "group_size_average"] == 1


def test_figures_of_many_classes(spark):
    """Means of three seeds: covariances are kept but by the split that doesn't conserve the sums, whose accuracy dips and recovers."""
    rows = figures.grid(spark, "/root/testdata/sf0.01", "w2_language", (2, 10, 20), ("static", "dynamic", "printed"), neighbors=(1,)).collect()
    found = {}
    for r in rows:
        found.setdefault((r.method, r.k, r.measure), []).append(r.value)
    mean = {key: sum(v) / len(v) for key, v in found.items()}
    for k in (2, 10, 20):
        assert mean["static", k, "mu_upper"] > 0.98 and mean["dynamic", k, "mu_upper"] > 0.95 > mean["printed", 2, "mu_upper"]
        assert min(found["static", k, "group_size_least"]) >= k and k <= mean["dynamic", k, "group_size_average"] < 2 * k
    assert mean["printed", 10, "accuracy"] < min(mean["printed", 2, "accuracy"], mean["printed", 20, "accuracy"]) and mean["dynamic", 10, "accuracy"] > 0.8


def test_a_setting_by_the_operators(spark):
    """Groups of a setting are those of the distributed operator in exact mode."""
    rng = np.random.default_rng(2)
    x = rng.normal(size=(90, 3))
    p = spark.createDataFrame([(i, v.tolist(), "ab"[i % 2], None) for i, v in enumerate(x)], "id long, vec array<double>, label string, target double")
    for method in ("static", "dynamic"):
        options = {"mode": "exact"} if method == "static" else {}
        want = sorted(tuple(np.round(r.fs, 8)) for r in classwise.groups(p, 5, method, 3, **options).collect())
        frame = p.toPandas()
        got = []
        for c in "ab":
            at = np.flatnonzero(frame.label.to_numpy() == c)
            got += [tuple(np.round(fs, 8)) for _, fs, _ in figures._groups(np.stack(frame.vec.to_list())[at], frame.id.to_numpy()[at], 5, method, 3)]
        assert sorted(got) == want


def test_neighbours_by_cell_equal_all_pairs(spark):
    from pyspark.sql.types import StructType

    rng = np.random.default_rng(9)
    x = np.concatenate((rng.normal(0, 1, (900, 3)), np.round(rng.normal(8, 1, (300, 3)))))
    t = np.concatenate((rng.normal(0, 2, (150, 3)), np.round(rng.normal(8, 1, (60, 3))), [[100.0, 0, 0]]))
    train = spark.createDataFrame([(i, v.tolist(), "ab"[i % 2], float(i)) for i, v in enumerate(x)], "id long, vec array<double>, label string, target double")
    test = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(t)], "id long, vec array<double>")
    shape = StructType.fromDDL("test_id long, id long, label string, target double, dist double")
    for k in (1, 4):
        found: dict[int, list] = {}
        for r in nearest.neighbours_by_cell(train, test.withColumnRenamed("id", "test_id"), k, shape, 60).collect():
            found.setdefault(r.test_id, []).append((r.dist, r.id))
        for i, v in enumerate(t):
            far = ((x - v) ** 2).sum(1)
            want = np.lexsort((np.arange(len(x)), far))[:k].tolist()
            assert [j for _, j in sorted(found[i])[:k]] == want
        same = {(r.test_id, r.id, r["rank"]) for r in nearest.neighbours(train, test, k).collect()}
        assert same == {(i, j, n) for i, rows in found.items() for n, (_, j) in enumerate(sorted(rows)[:k], 1)}


def test_nearest_centroid_by_matrices(spark):
    rng = np.random.default_rng(3)
    x, c = np.round(rng.normal(size=(300, 2)), 1), np.round(rng.normal(size=(12, 2)), 1)
    points = spark.createDataFrame([(i % 290, "ab"[i % 2], "z" if i % 5 else "none", v.tolist()) for i, v in enumerate(x)], "id long, label string, cell string, vec array<double>")
    groups = spark.createDataFrame([(f"g{i:02}", "z", "ab"[i % 2], 2, (2 * v).tolist(), [0.0] * 3) for i, v in enumerate(c)], "group_id string, cell string, label string, n long, fs array<double>, sc array<double>")
    got = sorted((r.id, tuple(r.vec), r.group_id) for r in dynamic.nearest_centroid(points, groups, 2).collect())
    want = []
    for i, v in enumerate(x):
        if i % 5:
            want.append((i % 290, tuple(v), min((((v - c[g]) ** 2).sum(), f"g{g:02}") for g in range(12) if g % 2 == i % 2)[1]))
    assert got == sorted(want)


def test_figures_of_more_than_50000_points(spark, sf, monkeypatch):
    row = F.array(F.col("id").cast("double"), (F.col("id") * 7919 % 50_423).cast("double"))
    points = spark.range(50_400).select("id", row.alias("vec"), (F.col("id") % 2).cast("string").alias("label"), F.lit(None).cast("double").alias("target"))
    monkeypatch.setitem(figures.WORKLOADS, "many", (lambda s, d: points, False))
    found = {(r.method, r.neighbors, r.measure): r.value for r in figures.grid(spark, sf, "many", (1,), ("original", "static"), (0,), (1,)).collect()}
    assert found["static", 1, "accuracy"] == found["original", 1, "accuracy"] and found["static", 0, "group_size_average"] == 1


def test_ties_to_twelve_digits(spark):
    train = spark.createDataFrame([(1, [0.5 + 1e-14], "a", None), (2, [0.5], "b", None), (3, [0.4], "b", None)], "id long, vec array<double>, label string, target double")
    test = spark.createDataFrame([(7, [0.0])], "id long, vec array<double>")
    assert [r.id for r in nearest.neighbours_sql(train, test, 3, 12).orderBy("rank").collect()] == [3, 1, 2]
    assert [r.id for r in nearest.neighbours_sql(train, test, 3).orderBy("rank").collect()] == [3, 2, 1]


def test_large_classes_are_formed_in_cells(spark, monkeypatch):
    """A class that no one task takes: synthetic rows of all its records, as many as they are."""
    from anonspark.plans import workloads

    monkeypatch.setattr(static, "EXACT_ROWS", 100)
    x = np.random.default_rng(4).normal(size=(400, 2))
    p = spark.createDataFrame([(i, v.tolist(), "ab"[i % 4 == 0], float(i)) for i, v in enumerate(x)], "id long, vec array<double>, label string, target double")
    counts = {r.label: r["count"] for r in workloads.synthesize(p, 5, "static", 0, False).groupBy("label").count().collect()}
    assert counts == {"a": 300, "b": 100}
    with pytest.raises(ValueError, match="exact mode takes"):
        static.form_groups(p, 5, mode="exact")


def test_neighbours_of_suppliers_without_all_pairs(spark, sf):
    from anonspark.registry import relational

    plan = relational.knn_join(spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "NestedLoopJoin" not in plan and "CartesianProduct" not in plan


@pytest.mark.parametrize("most", [10, 20_000])
def test_neighbor_rank_without_all_pairs(spark, monkeypatch, most):
    """Each task keeps a test row's three best, and ties to twelve digits go by id, broadcast or by cells: no join of all pairs."""
    from anonspark.registry import methods
    from anonspark.registry.base import ORACLES
    from tests.oracle import compare

    monkeypatch.setattr(nearest, "BLOCK_TEST", most)
    sf = "/root/testdata/sf0.01"
    plan = methods.neighbor_rank(spark, sf)._jdf.queryExecution().optimizedPlan().toString()
    assert "Join Cross" not in plan
    compare(spark, sf, "neighbor_rank", methods.neighbor_rank, ORACLES["neighbor_rank"])


def test_ties_by_cell_to_twelve_digits(spark):
    shape = __import__("pyspark.sql.types", fromlist=["StructType"]).StructType.fromDDL("test_id long, id long, label string, target double, dist double")
    rows = [(i, [1.0 + (3 - i % 4) * 1e-15, float(i // 4)], "a", None) for i in range(2000)]
    train = spark.createDataFrame(rows, "id long, vec array<double>, label string, target double")
    test = spark.createDataFrame([(i, [0.0, float(i)]) for i in range(400)], "test_id long, vec array<double>")
    got = {(r.test_id, r.id) for r in nearest.neighbours_by_cell(train, test, 2, shape, 300, digits=12).collect() if abs(r.dist - 1) < 1e-9}
    assert {i: sorted(n for t, n in got if t == i)[:2] for i in range(400)} == {i: [4 * i, 4 * i + 1] for i in range(400)}


@pytest.mark.parametrize("split", ["corrected", "printed"])
def test_replay_equals_cells_one_at_a_time(split):
    """Also where many centroids are equally near."""
    from anonspark.operators import kernels

    rng = np.random.default_rng(11)
    for d, k in ((1, 1), (2, 2), (6, 1), (6, 7), (9, 3)):
        parts = [np.round(rng.normal(size=(n, d)), 1 if n % 2 else 9) for n in (k, 151, 200, 90, k + 1)]
        for rows, got in zip(parts, kernels.replay(parts, k, split), strict=True):
            cell, took = dynamic.start_cell(rows, k, split)
            for v in rows[took:]:
                cell.absorb(v)
            want = [r[1:] for r in cell.rows()]
            assert [g[0] for g in got] == [w[0] for w in want]
            for g, w in zip(got, want, strict=True):
                np.testing.assert_allclose(np.concatenate(g[1:]), np.concatenate(w[1:]), atol=1e-9)


@pytest.mark.parametrize("method", ["static", "dynamic", "printed"])
def test_large_classes_of_a_figure_are_dealt_to_cells(method):
    """Every row of a class of more than WHOLE rows is in a group of k to 2k - 1 rows, and sums are kept but by the printed split."""
    rng = np.random.default_rng(12)
    n, k = figures.WHOLE + 5_000, 10
    x, ids = rng.normal(size=(n, 3)), np.arange(n)
    groups = figures._groups(x, ids, k, method, 0)
    sizes = np.array([g[0] for g in groups])
    assert sizes.sum() == n and sizes.min() >= k and (method == "static" or sizes.max() < 2 * k)
    if method != "printed":
        np.testing.assert_allclose(sum(g[1] for g in groups), x.sum(0), atol=1e-6)
        assert sum(np.trace(kernels_covariance(g)) * g[0] for g in groups) < 0.2 * n * 3
    rows, names, _ = figures.synthetic(x, ids, np.full(n, "a", dtype=object), k, method, 0)
    assert rows.shape == x.shape and set(names) == {"a"}


def kernels_covariance(group):
    from anonspark.operators import kernels

    return kernels.covariance(*group)


def test_nearest_rows_equal_all_distances():
    from anonspark.operators import kernels

    rng = np.random.default_rng(13)
    for d in (1, 6, 8, 20):
        for copies in (False, True):
            x, t = rng.normal(size=(3000, d)), rng.normal(size=(400, d))
            if copies:
                x[:1500], t[:50] = x[0], x[0]
                x, t = np.round(x, 1), np.round(t, 1)
            far = np.array([((x - v) ** 2).sum(1) for v in t])
            for k in (1, 5, 100):
                want = np.argsort(far, axis=1, kind="stable")[:, :k]
                index, distance = kernels.nearest_rows(x, t, k)
                np.testing.assert_array_equal(index, want)
                np.testing.assert_array_equal(distance, np.take_along_axis(far, want, 1))


def test_votes():
    names = np.array([["b", "a", "a"], ["b", "a", "c"], ["c", "a", "c"], ["b", "a", "c"]], dtype=object)
    far = np.array([[0.0, 1.0, 2.0], [0.0, 0.0, 1.0], [0.0, 1.0, 2.0], [1.0, 2.0, 3.0]])
    assert figures._votes(names, far).tolist() == ["a", "a", "c", "b"] and figures._votes(names[:, :1], far[:, :1]).tolist() == ["b", "b", "c", "b"]


def test_dynamic_sweep_has_both_workloads(spark, sf, monkeypatch):
    """Classification and regression at the same sizes, as the static sweep has them."""
    from anonspark.plans import workloads
    from anonspark.registry import methods

    asked = []
    monkeypatch.setattr(workloads, "sweep", lambda s, d, names, sizes, kinds: asked.append((names, sizes, kinds)))
    methods.accuracy_sweep_dynamic(spark, sf)
    methods.accuracy_sweep_static(spark, sf)
    assert asked[0][:2] == asked[1][:2] and asked[0][0] == ("w3_quality", "w4_orders") and asked[0][2] == ("original", "dynamic")


def test_dynamic_synthesis_of_a_large_class_in_cells(spark, monkeypatch):
    from anonspark.plans import workloads

    monkeypatch.setattr(workloads, "WHOLE", 300)
    monkeypatch.setattr(blocks, "BLOCK_ROWS", 100)
    rng = np.random.default_rng(14)
    rows = [(i, v.tolist(), "a" if i % 5 else "b", float(i % 7)) for i, v in enumerate(rng.normal(size=(1000, 2)))] + [(1000 + i, [0.0, float(i)], "cd"[i % 2], 0.0) for i in range(12)]
    train = spark.createDataFrame(rows, "id long, vec array<double>, label string, target double")
    counts = {r.label: r["count"] for r in workloads.synthesize(train, 10, "dynamic", 0, False).groupBy("label").count().collect()}
    assert counts == {"a": 800, "b": 200, "pooled": 12}
    assert dynamic.absorb(static.located(train.filter("label = 'a'"), 10, "blocked", 100, 0), 10, ("id",)).select("cell").distinct().count() >= 8
