import numpy as np
import pytest
from pyspark.sql import functions as F

from anonspark.functions.features import BadValues, FeatureSpec, check, fit_scaler, points
from anonspark.operators import classwise, dynamic, metrics, moments, nearest, noise, static, synth
from anonspark.plans import blocks, pipeline, workloads
from anonspark.sources import tables
from anonspark.streaming import maintain

rng = np.random.default_rng(3)


@pytest.fixture(scope="module")
def cloud(spark):
    x = rng.normal(size=(600, 3)) @ rng.normal(size=(3, 3))
    rows = [(i, v.tolist(), "a" if i % 3 else "b", float(i % 7)) for i, v in enumerate(x)]
    return spark.createDataFrame(rows, "id long, vec array<double>, label string, target double").persist()


def as_set(df, *columns):
    return sorted(map(repr, df.select(*columns).collect()))


def test_layout_does_not_matter(cloud):
    for mode in ("exact", "blocked"):
        one = static.form_groups(cloud.repartition(1), 10, 4, mode, block_rows=60)
        many = static.form_groups(cloud.repartition(7), 10, 4, mode, block_rows=60)
        assert as_set(one, "group_id", "n") == as_set(many, "group_id", "n")
    s1 = classwise.anonymize(cloud.repartition(1), 10, "x", mode="exact")
    s2 = classwise.anonymize(cloud.repartition(5), 10, "x", mode="exact")
    assert as_set(s1, "group_id", "ord", F.round(F.get("vec", 0), 9)) == as_set(s2, "group_id", "ord", F.round(F.get("vec", 0), 9))


@pytest.mark.parametrize("k", [1, 2, 7, 20])
def test_sizes_and_conservation(cloud, k):
    total = moments.group_moments(cloud, [], 3).first()
    for mode in ("exact", "blocked"):
        g = static.form_groups(cloud, k, 1, mode, block_rows=80)
        p = metrics.privacy_profile(g).first()
        assert p.least >= k and p.most <= 2 * k - 1 and p.records == 600
        m = moments.merge(g.withColumn("all", F.lit(1)), ["all"], 3).first()
        assert np.allclose(m.fs, total.fs) and np.allclose(m.sc, total.sc)


def test_rounds(cloud):
    part = cloud.filter("id < 120")
    g = static.rounds(part, 7, 2, seeds=8)
    sizes = [r[0] for r in g.groupBy("group_id").count().select("count").collect()]
    assert sum(sizes) == 120 and min(sizes) >= 7 and max(sizes) <= 13 and len(sizes) == 17


@pytest.mark.parametrize("digits", [6, 0])
def test_rounds_are_few_and_runs_of_the_procedure(cloud, digits):
    """Without digits most rows are copies. Each group is a live record and the nearest live ones of the whole table."""
    plane = cloud.select("id", F.transform(F.slice("vec", 1, 2), lambda v: F.round(v, digits)).alias("vec"))
    members = {}
    for r in static.rounds(plane, 5, 2, seeds=4).collect():
        members.setdefault(r.group_id, []).append(np.array(r.vec))
    assert len(members) == 120 and {len(m) for m in members.values()} == {5}
    assert len({name.split(":")[0] for name in members}) <= 12

    def place(name):
        r, rest = name.split(":")
        cell, *numbers = rest.split("/")
        return int(r), cell, *map(int, numbers)

    names = sorted(members, key=place)
    for at, name in enumerate(names):
        live = np.concatenate([members[n] for n in names[at:]])
        distance = [((live - seed) ** 2).sum(1) for seed in members[name]]  # the group's own rows come first
        assert any(d[:5].max() <= np.sort(d)[4] for d in distance)


def test_small_classes(cloud):
    rows = cloud.withColumn("label", F.when(F.col("id") < 3, "few").otherwise(F.col("label")))
    with pytest.raises(static.TooFewRecords):
        static.form_groups(rows, 5, mode="exact")
    assert static.form_groups(rows, 5, mode="exact", small="suppress").agg(F.sum("n")).first()[0] == 597
    with pytest.raises(static.TooFewRecords):
        static.form_groups(rows, 5, mode="exact", small="pool")
    assert static.form_groups(rows, 2, mode="exact", small="pool").agg(F.sum("n")).first()[0] == 600


def test_cells_keep_enough_of_every_class(cloud):
    rare = cloud.withColumn("label", F.when(F.col("id") % 40 == 0, "rare").otherwise("common"))
    at = blocks.safe_cells(blocks.assign(rare, blocks.fit_tree(rare, 600, 30)), 6)
    assert at.count() == 600
    assert at.groupBy("label", "cell").count().agg(F.min("count")).first()[0] >= 6
    assert at.filter("label = 'common'").select("cell").distinct().count() > 8


def test_k_one_is_the_original(cloud):
    s = classwise.anonymize(cloud, 1, "x", mode="exact")
    assert as_set(s, "vec") == as_set(cloud, "vec")
    d = classwise.groups(cloud.filter("id < 90"), 1, "dynamic")
    m = sorted(round(r[0], 6) for r in d.select(F.get("fs", 0) / F.col("n")).collect())
    assert m != sorted(round(r[0], 6) for r in cloud.filter("id < 90").select(F.get("vec", 0)).collect())


def test_dynamic_start_and_resume(cloud):
    rows = cloud.withColumn("label", F.lit("all"))
    whole = dynamic.absorb(rows, 10, ("id",))
    first = dynamic.absorb(rows.filter("id < 250"), 10, ("id",))
    again = dynamic.absorb(rows.filter("id >= 250"), 10, ("id",), groups=first)
    assert again.agg(F.sum("n")).first()[0] == 600 and whole.agg(F.min("n")).first()[0] >= 10
    batch = dynamic.absorb_batch(first, rows.filter("id >= 250"), 10, 3)
    p = metrics.privacy_profile(batch).first()
    assert p.records == 600 and p.least >= 10 and p.most < 20
    with pytest.raises(static.TooFewRecords):
        dynamic.absorb(rows.filter("id < 4"), 10, ("id",))


def test_wide_moments_equal_narrow(cloud):
    narrow, keep = moments.group_moments(cloud, ["label"], 3), moments.WIDE
    try:
        moments.WIDE = 1
        wide = moments.group_moments(cloud, ["label"], 3)
        again = moments.merge(wide, ["label"], 3)
        for df in (wide, again):
            for a, b in zip(narrow.orderBy("label").collect(), df.orderBy("label").collect(), strict=True):
                assert a.n == b.n and np.allclose(a.fs, b.fs) and np.allclose(a.sc, b.sc)
    finally:
        moments.WIDE = keep


def test_neighbours_agree(cloud):
    train, test = cloud.filter("id % 5 <> 0"), cloud.filter("id % 5 = 0")
    a = nearest.neighbours(train, test, 3).select("test_id", "id", "rank")
    b = nearest.neighbours_sql(train, test, 3).select("test_id", "id", "rank")
    assert as_set(a, "test_id", "id", "rank") == as_set(b, "test_id", "id", "rank")
    assert nearest.regress(train, test, 3).count() == test.count()


def test_measures(cloud):
    assert metrics.covariance_compatibility(cloud, cloud, 3).first().mu == pytest.approx(1.0)
    minus = cloud.withColumn("vec", F.transform("vec", lambda x: F.lit(1.0)))
    assert metrics.covariance_compatibility(cloud, minus, 3).first().mu is None
    for which in ("offdiag", "full"):
        assert metrics.covariance_compatibility(cloud, cloud, 3, which).first().mu == pytest.approx(1.0)
    e = metrics.moment_error(cloud, cloud, 3).first()
    assert e.mean_error == 0 and e.covariance_error == 0


def test_static_mu_stays_high(cloud):
    one = cloud.withColumn("label", F.lit("x"))
    for k in (2, 10, 30):
        mu = metrics.covariance_compatibility(one, classwise.anonymize(one, k, "s", mode="exact"), 3).first().mu
        assert mu > 0.95


def test_bad_values(spark):
    ok = spark.createDataFrame([(1, 1.0, 2.0), (2, None, 1.0), (3, float("nan"), 1.0)], "id long, a double, b double")
    p = points(ok, FeatureSpec("id", ("a", "b")))
    with pytest.raises(BadValues):
        check(p)
    assert points(ok, FeatureSpec("id", ("a", "b"), nulls="drop")).count() == 1
    with pytest.raises(BadValues):
        check(spark.createDataFrame([(1, [1.0]), (2, [1.0, 2.0])], "id long, vec array<double>"))


def test_scaler_inverts(cloud):
    s = fit_scaler(cloud, "zscore", 3)
    back = s.inverse(s.transform(cloud))
    d = back.join(cloud.select("id", F.col("vec").alias("v")), "id").select(F.max(F.abs(F.get("vec", 0) - F.get("v", 0)))).first()[0]
    assert d < 1e-9


def test_noise_is_reconstructed(spark):
    x = rng.normal(0, 1, 20000)
    df = noise.perturb(spark.createDataFrame(list(enumerate(x.tolist())), "id long, v double"), "id", ["v"], "uniform", 1.0)
    true = noise.histogram(spark.createDataFrame([(float(v),) for v in x], "v double"), "v", -4, 0.25, 32)
    true = noise.Density(-4, 0.25, true / true.sum())
    for variant, most in (("em", 0.12), ("bayes", 0.2)):
        found = noise.reconstruct(df, "v", "uniform", 1.0, -4, 4, 32, variant)
        raw = noise.histogram(df, "v", -4, 0.25, 32)
        assert noise.information_loss(true, found) < most
        if variant == "em":
            assert noise.information_loss(true, found) < noise.information_loss(true, noise.Density(-4, 0.25, raw / raw.sum()))
    flat = noise.Density(0, 0.5, np.full(4, 0.25))
    assert noise.privacy(flat) == pytest.approx(2.0)


def test_stream_snapshot(spark):
    u = spark.createDataFrame(
        [("g", "", "l", 5, [1.0], [1.0], 1, True), ("g", "", "l", 0, None, None, 2, False), ("g.0", "", "l", 3, [1.0], [1.0], 2, True)],
        "group_id string, cell string, label string, n long, fs array<double>, sc array<double>, version long, alive boolean",
    )
    assert [r.group_id for r in maintain.snapshot(u).collect()] == ["g.0"]
    t = spark.createDataFrame([(1,), (2,)], "version long")
    assert as_set(maintain.snapshot_as_of(u, t), "as_of", "group_id") == ["Row(as_of=1, group_id='g')", "Row(as_of=2, group_id='g.0')"]


def test_microbatch_stream(spark, tmp_path, cloud):
    src = cloud.withColumns({"label": F.lit("x"), "ts": F.timestamp_seconds(F.col("id"))}).select("id", "ts", "vec", "label")
    src.filter("id < 300").coalesce(1).write.parquet(str(tmp_path / "in"))
    run = maintain.microbatch(spark.readStream.schema(src.schema).parquet(str(tmp_path / "in")), str(tmp_path / "out"), 10, 3, str(tmp_path / "c"))
    run.awaitTermination()
    src.filter("id >= 300").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    run = maintain.microbatch(spark.readStream.schema(src.schema).parquet(str(tmp_path / "in")), str(tmp_path / "out"), 10, 3, str(tmp_path / "c"))
    run.awaitTermination()
    p = metrics.privacy_profile(spark.read.parquet(str(tmp_path / "out/version=1"))).first()
    assert p.records == 600 and p.least >= 10 and p.most < 20


def test_late_classes_and_repeated_ids_are_kept(spark, tmp_path, cloud):
    rows = cloud.withColumns({"label": F.lit("x"), "cell": F.lit(""), "ts": F.timestamp_seconds(F.col("id"))}).select("id", "ts", "vec", "label", "cell")
    late = F.when(F.col("id") % 100 < 4, "late").otherwise("x")  # 4 of each 100 records, so 12 with batch 2
    src, into = rows.withColumn("label", late), str(tmp_path / "in")
    for i in range(3):
        part = src.filter(F.col("id").between(100 * i, 100 * i + 99) & ((F.lit(i) > 0) | (F.col("label") == "x")))
        (part.unionByName(part.filter("label = 'late'")) if i == 2 else part).coalesce(1).write.mode("append").parquet(into)
        maintain.microbatch(spark.readStream.schema(src.schema).parquet(into), str(tmp_path / "out"), 10, 3, str(tmp_path / "c")).awaitTermination()
        got = {r.label: r.n for r in spark.read.parquet(str(tmp_path / f"out/version={i}")).groupBy("label").agg(F.sum("n").alias("n")).collect()}
        waits = spark.read.parquet(str(tmp_path / f"out-pending/version={i}")).count()
        assert (got, waits) == [({"x": 96}, 0), ({"x": 192}, 4), ({"x": 288, "late": 12}, 0)][i]
    first = dynamic.absorb(rows.filter("id < 250"), 10, ("id",))
    same = rows.filter("id >= 250").withColumn("id", F.lit(7))
    assert dynamic.absorb_batch(first, same.unionByName(same), 10, 3).agg(F.sum("n")).first()[0] == 250 + 2 * 350
    with pytest.raises(static.TooFewRecords):
        dynamic.absorb_batch(first, src.filter("id < 104"), 10, 3)
    small = rows.withColumn("cell", F.when(F.col("id") < 9, "a").otherwise("b"))
    with pytest.raises(static.TooFewRecords):
        dynamic.absorb(small, 10, ("id",))
    with pytest.raises(static.TooFewRecords):
        dynamic.absorb(small, 10, ("id",), groups=first)


def test_flagship(spark, sf):
    import __spark_entry__

    df = __spark_entry__.entry(spark)
    assert df.columns == ["group_id", "ord", "label", "vec"] and df.count() == tables.documents_by(spark, sf).count()
    assert pipeline.anonymize(tables.supplier(spark, sf), 3, "s", mode="exact").count() == 10


def test_sweep_shapes(spark, sf):
    out = workloads.sweep(spark, sf, ("w3_quality",), (5,), ("original", "static", "dynamic")).collect()
    acc = {(r.method, r.k): r.value for r in out if r.measure == "accuracy"}
    assert set(acc) == {("original", 1), ("static", 5), ("dynamic", 5), ("majority", 1)} and acc["static", 5] > 0.7


def test_axes_draw_equals_kernel_draw(spark, sf):
    from anonspark.registry.methods import nation_groups
    from anonspark.operators import spectral

    g = nation_groups(spark, sf)
    a = synth.draw(g, "q").select("group_id", "ord", F.round(F.get("vec", 0), 6).alias("x"))
    b = synth.draw_with_axes(g.withColumn("eig", spectral.decompose()), "q").select("group_id", "ord", F.round(F.get("vec", 0), 6).alias("x"))
    assert a.exceptAll(b).isEmpty()
