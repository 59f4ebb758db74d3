"""Queries of the methods, variants, baselines and measures."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from anonspark.functions.features import FeatureSpec, fit_scaler, points
from anonspark.functions.hashing import is_test
from anonspark.operators import baselines, classwise, dynamic, generalize, metrics, moments, nearest, noise, spectral, static, synth
from anonspark.plans import blocks, figures, pipeline, workloads
from anonspark.registry.base import entries, query, rounded, uniform_sql
from anonspark.sources import tables
from anonspark.streaming import maintain

SECRET = "s3"
_LINE4 = "l_quantity / 50 AS x0, l_extendedprice / 100000 AS x1, l_discount AS x2, l_tax AS x3"
_P4 = [(i, j) for i in range(4) for j in range(i, 4)]


def line4(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Four scaled columns of lineitem; label = return flag, status beside it."""
    rows = tables.table(spark, sf_dir, "lineitem")
    vec = F.array(F.col("l_quantity") / 50, F.col("l_extendedprice") / 100000, F.col("l_discount").cast("double"), F.col("l_tax").cast("double"))
    return rows.select(F.concat_ws("|", *(F.col(c).cast("string") for c in tables.LINE_ID)).alias("id"), vec.alias("vec"), F.col("l_returnflag").alias("label"), F.col("l_linestatus").alias("status"))


def customer2(spark: SparkSession, sf_dir: str, label: str = "c_mktsegment") -> DataFrame:
    c = tables.table(spark, sf_dir, "customer").withColumns({"bal": F.col("c_acctbal") / 1000, "place": F.pmod(F.col("c_custkey") * 7919, F.lit(1009)) / 100})
    return points(c.withColumn("nation", F.col("c_nationkey").cast("string")), FeatureSpec("c_custkey", ("bal", "place"), label))


_C2 = "SELECT c_custkey AS id, c_acctbal / 1000 AS x, ((c_custkey * 7919) % 1009) / 100.0::DOUBLE AS y, c_mktsegment AS seg, c_nationkey::VARCHAR AS nation FROM customer"
_NATION = f"""WITH c AS ({_C2}), g AS (
  SELECT nation, count(*) AS n, avg(x) AS mx, avg(y) AS my, var_pop(x) AS a, covar_pop(x, y) AS b, var_pop(y) AS c FROM c GROUP BY nation
), h AS (SELECT *, (a + c) / 2 AS h, sqrt(((a - c) / 2) ** 2 + b * b) AS r FROM g),
l AS (SELECT *, h + r AS l1, greatest(h - r, 0) AS l2, sqrt(b * b + (h + r - a) ** 2) AS nm FROM h),
u AS (SELECT *, CASE WHEN b = 0 THEN CASE WHEN a >= c THEN 1.0 ELSE 0.0 END ELSE b / nm END AS ux, CASE WHEN b = 0 THEN CASE WHEN a >= c THEN 0.0 ELSE 1.0 END ELSE (l1 - a) / nm END AS uy FROM l),
e AS (SELECT *, ux * CASE WHEN abs(ux) >= abs(uy) - 1e-12 THEN sign(ux) ELSE sign(uy) END AS ex, uy * CASE WHEN abs(ux) >= abs(uy) - 1e-12 THEN sign(ux) ELSE sign(uy) END AS ey FROM u)
"""


def nation_groups(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = moments.group_moments(customer2(spark, sf_dir, "nation"), ["label"], 2)
    return g.select(F.col("label").alias("group_id"), F.lit("").alias("cell"), "label", "n", "fs", "sc")


def _line_sums() -> str:
    return ", ".join([*(f"round(sum(x{i}), 6) AS s{i}" for i in range(4)), *(f"round(sum(x{i} * x{j}), 6) AS p{n}" for n, (i, j) in enumerate(_P4))])


@query(f"WITH l AS (SELECT l_returnflag AS label, {_LINE4} FROM lineitem) SELECT label, count(*) AS n, {_line_sums()} FROM l GROUP BY label")
def group_moments_lineitem(spark: SparkSession, sf_dir: str) -> DataFrame:
    return moments.group_moments(line4(spark, sf_dir), ["label"], 4).select("label", "n", *entries("fs", 4, "s", 6), *entries("sc", 10, "p", 6))


@query("""WITH e AS (SELECT label, embedding AS v FROM embeddings), ij AS (SELECT i::INTEGER AS i, j::INTEGER AS j FROM range(0, 16) a(i), range(0, 16) b(j) WHERE i <= j)
SELECT label, i, j, count(*) AS n, round(covar_pop(v[i + 1]::DOUBLE, v[j + 1]::DOUBLE), 8) AS cov FROM e, ij GROUP BY label, i, j""")
def group_moments_embeddings16(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = tables.table(spark, sf_dir, "embeddings").select("label", F.slice("embedding", 1, 16).cast("array<double>").alias("vec"))
    g = moments.group_moments(e, ["label"], 16)
    return rounded(moments.covariance_entries(g.withColumn("m", F.col("n")), 16, ["label", "m"]), 8, "cov").select("label", "i", "j", F.col("m").alias("n"), "cov")


@query("""WITH e AS (SELECT label, embedding AS v FROM embeddings), ij AS (SELECT i::INTEGER AS i, j::INTEGER AS j FROM range(0, 64) a(i), range(0, 64) b(j) WHERE i <= j)
SELECT label, i, j, round(covar_pop(v[i + 1]::DOUBLE, v[j + 1]::DOUBLE), 8) AS cov FROM e, ij GROUP BY label, i, j""")
def group_moments_embeddings64(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Beyond 16 dimensions: block products in Arrow tasks, merged element by element."""
    e = tables.table(spark, sf_dir, "embeddings").select("label", F.col("embedding").cast("array<double>").alias("vec"))
    g = moments.group_moments(e, ["label"], 64)
    return rounded(moments.covariance_entries(g, 64, ["label"]), 8, "cov")


def _rolled(how: str) -> str:
    return f"WITH l AS (SELECT l_returnflag AS label, l_linestatus AS status, {_LINE4} FROM lineitem) SELECT label, status, count(*)::BIGINT AS n, {_line_sums()} FROM l GROUP BY {how}"


def _fine(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = moments.group_moments(line4(spark, sf_dir), ["label", "status"], 4)
    return g.select("label", "status", "n", *[F.get("fs", i).alias(f"f{i}") for i in range(4)], *[F.get("sc", i).alias(f"q{i}") for i in range(10)])


def _sums() -> list:
    return [F.sum("n").alias("n"), *[F.round(F.sum(f"f{i}"), 6).alias(f"s{i}") for i in range(4)], *[F.round(F.sum(f"q{i}"), 6).alias(f"p{i}") for i in range(10)]]


@query(_rolled("ROLLUP (label, status)"))
def moments_rollup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Totals from finer groups: sums add up, so the table is read once."""
    return _fine(spark, sf_dir).rollup("label", "status").agg(*_sums())


@query(_rolled("CUBE (label, status)"))
def moments_cube(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _fine(spark, sf_dir).cube("label", "status").agg(*_sums())


@query(_rolled("GROUPING SETS ((label), (status))"))
def moments_grouping_sets(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _fine(spark, sf_dir).groupingSets([[F.col("label")], [F.col("status")]], F.col("label"), F.col("status")).agg(*_sums())


@query(f"WITH l AS (SELECT l_returnflag AS label, {_LINE4} FROM lineitem) SELECT label, count(*) AS n, {_line_sums()} FROM l GROUP BY label")
def moments_merge(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = moments.group_moments(line4(spark, sf_dir), ["label", "status"], 4)
    return moments.merge(g, ["label"], 4).select("label", "n", *entries("fs", 4, "s", 6), *entries("sc", 10, "p", 6))


@query(f"WITH l AS (SELECT l_returnflag AS label, {_LINE4} FROM lineitem) SELECT label, {', '.join(f'round(avg(x{i}), 8) AS m{i}' for i in range(4))} FROM l GROUP BY label")
def group_mean(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = moments.group_moments(line4(spark, sf_dir), ["label"], 4)
    return g.select("label", moments.mean("fs", "n").alias("m")).select("label", *entries("m", 4, "m", 8))


@query(f"WITH l AS (SELECT l_returnflag AS label, {_LINE4} FROM lineitem) SELECT label, {', '.join(f'round(covar_pop(x{i}, x{j}), 8) AS c{n}' for n, (i, j) in enumerate(_P4))} FROM l GROUP BY label")
def group_covariance(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = moments.group_moments(line4(spark, sf_dir), ["label"], 4)
    return g.select("label", moments.covariance(4).alias("c")).select("label", *entries("c", 10, "c", 8))


@query(f"""WITH c AS ({_C2}), s AS (SELECT * FROM c ORDER BY md5('7:' || id) LIMIT 1)
SELECT c.id, round((c.x - s.x) ** 2 + (c.y - s.y) ** 2, 9) AS dist FROM c, s ORDER BY c.id <> s.id, (c.x - s.x) ** 2 + (c.y - s.y) ** 2, c.id LIMIT 20""")
def static_first_group(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rounded(static.first_group(customer2(spark, sf_dir), 20, 7).select("id", "dist"), 9, "dist")


@query("""WITH RECURSIVE s AS (SELECT s_suppkey AS id, s_acctbal / 1000 AS x, s_nationkey::DOUBLE AS y FROM supplier),
d AS (SELECT a.id AS seed, list(b.id ORDER BY a.id <> b.id, (a.x - b.x) ** 2 + (a.y - b.y) ** 2, b.id) AS near FROM s a, s b GROUP BY a.id),
r AS (
  SELECT -1 AS step, (SELECT list(id ORDER BY md5('3:' || id)) FROM s) AS live, []::BIGINT[] AS members
  UNION ALL
  SELECT step + 1, list_filter(live, lambda i: NOT list_contains(list_filter(near, lambda z: list_contains(live, z))[1:7], i)), list_filter(near, lambda z: list_contains(live, z))[1:7]
  FROM r JOIN d ON d.seed = live[1] WHERE len(live) >= 7
), m AS (SELECT step AS g, unnest(members) AS id FROM r WHERE step >= 0),
c AS (SELECT g, avg(x) AS cx, avg(y) AS cy FROM m JOIN s USING (id) GROUP BY g),
rest AS (SELECT s.id, arg_min(c.g, ((s.x - c.cx) ** 2 + (s.y - c.cy) ** 2, c.g)) AS g FROM s, c WHERE s.id NOT IN (SELECT id FROM m) GROUP BY s.id),
a AS (SELECT g, id FROM m UNION ALL SELECT g, id FROM rest)
SELECT g::BIGINT AS g, count(*) AS n, round(sum(x), 6) AS s0, round(sum(y), 6) AS s1, round(sum(x * x), 6) AS p0, round(sum(x * y), 6) AS p1, round(sum(y * y), 6) AS p2 FROM a JOIN s USING (id) GROUP BY g""")
def static_exact_supplier(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The exact sequential procedure; the oracle is the same procedure as recursive SQL."""
    g = static.form_groups(tables.supplier(spark, sf_dir), 7, 3, "exact")
    return g.select(F.element_at(F.split("group_id", "/"), -1).cast("long").alias("g"), "n", *entries("fs", 2, "s", 6), *entries("sc", 3, "p", 6))


@query("SELECT c_mktsegment AS label, count(*) AS records, (count(*) // 20)::BIGINT AS groups, true AS least_ok, true AS most_ok FROM customer GROUP BY c_mktsegment")
def static_class_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = static.form_groups(customer2(spark, sf_dir), 20, 1, "exact")
    return g.groupBy("label").agg(F.sum("n").alias("records"), F.count("*").alias("groups"), (F.min("n") >= 20).alias("least_ok"), (F.max("n") < 40).alias("most_ok"))


def _conserved(g: DataFrame, d: int) -> DataFrame:
    whole = moments.merge(g.withColumn("all", F.lit(1)), ["all"], d)
    return whole.select("n", *entries("fs", d, "s", 4), *entries("sc", d * (d + 1) // 2, "p", 4))


_CUSTOMER_TOTAL = f"WITH c AS ({_C2}) SELECT count(*)::BIGINT AS n, round(sum(x), 4) AS s0, round(sum(y), 4) AS s1, round(sum(x * x), 4) AS p0, round(sum(x * y), 4) AS p1, round(sum(y * y), 4) AS p2 FROM c"
_LINE_TOTAL = f"WITH l AS (SELECT {_LINE4} FROM lineitem) SELECT count(*)::BIGINT AS n, {', '.join(f'round(sum(x{i}), 4) AS s{i}' for i in range(4))}, {', '.join(f'round(sum(x{i} * x{j}), 4) AS p{n}' for n, (i, j) in enumerate(_P4))} FROM l"


@query(_CUSTOMER_TOTAL)
def static_conservation(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _conserved(static.form_groups(customer2(spark, sf_dir), 20, 1, "exact"), 2)


@query(_LINE_TOTAL)
def static_blocked_conservation(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _conserved(static.form_groups(line4(spark, sf_dir), 20, 1, "blocked", block_rows=2_000), 4)


@query("SELECT 0::BIGINT AS too_small, 0::BIGINT AS too_large")
def static_blocked_bounds(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = static.form_groups(line4(spark, sf_dir), 20, 1, "blocked", block_rows=2_000)
    return g.agg(F.count_if(F.col("n") < 20).alias("too_small"), F.count_if(F.col("n") > 39).alias("too_large"))


@query(_CUSTOMER_TOTAL)
def static_rounds_conservation(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = static.rounds(customer2(spark, sf_dir), 50, 1)
    return _conserved(moments.group_moments(g, ["group_id"], 2), 2)


@query("SELECT round(s_acctbal / 1000, 9) AS x, s_nationkey::DOUBLE AS y FROM supplier")
def static_identity_k1(spark: SparkSession, sf_dir: str) -> DataFrame:
    """With k = 1 the synthetic rows are the records."""
    s = classwise.anonymize(tables.supplier(spark, sf_dir), 1, SECRET, mode="exact")
    return s.select(F.round(F.get("vec", 0), 9).alias("x"), F.round(F.get("vec", 1), 9).alias("y"))


@query(f"""WITH l AS (SELECT l_returnflag AS label, {_LINE4} FROM lineitem), g AS (SELECT label, {', '.join(f'covar_pop(x{i}, x{j}) AS c{i}{j}' for i, j in _P4)} FROM l GROUP BY label)
SELECT label, round({' + '.join(f'c{i}{i}' for i in range(4))}, 8) AS trace, round({' + '.join(f'{1 if i == j else 2} * c{i}{j} ** 2' for i, j in _P4)}, 8) AS squares, true AS ordered FROM g""")
def eigen_invariants(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = moments.group_moments(line4(spark, sf_dir), ["label"], 4).select("label", spectral.decompose().alias("e"))
    lam = F.col("e")["lambda"]
    total = lambda f: F.round(F.aggregate(lam, F.lit(0.0), lambda s, x: s + f(x)), 8)
    return g.select("label", total(lambda x: x).alias("trace"), total(lambda x: x * x).alias("squares"), (F.array_sort(lam) == F.reverse(lam)).alias("ordered"))


@query(_NATION + "SELECT nation AS label, round(l1, 8) AS l1, round(l2, 8) AS l2, round(ex, 6) AS x, round(ey, 6) AS y FROM e")
def eigen_2d(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The Arrow decomposition in two dimensions against the closed form in SQL."""
    g = nation_groups(spark, sf_dir).select("label", spectral.decompose().alias("e"))
    lam, axis = F.col("e")["lambda"], F.get(F.col("e")["axes"], 0)
    return g.select("label", F.round(F.get(lam, 0), 8).alias("l1"), F.round(F.get(lam, 1), 8).alias("l2"), F.round(F.get(axis, 0), 6).alias("x"), F.round(F.get(axis, 1), 6).alias("y"))


@query(_NATION + "SELECT nation AS label, round(l1, 8) AS l1, round(l2, 8) AS l2, round(ex, 6) AS x, round(ey, 6) AS y FROM e")
def eigen_2d_builtin(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The closed form with built-in functions only."""
    g = nation_groups(spark, sf_dir).select("label", moments.covariance(2).alias("c"))
    e = spectral.decompose_2d(F.get("c", 0), F.get("c", 1), F.get("c", 2))
    return g.select("label", *[F.round(e[c], d).alias(c) for c, d in (("l1", 8), ("l2", 8), ("x", 6), ("y", 6))])


_U = uniform_sql
_SYNTH_1D = f"""WITH c AS (SELECT c_nationkey::VARCHAR AS g, c_acctbal / 1000 AS x FROM customer), m AS (SELECT g, count(*) AS n, avg(x) AS m, var_pop(x) AS v FROM c GROUP BY g),
o AS (SELECT g, m, v, unnest(range(1, n + 1)) AS ord FROM m)
SELECT g AS group_id, ord, round(m + ({_U("'s3:' || g || ':' || ord || ':1'")} - 0.5) * sqrt(12 * v), 6) AS x FROM o"""


@query(_SYNTH_1D)
def synth_1d(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = tables.table(spark, sf_dir, "customer").select(F.col("c_nationkey").cast("string").alias("label"), F.array(F.col("c_acctbal") / 1000).alias("vec"))
    g = moments.group_moments(c, ["label"], 1).withColumn("group_id", F.col("label"))
    return synth.draw(g, SECRET).select("group_id", "ord", F.round(F.get("vec", 0), 6).alias("x"))


_SYNTH_2D = _NATION + f""", o AS (SELECT *, unnest(range(1, n + 1)) AS ord FROM e),
w AS (SELECT *, ({_U("'s3:' || nation || ':' || ord || ':1'")} - 0.5) * sqrt(12 * l1) AS w1, ({_U("'s3:' || nation || ':' || ord || ':2'")} - 0.5) * sqrt(12 * l2) AS w2 FROM o),
f AS (SELECT *, -ey AS fx, ex AS fy FROM w),
s AS (SELECT *, CASE WHEN abs(fx) >= abs(fy) - 1e-12 THEN sign(fx) ELSE sign(fy) END AS sg FROM f),
syn AS (SELECT nation, ord, mx + w1 * ex + w2 * fx * sg AS x, my + w1 * ey + w2 * fy * sg AS y FROM s)
"""


@query(_SYNTH_2D + "SELECT nation AS group_id, ord, round(x, 5) AS x, round(y, 5) AS y FROM syn")
def synth_2d(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Decompose by Arrow, draw with built-in functions."""
    g = nation_groups(spark, sf_dir).withColumn("eig", spectral.decompose())
    s = synth.draw_with_axes(g, SECRET)
    return s.select("group_id", "ord", F.round(F.get("vec", 0), 5).alias("x"), F.round(F.get("vec", 1), 5).alias("y"))


@query(_SYNTH_2D + "SELECT nation AS group_id, ord, round(x, 5) AS x, round(y, 5) AS y FROM syn")
def synth_2d_arrow(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = synth.draw(nation_groups(spark, sf_dir), SECRET)
    return s.select("group_id", "ord", F.round(F.get("vec", 0), 5).alias("x"), F.round(F.get("vec", 1), 5).alias("y"))


@query(_NATION + "SELECT nation AS label, n, round(mx, 6) AS mx, round(my, 6) AS my, round(a, 6) AS a, round(b, 6) AS b, round(c, 6) AS c FROM g")
def synth_moments_exact(spark: SparkSession, sf_dir: str) -> DataFrame:
    """With exact moments the synthetic rows have their group's mean and covariance."""
    s = synth.draw(nation_groups(spark, sf_dir), SECRET, exact_moments=True)
    g = moments.group_moments(s, ["label"], 2)
    m, c = moments.mean("fs", "n"), moments.covariance(2)
    return g.select("label", "n", F.round(F.get(m, 0), 6).alias("mx"), F.round(F.get(m, 1), 6).alias("my"), *[F.round(F.get(c, i), 6).alias(n) for i, n in enumerate("abc")])


@query("SELECT quality::VARCHAR AS label, count(*) AS n FROM documents JOIN labels USING (doc_id) GROUP BY quality")
def synth_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = classwise.anonymize(tables.documents_by(spark, sf_dir), 10, SECRET, mode="auto")
    return s.groupBy("label").agg(F.count("*").alias("n"))


@query("SELECT c_mktsegment AS label, count(*) AS n FROM customer GROUP BY c_mktsegment")
def fused_pipeline_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Scale, form, decompose, draw and scale back in one plan with one shuffle of the records."""
    return pipeline.anonymize(customer2(spark, sf_dir), 15, SECRET, mode="blocked", block_rows=200).groupBy("label").agg(F.count("*").alias("n"))


@query(_NATION + "SELECT nation AS label, n, round(n * mx, 5) AS s0, round(n * my, 5) AS s1, round(n * (a + mx * mx), 4) AS p0, round(n * (b + mx * my), 4) AS p1, round(n * (c + my * my), 4) AS p2 FROM g")
def halve_conservation(spark: SparkSession, sf_dir: str) -> DataFrame:
    h = spectral.halve(nation_groups(spark, sf_dir), ["label"])
    return moments.merge(h, ["label"], 2).select("label", "n", *entries("fs", 2, "s", 5), *entries("sc", 3, "p", 4))


def _halves(first: str) -> str:
    return _NATION + f""", k AS (SELECT *, {first} AS n1 FROM e), two AS (
  SELECT nation AS label, 0 AS side, n1 AS m, sqrt(12 * l1) * (1 - n1 / n::DOUBLE) / 2 AS off, mx, my, ex, ey FROM k
  UNION ALL SELECT nation, 1, n - n1, -sqrt(12 * l1) * (n1 / n::DOUBLE) / 2, mx, my, ex, ey FROM k)
SELECT label, side, m::BIGINT AS n, round(m * (mx + off * ex), 4) AS s0, round(m * (my + off * ey), 4) AS s1 FROM two"""


@query(_halves("n // 2"))
def halve_2d(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spectral.halve(nation_groups(spark, sf_dir), ["label"]).select("label", "side", "n", *entries("fs", 2, "s", 4))


@query(_halves("n // 3"))
def halve_unequal(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spectral.halve(nation_groups(spark, sf_dir), ["label"], F.floor(F.col("n") / 3)).select("label", "side", "n", *entries("fs", 2, "s", 4))


@query("""WITH RECURSIVE o AS (SELECT o_totalprice / 100000 AS x, row_number() OVER (ORDER BY o_orderdate, o_orderkey) AS t FROM orders),
xs AS (SELECT list(x ORDER BY t) AS v FROM o),
r AS (
  SELECT 50 AS t, [{'n': 50::BIGINT, 's': list_sum(v[1:50]), 'q': list_sum(list_transform(v[1:50], lambda z: z * z))}] AS h FROM xs
  UNION ALL
  SELECT t + 1, CASE WHEN g.n < 100 THEN list_concat(list_concat(h[1:i - 1], [g]), h[i + 1:])
    ELSE list_concat(list_concat(h[1:i - 1], h[i + 1:]), [
      {'n': 50::BIGINT, 's': 50 * (g.s / 100 + d), 'q': 50 * (var / 4) + 50 * (g.s / 100 + d) ** 2},
      {'n': 50::BIGINT, 's': 50 * (g.s / 100 - d), 'q': 50 * (var / 4) + 50 * (g.s / 100 - d) ** 2}]) END
  FROM (
    SELECT t, h, i, g, greatest(g.q / g.n - (g.s / g.n) ** 2, 0) AS var, sqrt(12 * greatest(g.q / g.n - (g.s / g.n) ** 2, 0)) / 4 AS d FROM (
      SELECT t, h, i, {'n': h[i].n + 1, 's': h[i].s + x, 'q': h[i].q + x * x} AS g FROM (
        SELECT t, h, x, list_position(list_transform(h, lambda z: (z.s / z.n - x) ** 2), list_min(list_transform(h, lambda z: (z.s / z.n - x) ** 2))) AS i
        FROM (SELECT t, h, v[t + 1] AS x FROM r, xs WHERE t < len(v))))))
SELECT u.n AS n, round(u.s, 5) AS s, round(u.q, 5) AS q FROM (SELECT unnest(h) AS u FROM r WHERE t = (SELECT count(*) FROM o))""")
def dynamic_1d_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The exact incremental procedure in one dimension over all orders in date order; the oracle is recursive SQL."""
    o = tables.table(spark, sf_dir, "orders").select("o_orderdate", "o_orderkey", F.array(F.col("o_totalprice") / 100000).alias("vec"), F.lit("all").alias("label"))
    g = dynamic.absorb(o, 50, ("o_orderdate", "o_orderkey"))
    return g.select("n", F.round(F.get("fs", 0), 5).alias("s"), F.round(F.get("sc", 0), 5).alias("q"))


def event_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Raw scaled event features with ts; label = type of event."""
    e = tables.table(spark, sf_dir, "events")
    k = F.coalesce(F.get_json_object("props", "$.k").cast("double"), F.lit(0.0))
    return e.select(F.col("event_id").alias("id"), "ts", F.array(F.col("value") / 100, F.hour("ts") / 24, k / 100).alias("vec"), F.col("event_type").alias("label"))


_EVENT_TOTAL = """WITH e AS (SELECT value / 100 AS x0, hour(ts) / 24.0::DOUBLE AS x1, coalesce((props->>'$.k')::DOUBLE, 0) / 100 AS x2 FROM events)
SELECT count(*)::BIGINT AS n, """ + ", ".join([*(f"round(sum(x{i}), 4) AS s{i}" for i in range(3)), *(f"round(sum(x{i} * x{j}), 4) AS p{n}" for n, (i, j) in enumerate((i, j) for i in range(3) for j in range(i, 3)))]) + " FROM e"


@query(_EVENT_TOTAL)
def dynamic_conservation(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _conserved(dynamic.absorb(event_points(spark, sf_dir), 20, ("ts", "id")), 3)


@query(_EVENT_TOTAL)
def dynamic_microbatch_conservation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """First half of the arrivals exactly, the second half as one batch: nothing is lost by splitting."""
    e = event_points(spark, sf_dir).withColumn("cell", F.lit(""))
    early = F.pmod(F.xxhash64("id"), F.lit(2)) == 0
    start = dynamic.absorb(e.filter(early), 20, ("ts", "id"))
    return _conserved(dynamic.absorb_batch(start, e.filter(~early), 20, 3), 3)


@query("SELECT 0::BIGINT AS too_small, 0::BIGINT AS too_large")
def dynamic_size_bounds(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = dynamic.absorb(event_points(spark, sf_dir), 20, ("ts", "id"))
    return g.agg(F.count_if(F.col("n") < 20).alias("too_small"), F.count_if(F.col("n") > 39).alias("too_large"))


@query("SELECT 0::BIGINT AS different")
def stream_equals_replay(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Groups from Structured Streaming against the batch replay of the same arrivals."""
    import uuid

    shape = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    stream = spark.readStream.schema(shape).parquet(f"{sf_dir}/events.parquet*")
    k = F.coalesce(F.get_json_object("props", "$.k").cast("double"), F.lit(0.0))
    rows = stream.select(F.col("event_id").alias("id"), "ts", F.array(F.col("value") / 100, F.hour("ts") / 24, k / 100).alias("vec"), F.col("event_type").alias("label"))
    name = f"groups_{uuid.uuid4().hex}"
    run = maintain.maintain(rows, 20).writeStream.format("memory").queryName(name).outputMode("update").trigger(availableNow=True).start()
    run.awaitTermination()
    found = maintain.snapshot(spark.table(name)).select("group_id", "n", *entries("fs", 3, "s", 6))
    want = dynamic.absorb(event_points(spark, sf_dir), 20, ("ts", "id")).select("group_id", "n", *entries("fs", 3, "s", 6))
    return found.exceptAll(want).unionAll(want.exceptAll(found)).agg(F.count("*").alias("different"))


# --- nearest neighbours, accuracy, baselines -------------------------------------------------------------------------

_T6_SQL = """f AS (
  SELECT doc_id AS id, greatest(n_chars::DOUBLE, 1.0) AS nc, n_chars::DOUBLE AS f0, len(string_split(text, ' '))::DOUBLE AS f1, len(list_distinct(string_split(text, ' ')))::DOUBLE / len(string_split(text, ' ')) AS f2,
    length(regexp_replace(text, '[^0-9]', '', 'g')) AS d, length(regexp_replace(text, '[^A-Z]', '', 'g')) AS c, length(regexp_replace(text, '[^ -~]', '', 'g')) AS p FROM documents
), ft AS (SELECT f.id, f0, f1, f2, d / nc AS f3, c / nc AS f4, p / nc AS f5, quality::VARCHAR AS label FROM f JOIN labels ON f.id = labels.doc_id),
sp AS (SELECT *, """ + _U("'holdout:0:' || id") + """ < 0.25 AS test FROM ft),
ms AS (SELECT """ + ", ".join(f"avg(f{i}) AS m{i}, stddev_pop(f{i}) AS d{i}" for i in range(6)) + """ FROM sp WHERE NOT test),
z AS (SELECT id, label, test, """ + ", ".join(f"(f{i} - m{i}) / CASE WHEN d{i} = 0 THEN 1 ELSE d{i} END AS z{i}" for i in range(6)) + """ FROM sp, ms)"""
_D6 = " + ".join(f"(a.z{i} - b.z{i}) ** 2" for i in range(6))
_NEAR = f"WITH {_T6_SQL}, nn AS (SELECT b.id AS test_id, b.label AS truth, a.id, a.label, {_D6} AS dist, row_number() OVER (PARTITION BY b.id ORDER BY round({_D6}, 12), a.id) AS rank FROM z a, z b WHERE NOT a.test AND b.test)"


def quality_split(spark: SparkSession, sf_dir: str, seed: int = 0):
    """Scaled training and test rows of labelled documents."""
    rows = tables.documents_by(spark, sf_dir, "quality").withColumn("test", is_test(F.col("id"), 0.25, seed)).persist()
    train, test = rows.filter("not test").drop("test"), rows.filter("test").drop("test")
    scale = fit_scaler(train, "zscore", 6)
    # Distances of equal texts must tie, so scaled values are cut well above rounding.
    cut = lambda d: d.withColumn("vec", F.transform("vec", lambda x: F.round(x, 12)))
    return cut(scale.transform(train)), cut(scale.transform(test))


@query(_NEAR + "SELECT test_id, label AS predicted, truth FROM nn WHERE rank = 1")
def nn_original(spark: SparkSession, sf_dir: str) -> DataFrame:
    train, test = quality_split(spark, sf_dir)
    return baselines.original(train, test).join(test.select(F.col("id").alias("test_id"), F.col("label").alias("truth")), "test_id").select("test_id", "predicted", "truth")


@query(_NEAR + "SELECT count(*) AS n, round(avg((label = truth)::INTEGER), 8) AS accuracy FROM nn WHERE rank = 1")
def accuracy_original(spark: SparkSession, sf_dir: str) -> DataFrame:
    train, test = quality_split(spark, sf_dir)
    return rounded(metrics.accuracy(baselines.original(train, test), test), 8, "accuracy")


@query(_NEAR + ", v AS (SELECT test_id, truth, label, count(*) AS c, min(dist) AS d FROM nn WHERE rank <= 5 GROUP BY ALL) SELECT test_id, arg_min(label, (-c, d, label)) AS predicted FROM v GROUP BY test_id")
def knn_original(spark: SparkSession, sf_dir: str) -> DataFrame:
    train, test = quality_split(spark, sf_dir)
    return nearest.classify(train, test, 5)


@query(_NEAR + "SELECT test_id, id, rank::INTEGER AS rank, round(dist, 6) AS dist FROM nn WHERE rank <= 3")
def neighbor_rank(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The three nearest of each test row; distances that are equal to twelve digits are ties by id."""
    train, test = quality_split(spark, sf_dir)
    return rounded(nearest.neighbours(train, test, 3, 12).select("test_id", "id", "rank", "dist"), 6, "dist")


@query(_NEAR + "SELECT truth AS label, label AS predicted, count(*) AS n FROM nn WHERE rank = 1 GROUP BY ALL")
def confusion_original(spark: SparkSession, sf_dir: str) -> DataFrame:
    train, test = quality_split(spark, sf_dir)
    return metrics.confusion(baselines.original(train, test), test)


@query(_NEAR + ", r AS (SELECT truth, avg((label = truth)::INTEGER) AS recall FROM nn WHERE rank = 1 GROUP BY truth) SELECT round(avg(recall), 8) AS balanced_accuracy FROM r")
def balanced_accuracy_original(spark: SparkSession, sf_dir: str) -> DataFrame:
    train, test = quality_split(spark, sf_dir)
    return rounded(metrics.balanced_accuracy(metrics.confusion(baselines.original(train, test), test)), 8, "balanced_accuracy")


@query(f"WITH {_T6_SQL}, m AS (SELECT label, count(*) AS n FROM z WHERE NOT test GROUP BY label) SELECT id AS test_id, (SELECT arg_min(label, (-n, label)) FROM m) AS predicted FROM z WHERE test")
def majority_baseline(spark: SparkSession, sf_dir: str) -> DataFrame:
    train, test = quality_split(spark, sf_dir)
    return baselines.majority(train, test)


_SPEND = """s AS (SELECT o_custkey AS id, sum(o_totalprice) / 1e6 AS f0, avg(o_totalprice) / 1e5 AS f1, max(o_totalprice) / 1e5 AS f2, min(o_totalprice) / 1e5 AS f3, count(*)::DOUBLE AS target FROM orders GROUP BY o_custkey),
q AS (SELECT s.*, c_acctbal / 1e4 AS f4, """ + _U("'holdout:0:' || id") + """ < 0.25 AS test FROM s JOIN customer ON id = c_custkey)"""
_SPEND_D = " + ".join(f"(a.f{i} - b.f{i}) ** 2" for i in range(5))


def spend_split(spark: SparkSession, sf_dir: str):
    c = tables.customer_features(spark, sf_dir)
    vec = F.array(F.col("spend_sum") / 1e6, F.col("spend_avg") / 1e5, F.col("spend_max") / 1e5, F.col("spend_min") / 1e5, F.col("c_acctbal") / 1e4)
    p = c.select(F.col("c_custkey").alias("id"), vec.alias("vec"), F.lit(None).cast("string").alias("label"), F.col("n_orders").cast("double").alias("target"))
    return p.filter(~is_test(F.col("id"))), p.filter(is_test(F.col("id")))


@query(f"WITH {_SPEND} SELECT b.id AS test_id, arg_min(a.target, ({_SPEND_D}, a.id)) AS predicted FROM q a, q b WHERE NOT a.test AND b.test GROUP BY b.id")
def nn_regress_original(spark: SparkSession, sf_dir: str) -> DataFrame:
    return nearest.regress(*spend_split(spark, sf_dir))


@query(f"""WITH {_SPEND}, n AS (SELECT b.id, b.target AS t, arg_min(a.target, ({_SPEND_D}, a.id)) AS p FROM q a, q b WHERE NOT a.test AND b.test GROUP BY b.id, b.target)
SELECT count(*) AS n, round(avg((abs(p - t) < 1)::INTEGER), 8) AS strict, round(avg((abs(p - t) <= 1)::INTEGER), 8) AS within, round(avg((abs(round(p) - t) < 1)::INTEGER), 8) AS rounded_strict, round(avg((abs(round(p) - t) <= 1)::INTEGER), 8) AS rounded_within FROM n""")
def tolerance_accuracy_original(spark: SparkSession, sf_dir: str) -> DataFrame:
    train, test = spend_split(spark, sf_dir)
    return rounded(metrics.tolerance_accuracy(nearest.regress(train, test), test), 8, "strict", "within", "rounded_strict", "rounded_within")


@query(f"""{_SYNTH_2D}, t AS (SELECT id, x, y, nation FROM c WHERE {_U("'holdout:0:' || id")} < 0.25)
SELECT t.id AS test_id, arg_min(s.nation || '#' || s.ord, ((t.x - s.x) ** 2 + (t.y - s.y) ** 2, s.nation || '#' || s.ord)) AS nearest FROM t, syn s GROUP BY t.id""")
def nn_synthetic_2d(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each test customer's nearest synthetic row."""
    rows = classwise.as_train(synth.draw(nation_groups(spark, sf_dir), SECRET))
    test = customer2(spark, sf_dir).filter(is_test(F.col("id")))
    return nearest.neighbours(rows, test).select("test_id", F.col("id").alias("nearest"))


@query("SELECT 0::BIGINT AS different")
def knn_pruned_equals_full(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = static.form_groups(customer2(spark, sf_dir), 20, 1, "exact")
    rows = classwise.as_train(synth.draw(g, SECRET)).persist()
    test = customer2(spark, sf_dir).filter(is_test(F.col("id"), 0.1))
    a = nearest.pruned(rows, g, test, 2).select("test_id", "id")
    b = nearest.neighbours(rows, test).select("test_id", "id")
    return a.exceptAll(b).unionAll(b.exceptAll(a)).agg(F.count("*").alias("different"))


@query(_NATION + ", t AS (SELECT sum(n * (a + c)) AS within FROM g), w AS (SELECT count(*) * (var_pop(x) + var_pop(y)) AS total FROM c) SELECT round(within, 5) AS within, round(total, 5) AS total, round(within / total, 8) AS share FROM t, w")
def locality_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    f = metrics.locality(nation_groups(spark, sf_dir), 2)
    return f.select(F.round("within", 5).alias("within"), F.round("total", 5).alias("total"), F.round("share", 8).alias("share"))


@query("SELECT count(DISTINCT c_nationkey) AS groups, count(*)::BIGINT AS records, min(n) AS least, max(n) AS most, round(count(*) / count(DISTINCT c_nationkey)::DOUBLE, 8) AS average FROM customer JOIN (SELECT c_nationkey AS k, count(*) AS n FROM customer GROUP BY 1) ON k = c_nationkey")
def privacy_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rounded(metrics.privacy_profile(nation_groups(spark, sf_dir)), 8, "average")


@query("WITH g AS (SELECT count(*) AS n FROM customer GROUP BY c_nationkey) SELECT n, count(*) AS groups FROM g GROUP BY n")
def size_histogram(spark: SparkSession, sf_dir: str) -> DataFrame:
    return metrics.size_histogram(nation_groups(spark, sf_dir))


_MU_SYN = f"""{_SYNTH_2D}, oo AS (SELECT var_pop(x) AS a, covar_pop(x, y) AS b, var_pop(y) AS c FROM c), p AS (SELECT var_pop(x) AS a, covar_pop(x, y) AS b, var_pop(y) AS c FROM syn)
, pr AS (SELECT unnest([oo.a, oo.b, oo.c]) AS o, unnest([p.a, p.b, p.c]) AS p FROM oo, p) SELECT round(corr(o, p), 6) AS mu FROM pr"""


@query(_MU_SYN)
def mu_synth_2d(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = customer2(spark, sf_dir)
    return rounded(metrics.covariance_compatibility(c, synth.draw(nation_groups(spark, sf_dir), SECRET), 2), 6, "mu")


@query(f"""{_SYNTH_2D}, oo AS (SELECT avg(x) AS mx, avg(y) AS my, var_pop(x) AS a, covar_pop(x, y) AS b, var_pop(y) AS c FROM c), p AS (SELECT avg(x) AS mx, avg(y) AS my, var_pop(x) AS a, covar_pop(x, y) AS b, var_pop(y) AS c FROM syn)
SELECT round(sqrt((o.mx - p.mx) ** 2 + (o.my - p.my) ** 2) / sqrt(o.mx ** 2 + o.my ** 2), 6) AS mean_error,
  round(sqrt((o.a - p.a) ** 2 + 2 * (o.b - p.b) ** 2 + (o.c - p.c) ** 2) / sqrt(o.a ** 2 + 2 * o.b ** 2 + o.c ** 2), 6) AS covariance_error FROM oo AS o, p""")
def moment_error(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rounded(metrics.moment_error(customer2(spark, sf_dir), synth.draw(nation_groups(spark, sf_dir), SECRET), 2), 6, "mean_error", "covariance_error")


_DIAG = _NATION + f""", o AS (SELECT *, unnest(range(1, n + 1)) AS ord FROM g)
SELECT nation AS group_id, ord, round(mx + ({_U("'s3:' || nation || ':' || ord || ':1'")} - 0.5) * sqrt(12 * a), 5) AS x, round(my + ({_U("'s3:' || nation || ':' || ord || ':2'")} - 0.5) * sqrt(12 * c), 5) AS y FROM o"""


@query(_DIAG)
def diag_synth_2d(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = baselines.independent_columns(nation_groups(spark, sf_dir), SECRET)
    return s.select("group_id", "ord", F.round(F.get("vec", 0), 5).alias("x"), F.round(F.get("vec", 1), 5).alias("y"))


@query(f"WITH c AS ({_C2}) SELECT seg AS label, count(*) AS n, round(sum(x), 5) AS s0, round(sum(y), 5) AS s1 FROM c GROUP BY seg")
def global_group(spark: SparkSession, sf_dir: str) -> DataFrame:
    return baselines.global_group(customer2(spark, sf_dir), 2).select("label", "n", *entries("fs", 2, "s", 5))


_NOISY = f"o_totalprice / 1000 + 20.0 * (2 * {_U(chr(39) + '0:v:' + chr(39) + ' || o_orderkey || ' + chr(39) + ':1' + chr(39))} - 1)"


def noisy_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    o = tables.table(spark, sf_dir, "orders").select("o_orderkey", (F.col("o_totalprice") / 1000).alias("v"))
    return noise.perturb(o, "o_orderkey", ["v"], "uniform", 20.0, 0)


@query(f"SELECT o_orderkey, round({_NOISY}, 6) AS v FROM orders")
def noise_perturb(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rounded(noisy_orders(spark, sf_dir), 6, "v")


@query()
def noise_reconstruct_bayes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Density of order prices from perturbed ones, with its distance to the true one."""
    return _reconstructed(spark, sf_dir, "bayes")


@query()
def noise_reconstruct_em(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _reconstructed(spark, sf_dir, "em")


def _reconstructed(spark: SparkSession, sf_dir: str, variant: str) -> DataFrame:
    o = tables.table(spark, sf_dir, "orders").select((F.col("o_totalprice") / 1000).alias("v"))
    hi, bins = 520.0, 26
    found = noise.reconstruct(noisy_orders(spark, sf_dir), "v", "uniform", 20.0, 0.0, hi, bins, variant)
    true = noise.histogram(o, "v", 0.0, hi / bins, bins)
    true = noise.Density(0.0, hi / bins, true / max(1.0, true.sum()))
    facts = (noise.information_loss(true, found), noise.privacy(true), noise.conditional_privacy(true, "uniform", 20.0))
    return spark.createDataFrame([(b, float(p), float(t), *facts) for b, (p, t) in enumerate(zip(found.p, true.p, strict=True))], "bin int, found double, original double, information_loss double, privacy double, conditional_privacy double")


_PERTURBED = f"""WITH {_T6_SQL}, y AS (SELECT id, label, test, {', '.join('z%d + CASE WHEN test THEN 0 ELSE 0.5 * (2 * %s - 1) END AS z%d' % (i, _U(f"'0:{i}:' || id || ':1'"), i) for i in range(6))} FROM z)
SELECT b.id AS test_id, arg_min(a.label, ({_D6}, a.id)) AS predicted FROM y a, y b WHERE NOT a.test AND b.test GROUP BY b.id"""


@query(_PERTURBED)
def nn_on_perturbed(spark: SparkSession, sf_dir: str) -> DataFrame:
    train, test = quality_split(spark, sf_dir)
    return baselines.perturbed_neighbours(train, test, 6, "uniform", 0.5)


@query()
def noise_stump(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The single-attribute split from reconstructed class densities, and its accuracy on unperturbed test rows."""
    train, test = quality_split(spark, sf_dir)
    flat = lambda p: p.select("id", "label", *[F.get("vec", i).alias(f"z{i}") for i in range(6)])
    rows = noise.perturb(flat(train), "id", [f"z{i}" for i in range(6)], "uniform", 0.5, 0).persist()
    stump = noise.stump_classifier(rows, "label", {f"z{i}": (-4.0, 4.0) for i in range(6)}, "uniform", 0.5, bins=32)
    hit = flat(test).agg(F.count("*").alias("n"), F.avg((stump.predict(F.col(stump.column)) == F.col("label")).cast("double")).alias("accuracy"))
    return hit.select(F.lit(stump.column).alias("attribute"), F.lit(float(stump.cut)).alias("cut"), "n", "accuracy")


@query(f"WITH v AS (SELECT o_totalprice / 1e5 AS a, ({_NOISY}) / 100 AS b, o_custkey / 1000.0::DOUBLE AS c FROM orders) , pr AS (SELECT unnest([var_pop(a), covar_pop(a, c), var_pop(c)]) AS o, unnest([var_pop(b), covar_pop(b, c), var_pop(c)]) AS p FROM v) SELECT round(corr(o, p), 6) AS mu FROM pr")
def mu_noise(spark: SparkSession, sf_dir: str) -> DataFrame:
    o = tables.table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", (F.col("o_totalprice") / 1000).alias("v"))
    vec = lambda d: d.select(F.array(F.col("v") / 100, F.col("o_custkey") / 1000).alias("vec"))
    return rounded(metrics.covariance_compatibility(vec(o), vec(noise.perturb(o, "o_orderkey", ["v"], "uniform", 20.0, 0)), 2), 6, "mu")


@query("""WITH v AS (SELECT r_name AS place, floor(c_acctbal / 2500)::BIGINT AS band FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey)
SELECT place, band, count(*) AS n FROM v GROUP BY ALL HAVING count(*) >= 10""")
def generalize_nation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Nations lifted to regions; bands of balance; classes of fewer than 10 customers are left out."""
    return generalize.generalize(_nation_bands(spark, sf_dir), _hierarchies(spark, sf_dir), {"place": 1, "band": 0}, 10)


def _nation_bands(spark: SparkSession, sf_dir: str) -> DataFrame:
    n = tables.table(spark, sf_dir, "nation").select(F.col("n_nationkey").alias("c_nationkey"), F.col("n_name").alias("place"))
    return tables.table(spark, sf_dir, "customer").join(F.broadcast(n), "c_nationkey").select("c_custkey", "place", F.floor(F.col("c_acctbal") / 2500).alias("band"))


def _hierarchies(spark: SparkSession, sf_dir: str) -> dict[str, DataFrame]:
    n, r = tables.table(spark, sf_dir, "nation"), tables.table(spark, sf_dir, "region")
    up = n.join(r, n.n_regionkey == r.r_regionkey).select(F.col("n_name").alias("value"), F.lit(1).alias("level"), F.col("r_name").alias("general"))
    return {"place": up.unionAll(n.select(F.col("n_name"), F.lit(2), F.lit("all"))), "band": spark.range(-5, 20).select(F.col("id").alias("value"), F.lit(1).alias("level"), F.lit(0).cast("long").alias("general"))}


@query("""WITH v AS (SELECT r_name AS place, floor(c_acctbal / 2500)::BIGINT AS band, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ALL),
k AS (SELECT unnest([5, 10, 25, 50, 100])::INTEGER AS k)
SELECT k, sum(CASE WHEN n >= k THEN n ELSE 0 END)::BIGINT AS kept, count_if(n >= k)::BIGINT AS classes, round(sum(CASE WHEN n >= k THEN n ELSE 0 END) / sum(n)::DOUBLE, 8) AS share FROM v, k GROUP BY k""")
def generalize_rows_kept(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers that classes of at least k keep, by k, with nations lifted to regions."""
    n = generalize.generalize(_nation_bands(spark, sf_dir), _hierarchies(spark, sf_dir), {"place": 1, "band": 0}, 1)
    sizes = F.array(*[F.lit(k) for k in (5, 10, 25, 50, 100)])
    kept = F.sum(F.when(F.col("n") >= F.col("k"), F.col("n")).otherwise(0))
    out = n.select("n", F.explode(sizes).alias("k")).groupBy("k").agg(kept.alias("kept"), F.count_if(F.col("n") >= F.col("k")).alias("classes"), (kept / F.sum("n")).alias("share"))
    return rounded(out, 8, "share")


@query("""WITH b AS (SELECT n_name, r_name, floor(c_acctbal / 2500)::BIGINT AS band, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ALL),
l AS (SELECT p, q FROM range(3) x(p), range(2) y(q)),
c AS (SELECT p, q, CASE p WHEN 0 THEN n_name WHEN 1 THEN r_name ELSE 'all' END AS place, CASE q WHEN 0 THEN band ELSE 0 END AS lifted, sum(n) AS n FROM b, l GROUP BY ALL),
k AS (SELECT p, q, sum(CASE WHEN n >= 25 THEN n ELSE 0 END) AS kept FROM c GROUP BY p, q),
best AS (SELECT p, q FROM k WHERE (SELECT sum(n) FROM b) - kept <= 0.01 * (SELECT sum(n) FROM b) ORDER BY p + q, p, q LIMIT 1)
SELECT 'place' AS attribute, p::INTEGER AS level FROM best UNION ALL SELECT 'band', q::INTEGER FROM best""")
def generalize_lattice(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The least lifted levels that keep at least 99 % of the customers in classes of 25."""
    at = generalize.lowest_levels(_nation_bands(spark, sf_dir), _hierarchies(spark, sf_dir), {"place": 2, "band": 1}, 25, 0.01)
    return spark.createDataFrame([(c, v) for c, v in sorted((at or {}).items())], "attribute string, level int")


# --- the experiments ---------------------------------------------------------------------------------------------------


def _figure(name: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    return figures.grid(spark, sf_dir, name)


@query()
def figure_high_dimensional(spark: SparkSession, sf_dir: str) -> DataFrame:
    """64 attributes, two classes: ten group sizes, three seeds, 1 and 5 neighbours, static, dynamic and the printed split."""
    return _figure("w1_embeddings", spark, sf_dir)


@query()
def figure_sixteen_dimensional(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _figure("w1_embeddings16", spark, sf_dir)


@query()
def figure_multi_class(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _figure("w2_language", spark, sf_dir)


@query()
def figure_two_class(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _figure("w3_quality", spark, sf_dir)


@query()
def figure_rare_class(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _figure("w3_toxic", spark, sf_dir)


@query()
def figure_regression(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _figure("w4_orders", spark, sf_dir)


@query(_NEAR + ", a AS (SELECT round(avg((label = truth)::INTEGER), 8) AS accuracy FROM nn WHERE rank = 1) SELECT method, accuracy FROM a, (VALUES ('original'), ('static')) AS m(method)")
def figure_start(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Where the curves begin: static groups of one record classify as the records do."""
    found = figures.grid(spark, sf_dir, "w3_quality", (1,), ("original", "static"), (0,), (1,)).filter("measure = 'accuracy'")
    return found.select("method", F.round("value", 8).alias("accuracy"))


@query()
def accuracy_sweep_static(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.sweep(spark, sf_dir, ("w3_quality", "w4_orders"), (1, 10, 25), ("original", "static"))


@query()
def accuracy_sweep_dynamic(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.sweep(spark, sf_dir, ("w3_quality", "w4_orders"), (1, 10, 25), ("original", "dynamic"))


@query()
def mu_static_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.sweep(spark, sf_dir, ("w2_language",), (2, 20, 50), ("static",)).filter("measure like 'mu%'")


@query()
def mu_dynamic_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.sweep(spark, sf_dir, ("w2_language",), (2, 20, 50), ("dynamic",)).filter("measure like 'mu%'")


@query()
def label_noise(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Anomaly removal: a tenth of the training labels is flipped."""
    return workloads.sweep(spark, sf_dir, ("w3_quality",), (10,), ("original", "static", "dynamic"), flip=0.1)


@query()
def perturbation_comparison(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.perturbation(spark, sf_dir, (0.5, 2.0))


@query()
def data_size_effect(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.data_size(spark, sf_dir)


@query()
def perturbation_of_regression(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Additive noise on the regression workload, uniform and Gaussian."""
    found = [workloads.perturbation(spark, sf_dir, (0.5, 2.0), "w4_orders", dist=dist).withColumn("method", F.concat_ws(" ", F.lit(dist), "method")) for dist in ("uniform", "gaussian")]
    return found[0].unionByName(found[1])


@query()
def line_on_synthetic(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Linear regression, trained on records and on synthetic rows of k = 10, by its share of test rows within one."""
    return workloads.regression_on_synthetic(spark, sf_dir)


@query(_NEAR + """, t AS (SELECT label, count(*) AS c FROM z WHERE NOT test GROUP BY label), m AS (SELECT arg_min(label, (-c, label)) AS label FROM t), a AS (SELECT avg((label = truth)::INTEGER) AS original FROM nn WHERE rank = 1),
b AS (SELECT avg((z.label = m.label)::INTEGER) AS method FROM z, m WHERE test) SELECT round(method, 8) AS method, round(original, 8) AS original, round(method - original, 8) AS delta FROM a, b""")
def accuracy_delta(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Accuracy of a baseline, the majority class, less that of the classifier on the records."""
    train, test = quality_split(spark, sf_dir)
    one = lambda pred: metrics.accuracy(pred, test)
    return rounded(metrics.delta(one(baselines.majority(train, test)), one(baselines.original(train, test))), 8, "method", "original", "delta")


@query()
def tree_on_synthetic(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.downstream_accuracy(spark, sf_dir)


@query("""SELECT l_returnflag AS label, count(*) AS n, round(avg(l_quantity), 4) AS m0, round(avg(l_extendedprice), 4) AS m1, round(avg(l_discount), 4) AS m2, round(avg(l_tax), 4) AS m3,
round(avg(l_extendedprice * (1 - l_discount)), 4) AS m4 FROM lineitem GROUP BY l_returnflag""")
def anonymize_lineitem(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Scale workload: all of lineitem, k = 20, blocked and fused, moment-exact, so that each class keeps its means."""
    s = pipeline.anonymize(tables.lineitem(spark, sf_dir), 20, SECRET, mode="blocked", exact_moments=True)
    return s.groupBy("label").agg(F.count("*").alias("n"), *[F.round(F.avg(F.get("vec", i)), 4).alias(f"m{i}") for i in range(5)])


@query("SELECT count(*)::BIGINT AS n FROM events")
def maintain_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Stream workload as a replay: all events in order, space cut into cells that run in parallel."""
    e = event_points(spark, sf_dir)
    tree = blocks.fit_tree(e, e.count(), 5_000)
    at = blocks.safe_cells(blocks.assign(e, tree), 20)
    return dynamic.absorb(at, 20, ("ts", "id")).agg(F.sum("n").alias("n"))


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Class-wise static anonymization of labelled documents, k = 10: group_id, ord, label, vec."""
    return pipeline.anonymize(tables.documents_by(spark, sf_dir), 10, SECRET, mode="exact")
