"""Queries of the operators around the methods: sources, features, joins, windows, sets, functions."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from anonspark.functions.features import fit_scaler
from anonspark.functions.hashing import is_test, order_key, uniform
from anonspark.functions.packed import dot, squared_distance
from anonspark.operators import dynamic, nearest, noise, spectral, static
from anonspark.registry.base import query, rounded, uniform_sql
from anonspark.registry.methods import _C2, _NATION, customer2, nation_groups
from anonspark.sources import tables
from anonspark.streaming import maintain


@query(" UNION ALL ".join(f"SELECT '{t}' AS name, count(*) AS n FROM {t}" for t in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings")))
def scan_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = None
    for t in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings"):
        one = tables.table(spark, sf_dir, t).agg(F.count("*").alias("n")).select(F.lit(t).alias("name"), "n")
        out = one if out is None else out.unionAll(one)
    return out


@query("SELECT l_orderkey, l_linenumber, l_partkey, l_suppkey, round(l_extendedprice * (1 - l_discount), 4) AS net, round(l_extendedprice * (1 - l_discount) * (1 + l_tax), 6) AS charge, datediff('day', DATE '1970-01-01', l_shipdate::DATE)::INTEGER AS ship_day FROM lineitem")
def features_lineitem(spark: SparkSession, sf_dir: str) -> DataFrame:
    net = F.col("l_extendedprice") * (1 - F.col("l_discount"))
    return tables.table(spark, sf_dir, "lineitem").select(
        "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", F.round(net, 4).alias("net"), F.round(net * (1 + F.col("l_tax")), 6).alias("charge"), F.datediff(F.to_date("l_shipdate"), F.lit("1970-01-01").cast("date")).alias("ship_day")
    )


@query("SELECT c_custkey, round(sum(o_totalprice), 3) AS spend_sum, round(avg(o_totalprice), 7) AS spend_avg, max(o_totalprice) AS spend_max, min(o_totalprice) AS spend_min, count(*) AS n_orders FROM customer JOIN orders ON c_custkey = o_custkey GROUP BY c_custkey")
def features_customer(spark: SparkSession, sf_dir: str) -> DataFrame:
    f = tables.customer_features(spark, sf_dir)
    return f.select("c_custkey", F.round("spend_sum", 3).alias("spend_sum"), F.round("spend_avg", 7).alias("spend_avg"), "spend_max", "spend_min", "n_orders")


@query(f"SELECT doc_id, {uniform_sql(chr(39) + 'holdout:0:' + chr(39) + ' || doc_id')} < 0.25 AS test FROM documents")
def holdout_split(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tables.table(spark, sf_dir, "documents").select("doc_id", is_test(F.col("doc_id")).alias("test"))


@query(f"WITH c AS ({_C2}), m AS (SELECT avg(x) AS mx, stddev_pop(x) AS dx, avg(y) AS my, stddev_pop(y) AS dy FROM c) SELECT id, round((x - mx) / dx, 6) AS x, round((y - my) / dy, 6) AS y FROM c, m")
def scale_zscore(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _scaled(spark, sf_dir, "zscore")


@query(f"WITH c AS ({_C2}), m AS (SELECT min(x) AS mx, max(x) - min(x) AS dx, min(y) AS my, max(y) - min(y) AS dy FROM c) SELECT id, round((x - mx) / dx, 6) AS x, round((y - my) / dy, 6) AS y FROM c, m")
def scale_minmax(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _scaled(spark, sf_dir, "minmax")


def _scaled(spark: SparkSession, sf_dir: str, kind: str) -> DataFrame:
    c = customer2(spark, sf_dir)
    s = fit_scaler(c, kind, 2).transform(c)
    return s.select("id", F.round(F.get("vec", 0), 6).alias("x"), F.round(F.get("vec", 1), 6).alias("y"))


@query("SELECT quality, toxic, count(*) AS n, sum(n_chars)::BIGINT AS chars FROM documents JOIN labels USING (doc_id) GROUP BY ALL")
def join_features_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    d, x = tables.table(spark, sf_dir, "documents").select("doc_id", "n_chars"), tables.table(spark, sf_dir, "labels")
    return d.join(x, "doc_id").groupBy("quality", "toxic").agg(F.count("*").alias("n"), F.sum("n_chars").alias("chars"))


@query("SELECT r_name, count(*) AS customers FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name")
def join_features_region(spark: SparkSession, sf_dir: str) -> DataFrame:
    n, r = tables.table(spark, sf_dir, "nation"), tables.table(spark, sf_dir, "region")
    place = n.join(r, n.n_regionkey == r.r_regionkey).select(F.col("n_nationkey").alias("c_nationkey"), "r_name")
    return tables.table(spark, sf_dir, "customer").join(F.broadcast(place), "c_nationkey").groupBy("r_name").agg(F.count("*").alias("customers"))


@query("SELECT p_size, count(*) AS n, round(covar_pop(l_quantity / 50, p_retailprice / 1000), 8) + 0.0::DOUBLE AS cov FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY p_size")
def join_features_part(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = tables.table(spark, sf_dir, "part").select(F.col("p_partkey").alias("l_partkey"), "p_size", "p_retailprice")
    j = tables.table(spark, sf_dir, "lineitem").select("l_partkey", "l_quantity").join(p, "l_partkey")
    return j.groupBy("p_size").agg(F.count("*").alias("n"), (F.round(F.covar_pop(F.col("l_quantity") / 50, F.col("p_retailprice") / 1000), 8) + 0.0).alias("cov"))


@query(f"{_NATION} SELECT c.id, arg_min(g.nation, ((c.x - g.mx) ** 2 + (c.y - g.my) ** 2, g.nation)) AS group_id FROM c, g GROUP BY c.id")
def nearest_centroid(spark: SparkSession, sf_dir: str) -> DataFrame:
    one = customer2(spark, sf_dir).withColumns({"label": F.lit("all"), "cell": F.lit("")})
    return dynamic.nearest_centroid(one, nation_groups(spark, sf_dir).withColumn("label", F.lit("all")), 2).select("id", "group_id")


@query("""WITH s AS (SELECT s_suppkey AS id, s_acctbal / 1000 AS x, s_nationkey AS y FROM supplier), p AS (SELECT a.id AS test_id, b.id, row_number() OVER (PARTITION BY a.id ORDER BY (a.x - b.x) ** 2 + (a.y - b.y) ** 2, b.id) AS rank FROM s a, s b WHERE a.id <> b.id)
SELECT test_id, id, rank::INTEGER AS rank FROM p WHERE rank <= 4""")
def knn_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = tables.supplier(spark, sf_dir)
    near = nearest.neighbours(s, s, 5).filter("id <> test_id")  # itself among them, or five others
    return near.withColumn("rank", F.row_number().over(Window.partitionBy("test_id").orderBy("dist", "id"))).filter("rank <= 4").select("test_id", "id", "rank")


@query(f"WITH c AS ({_C2}), s AS (SELECT * FROM c ORDER BY md5('7:' || id) LIMIT 1) SELECT c.id, round((c.x - s.x) ** 2 + (c.y - s.y) ** 2, 8) AS dist FROM c, s ORDER BY (c.x - s.x) ** 2 + (c.y - s.y) ** 2, c.id LIMIT 25")
def topk_nearest(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = customer2(spark, sf_dir)
    s = F.broadcast(c.orderBy(order_key(7, F.col("id"))).limit(1).select(F.col("vec").alias("v")))
    return rounded(c.crossJoin(s).select("id", squared_distance(F.col("vec"), F.col("v")).alias("dist")).orderBy("dist", "id").limit(25), 8, "dist")


@query(_NATION + "SELECT nation AS label, round(l1, 8) AS l1 FROM l ORDER BY l1 DESC, nation LIMIT 5")
def topk_wide_groups(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = nation_groups(spark, sf_dir).select("label", F.get(spectral.decompose()["lambda"], 0).alias("l1"))
    return rounded(g.orderBy(F.col("l1").desc(), "label").limit(5), 8, "l1")


@query(f"WITH c AS ({_C2}), s AS (SELECT * FROM c ORDER BY md5('7:' || id) LIMIT 1), g AS (SELECT c.id FROM c, s ORDER BY c.id <> s.id, (c.x - s.x) ** 2 + (c.y - s.y) ** 2, c.id LIMIT 20) SELECT id FROM c WHERE id NOT IN (SELECT id FROM g)")
def live_after_first_group(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = customer2(spark, sf_dir)
    return c.join(static.first_group(c, 20, 7).select("id"), "id", "left_anti").select("id")


@query("SELECT doc_id FROM documents EXCEPT ALL SELECT doc_id FROM labels")
def live_except(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tables.table(spark, sf_dir, "documents").select("doc_id").exceptAll(tables.table(spark, sf_dir, "labels").select("doc_id"))


@query("SELECT doc_id FROM documents INTERSECT SELECT doc_id FROM labels")
def labelled_intersect(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tables.table(spark, sf_dir, "documents").select("doc_id").intersect(tables.table(spark, sf_dir, "labels").select("doc_id"))


@query("SELECT DISTINCT l_returnflag, l_linestatus FROM lineitem")
def distinct_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tables.table(spark, sf_dir, "lineitem").select("l_returnflag", "l_linestatus").distinct()


@query("""SELECT doc_id, len(string_split(text, ' '))::BIGINT AS tokens, len(list_distinct(string_split(text, ' ')))::BIGINT AS distinct_tokens, length(regexp_replace(text, '[^0-9]', '', 'g'))::BIGINT AS digits,
length(regexp_replace(text, '[^A-Z]', '', 'g'))::BIGINT AS capitals, length(regexp_replace(text, '[^ -~]', '', 'g'))::BIGINT AS printable FROM documents""")
def text_features(spark: SparkSession, sf_dir: str) -> DataFrame:
    left = lambda p: F.length(F.regexp_replace("text", p, "")).cast("long")
    tokens = F.split("text", " ")
    return tables.table(spark, sf_dir, "documents").select(
        "doc_id", F.size(tokens).cast("long").alias("tokens"), F.size(F.array_distinct(tokens)).cast("long").alias("distinct_tokens"), left("[^0-9]").alias("digits"), left("[^A-Z]").alias("capitals"), left("[^ -~]").alias("printable")
    )


@query("SELECT o_orderkey, year(o_orderdate)::INTEGER AS y, month(o_orderdate)::INTEGER AS m, datediff('day', DATE '1970-01-01', o_orderdate::DATE)::INTEGER AS day FROM orders")
def date_features(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tables.table(spark, sf_dir, "orders").select("o_orderkey", F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m"), F.datediff(F.to_date("o_orderdate"), F.lit("1970-01-01").cast("date")).alias("day"))


_BM = f"5.0 * sqrt(-2 * ln(1 - {uniform_sql(chr(39) + '1:v:' + chr(39) + ' || o_orderkey || ' + chr(39) + ':1' + chr(39))})) * cos({2 * math.pi!r} * {uniform_sql(chr(39) + '1:v:' + chr(39) + ' || o_orderkey || ' + chr(39) + ':2' + chr(39))})"


@query(f"SELECT o_orderkey, round({_BM}, 6) AS v FROM orders")
def box_muller_noise(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tables.table(spark, sf_dir, "orders").select("o_orderkey", F.round(noise.noise("gaussian", 5.0, 1, F.col("o_orderkey"), "v"), 6).alias("v"))


@query("SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: (x::DOUBLE - 0.125) * (x::DOUBLE - 0.125))), 8) AS far, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 8) AS norm FROM embeddings")
def array_distance(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = F.col("embedding").cast("array<double>")
    return tables.table(spark, sf_dir, "embeddings").select("vec_id", F.round(squared_distance(v, F.transform(v, lambda x: F.lit(0.125))), 8).alias("far"), F.round(dot(v, v), 8).alias("norm"))


@query("SELECT event_type, (props->>'$.k')::BIGINT AS k, count(*) AS n FROM events GROUP BY ALL")
def json_feature(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tables.table(spark, sf_dir, "events").groupBy("event_type", F.get_json_object("props", "$.k").cast("long").alias("k")).agg(F.count("*").alias("n"))


@query("SELECT event_id, coalesce(epoch(date_trunc('second', ts)) - epoch(date_trunc('second', lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id))), 0)::DOUBLE AS gap FROM events")
def event_gaps(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tables.event_features(spark, sf_dir).select("event_id", "gap")


@query("SELECT event_id, count(*) OVER w AS n, round(sum(value / 100) OVER w, 6) AS s, round(sum(value * value / 10000) OVER w, 9) AS q FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING)")
def running_moments(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    x = F.col("value") / 100
    return tables.table(spark, sf_dir, "events").select("event_id", F.count("*").over(w).alias("n"), F.round(F.sum(x).over(w), 6).alias("s"), F.round(F.sum(x * x).over(w), 9).alias("q"))


_WINDOW = "SELECT strftime(start, '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n, round(sum(x), 6) AS s0, round(sum(x * x), 6) AS p0 FROM w GROUP BY start"


def _windows(spark: SparkSession, sf_dir: str, **how) -> DataFrame:
    e = tables.table(spark, sf_dir, "events").select("ts", F.array(F.col("value") / 100).alias("vec"))
    m = maintain.windowed_moments(e, 1, **how)
    return m.select(F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n", F.round(F.get("fs", 0), 6).alias("s0"), F.round(F.get("sc", 0), 6).alias("p0"))


@query("WITH w AS (SELECT date_trunc('hour', ts) AS start, value / 100 AS x FROM events) " + _WINDOW)
def windows_tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _windows(spark, sf_dir, size="1 hour")


@query("WITH w AS (SELECT time_bucket(INTERVAL '30 minutes', ts) - o * INTERVAL '30 minutes' AS start, value / 100 AS x FROM events, range(0, 2) t(o)) " + _WINDOW)
def windows_sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _windows(spark, sf_dir, size="1 hour", slide="30 minutes")


@query("""WITH g AS (SELECT ts, value / 100 AS x, CASE WHEN ts < lag(ts) OVER (ORDER BY ts) + INTERVAL '20 minutes' THEN 0 ELSE 1 END AS new FROM events),
s AS (SELECT ts, x, sum(new) OVER (ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g), w AS (SELECT min(ts) OVER (PARTITION BY k) AS start, x FROM s) """ + _WINDOW)
def windows_session(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _windows(spark, sf_dir, session="20 minutes")


@query("SELECT CASE WHEN o_totalprice < 100000 THEN 'low' WHEN o_totalprice < 300000 THEN 'mid' ELSE 'high' END AS band, count(*) AS n, round(min(o_totalprice), 2) AS lo FROM orders GROUP BY band")
def band_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Range join with a table of three bands."""
    bands = spark.createDataFrame([("low", -1e300, 1e5), ("mid", 1e5, 3e5), ("high", 3e5, 1e300)], "band string, a double, b double")
    o = tables.table(spark, sf_dir, "orders").select("o_totalprice")
    return o.join(F.broadcast(bands), (F.col("o_totalprice") >= F.col("a")) & (F.col("o_totalprice") < F.col("b"))).groupBy("band").agg(F.count("*").alias("n"), F.round(F.min("o_totalprice"), 2).alias("lo"))


@query("""WITH d AS (SELECT DISTINCT date_trunc('day', ts) AS day FROM events), u AS (SELECT d.day, e.event_type, count(*) AS n, arg_max(e.event_id, (e.ts, e.event_id)) AS last FROM d JOIN events e ON e.ts < d.day GROUP BY ALL)
SELECT strftime(day, '%Y-%m-%d') AS day, event_type, n, last FROM u""")
def snapshot_asof(spark: SparkSession, sf_dir: str) -> DataFrame:
    """State of each type as of the start of each day: records so far and the last one, by a running window over daily merges."""
    e = tables.table(spark, sf_dir, "events")
    daily = e.groupBy(F.date_trunc("day", "ts").alias("day"), "event_type").agg(F.count("*").alias("n"), F.max(F.struct("ts", "event_id")).alias("last"))
    grid = daily.select("day").distinct().crossJoin(F.broadcast(daily.select("event_type").distinct()))
    w = Window.partitionBy("event_type").orderBy("day").rowsBetween(Window.unboundedPreceding, -1)
    run = grid.join(daily, ["day", "event_type"], "left").select("day", "event_type", F.sum("n").over(w).alias("n"), F.max("last").over(w)["event_id"].alias("last"))
    return run.filter("n is not null").select(F.date_format("day", "yyyy-MM-dd").alias("day"), "event_type", "n", "last")


@query("SELECT ntile, count(*) AS n FROM (SELECT ntile(8) OVER (ORDER BY md5('5:' || s_suppkey)) AS ntile FROM supplier) GROUP BY ntile")
def ntile_blocks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Equal random parts; a global order, so for small tables only. The block tree takes its place on large ones."""
    w = Window.orderBy(order_key(5, F.col("s_suppkey")))
    return tables.table(spark, sf_dir, "supplier").select(F.ntile(8).over(w).cast("long").alias("ntile")).groupBy("ntile").agg(F.count("*").alias("n"))


@query("SELECT event_type, count(*) AS n, round(sum(u), 5) AS s FROM (SELECT event_type, " + uniform_sql("'u:' || event_id") + " AS u FROM events) GROUP BY event_type")
def hash_uniforms(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tables.table(spark, sf_dir, "events").groupBy("event_type").agg(F.count("*").alias("n"), F.round(F.sum(uniform("u", F.col("event_id"))), 5).alias("s"))


@query("SELECT label, map_from_entries(list((b, n) ORDER BY b)) IS NOT NULL AS has_map, sum(n)::BIGINT AS n, count(*) AS bins FROM (SELECT event_type AS label, floor(value / 10)::BIGINT AS b, count(*) AS n FROM events GROUP BY ALL) GROUP BY label")
def density_map(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Histogram of each class as a map."""
    h = tables.table(spark, sf_dir, "events").groupBy(F.col("event_type").alias("label"), F.floor(F.col("value") / 10).alias("b")).agg(F.count("*").alias("n"))
    m = h.groupBy("label").agg(F.map_from_entries(F.collect_list(F.struct("b", "n"))).alias("m"))
    total = F.aggregate(F.map_values("m"), F.lit(0).cast("long"), lambda s, x: s + x)
    return m.select("label", F.col("m").isNotNull().alias("has_map"), total.alias("n"), F.size("m").cast("long").alias("bins"))


@query("SELECT c_nationkey::VARCHAR AS label, count(*) AS n FROM customer GROUP BY c_nationkey")
def sql_surface(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Synthetic rows through the registered SQL table function."""
    from anonspark import sql

    sql.register(spark)
    nation_groups(spark, sf_dir).select("group_id", "n", "fs", "sc").createOrReplaceTempView("gm_groups")
    return spark.sql("SELECT g.group_id AS label, count(*) AS n FROM gm_groups g, LATERAL gm_draw(g.group_id, g.n, g.fs, g.sc, 's3') d GROUP BY g.group_id")


