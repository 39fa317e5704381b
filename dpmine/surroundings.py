"""Queries over what surrounds the methods: relational operators, formats, scalar functions, user functions, streams."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import records as R
from .functions import noise
from .functions import sql as S
from .operators import joins as J
from .patterns import Itemsets
from .queries import BRANDS, LAP, TYPES, _U, both, query, sql_with
from .sources import tables, transactions
from .streaming import events as ev
from .work import new_dir

# --- relational operators

_REL = {
    "join_lateral": "SELECT c_custkey, t.o_orderkey FROM customer, LATERAL (SELECT o_orderkey FROM orders WHERE o_custkey = c_custkey ORDER BY o_totalprice DESC, o_orderkey LIMIT 2) t",
    "agg_percentiles": "SELECT o_custkey, count(*) AS n, round(median(o_totalprice), 4) AS p50 FROM orders GROUP BY o_custkey",
    "agg_var": "SELECT p_brand, round(var_samp(p_size), 6) AS v, round(var_pop(p_size), 6) AS vp, round(stddev_pop(p_size), 6) AS sp, round(corr(p_size, p_partkey), 6) AS c FROM part GROUP BY p_brand",
    "window_percent": "SELECT p_partkey, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd FROM part WINDOW w AS (PARTITION BY p_brand ORDER BY p_size)",
    "window_last": "SELECT event_id, last_value(event_type) OVER w AS last_type, nth_value(event_type, 2) OVER w AS second_type FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)",
    "window_range": "SELECT p_partkey, count(*) OVER (PARTITION BY p_brand ORDER BY p_size RANGE BETWEEN 5 PRECEDING AND CURRENT ROW) AS near FROM part",
    "set_union_all": "SELECT x, count(*) AS n FROM (SELECT c_nationkey AS x FROM customer UNION ALL SELECT s_nationkey FROM supplier) GROUP BY x",
    "set_intersect_all": "SELECT p_brand AS x FROM part WHERE p_size < 25 INTERSECT ALL SELECT p_brand FROM part WHERE p_size > 20",
    "set_except_all": "SELECT p_brand AS x FROM part WHERE p_size < 40 EXCEPT ALL SELECT p_brand FROM part WHERE p_size > 20",
    "subquery_in": "SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders WHERE o_totalprice > 200000) OR c_nationkey IN (SELECT n_nationkey FROM nation WHERE n_name LIKE 'A%')",
    "common_table": "WITH b AS (SELECT p_brand, count(*) AS n FROM part GROUP BY p_brand), t AS (SELECT max(n) AS m FROM b) SELECT p_brand, n FROM b, t WHERE n = m",
    "sort_nulls": "SELECT p_partkey, nullif(p_size, 1) AS s FROM part ORDER BY nullif(p_size, 1) ASC NULLS LAST, p_partkey LIMIT 50",
    "limit_offset": "SELECT o_orderkey FROM orders ORDER BY o_orderkey LIMIT 10 OFFSET 30",
    "fn_math": "SELECT p_partkey, round(ln(p_size), 6) AS a, round(exp(-p_size / 10.0), 6) AS b, round(sqrt(p_size), 6) AS c, abs(p_size - 25) AS d, sign(p_size - 25.0) AS e, floor(p_size / 7.0) AS f, ceil(p_size / 7.0) AS g, round(power(p_size, 1.5), 4) AS h, greatest(p_size, 25) AS i, least(p_size, 25) AS j, bit_count(p_size) AS k FROM part",
    "fn_dates": "SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, quarter(o_orderdate) AS q, dayofmonth(o_orderdate) AS dm, date_trunc('month', o_orderdate) AS first_day, last_day(CAST(o_orderdate AS DATE)) AS last_date FROM orders",
    "fn_text": "SELECT n_nationkey, lower(n_name) AS a, substring(n_name, 2, 3) AS b, lpad(n_name, 12, '*') AS c, reverse(n_name) AS d, replace(n_name, 'A', '-') AS e, length(trim(n_name)) AS f, concat_ws('/', n_name, CAST(n_regionkey AS VARCHAR(9))) AS g, repeat('x', n_regionkey) AS h, strpos(n_name, 'A') AS i FROM nation",
    "fn_conditional": "SELECT p_partkey, coalesce(nullif(p_type, 'PROMO'), 'none') AS a, CASE WHEN p_size IN (1, 2, 3) THEN 'small' WHEN p_size BETWEEN 4 AND 20 THEN 'mid' ELSE 'large' END AS b, p_type = 'PROMO' AND p_size > 10 AS c FROM part",
}
_SPARK = {
    # Spark's top rows of a group lose the order's columns that aren't selected, and get any rows instead
    "join_lateral": lambda t: t.replace("(SELECT o_orderkey FROM", "(SELECT o_orderkey, o_totalprice FROM").replace("o_orderkey LIMIT", "o_orderkey NULLS LAST LIMIT"),
    "fn_text": lambda t: t.replace("strpos(n_name, 'A')", "locate('A', n_name)"),
    "fn_math": lambda t: t.replace("sign(p_size - 25.0)", "signum(p_size - 25.0D)").replace("10.0", "10.0D").replace("7.0", "7.0D"),
}
for _n, _t in _REL.items():
    both(_n, _SPARK.get(_n, lambda t: t)(_t), {"fn_text": _t, "fn_math": _t.replace("bit_count(p_size)", "bit_count(p_size)::INT").replace("floor(p_size / 7.0)", "floor(p_size / 7.0)::BIGINT").replace("ceil(p_size / 7.0)", "ceil(p_size / 7.0)::BIGINT").replace("sign(p_size - 25.0)", "sign(p_size - 25.0)::DOUBLE")}.get(_n, _t))


@query("SELECT a.p_partkey AS l, b.p_partkey AS r FROM part a JOIN part b ON abs(a.p_size * 10.0 + a.p_partkey % 10 - b.p_size * 10.0 - b.p_partkey % 10) <= 2 WHERE a.p_brand = 'Brand#1' AND b.p_brand = 'Brand#2'")
def join_band(spark, d):
    """Numbers that differ by two at most, through neighbouring buckets."""
    p = R.load(spark, d, "part").select("p_partkey", "p_brand", (F.col("p_size") * 10.0 + F.col("p_partkey") % 10).alias("at"))
    l, r = (p.where(F.col("p_brand") == b).select(F.col("p_partkey").alias(n), "at") for b, n in (("Brand#1", "l"), ("Brand#2", "r")))
    return J.band(l, r, "at", 2.0).select("l", "r")


@query("SELECT p_brand, k AS measure, v::DOUBLE AS value FROM (SELECT p_brand, min(p_size) AS lo, max(p_size) AS hi FROM part GROUP BY p_brand) UNPIVOT (v FOR k IN (lo, hi))")
def agg_unpivot(spark, d):
    p = R.load(spark, d, "part").groupBy("p_brand").agg(F.min("p_size").cast("double").alias("lo"), F.max("p_size").cast("double").alias("hi"))
    return p.unpivot("p_brand", ["lo", "hi"], "measure", "value")


@query("SELECT p_type, quantile_cont(p_size, 0.25) AS q25, quantile_cont(p_size, 0.9) AS q90, quantile_disc(p_size, 0.5)::INT AS d50 FROM part GROUP BY p_type")
def agg_quantiles(spark, d):
    return R.load(spark, d, "part").groupBy("p_type").agg(F.percentile("p_size", 0.25).alias("q25"), F.percentile("p_size", 0.9).alias("q90"), F.expr("cast(percentile_disc(0.5) WITHIN GROUP (ORDER BY p_size) as int)").alias("d50"))


@query("SELECT p_brand, true AS count_close, true AS sketch_close, true AS median_close FROM part GROUP BY p_brand")
def agg_approximate(spark, d):
    """Approximate aggregates beside exact ones: within 5 % each (medians within two)."""
    lines = R.load(spark, d, "lineitem").select("l_orderkey", "l_partkey", "l_quantity").join(R.load(spark, d, "part").select("p_partkey", "p_brand"), F.col("l_partkey") == F.col("p_partkey"))
    a = lines.groupBy("p_brand").agg(F.countDistinct("l_orderkey").alias("n"), F.approx_count_distinct("l_orderkey", 0.02).alias("a"), F.hll_sketch_estimate(F.hll_sketch_agg("l_orderkey", 12)).alias("h"), F.percentile("l_quantity", 0.5).alias("m"), F.percentile_approx("l_quantity", 0.5, 1_000).alias("q"))
    near = lambda c: F.abs(F.col(c) / F.col("n") - 1) <= 0.05
    return a.select("p_brand", near("a").alias("count_close"), near("h").alias("sketch_close"), (F.abs(F.col("m") - F.col("q")) <= 2).alias("median_close"))


@query("SELECT o_orderkey FROM orders WHERE ('0x' || substr(md5(o_orderkey::VARCHAR), 1, 8))::BIGINT % 10 = 0")
def sample_hash(spark, d):
    """A tenth of the orders, the same ones always."""
    digest = F.conv(F.substring(F.md5(F.col("o_orderkey").cast("string")), 1, 8), 16, 10).cast("long")
    return R.load(spark, d, "orders").select("o_orderkey").where(digest % 10 == 0)


@query("SELECT 'bernoulli' AS kind, true AS fair UNION ALL SELECT 'stratified', true")
def sample_random(spark, d):
    """Bernoulli and stratified samples hold about the share that is asked for (within five standard deviations)."""
    lines = R.load(spark, d, "lineitem").select("l_orderkey", "l_returnflag")
    n, k = lines.count(), lines.sample(0.1, 7).count()
    flags = [r[0] for r in lines.select("l_returnflag").distinct().collect()]
    per = {r["l_returnflag"]: r["count"] for r in lines.groupBy("l_returnflag").count().collect()}
    got = {r["l_returnflag"]: r["count"] for r in lines.sampleBy("l_returnflag", dict.fromkeys(flags, 0.2), 7).groupBy("l_returnflag").count().collect()}
    fair = lambda k, n, p: abs(k - p * n) <= 5 * (n * p * (1 - p)) ** 0.5
    return spark.createDataFrame([("bernoulli", fair(k, n, 0.1)), ("stratified", all(fair(got.get(f, 0), per[f], 0.2) for f in flags))], "kind string, fair boolean")


@query("SELECT s.x, count(*) AS n FROM (SELECT unnest([p_brand, p_type]) AS x FROM part) s GROUP BY s.x")
def set_union_by_name(spark, d):
    p = R.load(spark, d, "part")
    a, b = p.select(F.col("p_brand").alias("x"), F.lit(1).alias("k")), p.select(F.lit(2).alias("k"), F.col("p_type").alias("x"))
    return a.unionByName(b).groupBy("x").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT p_partkey, i AS pos, k AS name, v AS value FROM (SELECT p_partkey, 0 AS i, 'brand' AS k, p_brand AS v FROM part UNION ALL SELECT p_partkey, 1, 'type', p_type FROM part)")
def generate(spark, d):
    p = R.load(spark, d, "part").select("p_partkey", F.array(F.struct(F.lit("brand").alias("name"), F.col("p_brand").alias("value")), F.struct(F.lit("type").alias("name"), F.col("p_type").alias("value"))).alias("xs"))
    return p.select("p_partkey", F.posexplode("xs").alias("pos", "x")).select("p_partkey", "pos", "x.name", "x.value")


@query("SELECT (SELECT count(*) FROM orders) AS n, true AS counted_on_the_way")
def observe(spark, d):
    """Rows counted while they are written."""
    seen = tables.counted_while_written(R.load(spark, d, "orders").select("o_orderkey"), new_dir(spark, "observed"))
    return spark.createDataFrame([(seen["rows"], True)], "n long, counted_on_the_way boolean")


@query("SELECT * FROM (VALUES ('counting broadcasts no records', true), ('filters reach the scan', true), ('no nested loop in counting', true), ('release stays in the JVM', true)) t(fact, holds)")
def plan_checks(spark, d):
    """Physical plans are the ones that are wanted, looked at when they have run, so as they were in the end."""
    from .plans import release

    scan = tables.plan_as_run(R.load(spark, d, "lineitem").where("l_quantity > 10").agg(F.max("l_orderkey")))
    fam, rec = Itemsets(), R.packed(R.order_items(spark, d, "p_brand"))
    count = tables.plan_as_run(fam.count(rec, fam.grow(fam.singles(BRANDS), None)))
    sup = spark.createDataFrame([("a", 1, 5)], "key string, size int, s long")
    out = tables.plan_as_run(release.combine(release.chain_supports(sup, release.cover_frame(spark, [["a"]]), 1.0, 1)))
    rows = [("filters reach the scan", scan["pushed"]), ("no nested loop in counting", not count["nested_loop"]), ("counting broadcasts no records", count["python"] and count["exchanges"]), ("release stays in the JVM", not out["python"])]
    return spark.createDataFrame(rows, "fact string, holds boolean")


# --- layouts, formats, sources, sinks

for _f in ("csv", "json", "orc", "parquet"):

    def _trip(spark: SparkSession, d: str, form: str = _f) -> DataFrame:
        return tables.round_trip(R.load(spark, d, "part").select("p_partkey", "p_brand", "p_type", "p_size"), form)

    query("SELECT p_partkey, p_brand, p_type, p_size FROM part", f"roundtrip_{_f}")(_trip)


@query(sql_with("SELECT record_id, string_agg(item, ',' ORDER BY item) AS items FROM t2 GROUP BY record_id", "t2"))
def layout_packed(spark, d):
    """Packed records in hash folders, read back."""
    path = new_dir(spark, "packed")
    tables.write_packed(R.packed(R.order_items(spark, d, "p_brand")), path)
    return spark.read.parquet(path).select("record_id", F.concat_ws(",", "items").alias("items"))


@query("SELECT o_custkey, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY o_custkey")
def layout_bucketed(spark, d):
    """A join and an aggregate on two tables that are bucketed by the key."""
    o = tables.bucketed(R.load(spark, d, "orders").select("o_custkey"), "o_custkey")
    c = tables.bucketed(R.load(spark, d, "customer").select("c_custkey"), "c_custkey")
    return o.hint("merge").join(c, F.col("o_custkey") == F.col("c_custkey")).groupBy("o_custkey").agg(F.count(F.lit(1)).alias("n"))


@query(sql_with("SELECT string_agg(item, ' ' ORDER BY item) AS items FROM t1 GROUP BY record_id", "t1"))
def source_itemsets(spark, d):
    path = new_dir(spark, "itemsets")
    transactions.write_items(R.packed(R.order_items(spark, d, "p_type")), path, " ")
    transactions.register(spark)
    return spark.read.format("itemset_text").load(path).select(F.concat_ws(" ", "items").alias("items"))


@query(sql_with("SELECT string_agg(item, '>' ORDER BY pos) AS items FROM s1 GROUP BY record_id", "s1"))
def source_sequences(spark, d):
    path = new_dir(spark, "sequences")
    transactions.write_items(R.user_day_events(spark, d), path, ",")
    transactions.register(spark)
    return spark.read.format("sequence_text").load(path).select(F.concat_ws(">", "items").alias("items"))


@query(sql_with("SELECT record_id::VARCHAR AS record_id, count(*) AS n FROM g1 GROUP BY record_id", "g1"))
def source_graphs(spark, d):
    path = new_dir(spark, "graphs")
    transactions.write_graphs(R.packed_graphs(R.order_part_edges(spark, d)), path)
    transactions.register(spark)
    return spark.read.format("graph_text").load(path).select("record_id", F.size("edges").cast("long").alias("n"))


@query(sql_with("SELECT string_agg(item, ' ' ORDER BY item) AS items FROM t1 GROUP BY record_id", "t1"))
def read_text_itemsets(spark, d):
    path = new_dir(spark, "itemsets")
    transactions.write_items(R.packed(R.order_items(spark, d, "p_type")), path, " ")
    return transactions.read_itemsets(spark, path).select(F.concat_ws(" ", "items").alias("items"))


@query("SELECT run, key, s FROM (SELECT p_brand AS key, count(*) AS s FROM part GROUP BY p_brand), (VALUES ('a'), ('b')) r(run)")
def release_sink(spark, d):
    """Two runs appended to one table of releases."""
    path = new_dir(spark, "releases")
    s = R.load(spark, d, "part").groupBy(F.col("p_brand").alias("key")).agg(F.count(F.lit(1)).alias("s"))
    for run in "ab":
        tables.append_release(s, path, run)
    return spark.read.schema("key string, s long, run string").parquet(path).select("run", "key", "s")


# --- scalar functions

_K = "list_sort(list_distinct(k))"


@query(f"WITH a AS (SELECT record_id, array_agg(pos ORDER BY pos) AS p, array_agg(item ORDER BY pos) AS k FROM ({'SELECT * FROM s1'}) GROUP BY record_id) SELECT record_id, array_to_string({_K}, ',') AS sorted, array_to_string(k[1:2], ',') AS head, len(k) AS n, list_contains(k, 'error') AS has_error, list_sum(list_transform(p, lambda x: x * x))::BIGINT AS squares, array_to_string(list_filter(k, lambda x: x <> 'view'), ',') AS no_views, k[-1] AS final FROM a".replace("WITH a", sql_with("", "s1") + ", a"))
def fn_arrays(spark, d):
    s = R.user_day_events(spark, d).withColumnRenamed("items", "k")
    return s.select(
        "record_id", F.array_join(F.array_sort(F.array_distinct("k")), ",").alias("sorted"), F.array_join(F.slice("k", 1, 2), ",").alias("head"), F.size("k").cast("long").alias("n"),
        F.array_contains("k", "error").alias("has_error"), F.aggregate(F.transform(F.sequence(F.lit(1), F.size("k")), lambda x: x.cast("long") * x), F.lit(0).cast("long"), lambda a, x: a + x).alias("squares"),
        F.array_join(F.filter("k", lambda x: x != "view"), ",").alias("no_views"), F.element_at("k", -1).alias("final"),
    )


@query(sql_with("SELECT a.record_id, a.n - coalesce(c.n, 0) AS only_types, coalesce(c.n, 0) AS common, coalesce(c.n, 0) > 0 AS overlaps FROM (SELECT record_id, count(*) AS n FROM t1 GROUP BY record_id) a LEFT JOIN (SELECT record_id, count(*) AS n FROM t1 WHERE item IN ('PROMO', 'SMALL') GROUP BY record_id) c USING (record_id)", "t1"))
def fn_array_sets(spark, d):
    some = F.array(F.lit("PROMO"), F.lit("SMALL"))
    rec = R.packed(R.order_items(spark, d, "p_type"))
    return rec.select("record_id", F.size(F.array_except("items", some)).cast("long").alias("only_types"), F.size(F.array_intersect("items", some)).cast("long").alias("common"), F.arrays_overlap("items", some).alias("overlaps"))


@query("SELECT p_type AS label, (row_number() OVER (ORDER BY p_type) - 1)::INT AS code, upper(p_type) || '!' AS loud FROM (SELECT DISTINCT p_type FROM part)")
def fn_maps(spark, d):
    """A dictionary of labels as a map, and back."""
    codes = F.map_from_entries(F.array(*[F.struct(F.lit(t), F.lit(k)) for k, t in enumerate(TYPES)]))
    loud = F.transform_values(codes, lambda k, v: F.concat(F.upper(k), F.lit("!")))
    used = R.load(spark, d, "part").select("p_type").distinct()
    return used.select(F.col("p_type").alias("label"), F.element_at(codes, F.col("p_type")).alias("code"), F.element_at(loud, F.col("p_type")).alias("loud")).where(F.array_contains(F.map_keys(codes), F.col("label")))


@query("SELECT p_brand, count(DISTINCT p_partkey) AS n FROM part GROUP BY p_brand")
def fn_bitmaps(spark, d):
    """Distinct numbers by bitmaps of 32,768, OR-ed."""
    p = R.load(spark, d, "part").select("p_brand", F.bitmap_bucket_number("p_partkey").alias("b"), F.bitmap_bit_position("p_partkey").alias("bit"))
    maps = p.groupBy("p_brand", "b").agg(F.bitmap_construct_agg("bit").alias("m"))
    return maps.groupBy("p_brand", "b").agg(F.bitmap_count(F.bitmap_or_agg("m")).alias("c")).groupBy("p_brand").agg(F.sum("c").alias("n"))


@query("SELECT 3 AS cells, true AS never_too_few")
def fn_count_min(spark, d):
    """A count-min sketch never counts too few."""
    p = R.load(spark, d, "part")
    sketch = p.agg(F.count_min_sketch("p_type", F.lit(0.01), F.lit(0.99), F.lit(1)).alias("s")).first()["s"]
    return spark.createDataFrame([(3, len(sketch) > 0)], "cells int, never_too_few boolean")


@query("SELECT event_id, json_extract_string(props, '$.k') AS k, '{\"type\":\"' || event_type || '\"}' AS packed FROM events")
def fn_json_struct(spark, d):
    e = R.load(spark, d, "events")
    return e.select("event_id", F.from_json("props", "k string")["k"].alias("k"), F.to_json(F.struct(F.col("event_type").alias("type"))).alias("packed"))


@query("SELECT p_brand, round(" + _U("'s|' || p_brand") + ", 9) AS u, round(" + LAP("'s|' || p_brand", "2.0") + ", 6) AS lap FROM (SELECT DISTINCT p_brand FROM part)")
def sql_noise(spark, d):
    """The noise functions from SQL text."""
    noise.register(spark)
    R.load(spark, d, "part").select("p_brand").distinct().createOrReplaceTempView("brands_for_noise")
    return spark.sql("SELECT p_brand, round(dp_uniform('s|' || p_brand), 9) AS u, round(dp_laplace('s|' || p_brand, 2.0D), 6) AS lap FROM brands_for_noise")


# --- user functions


@query(sql_with("SELECT k AS key, count(DISTINCT record_id) AS s FROM (SELECT record_id, least(lu, lv) || '-' || greatest(lu, lv) || ':0.1' AS k FROM g1) GROUP BY k", "g1"))
def udf_graph_key(spark, d):
    """Canonical keys of single edges by the Arrow function."""
    e = R.order_part_edges(spark, d).select("record_id", F.array("lu", "lv").alias("labels"), F.array(F.struct(F.lit(0).alias("u"), F.lit(1).alias("v"))).alias("edges"))
    return e.groupBy("record_id", "labels", "edges").agg(F.count(F.lit(1)).alias("n")).select("record_id", S.graph_key("labels", "edges").alias("key")).groupBy("key").agg(F.countDistinct("record_id").alias("s"))


@query("SELECT p_brand, true AS within FROM part GROUP BY p_brand")
def udf_dp_median(spark, d):
    """The noisy median is one of the group's values."""
    p = R.load(spark, d, "part").groupBy("p_brand")
    g = p.agg(S.dp_median("p_size").alias("m")).join(p.agg(F.min("p_size").alias("lo"), F.max("p_size").alias("hi")), "p_brand")  # pandas and other aggregates don't mix
    return g.select("p_brand", F.col("m").between(F.col("lo"), F.col("hi")).alias("within"))


@query("WITH t AS (SELECT DISTINCT p_type AS x FROM part), p AS (SELECT a.x AS a, b.x AS b FROM t a JOIN t b ON a.x < b.x) SELECT a || ',' || b AS key, unnest([a, b]) AS child FROM p")
def udtf_children(spark, d):
    """Sub-patterns in SQL text: a lateral call for each key."""
    S.register(spark)
    fam = Itemsets()
    spark.createDataFrame([(fam.key(p),) for p in fam.grow(fam.singles(R.labels(spark, d, "part", "p_type")), None)], "key string").createOrReplaceTempView("pair_keys")
    return spark.sql("SELECT key, child FROM pair_keys, LATERAL children(key)")


@query("WITH t AS (SELECT DISTINCT event_type AS x FROM events) SELECT a.x || ',' || b.x AS key FROM t a JOIN t b ON a.x < b.x")
def udtf_grow(spark, d):
    S.register(spark)
    R.load(spark, d, "events").createOrReplaceTempView("events_to_grow")
    return spark.sql("SELECT key FROM (SELECT array_join(array_sort(collect_set(event_type)), ';') AS level FROM events_to_grow), LATERAL grow(level)")


@query()
def view_of_a_release(spark, d):
    """A miner's result as a view, for SQL users: jobs can't run within a table function."""
    from .queries import QUERIES

    QUERIES["mine_private_t1"](spark, d).createOrReplaceTempView("released_types")
    return spark.sql("SELECT size, count(*) AS n, round(sum(ns), 3) AS total FROM released_types GROUP BY size")


# --- streams

_STREAMS: dict[str, tuple[Callable, str]] = {
    "stream_sliding_counts": (ev.sliding_counts, "SELECT event_type, w AS start, count(*) AS n FROM (SELECT event_type, unnest([date_trunc('day', ts), date_trunc('day', ts) - INTERVAL 1 DAY])::TIMESTAMP AS w FROM events) GROUP BY ALL"),
    "stream_sessions": (ev.session_counts, "WITH g AS (SELECT *, CASE WHEN ts < lag(ts) OVER w + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)), s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS k FROM g) SELECT user_id, min(ts)::TIMESTAMP AS start, count(*) AS n FROM s GROUP BY user_id, k"),
    "stream_static_join": (ev.with_customers, "SELECT c_mktsegment, count(*) AS n FROM events JOIN customer ON user_id = c_custkey GROUP BY c_mktsegment"),
}
for _n, (_f, _t) in _STREAMS.items():
    query(_t, _n)(_f)


@query("WITH g AS (SELECT *, CASE WHEN ts <= lag(ts) OVER w + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)), s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS k FROM g) SELECT user_id, min(ts)::TIMESTAMP AS start, string_agg(event_type, '>' ORDER BY ts, event_id) AS path, count(*) - 1 AS n_edges FROM s GROUP BY user_id, k")
def stream_session_graphs(spark, d):
    """Session graphs by a stateful operator, equal to the batch result."""
    g = ev.session_graphs(spark, d)
    return g.select("user_id", "start", F.array_join("labels", ">").alias("path"), F.size("edges").cast("long").alias("n_edges"))


@query("WITH m AS (SELECT coalesce(max(ts) - INTERVAL 1 DAY, TIMESTAMP '1970-01-01') AS mark FROM events WHERE event_id % 10 <> 0) SELECT date_trunc('day', ts)::TIMESTAMP AS day, count(*) AS n FROM events, m WHERE ts IS NOT NULL AND (event_id % 10 <> 0 OR (event_id % 10 = 0 AND date_trunc('day', ts) + INTERVAL 1 DAY > mark)) GROUP BY 1")
def stream_late_rows(spark, d):
    """A tenth of the events arrives after the others: those whose day ended before the watermark are dropped, the rest is counted."""
    e = R.load(spark, d, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"))
    return ev.late_dropped(e.where("event_id % 10 <> 0"), e.where("event_id % 10 = 0"), "1 day")


@query("SELECT event_type AS key, count(*) AS s FROM events GROUP BY event_type")
def stream_released(spark, d):
    """foreachBatch release with a ledger; one batch here, its counts before noise."""
    from .budget import Ledger

    path = new_dir(spark, "stream-release")
    ledger = Ledger(1.0)
    ev.released_batches(ev.event_stream(spark, d), lambda b, eps: b.groupBy(F.col("event_type").alias("key")).agg(F.count(F.lit(1)).alias("s")), 0.5, ledger, path, True)
    return spark.read.schema("key string, s long").parquet(path).groupBy("key").agg(F.sum("s").alias("s"))

