"""Formats, sinks, streams and user functions on small inputs."""

import re

import pytest
from pyspark.sql import functions as F

from dpmine import surroundings  # noqa: F401  adds its queries to those of queries.py
from dpmine.budget import Ledger
from dpmine.functions import sql as S
from dpmine.operators import joins
from dpmine.queries import QUERIES
from dpmine.sources import tables, transactions
from dpmine.streaming import events
from dpmine.work import new_dir


def test_graph_texts(spark, tmp_path):
    (tmp_path / "g.txt").write_text("t # 0\nv 0 A\nv 1 label with t # inside\ne 0 1 x\nt # 1\nv 0 B\n")
    want = [("0", ["A", "label with t # inside"], [(0, 1)]), ("1", ["B"], [])]
    rows = transactions.read_graphs(spark, str(tmp_path / "g.txt")).collect()
    assert sorted((r["record_id"], r["labels"], [tuple(e) for e in r["edges"]]) for r in rows) == want
    transactions.register(spark)
    rows = spark.read.format("graph_text").load(str(tmp_path / "g.txt")).collect()
    assert sorted((r["record_id"], r["labels"], [tuple(e) for e in r["edges"]]) for r in rows) == want


def test_line_ids_are_stable(spark, tmp_path):
    (tmp_path / "i.txt").write_text("b a a\n\nc|d\n")
    a, b = (transactions.read_itemsets(spark, str(tmp_path / "i.txt")).collect() for _ in range(2))
    assert a == b and len({r["record_id"] for r in a}) == 3 and sorted(r["items"] for r in a) == [[], ["a", "b"], ["c|d"]]
    assert sorted(r["items"] for r in transactions.read_sequences(spark, str(tmp_path / "i.txt"), "|").collect()) == [[], ["b a a"], ["c", "d"]]


def test_a_run_is_released_once(spark):
    path, df = new_dir(spark, "rel"), spark.createDataFrame([("a", 1.5)], "key string, ns double")
    tables.append_release(df, path, "r1")
    tables.append_release(df, path, "r2")
    with pytest.raises(ValueError):
        tables.append_release(df, path, "r1")
    assert spark.read.parquet(path).count() == 2


def test_bucketed_tables_join_without_shuffle(spark):
    a, b = (tables.bucketed(spark.range(1000).withColumnRenamed("id", k), k) for k in "ab")
    plan = a.hint("merge").join(b, F.col("a") == F.col("b"))._jdf.queryExecution().toString()
    assert "Exchange" not in plan[plan.index("== Physical Plan ==") :]


def test_salted_join_is_repeatable(spark):
    left = spark.createDataFrame([(1, k) for k in range(500)], "k int, x int")
    right = spark.createDataFrame([(1, "r")], "k int, y string")
    assert sorted(joins.salted(left, right, "k", 4).collect()) == [(1, k, "r") for k in range(500)]


def test_salted_join_is_not_broadcast(spark):
    left, right = spark.range(500).withColumnRenamed("id", "k"), spark.createDataFrame([(1, "r")], "k long, y string")
    got = joins.salted(left, right, "k", 4)
    assert [tuple(r) for r in got.collect()] == [(1, "r")]
    assert not tables.plan_facts(got)["broadcast"]


def test_lateral_picks_each_customers_largest_orders(spark, tmp_path):
    orders = [(k, k * 7919 % 50 if k % 97 else None, float(k * 104729 % 3001 % 900)) for k in range(6000)]
    spark.createDataFrame(orders, "o_orderkey long, o_custkey long, o_totalprice double").repartition(4).write.parquet(f"{tmp_path}/orders.parquet")
    spark.range(60).withColumnRenamed("id", "c_custkey").write.parquet(f"{tmp_path}/customer.parquet")
    df = QUERIES["join_lateral"](spark, str(tmp_path))
    got = sorted(tuple(r) for r in df.collect())
    # few rows come out of a shuffle in order, many don't: the window has to have the order itself
    assert "o_totalprice" in re.search(r"windowspecdefinition\([^)]*", df._jdf.queryExecution().toString()[-20_000:]).group()
    own = {c: sorted((-p, k) for k, x, p in orders if x == c)[:2] for c in range(60)}
    assert got == sorted((c, k) for c, best in own.items() for _, k in best)


def test_batches_compose_in_parallel_only_if_disjoint(spark):
    path = new_dir(spark, "in")
    for k in range(3):
        spark.createDataFrame([(k,)], "x int").coalesce(1).write.mode("append").parquet(path)
    stream = lambda: spark.readStream.schema("x int").option("maxFilesPerTrigger", 1).parquet(path)
    count = lambda b, eps: b.agg(F.count(F.lit(1)).alias("n"))
    ledger = Ledger(1.0)
    events.released_batches(stream(), count, 0.6, ledger, new_dir(spark, "out"), True)
    assert ledger.total() == pytest.approx(0.6) and len(ledger.rows) == 3
    with pytest.raises(Exception, match="exceed"):
        events.released_batches(stream(), count, 0.6, Ledger(1.0), new_dir(spark, "out"), False)


def test_graph_keys_don_t_depend_on_numbers(spark):
    df = spark.createDataFrame([(["B", "A", "A"], [(0, 1), (0, 2)]), (["A", "A", "B"], [(2, 0), (1, 2)]), (None, None)], "labels array<string>, edges array<struct<u:int,v:int>>")
    keys = [r[0] for r in df.select(S.graph_key("labels", "edges")).collect()]
    assert keys[0] == keys[1] and keys[2] is None
