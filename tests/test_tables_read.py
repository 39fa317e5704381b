"""Queries that take their labels, entries or rows from a table: other tables, other results."""

import pytest

from dpmine import surroundings  # noqa: F401  adds its queries to those of queries.py
from dpmine.queries import QUERIES
from dpmine.shipping import ship
from dpmine.sources import tables


@pytest.fixture(scope="module")
def small(spark, tmp_path_factory):
    """Tables with labels that no constant of the package has."""
    d = str(tmp_path_factory.mktemp("small"))
    spark.createDataFrame([(1, "B2", "y", 1), (2, "B1", "x", 2), (3, None, "z", 2), (4, "B1", "x", 4)], "p_partkey long, p_brand string, p_type string, p_size int").write.parquet(f"{d}/part.parquet")
    spark.createDataFrame([(k, "high" if k % 3 else "low", k % 4) for k in range(24)], "o_orderkey long, o_orderpriority string, o_custkey long").write.parquet(f"{d}/orders.parquet")
    days = [(10, 1), (11, 1), (12, 9), (13, 20), (21, 2), (30, 20), (40, 1)]  # of the ids that come late, 30 is on the last day
    spark.sql("SELECT * FROM VALUES " + ", ".join(f"({k if k in (30, 40) else k * 10 + 1}L, timestamp'2020-01-{n:02} 03:00:00', '{'ab'[k % 2]}')" for k, n in days) + " t(event_id, ts, event_type)").write.parquet(f"{d}/events.parquet")
    ship(spark)
    return d


def rows(spark, d, name):
    return sorted(tuple(r) for r in QUERIES[name](spark, d).collect())


def test_brand_edges_of_the_table(spark, small):
    assert rows(spark, small, "cand_g1_brand_size1") == [("B1-B1:0.1",), ("B1-B2:0.1",), ("B2-B2:0.1",)]


def test_type_edges_of_the_table(spark, small):
    assert len(rows(spark, small, "cand_g1_size1")) == 6


def test_sequences_of_the_table(spark, small):
    assert rows(spark, small, "cand_s1_growth") == sorted((f"{a}>{b}>{c}",) for a in "ab" for b in "ab" for c in "ab")


def test_triples_of_the_table(spark, small):
    assert rows(spark, small, "cand_t1_growth") == [("x,y,z",)]


def test_ledger_of_the_orders(spark, small):
    assert rows(spark, small, "ledger_total") == [(round(6 / 1024, 9),)]  # each customer has 4 orders of high, 2 of low priority


def test_plans_have_run(spark):
    df = spark.range(100).groupBy("id").count().groupBy("count").count()
    assert tables.plan_as_run(df)["exchanges"] and "isFinalPlan=true" in df._jdf.queryExecution().toString()


def test_sizes_reached_from_the_first(spark, small):
    assert rows(spark, small, "recursive_reach") == [(1, 1), (2, 3)]  # nothing of size 3 leads on to 4


def test_events_behind_the_watermark_are_dropped(spark, small):
    assert [(str(day)[:10], n) for day, n in rows(spark, small, "stream_late_rows")] == [("2020-01-01", 2), ("2020-01-02", 1), ("2020-01-09", 1), ("2020-01-20", 2)]


def test_children_of_the_tables_pairs(spark, small):
    assert rows(spark, small, "udtf_children") == [("x,y", "x"), ("x,y", "y"), ("x,z", "x"), ("x,z", "z"), ("y,z", "y"), ("y,z", "z")]


def test_pairs_of_the_tables_types(spark, small):
    assert rows(spark, small, "udtf_grow") == [("a,b",)]
