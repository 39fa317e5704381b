"""Sweeps: measures against hand-made values, shared counts, arms with a large budget."""

from types import SimpleNamespace

import pytest

from dpmine import records as R
from dpmine import workloads
from dpmine.frames import local
from dpmine.patterns import Itemsets
from dpmine.plans import experiments as E


@pytest.fixture(scope="module")
def sweep(spark):
    rec = spark.createDataFrame([(k, list("abc")[: k % 4]) for k in range(200)], "record_id int, items array<string>")
    return E.Sweep(rec, Itemsets(), list("abc"), 3)


def test_measures_by_hand(spark):
    grid = local(spark, [(0, "x", 5.0, None, 1.0, 0), (0, "none", 5.0, None, 1.0, 0), (1, "x", 9.0, None, 1.0, 0)], E.GRID)
    released = local(spark, [(0, "x", 0, "a", 12.0), (0, "x", 0, "b", 3.0), (0, "x", 0, "z", 2.0)], "point int, arm string, run int, key string, ns double")
    truth = local(spark, [(0, "a"), (0, "c")], "point int, key string")
    exact = local(spark, [("a", 10), ("b", 4), ("z", 0)], "key string, s long")
    got = {(r["arm"], r["theta"]): r for r in E.measured(grid, released, truth, exact).collect()}
    own = got["x", 5.0]
    assert own["fscore"] == pytest.approx(2 / 5) and own["re_mean"] == pytest.approx((0.2 + 0.25) / 2) and own["n_released"] == 3
    assert got["none", 5.0]["fscore"] == 0 and got["none", 5.0]["re_mean"] is None
    assert got["x", 9.0]["fscore"] == 1  # nothing frequent, nothing released


def test_exact_side_of_a_sweep(sweep):
    assert sweep.zeta == [150, 100, 50] and sweep.n == 200
    assert [r[0] for r in sweep.frequent(100, None)] == ["a", "b", "a,b"]
    assert sweep.frequent(None, 2) == [("a", 1, 150), ("a,b", 2, 100)]


def test_arms_with_a_large_budget_are_exact(sweep):
    arms = {"chains": E.private(), "trees": E.private(cover="tree"), "plain": E.private(select="plain"), "naive": E.naive, "split growth": E.split_growth, "direct": E.true_release("direct")}
    rows = sweep.run([{"rho": 0.45, "eps": 1e7}], arms, 2).collect()
    assert {r["arm"]: (r["fscore"], r["runs"]) for r in rows} == {a: (1.0, 2) for a in arms}
    assert all(r["re_mean"] < 1e-3 for r in rows)


def test_supports_are_counted_once(sweep):
    class Refusing(Itemsets):
        def count(self, records, candidates):
            raise AssertionError("counted again")

    own, sweep.family.family = sweep.family.family, Refusing()
    try:
        sweep.run([{"k": 3, "eps": 1.0}], {"private": E.private(), "naive": E.naive}).collect()
    finally:
        sweep.family.family = own


def test_empty_collection(spark):
    sw = E.Sweep(spark.createDataFrame([], "record_id int, items array<string>"), Itemsets(), list("ab"), 2)
    row = sw.run([{"rho": 0.5, "eps": 0.1}], {"direct": E.true_release("direct")}).first()
    assert row["runs"] == 1


@pytest.fixture(scope="module")
def brands(spark):
    d = "/root/testdata/sf0.001"
    sw = workloads.collection(spark, d, "g2")
    yield sw, {f"{r['lu']}-{r['lv']}:0.1": r["count"] for r in R.customer_brand_edges(spark, d).groupBy("lu", "lv").count().collect()}
    sw.close()


def test_top_of_the_brand_graphs(brands):
    """Records are bits of neighbours, no arrays of edges, and the supports are those of the edges."""
    sw, edges = brands
    assert set(sw.records.columns) == {"rows", "n"}
    assert {k: s for k, size, s in sw.exact if size == 1 and s} == edges
    assert sw.run([{"k": 20, "eps": 1e7}], {"direct": E.true_release("direct")}).first()["fscore"] == 1


def test_times_of_the_brand_graphs(brands):
    rows = E.running_times(brands[0], [20], 2.0).collect()
    assert [(r["k"], r["arm"]) for r in rows] == [(20, "exact"), (20, "private")] and all(r["candidates"] >= 300 for r in rows)


def test_running_times_count_their_own_candidates_only(brands, monkeypatch):
    counted, own = [], workloads.UniqueGraphs._counted

    def seen(self, records, keys, members):
        counted.append(len(keys))
        return own(self, records, keys, members)

    monkeypatch.setattr(workloads.UniqueGraphs, "_counted", seen)
    rows = E.running_times(brands[0], [20, 100], 2.0).collect()
    assert sum(counted) <= sum(r["candidates"] for r in rows)


def test_walks_of_a_sweep_share_their_neighbours(brands, monkeypatch):
    """Neighbours don't depend on the run: a second walk, equal to one that starts with none, finds no pattern's anew."""
    sw, walk = brands[0], E.walk(2)
    first = walk(sw, None, 20, 2.0, 0)
    found = {n: dict(own) for n, own in sw.near.items()}
    assert found and walk(sw, None, 20, 2.0, 0) == first and sw.near == found
    asked, own = [], type(sw.family.family).children
    monkeypatch.setattr(type(sw.family.family), "children", lambda self, p: (asked.append(p), own(self, p))[1])
    walk(sw, None, 20, 2.0, 0)
    assert not asked
    sw.near = {}
    assert walk(sw, None, 20, 2.0, 0) == first


def test_top_of_the_brand_graphs_runs_whole(spark, monkeypatch):
    """Each point has all published runs, and each run's walk its full length."""
    walks = []
    monkeypatch.setattr(E.miner, "walk_rows", lambda records, family, domain, k, eps, size, steps, seed, near: (walks.append((k, eps, seed, size, steps)), [])[1])
    monkeypatch.setattr(E.miner, "private_rows", lambda *a, **b: [])
    rows = workloads.QUERIES["w2_topk_g2"](spark, "/root/testdata/sf0.001").collect()
    assert {r["runs"] for r in rows} == {10} and len(rows) == 30
    assert sorted(walks) == sorted((k, e, seed, 3, 40) for k in range(20, 101, 20) for e in (0.2, 2.0) for seed in range(10))


def test_a_walk_has_all_sizes_of_its_sweep(monkeypatch):
    sizes = []
    monkeypatch.setattr(E.miner, "walk_rows", lambda records, family, domain, k, eps, size, *rest: (sizes.append(size), [])[1])
    E.walk()(SimpleNamespace(records=None, family=None, domain=[], cap=5, near={}), None, 20, 1.0, 0)
    assert sizes == [5]
