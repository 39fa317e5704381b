"""Support counting and growth against brute force, and the driver's copies against the frames."""

import random
from itertools import combinations

import pytest
from pyspark.sql import functions as F

from dpmine.patterns import Graphs, Itemsets, Sequences, compacted
from dpmine.plans import identify as I
from dpmine.plans import lattice as L
from dpmine.plans import miner, release
from dpmine.frames import local
from dpmine.functions import noise


def got(family, records, cand, **options):
    return {r["key"]: r["s"] for r in family.count(records, cand, **options).collect()}


def test_itemsets_by_all_strategies(spark):
    rng = random.Random(1)
    rows = [(k, sorted(rng.sample("abcdefgh", rng.randint(0, 6)))) for k in range(700)]
    rec = spark.createDataFrame(rows, "record_id long, items array<string>").repartition(5)
    fam, cand = Itemsets(), [c for n in (1, 2, 3) for c in combinations("abcdefghz", n)]
    want = {fam.key(c): sum(set(c) <= set(r) for _, r in rows) for c in cand}
    for strategy in ("local", "bitmap", "inverted"):
        assert got(fam, rec, cand, strategy=strategy) == want
    small = compacted(rec)
    assert small.count() < 300 and got(fam, small, cand) == want
    assert got(fam, rec.limit(0), cand) == dict.fromkeys(want, 0)


def inside(p, r, contiguous):
    if contiguous:
        return any(tuple(r[k : k + len(p)]) == p for k in range(len(r)))
    it = iter(r)
    return all(x in it for x in p)


@pytest.mark.parametrize("contiguous", [False, True])
def test_sequences(spark, contiguous):
    rng = random.Random(2)
    rows = [(k, [rng.choice("abc") for _ in range(rng.randint(0, 7))]) for k in range(400)]
    rec = spark.createDataFrame(rows, "record_id long, items array<string>").repartition(4)
    fam = Sequences(contiguous)
    one = fam.singles("abcd")
    cand = one + [a + b for a in one for b in one] + [a + b + c for a in one for b in one for c in one]
    want = {fam.key(c): sum(inside(c, r, contiguous) for _, r in rows) for c in cand}
    assert got(fam, rec, cand) == want == got(fam, compacted(rec), cand)


def random_graph(rng, fam, k):
    n = rng.randint(2, 6)
    pairs = [(a, b) for a in range(n) for b in range(n) if (a != b if fam.directed else a < b)]
    own = rng.sample(pairs, rng.randint(1, len(pairs) if len(pairs) < 8 else 8))
    rest = lambda: (rng.choice("xy"),) if fam.edge_labels else ()
    return (k, [rng.choice("AB") for _ in range(n)], [(a, b, *rest()) for a, b in own])


@pytest.mark.parametrize("options", [{}, {"injective": False}, {"directed": True}, {"edge_labels": ["x", "y"]}, {"directed": True, "edge_labels": ["x", "y"]}])
def test_graphs(spark, options):
    from itertools import product

    rng, fam = random.Random(3), Graphs(**options)
    rows = [random_graph(rng, fam, k) for k in range(60)]
    kind = "struct<u:int,v:int,el:string>" if fam.edge_labels else "struct<u:int,v:int>"
    rec = spark.createDataFrame(rows, f"record_id long, labels array<string>, edges array<{kind}>").repartition(3)
    one = fam.singles("AB")
    two = fam.grow(one, one)
    cand = one + two + (fam.grow(two, one) if not (fam.directed and fam.edge_labels) else [])
    if not options:
        cand += random.Random(1).sample(fam.grow(fam.grow(two, one), one), 12)  # four edges: by backtracking

    def holds(r, p):
        _, labels, edges = r
        have = {tuple(e) for e in edges} | (set() if fam.directed else {(b, a, *x) for a, b, *x in edges})
        for put in product(range(len(labels)), repeat=len(p[0])):
            if fam.injective and len(set(put)) < len(put):
                continue
            if all(labels[put[i]] == x for i, x in enumerate(p[0])) and all((put[a], put[b], *x) in have for a, b, *x in p[1]):
                return True
        return False

    want = {fam.key(p): sum(holds(r, p) for r in rows) for p in cand}
    assert len(want) == len(cand) and got(fam, rec, cand) == want == got(fam, compacted(rec), cand)
    assert all(set(fam.children(p)) <= set(cand) for p in two)


def test_directed_growth_is_complete():
    fam = Graphs(directed=True)
    one = fam.singles("A")
    two = fam.grow(one, one)
    # out of one vertex, into one, one after the other, and back: all of two directed edges
    assert len(one) == 1 and len(two) == 4
    assert fam.singles("AB") and len(fam.singles("AB")) == 4


def test_growth_by_joins(spark):
    rng = random.Random(4)
    fam = Itemsets()
    level = [c for c in combinations("abcdef", 2) if rng.random() < 0.8]
    df = spark.createDataFrame([(list(c),) for c in level], "items array<string>")
    assert sorted(tuple(r[0]) for r in Itemsets.grow_frame(df).collect()) == sorted(fam.grow(level, None))
    seq = Sequences()
    level = [(a, b) for a in "abc" for b in "abc" if rng.random() < 0.8]
    df = spark.createDataFrame([(list(c),) for c in level], "items array<string>")
    assert sorted(tuple(r[0]) for r in seq.grow_frame(df).collect()) == sorted(seq.grow(level, None))


def test_driver_and_frame_selections_are_the_same(spark):
    rng = random.Random(5)
    rows = [(f"k{k}", 1, rng.randint(0, 200)) for k in range(40)]
    sup = local(spark, rows, miner.SUPPORT)
    keys = lambda x: [r[0] for r in x]
    assert keys(I.plain_rows(rows, 7, 1.0, 3)) == keys(I.select_plain(sup, 7, 1.0, 3).collect())
    assert keys(I.marginal_rows(rows, 7, 100, 1.0, 0.3, 3)) == keys(I.select_marginal(sup, 7, 100, 1.0, 0.3, 3).collect())
    a, b = I.select_printed(sup, 5, 150, 2.0, 0.3, 3), I.select_printed(sup, 5, 150, 2.0, 0.3, 3, driver_cap=0)
    assert keys(a[0].collect()) == keys(b[0].collect()) == keys(I.printed_rows(rows, 5, 150, 2.0, 0.3, 3)[0]) and a[1] == b[1]


@pytest.fixture(scope="module")
def records(spark):
    rng = random.Random(6)
    return spark.createDataFrame([(k, sorted(rng.sample("abcde", rng.randint(1, 4)))) for k in range(900)], "record_id long, items array<string>").persist()


@pytest.mark.parametrize("select", ["marginal", "printed", "plain", "naive"])
def test_identification_beyond_the_drivers_cap_is_the_same(records, select):
    own = [miner.identify_frequent(records, Itemsets(), list("abcde"), 200.0, 4.0, 2, select=select, seed=2, driver_cap=c) for c in (1_000, 0)]
    assert own[0] == own[1] and own[0][1]


@pytest.mark.parametrize("cover", ["greedy", "min", "min_extend", "tree", "direct", "auto"])
@pytest.mark.parametrize("seed", [3, noise.Secret("a key")])
def test_driver_and_frame_releases_are_the_same(spark, records, cover, seed):
    found, rows = miner.mine_exact(records, Itemsets(), list("abcde"), 100, 3)
    lat = L.Lattice(found, Itemsets())
    df = release.release_supports(local(spark, rows, miner.SUPPORT), lat, 0.5, cover, [seed], True).collect()
    want = {k: (ns, var) for k, ns, var in release.release_rows(rows, lat, 0.5, cover, seed, True)}
    assert {r["key"]: (pytest.approx(r["ns"]), pytest.approx(r["var"])) for r in df} == want


def test_noise_of_a_run_is_its_own_secret(records):
    zeta = miner.zeta_of(records, Itemsets(), list("abcde"), 3)
    run = lambda **o: {r["key"]: r["ns"] for r in miner.mine_private(records, Itemsets(), list("abcde"), 200, 50.0, zeta, **o).collect()}
    assert run(seed=1) == run(seed=1) and run() != run() and "Secret(...)" in repr([noise.fresh()])
    assert run(seed=noise.Secret("1")) != run(seed=1)


def test_report_counts_what_a_run_did(spark, records):
    zeta = miner.zeta_of(records, Itemsets(), list("abcde"), 3)
    out, report = miner.mine_private(records, Itemsets(), list("abcde"), 200, 40.0, zeta, seed=1, with_report=True)
    rows = {(r["name"], r["size"]): r["value"] for r in report.to_df(spark).collect()}
    assert rows["candidates", 1] == 5 and 1 <= rows["probes", 1] <= I.probe_bound(5) and rows["budget", 0] <= 40.0 * (1 + 1e-9)
    assert sum(v for (n, _), v in rows.items() if n == "picks") == out.count()
    assert rows["parts of the greedy cover", 0] >= 1


def test_zeta_as_a_table(spark, records, tmp_path):
    fam = Itemsets()
    sup = fam.count(records, [c for n in (1, 2) for c in combinations("abcde", n)])
    I.store_zeta(sup, 3, f"{tmp_path}/zeta")
    assert I.stored_zeta(spark, f"{tmp_path}/zeta") == miner.zeta_of(records, fam, list("abcde"), 2) + [0]


def test_cliques_keep_all_pairs_together():
    items = [f"i{k:02d}" for k in range(25)]
    linked = set(combinations(items, 2)) - {("i00", "i24")}
    bases = miner.maximal_cliques(linked, items, 12)
    assert all(len(b) <= 12 for b in bases)
    together = {p for b in bases for p in combinations(b, 2)}
    assert together == linked
    assert miner.maximal_cliques({("a", "b"), ("b", "c")}, list("abcd"), 12) == [("a", "b"), ("b", "c"), ("d",)]


def test_walk_releases_different_patterns(spark):
    rec = spark.createDataFrame([(k, ["A", "B", "B"], [(0, 1), (1, 2)]) for k in range(50)], "record_id long, labels array<string>, edges array<struct<u:int,v:int>>")
    rows = miner.walk_rows(rec, Graphs(), ["A", "B"], 5, 50.0, 2, 10, 1)
    assert len(rows) == len({r[0] for r in rows}) == 5


def test_packed_graphs_look_the_same_where_they_are(spark):
    from dpmine import records as R

    edges = spark.createDataFrame([(1, 10, 20, "B", "A"), (1, 20, 30, "A", "B"), (2, 5, 6, "A", "B"), (2, 5, 7, "A", "B")], "record_id long, u long, v long, lu string, lv string")
    rows = R.packed_graphs(edges).collect()
    assert {(tuple(r["labels"]), tuple(map(tuple, r["edges"]))) for r in rows} == {(("A", "B", "B"), ((0, 1), (0, 2)))}
    assert compacted(R.packed_graphs(edges)).collect()[0]["n"] == 2
