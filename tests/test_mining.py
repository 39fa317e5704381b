"""Worked fixtures and golden values of the mining methods."""

import math
import random
import tempfile
from itertools import combinations, permutations

import pytest
from pyspark.sql import functions as F

from dpmine import records as R
from dpmine.budget import Ledger
from dpmine.functions import noise
from dpmine.patterns import Graphs, Itemsets, Sequences, UniqueGraphs, compacted, supports
from dpmine.plans import identify as I
from dpmine.plans import lattice as L
from dpmine.plans import miner, release

FAM = Itemsets()


def full(letters):
    return L.Lattice([c for k in range(1, len(letters) + 1) for c in combinations(letters, k)], FAM)


@pytest.mark.parametrize(("patterns", "greedy", "least", "trees", "direct"), [("ab a b", 16, 16, 5, 27), ("ab a b c", 45, 45, 24, 64)])
def test_cover_variances(patterns, greedy, least, trees, direct):
    lat = L.Lattice([tuple(x) for x in patterns.split()], FAM)
    assert (L.variance_units(L.greedy_chains(lat)), L.variance_units(L.min_chains(lat)), L.tree_units(lat), L.direct_units(lat)) == (greedy, least, trees, direct)


def test_cover_of_full_lattices():
    assert [L.variance_units(L.greedy_chains(full("abc"))), L.variance_units(L.min_chains(full("abc"))), L.tree_units(full("abc"))] == [160, 108, 19]
    assert round(L.variance_units(L.greedy_chains(full("abcd")))) == 1408 and L.tree_units(full("abcd")) == 65


def test_cover_forks_a_long_chain():
    lat = L.Lattice([tuple(x) for x in "abcde abcd abc ab a b".split()], FAM)
    chains = L.greedy_chains(lat)
    assert round(L.variance_units(chains)) == 60 and len(chains) == 2 and chains[0][:4] == chains[1][:4]


@pytest.mark.parametrize(("n", "sound", "printed"), [(2, 2, 1), (3, 2, 2), (4, 3, 2), (8, 4, 3), (64, 7, 6), (300, 9, 9), (5460, 13, 13)])
def test_probe_bounds(n, sound, printed):
    assert (I.probe_bound(n), I.probe_bound(n, "printed")) == (sound, printed)
    worst = max(len(I.noisy_count_above([(k, 1) for k in range(n)], t, None, "x")[1]) for t in range(0, n + 1, max(1, n // 50)))
    assert worst <= sound


def test_printed_bound_refuses_one_candidate():
    with pytest.raises(ValueError):
        I.probe_bound(1, "printed")


@pytest.mark.parametrize("supports", [[], [5], [5, 5, 5], [1, 2, 3, 9, 9, 20]])
def test_bisection_without_noise_counts(supports):
    hist = sorted({s: supports.count(s) for s in supports}.items())
    for theta in (0, 1, 5, 9, 21):
        assert I.noisy_count_above(hist, theta, None, "k")[0] == sum(s >= theta for s in supports)


def test_marginal_pick_keeps_its_privacy_bound():
    """Exact likelihood ratio of one pick on neighbouring data: m competitors near the threshold gain a record."""

    def chance(target, others, m, theta=100.0, b=4.0, rate=0.25):
        tail = lambda s: 0.5 * math.exp(-(theta - s) / b) if theta >= s else 1 - 0.5 * math.exp((theta - s) / b)
        w = [math.exp(rate * (s - 100)) * tail(s) for s in (target, others)]
        return w[0] / (w[0] + m * w[1])

    for m in (1, 5, 20, 50):
        loss = max(abs(math.log(chance(t, o, m) / chance(t, o + 1, m))) for t in range(0, 101, 10) for o in range(90, 130))
        assert loss <= 1.0


def test_ledger_composes_and_refuses():
    led = Ledger(1.0)
    led.spend("a", 0.4)
    for w in "xyz":
        led.spend("cells", 0.6, "release", w)
    assert led.total() == pytest.approx(1.0)
    with pytest.raises(ValueError):
        led.spend("more", 0.1)


def test_containment_of_sequences(spark):
    rec = spark.createDataFrame([(1, list("bcab"))], "record_id int, items array<string>")
    cand = [tuple(x) for x in ("ab", "bc", "ac", "abc")]
    got = {r["key"]: r["s"] for r in Sequences().count(rec, cand).collect()}
    assert got == {"a>b": 1, "b>c": 1, "a>c": 0, "a>b>c": 0}


def test_containment_of_graphs(spark):
    graphs = [(1, list("ABA"), [(0, 1), (1, 2)]), (2, list("AB"), [(0, 1)]), (3, list("ABC"), [(0, 1), (1, 2), (0, 2)]), (4, list("BAAC"), [(0, 1), (0, 2), (0, 3)]), (5, list("A"), [])]
    rec = spark.createDataFrame(graphs, "record_id int, labels array<string>, edges array<struct<u:int,v:int>>")
    fam = Graphs()
    aba, ab, aa = fam.canonical(("A", "B", "A"), ((0, 1), (1, 2))), (("A", "B"), ((0, 1),)), (("A", "A"), ((0, 1),))
    s = lambda f: {r["key"]: r["s"] for r in f.count(rec, [aba, ab, aa]).collect()}
    assert s(fam) == {fam.key(aba): 2, fam.key(ab): 4, fam.key(aa): 0}
    assert s(Graphs(injective=False))[fam.key(aba)] == 4


def test_tree_cells_sum_to_supports(spark):
    rec = spark.createDataFrame([(1, ["b", "c"]), (2, ["a", "c"]), (3, ["a", "b", "c"]), (4, ["c"])], "record_id int, items array<string>")
    found, rows = miner.mine_exact(rec, FAM, list("abc"), 1, 3)
    lat, sup = L.Lattice(found, FAM), spark.createDataFrame(rows, miner.SUPPORT)
    noiseless = {r["key"]: r["ns"] for r in release.release_supports(sup, lat, 1e9, "tree", [1], True).collect()}
    assert {k: round(v) for k, v in noiseless.items()} == {k: s for k, _, s in rows}
    with pytest.raises(ValueError):
        release.release_supports(sup, lat, 1.0, "tree", [1], False)


@pytest.mark.parametrize("cover", ["greedy", "min", "min_extend", "tree", "direct", "auto"])
def test_variance_of_releases(spark, cover):
    lat = full("abc")
    sup = spark.createDataFrame([(k, n, 10 * (4 - n)) for k, n in lat.sizes.items()], miner.SUPPORT)
    rows = release.release_supports(sup, lat, 1.0, cover, list(range(600)), True).collect()
    for key in lat.sizes:
        own = [r for r in rows if r["key"] == key]
        mean = sum(r["ns"] for r in own) / len(own)
        assert sum((r["ns"] - mean) ** 2 for r in own) / len(own) == pytest.approx(own[0]["var"], rel=0.35)


def test_private_miner_with_large_budget_is_exact(spark):
    rec = spark.createDataFrame([(k, list("abc")[: k % 4]) for k in range(400)], "record_id int, items array<string>")
    found, rows = miner.mine_exact(rec, FAM, list("abc"), 90, 3)
    zeta = [max((r[2] for r in rows if r[1] == k), default=0) for k in (1, 2, 3)]
    out = miner.mine_private(rec, FAM, list("abc"), 90, 1e7, zeta, seed=1).collect()
    assert {r["key"]: round(r["ns"]) for r in out} == {k: s for k, _, s in rows}


def test_uniform_columns_equal_the_drivers(spark):
    from pyspark.sql import functions as F

    row = spark.range(1).select(noise.laplace(F.lit("7|x"), 3.0).alias("l"), noise.gumbel(F.lit("7|x")).alias("g")).first()
    assert row["l"] == pytest.approx(noise.laplace_at("7|x", 3.0)) and row["g"] == pytest.approx(noise.gumbel_at("7|x"))


def test_empty_database(spark):
    rec = spark.createDataFrame([], "record_id int, items array<string>")
    assert miner.mine_exact(rec, FAM, list("ab"), 1, 2) == ([], [])
    assert miner.mine_private(rec, FAM, list("ab"), 1e6, 1.0, [0, 0], seed=1).count() == 0


def test_graphs_of_unique_labels_count_as_edges_do(spark):
    """Bits of neighbours give what the array functions give on packed graphs of the same records."""
    labels, orders = list("abcde"), [(k % 40, k, x) for k in range(150) for x in random.Random(k).sample("abcde", 1 + k % 3)]
    d = tempfile.mkdtemp()
    spark.createDataFrame([(i, x) for i, x in enumerate("abcdex")], "p_partkey long, p_brand string").write.parquet(f"{d}/part.parquet")
    spark.createDataFrame([(k, "abcdex".index(x)) for _, k, x in orders] + [(0, 5)], "l_orderkey long, l_partkey long").write.parquet(f"{d}/lineitem.parquet")
    spark.createDataFrame(sorted({(k, c) for c, k, _ in orders}), "o_orderkey long, o_custkey long").write.parquet(f"{d}/orders.parquet")
    edges = R.customer_brand_edges(spark, d).select("record_id", F.col("lu").alias("u"), F.col("lv").alias("v"), "lu", "lv")
    plain, own = Graphs(same_label=False), UniqueGraphs(labels)
    packed, bits = compacted(R.packed_graphs(edges)), compacted(R.customer_brand_rows(spark, d, labels))
    assert bits.agg(F.sum("n")).first()[0] == R.customer_brands(spark, d).select("record_id").distinct().count()
    one = plain.singles(labels)
    two = plain.grow(one, one)
    some = one + two + plain.grow(two, one)[:400]
    assert supports(own, bits, some) == supports(plain, packed, some)
    forms = {"E", "P", "T", "S", "Q"}
    found = lambda f, r: {x["shape"]: x["s"] for x in f.shapes(r, forms).collect() if x["s"]}
    known = lambda r: {k: v for k, v in r.items() if "x" not in k.split("|")}  # noqa: E731  x isn't a public label
    assert found(own, bits) == known(found(plain, packed)) != {}


def _least_renaming(labels, edges):
    ways = []
    for order in permutations(range(len(labels))):
        if all(labels[a] <= labels[b] for a, b in zip(order, order[1:])):
            new = {old: i for i, old in enumerate(order)}
            ways.append(tuple(sorted(tuple(sorted((new[a], new[b]))) for a, b in edges)))
    return tuple(sorted(labels)), min(ways)


def test_graphs_grow_by_form():
    """New vertices and what is left without an edge, against all renamings; patterns of one form share their edges, so that many of them stay small."""
    fam, some = Graphs(), Graphs().singles("abc")
    for _ in range(3):
        grown = set()
        for labels, edges in some:
            for i in range(len(labels)):
                for y in "abcd":
                    own = fam.attached((labels, edges), i, y)
                    assert own == _least_renaming(labels + (y,), edges + ((i, len(labels)),)) and (labels, edges) in fam.children(own)
                    grown.add(own)
        some = sorted(grown)[::7]
    one, other = fam.attached((("a", "c"), ((0, 1),)), 0, "b"), fam.attached((("d", "f"), ((0, 1),)), 0, "e")
    assert one == (("a", "b", "c"), ((0, 1), (0, 2))) and one[1] is other[1]
    assert fam.canonical(("b", "a", "a"), ((0, 1), (0, 2)))[1] is fam.canonical(("d", "c", "c"), ((0, 1), (0, 2)))[1]
