"""The experiments W1 to W8, W11 and W12 on the given collections.

Collections are smaller than the published ones, so each sweep over thresholds or k also
runs at ten times the published budget, that over selections at ten and a hundred times.
``RUNS`` repetitions a point; means are returned.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .frames import local
from . import records as R
from .patterns import Graphs, Itemsets, Sequences, UniqueGraphs
from .plans import experiments as E
from .plans import lattice as L
from .plans import miner

QUERIES: dict = {}
#: Repetitions, as published; fewer in the threshold sweep on G2 and on G1 by brand, whose noisy levels have thousands of candidates.
RUNS, RUNS_LARGE = 10, 2
# fixed values: public label domains
TYPES = ["ECONOMY", "LARGE", "MEDIUM", "PROMO", "SMALL", "STANDARD"]
BRANDS = sorted(f"Brand#{k}" for k in range(1, 26))
EVENTS = ["click", "error", "purchase", "signup", "view"]
WORDS = "the of and to in is that it for was as with be on are by an this from at which or have not".split()
EPS = (0.2, 2.0)


#: Thresholds as shares of the records.
_RHO = {"g1_brand": [0.005, 0.01], "g1": [0.01, 0.015, 0.02, 0.025, 0.06], "g2": [0.08, 0.09, 0.1, 0.12, 0.16], "g3": [0.02, 0.04, 0.06, 0.08, 0.1], "t1": [0.05, 0.08, 0.1, 0.2, 0.24], "t2": [0.02, 0.025, 0.03, 0.1, 0.15], "t3": [0.5, 0.6, 0.65, 0.7], "s2": [0.1, 0.2], "s1": [0.01, 0.02, 0.05, 0.08, 0.1]}


def collection(spark: SparkSession, d: str, name: str) -> E.Sweep:
    """A collection by name; graphs are counted down to the least threshold of their sweeps. The public size bound is one at which the exact miner finds nothing any more."""
    low = min(_RHO[name])
    if name in ("g1", "g1_brand"):
        label = "p_type" if name == "g1" else "p_brand"
        n = R.order_items(spark, d, "p_type").select("record_id").distinct().count()
        return E.Sweep(R.packed_graphs(R.order_part_edges(spark, d, label)), Graphs(), TYPES if name == "g1" else BRANDS, 3, n, low)
    if name == "g2":  # a vertex for each brand, so labels are unique in a record
        return E.Sweep(R.customer_brand_rows(spark, d, BRANDS), UniqueGraphs(BRANDS), BRANDS, 3, floor=low)
    if name == "g3":
        return E.Sweep(R.packed_graphs(R.user_day_edges(spark, d)), Graphs(), EVENTS, 3, R.user_day_events(spark, d).count(), low)
    if name == "t1":
        return E.Sweep(R.packed(R.order_items(spark, d, "p_type")), Itemsets(), TYPES, 6)
    if name == "t2":
        return E.Sweep(R.packed(R.order_items(spark, d, "p_brand")), Itemsets(), BRANDS, 3)
    if name == "t3":
        return E.Sweep(R.packed(R.customer_brands(spark, d)), Itemsets(), BRANDS, 4)
    if name == "s2":  # its words are many: the public domain is that of the stop words
        return E.Sweep(R.document_sentences(spark, d).withColumn("items", F.filter("items", lambda x: x.isin(WORDS))), Sequences(), WORDS, 3)
    return E.Sweep(R.user_day_events(spark, d), Sequences(), EVENTS, 4)


def workload(name: str, of: str, points: list[dict], arms: dict, runs: int = RUNS) -> None:
    def run(spark: SparkSession, d: str) -> DataFrame:
        sweep = collection(spark, d, of)
        try:
            return sweep.run(points, arms, runs)
        finally:
            sweep.close()

    run.__name__ = name
    run.__doc__ = f"Arms {', '.join(arms)} on {of}."
    QUERIES[name] = run


def _thresholds(rhos: list[float], budgets=EPS) -> list[dict]:
    return [{"rho": r, "eps": e} for e in budgets for r in rhos]


def _tops(ks, budgets) -> list[dict]:
    return [{"k": k, "eps": e} for e in budgets for k in ks]


_MINERS = {"private": E.private(), "naive": E.naive, "walk": E.walk()}
_LARGE = _MINERS | {"walk": E.walk(10)}

for _c in ("g1", "g2", "g3"):
    workload(f"w1_threshold_{_c}", _c, _thresholds(_RHO[_c]), *((_LARGE, RUNS_LARGE) if _c == "g2" else (_MINERS,)))
for _c in ("g1_brand", "g2", "g3"):
    workload(f"w2_topk_{_c}", _c, _tops(range(20, 101, 20), EPS), *((_LARGE, RUNS_LARGE) if _c == "g1_brand" else (_MINERS,)))
for _c in ("g1", "g3"):
    workload(f"w3_budget_{_c}", _c, _tops([50], (0.1, 0.2, 0.4, 0.6, 0.8, 1.0)), _MINERS)
    workload(f"w5_selection_{_c}", _c, _thresholds(_RHO[_c], (2.0, 20.0)), {s: E.private(select=s) for s in ("marginal", "printed", "plain", "naive")})
for _c in ("t1", "g1", "g2"):
    workload(f"w6_release_{_c}", _c, _thresholds(_RHO[_c], (2.0,)), {c: E.true_release(c) for c in ("greedy", "min_extend", "direct", "auto")})
for _c in ("t1", "g1"):
    workload(f"w11_shares_{_c}", _c, _thresholds(_RHO[_c], (2.0,)), {f"alpha {a} beta {b}": E.private(alpha=a, beta=b) for a in (0.1, 0.3, 0.5) for b in (0.1, 0.3, 0.5)})
for _c in ("t1", "t2", "t3"):
    workload(f"w7_itemsets_{_c}", _c, _thresholds(_RHO[_c], (2.0,)), {"chains": E.private(), "trees": E.private(cover="tree"), "split growth": E.split_growth, "basis sets": E.basis})
workload("w8_sequences_s1", "s1", _thresholds(_RHO["s1"], (2.0,)), {"private": E.private(), "sample pruning": E.sample_prune})
workload("w8_sequences_s2", "s2", _tops(range(20, 101, 20), (2.0,)), {"private": E.private(), "sample pruning": E.sample_prune})


def w11_max_size_t1(spark: SparkSession, d: str) -> DataFrame:
    """The public bound of sizes from 1 to 6: a larger one costs noise in the size cap only."""
    sweep = collection(spark, d, "t1")

    def bounded(n: int):
        return lambda sw, theta, k, eps, seed: miner.private_rows(sw.records, sw.family, sw.domain, theta, eps, sw.zeta[:n], seed=seed)

    try:
        return sweep.run(_thresholds(_RHO["t1"], (2.0,)), {f"max size {n}": bounded(n) for n in range(1, 7)}, RUNS)
    finally:
        sweep.close()


for _c in ("g1", "g2"):

    def _w4(spark: SparkSession, d: str, of: str = _c) -> DataFrame:
        """Exact and private miner, k from 20 to 100."""
        sweep = collection(spark, d, of)
        try:
            return E.running_times(sweep, [20, 40, 60, 80, 100], 2.0)
        finally:
            sweep.close()

    QUERIES[f"w4_running_time_{_c}"] = _w4


def w12_variance(spark: SparkSession, d: str) -> DataFrame:
    """Total variance of the covers, in units of 2 / eps squared, on the lattices of frequent itemsets."""
    out = []
    for name in ("t1", "t2"):
        sw = collection(spark, d, name)
        for rho in _RHO[name]:
            have = {r[0] for r in sw.frequent(rho * sw.n, None)}
            lat = L.Lattice([p for p in sw.patterns if sw.family.key(p) in have], sw.family)
            units = {"greedy": L.variance_units(L.greedy_chains(lat)), "min": L.variance_units(L.min_chains(lat)), "tree": L.tree_units(lat), "direct": L.direct_units(lat)} if lat.sizes else {}
            out += [(name, rho, cover, float(u)) for cover, u in units.items()]
        sw.close()
    return local(spark, out, "collection string, rho double, cover string, units double")


QUERIES |= {"w11_max_size_t1": w11_max_size_t1, "w12_variance": w12_variance}
