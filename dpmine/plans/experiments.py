"""Sweeps: competing arms over thresholds, k, budgets and repetitions, measured against exact supports.

Supports don't depend on a threshold, budget or arm, so each candidate is counted once
a sweep and only the noise is drawn anew, on the driver, where the candidates and their
supports are. All measures of all repetitions come from one job, with the run as a column.
"""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..frames import local
from ..patterns import compacted, supports
from . import identify, miner, release
from . import lattice as L

GRID = "point int, arm string, theta double, k int, eps double, run int"
MEASURES = "arm, theta, k, eps, runs, n_released, fscore, re_median, re_mean"


class Remembered:
    """A family that counts each candidate at most once for one collection; supports are kept on the driver, as the candidates are. Graph patterns of a form that array functions count are all counted with the first of them, as the public labels bound their number; not so if ``ahead`` is false: then only what is asked for is counted."""

    def __init__(self, family, ahead: bool = True):
        self.family, self.ahead, self.known, self.forms, self.seconds = family, ahead, {}, {}, 0.0

    def __getattr__(self, name):
        return getattr(self.family, name)

    def supports(self, records, candidates) -> dict[str, int]:
        keys = [self.key(c) for c in candidates]
        new = [c for c, k in zip(candidates, keys) if k not in self.known]
        if new:
            began = time.monotonic()
            shapes = {c: self.family.shape(c) for c in new} if self.ahead and hasattr(self.family, "shape") else {}
            if forms := {x[0] for x in shapes.values() if x} - self.forms.keys():
                self.forms |= {f: {} for f in forms}
                found = self.family.shapes(records, forms).toArrow()
                for shape, s in zip(found["shape"].to_pylist(), found["s"].to_pylist()):
                    self.forms[shape[0]][shape] = s
            self.known |= {self.key(c): self.forms[x[0]].get(x, 0) for c, x in shapes.items() if x}
            if rest := [c for c in new if not shapes.get(c)]:
                self.known |= supports(self.family, records, rest)
            self.seconds += time.monotonic() - began
        return {k: self.known[k] for k in keys}


class Sweep:
    """One collection with its exact supports: all candidates of up to ``cap`` units, the public bound of sizes, that grow from patterns with a support of ``floor``.

    n: the number of records, also of those that can't be packed (graphs without an edge). Supports of
    what a private arm grows besides are counted when it asks.
    """

    def __init__(self, records: DataFrame, family, domain: list[str], cap: int, n: int | None = None, floor: float = 0.0):
        self.spark, self.family, self.domain, self.cap = records.sparkSession, Remembered(family), domain, cap
        self.records, self.whole = compacted(records).persist(), records
        self.n = n if n is not None else self.records.agg(F.sum("n")).first()[0] or 0
        self.floor, self.weighted, self.bins, self.sampled, self.covers, self.near = max(1.0, floor * self.n), {}, {}, {}, {}, {}
        self.patterns, self.exact = miner.mine_exact(self.records, self.family, domain, self.floor, cap, True)
        self.zeta = [max((s for _, size, s in self.exact if size == k), default=0) for k in range(1, cap + 1)]

    def close(self) -> None:
        self.records.unpersist()

    def frequent(self, theta: float | None, k: int | None) -> list[tuple[str, int, int]]:
        """The true output: patterns of support theta or more, or the k of greatest support (ties by key)."""
        if k is None:
            return [r for r in self.exact if r[2] >= theta]
        return sorted((r for r in self.exact if r[2] > 0), key=lambda r: (-r[2], r[0]))[:k]

    def kth(self, k: int) -> int:
        return min((s for _, _, s in self.frequent(None, k)), default=0)

    def exact_supports(self, keys: set[str]) -> list[tuple[str, int]]:
        missing = sorted(k for k in keys if k not in self.family.known)
        if missing:  # patterns of arms with candidates of their own: itemsets and sequences only
            split = "," if self.family.unordered else ">"
            self.family.supports(self.records, [tuple(k.split(split)) for k in missing])
        return [(k, self.family.known[k]) for k in sorted(keys)]

    def run(self, points: list[dict], arms: dict[str, Callable], runs: int = 1) -> DataFrame:
        """points: {rho or k, eps}; arms: name -> (sweep, theta, k, eps, seed) -> (key, ns) rows. Means over the runs, one row for each arm and point, all from one job."""
        grid, found, truth = [], [], []
        for at, point in enumerate(points):
            k, eps = point.get("k"), float(point["eps"])
            theta = None if k is not None else point["rho"] * self.n
            truth += [(at, key) for key, _, _ in self.frequent(theta, k)]
            for name, arm in arms.items():
                for seed in range(runs):
                    grid.append((at, name, theta, k, eps, seed))
                    found += [(at, name, seed, key, float(ns)) for key, ns in arm(self, theta, k, eps, seed)]
        exact = local(self.spark, self.exact_supports({r[3] for r in found}), "key string, s long")
        return measured(local(self.spark, grid, GRID), local(self.spark, found, "point int, arm string, run int, key string, ns double"), local(self.spark, truth, "point int, key string"), exact)


def measured(grid: DataFrame, released: DataFrame, truth: DataFrame, exact: DataFrame) -> DataFrame:
    """F-score and relative error of each run, then their means. A run without output has F-score 0 (1 if nothing is frequent) and no error."""
    s = F.col("s")
    own = released.join(exact, "key").join(truth.withColumn("hit", F.lit(1)), ["point", "key"], "left").withColumn("re", F.when(s > 0, F.abs(F.col("ns") - s) / s))
    per_run = own.groupBy("point", "arm", "run").agg(F.count(F.lit(1)).alias("nr"), F.count("hit").alias("hits"), F.median("re").alias("re_median"), F.avg("re").alias("re_mean"))
    sizes = truth.groupBy("point").agg(F.count(F.lit(1)).alias("nt"))
    all_ = grid.join(per_run, ["point", "arm", "run"], "left").join(sizes, "point", "left").fillna(0, ["nr", "hits", "nt"])
    score = F.when(F.col("nr") + F.col("nt") == 0, 1.0).otherwise(2 * F.col("hits") / (F.col("nr") + F.col("nt")))
    means = all_.groupBy("point", "arm", "theta", "k", "eps").agg(F.count(F.lit(1)).alias("runs"), F.avg("nr").alias("n_released"), F.avg(score).alias("fscore"), F.avg("re_median").alias("re_median"), F.avg("re_mean").alias("re_mean"))
    return means.select(*MEASURES.split(", "))


# --- arms

TOPK_SHARE = 0.05


def private(**options) -> Callable:
    def arm(sw: Sweep, theta, k, eps, seed):
        return miner.private_rows(sw.records, sw.family, sw.domain, theta or 0.0, eps, sw.zeta, seed=seed, k=k, kth=None if k is None else sw.kth(k), **options)

    return arm


def naive(sw: Sweep, theta, k, eps, seed):
    """With k the threshold is the noisy k-th support, as for the private miner, for a share of the budget."""
    if k is not None:
        theta, eps = identify.noisy_kth(float(sw.kth(k)), TOPK_SHARE * eps, seed), (1 - TOPK_SHARE) * eps
    return [(key, ns) for key, _, ns in miner.naive_rows(sw.records, sw.family, sw.domain, theta, eps, sw.cap, seed, k)]


def walk(steps: int = 40) -> Callable:
    """Gets the true number of frequent patterns, as published for this competitor; walks among patterns of all sizes of the sweep."""

    def arm(sw: Sweep, theta, k, eps, seed):
        n = k or max(len(sw.frequent(theta, None)), 1)
        return [(key, ns) for key, _, ns in miner.walk_rows(sw.records, sw.family, sw.domain, n, eps, sw.cap, steps, seed, sw.near.setdefault(sw.cap, {}))]

    return arm


def split_growth(sw: Sweep, theta, k, eps, seed):
    return [(key, ns) for key, _, ns in miner.split_growth_rows(sw.records, sw.domain, theta, eps, sw.cap, seed, sw.weighted)]


def basis(sw: Sweep, theta, k, eps, seed):
    n = k or max(len(sw.frequent(theta, None)), 1)
    return [(key, ns) for key, _, ns in miner.basis_rows(sw.records, sw.domain, n, eps, seed, family=sw.family, bins=sw.bins)]


def sample_prune(sw: Sweep, theta, k, eps, seed):
    theta = float(sw.kth(k)) if theta is None else theta  # the exact k-th support, which favours this arm
    rows = miner.sample_prune_rows(sw.whole, sw.domain, theta, eps, sw.cap, seed, family=Known(sw), known=sw.sampled)
    return sorted(((key, ns) for key, _, ns in rows), key=lambda r: (-r[1], r[0]))[: k or None]


class Known:
    """The sweep's counts over all records, for an arm that is given records of its own."""

    def __init__(self, sw: Sweep):
        self.sw = sw

    def __getattr__(self, name):
        return getattr(self.sw.family, name)

    def supports(self, records, candidates):
        return self.sw.family.supports(self.sw.records, candidates)


def true_release(cover: str) -> Callable:
    """Release arm on the true frequent patterns, so that only the covers differ; the whole release share of eps (0.4) is spent."""

    def arm(sw: Sweep, theta, k, eps, seed):
        rows = sw.frequent(theta, k)
        if not rows:
            return []
        have = frozenset(r[0] for r in rows)
        if have not in sw.covers:
            sw.covers[have] = L.Lattice([p for p in sw.patterns if sw.family.key(p) in have], sw.family)
        return [(key, ns) for key, ns, _ in release.release_rows(rows, sw.covers[have], 0.4 * eps, cover, seed, sw.family.unordered)]

    return arm


def running_times(sw: Sweep, ks: list[int], eps: float, runs: int = 1) -> DataFrame:
    """(k, arm, seconds, counting, candidates, sizes): the private miner beside the exact one, each counting its own candidates anew; means over the runs. Supports by size for the cap were counted before and aren't timed."""
    out = []
    for k in ks:
        theta = float(sw.kth(k)) or 1.0
        for name in ("exact", "private"):
            took = counting = 0.0
            for seed in range(runs):
                fam, began = Remembered(sw.family.family, ahead=False), time.monotonic()
                if name == "exact":
                    found = miner.mine_exact(sw.records, fam, sw.domain, theta, sw.cap)[1]
                else:
                    done, _ = miner.mine_private(sw.records, fam, sw.domain, theta, eps, sw.zeta, seed=seed, with_report=True)
                    found = [(r["key"], r["size"]) for r in done.collect()]
                took, counting = took + time.monotonic() - began, counting + fam.seconds
            out.append((k, name, took / runs, counting / runs, len(fam.known), len({r[1] for r in found})))
    return local(sw.spark, out, "k int, arm string, seconds double, counting double, candidates int, sizes int")
