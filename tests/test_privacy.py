"""Exact likelihood ratios on neighbouring collections, and variances over many runs."""

import math
import random

import pytest
from pyspark.sql import functions as F

from dpmine.functions import noise
from dpmine.patterns import Itemsets
from dpmine.plans import identify as I
from dpmine.plans import lattice as L
from dpmine.plans import miner, release
from dpmine.frames import local


def reaches(s, theta, scale):
    """Chance that a noisy support reaches theta."""
    return math.exp(noise.log_tail_at(theta - s, scale))


def bisection(supports, theta, eps, probes):
    """Distribution of the noisy count, from the tree of all probes."""
    s, scale, out = sorted(supports), I.probe_bound(len(supports), probes) / eps, {}

    def walk(low, high, p):
        if low > high:
            out[len(s) - low] = out.get(len(s) - low, 0.0) + p
            return
        mid = (low + high) // 2
        up = reaches(s[mid], theta, scale)
        walk(low, mid - 1, p * up)
        walk(mid + 1, high, p * (1 - up))

    walk(0, len(s) - 1, 1.0)
    return out


def loss(a, b):
    return max(abs(math.log(a[k] / b[k])) for k in a)


def test_bisection_keeps_its_budget():
    rng = random.Random(1)
    for _ in range(200):
        s = [rng.randint(0, 12) for _ in range(rng.randint(1, 9))]
        more = [x + rng.randint(0, 1) for x in s]
        assert loss(bisection(s, 6, 0.7, "sound"), bisection(more, 6, 0.7, "sound")) <= 0.7 + 1e-9


def test_the_printed_bound_overspends_at_powers_of_two():
    # both probes have to fall below the threshold from above it, each at the cost of one
    assert loss(bisection([12, 12], 6, 0.7, "printed"), bisection([13, 13], 6, 0.7, "printed")) == pytest.approx(1.4)
    assert loss(bisection([12, 12], 6, 0.7, "sound"), bisection([13, 13], 6, 0.7, "sound")) <= 0.7 + 1e-9
    with pytest.raises(ValueError):
        I.probe_bound(1, "printed")


def test_the_simulated_bisection_is_the_one_analysed():
    s, eps, runs = [1, 4, 4, 7, 9], 3.0, 4_000
    hist = sorted({x: s.count(x) for x in s}.items())
    seen = {}
    for k in range(runs):
        n, _ = I.noisy_count_above(hist, 5, eps, f"{k}|b")
        seen[n] = seen.get(n, 0) + 1 / runs
    want = bisection(s, 5, eps, "sound")
    assert all(abs(seen.get(n, 0) - p) < 5 * math.sqrt(p * (1 - p) / runs) + 1e-3 for n, p in want.items())


def printed_pick(target, rival, m, theta, e1, e2):
    """Chance that one round picks the target against m equal rivals."""
    t, r = reaches(target, theta, 2 / e1), reaches(rival, theta, 2 / e1)
    weight = lambda s: math.exp(e2 * s / 2)
    return sum(math.comb(m, k) * r**k * (1 - r) ** (m - k) * t * weight(target) / (weight(target) + k * weight(rival)) for k in range(m + 1))


def marginal_pick(target, rival, m, theta, e1, e2):
    weight = lambda s: math.exp(e2 * s / 2) * reaches(s, theta, 2 / e1)
    return weight(target) / (weight(target) + m * weight(rival))


@pytest.mark.parametrize("m", [1, 5, 20, 50])
def test_picks_on_neighbours(m):
    """All rivals near the threshold gain one record: the rounds as printed lose more than the claimed 1.0 from five rivals on, the marginal weights never."""
    worst = lambda pick: max(abs(math.log(pick(0, r + 1, m, 100, 0.5, 0.5) / pick(0, r, m, 100, 0.5, 0.5))) for r in range(80, 121))
    assert worst(marginal_pick) <= 1.0 + 1e-9
    assert (worst(printed_pick) > 1.0) == (m >= 5)


def test_marginal_weights_are_those_of_the_selection():
    rows = [("t", 1, 90), *((f"r{k}", 1, 101) for k in range(3))]
    runs = 4_000
    seen = sum(I.marginal_rows(rows, 1, 100, 2.0, 0.5, k)[0][0] == "t" for k in range(runs)) / runs
    p = marginal_pick(90, 101, 3, 100, 1.0, 1.0)
    assert abs(seen - p) < 5 * math.sqrt(p * (1 - p) / runs)


@pytest.mark.parametrize("cover", ["greedy", "tree", "min_extend"])
def test_variance_over_two_thousand_runs(spark, cover):
    found, sup = [("a", "b", "c"), ("a", "b"), ("a", "c"), ("b", "c"), ("a",), ("b",), ("c",), ("d",)], []
    for p in found:
        sup.append((",".join(p), len(p), 40 - 9 * len(p)))
    out = release.release_supports(local(spark, sup, miner.SUPPORT), L.Lattice(found, Itemsets()), 1.0, cover, list(range(2_000)), True)
    rows = out.groupBy("key").agg(F.var_samp("ns").alias("seen"), F.max("var").alias("var"), F.avg("ns").alias("mean")).collect()
    assert abs(sum(r["seen"] for r in rows) / sum(r["var"] for r in rows) - 1) < 0.1
    exact = {k: s for k, _, s in sup}
    assert all(abs(r["mean"] - exact[r["key"]]) < 5 * math.sqrt(r["var"] / 2_000) for r in rows)
