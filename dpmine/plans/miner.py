"""The whole private miner, the exact miner, and the competing arms."""

from __future__ import annotations

import math
import random
import time
from dataclasses import dataclass, field
from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..frames import local
from ..budget import Ledger, sensitivity
from ..functions import noise
from ..patterns import Graphs, Itemsets, Sequences, compacted, supports
from . import identify as I
from .lattice import Lattice, covered
from .release import release_rows, release_supports

SUPPORT = "key string, size int, s long"
RELEASED = "key string, size int, ns double, var double"


def mine_exact(records: DataFrame, family, domain: list[str], theta: float, max_size: int, zero_too: bool = False) -> tuple[list, list[tuple[str, int, int]]]:
    """(patterns, rows): level by level without noise. zero_too: rows of infrequent candidates as well."""
    singles = level = family.singles(domain)
    frequent, rows, first = [], [], None
    for size in range(1, max_size + 1):
        level = singles if size == 1 else family.grow(level, first)
        if not level:
            break
        s = supports(family, records, level)
        own = [p for p in level if s[family.key(p)] >= theta]
        rows += [(family.key(p), size, s[family.key(p)]) for p in (level if zero_too else own)]
        frequent += own
        level, first = own, first or own
    return frequent, rows


@dataclass
class Report:
    """What a run did. Counters of levels and seconds aren't protected: for whoever holds the data, not for release."""

    ledger: Ledger
    size_cap: int = 0
    #: size, candidates, noisy count (-1: not asked), picks, probes, rounds without a survivor
    levels: list[tuple[int, int, int, int, int, int]] = field(default_factory=list)
    #: chains, trees or patterns that share the release's budget
    parts: int = 0
    cover: str = ""
    seconds: dict[str, float] = field(default_factory=dict)

    def add(self, phase: str, began: float) -> None:
        self.seconds[phase] = self.seconds.get(phase, 0.0) + time.monotonic() - began

    def to_df(self, spark) -> DataFrame:
        """(name, size, value), one row a counter; size 0: of the whole run."""
        names = ("candidates", "noisy count", "picks", "probes", "empty rounds")
        rows = [(n, x[0], float(v)) for x in self.levels for n, v in zip(names, x[1:])]
        rows += [("size cap", 0, float(self.size_cap)), (f"parts of the {self.cover} cover", 0, float(self.parts)), ("budget", 0, self.ledger.total())]
        return local(spark, rows + [(f"seconds of {k}", 0, v) for k, v in self.seconds.items()], "name string, size int, value double")


def identify_frequent(records, family, domain, theta: float, eps2: float, cap: int, alpha: float = 0.3, beta: float = 0.3, select: str = "marginal", seed: int | noise.Secret = 0, report: Report | None = None, driver_cap: int = I.DRIVER_CAP):
    """Phase 1. (patterns, support rows, kept inside). select: marginal, printed, plain or naive.

    A level's candidates are on the driver, and so are their supports, as long as they are at most
    ``driver_cap``; beyond it only a histogram of supports and the picks come back.
    """
    report = report or Report(Ledger(math.inf))
    chosen, rows, first, level = [], [], None, None
    for size in range(1, cap + 1):
        level = family.singles(domain) if size == 1 else family.grow(level, first)
        if not level:
            break
        eps, n, probes, empty, own, sup = eps2 / cap, -1, 0, 0, [], None
        began = time.monotonic()
        if len(level) <= driver_cap:
            s = supports(family, records, level)
            own = [(family.key(p), size, s[family.key(p)]) for p in level]
        else:
            sup = family.count(records, level).persist()
            sup.count()
        report.add("counting", began)
        if select == "naive":
            b = sensitivity("supports", len(level)) / eps
            if sup is None:
                got = [r for r in own if r[2] + noise.laplace_at(noise.key_at(seed, f"naive{size}", r[0]), b) >= theta]
            else:
                got = _collected(sup.where(F.col("s") + noise.laplace(noise.key_of(seed, f"naive{size}", F.col("key")), b) >= theta))
        else:
            hist = I.histogram(sup) if sup is not None else sorted({x: sum(r[2] == x for r in own) for x in {r[2] for r in own}}.items()) if len(own) < 200 else _histogram(own)
            n, trace = I.noisy_count_above(hist, theta, alpha * eps, noise.key_at(seed, f"bis{size}"))
            eps_c, probes = (1 - alpha) * eps, len(trace)
            tag = {"plain": "plain", "printed": "prn", "marginal": "sel"}[select] + str(size)
            if select == "plain":
                got = I.plain_rows(own, n, eps_c, seed, tag) if sup is None else _collected(I.select_plain(sup, n, eps_c, seed, tag))
            elif select == "printed":
                if sup is None:
                    got, empty = I.printed_rows(own, n, theta, eps_c, beta, seed, tag)
                else:
                    picks, empty = I.select_printed(sup, n, theta, eps_c, beta, seed, tag, driver_cap)
                    got = _collected(picks)
            else:
                got = I.marginal_rows(own, n, theta, eps_c, beta, seed, tag) if sup is None else _collected(I.select_marginal(sup, n, theta, eps_c, beta, seed, tag))
        if sup is not None:
            sup.unpersist()
        report.ledger.spend(f"level {size}", eps)
        s = {r[0]: r[2] for r in got}
        report.levels.append((size, len(level), n, len(got), probes, empty))
        level = [p for p in level if family.key(p) in s]
        rows += [(family.key(p), size, s[family.key(p)]) for p in level]
        chosen += level
        first = first or level
    return chosen, rows


def _collected(sup: DataFrame) -> list[tuple[str, int, int]]:
    return [(r["key"], r["size"], r["s"]) for r in sup.select("key", "size", "s").collect()]


def _histogram(rows) -> list[tuple[int, int]]:
    out: dict[int, int] = {}
    for r in rows:
        out[r[2]] = out.get(r[2], 0) + 1
    return sorted(out.items())


def _found(records, family, domain, theta, eps, zeta, split, alpha, beta, select, seed, k, kth):
    """Size cap and phase 1: (patterns, rows, share of the release, report)."""
    report = Report(Ledger(eps))
    e1, e2, e3 = (x * eps for x in split)
    if k is not None:
        theta = I.noisy_kth(float(kth), report.ledger.spend("threshold", 0.5 * e1), seed)
        e1 *= 0.5
    began = time.monotonic()
    report.size_cap = cap = I.estimate_size_cap(zeta, theta, report.ledger.spend("size cap", e1), seed)
    patterns, rows = identify_frequent(records, family, domain, theta, e2, cap, alpha, beta, select, seed, report) if cap else ([], [])
    report.add("identification", began)
    if patterns:
        report.ledger.spend("release", e3)
    return patterns, rows, e3, report


def mine_private(records, family, domain, theta: float, eps: float, zeta: list[int], split=(0.1, 0.5, 0.4), alpha: float = 0.3, beta: float = 0.3, cover: str = "greedy", select: str = "marginal", seed: int | noise.Secret | None = None, k: int | None = None, kth: float | None = None, with_report: bool = False):
    """(key, size, ns, var), with the Report if asked for. zeta: greatest support of each size up to the public bound, counted before. k with kth (the exact k-th support): threshold from a noisy k-th support, paid from the first share. seed: the noise's key, by default one that is drawn for this run and not kept; an integer pins the noise and is for tests."""
    spark, seed = records.sparkSession, noise.fresh() if seed is None else seed
    patterns, rows, e3, report = _found(records, family, domain, theta, eps, zeta, split, alpha, beta, select, seed, k, kth)
    if not patterns:
        out = local(spark, [], RELEASED)
        return (out, report) if with_report else out
    sup, lat = local(spark, rows, SUPPORT), Lattice(patterns, family)
    report.cover, report.parts = covered(lat, cover, family.unordered)
    out = release_supports(sup, lat, e3, cover, [seed], family.unordered).join(sup.select("key", "size"), "key").select("key", "size", "ns", "var")
    return (out, report) if with_report else out


def private_rows(records, family, domain, theta, eps, zeta, split=(0.1, 0.5, 0.4), alpha=0.3, beta=0.3, cover="greedy", select="marginal", seed=0, k=None, kth=None) -> list[tuple[str, float]]:
    """(key, ns): the same release, all on the driver where the patterns are; for sweeps of many runs."""
    patterns, rows, e3, _ = _found(records, family, domain, theta, eps, zeta, split, alpha, beta, select, seed, k, kth)
    return [(key, ns) for key, ns, _ in release_rows(rows, Lattice(patterns, family), e3, cover, seed, family.unordered)] if patterns else []


def naive_rows(records, family, domain, theta: float, eps: float, cap: int, seed=0, k: int | None = None) -> list[tuple[str, int, float]]:
    """Per-candidate Laplace: each level's candidates all pay; the noisy supports that reach theta are the output."""
    level, first, out = None, None, []
    for size in range(1, cap + 1):
        level = family.singles(domain) if size == 1 else family.grow(level, first)
        if not level:
            break
        b, s = cap * sensitivity("supports", len(level)) / eps, supports(family, records, level)
        noisy = [(p, k, s[k] + noise.laplace_at(noise.key_at(seed, f"naive{size}", k), b)) for p, k in zip(level, map(family.key, level))]
        level = [p for p, _, ns in noisy if ns >= theta]
        out += [(k, size, ns) for _, k, ns in noisy if ns >= theta]
        first = first or level
    return sorted(out, key=lambda r: (-r[2], r[0]))[: k or None]


def mine_naive(records, family, domain, theta: float, eps: float, cap: int, seed: int | noise.Secret | None = None, k: int | None = None) -> DataFrame:
    seed = noise.fresh() if seed is None else seed
    return local(records.sparkSession, naive_rows(records, family, domain, theta, eps, cap, seed, k), "key string, size int, ns double")


def walk_rows(records, family: Graphs, domain, k: int, eps: float, max_size: int, steps: int = 40, seed=0, near: dict | None = None) -> list[tuple[str, int, float]]:
    """Random walk over all graphs with support-weighted steps, k different outputs (re-created; approximate privacy, and k itself isn't protected).

    One walker a pick, all step together, so that a step is one counting job at most. After ``steps``
    steps the first walker on a pattern releases it; others start anew and may not step on
    released patterns, until each has one of its own (or there are no more patterns).
    near: neighbours that earlier walks over the same domain and sizes have found.
    """
    rng, e = random.Random(str(seed)), eps / (2 * k)
    singles = family.singles(domain)
    at = [rng.choice(singles) for _ in range(k)]
    known: dict = {}
    near = {} if near is None else near

    def learn(some):
        new = sorted({p for p in some if p not in known})
        if new:
            s = supports(family, records, new)
            known.update((p, s[family.key(p)]) for p in new)

    def neighbours(p):
        if p not in near:
            labels, edges = p
            out = set(family.children(p)) if len(edges) > 1 else set(singles)
            if len(edges) < max_size:
                out |= {family.attached(p, i, y) for i in range(len(labels)) for y in domain}
                out |= {family.canonical(labels, edges + ((i, j),)) for i in range(len(labels)) for j in range(i + 1, len(labels)) if (i, j) not in edges}
            near[p] = sorted(out - {p})
        return near[p]

    def step(walkers, banned):
        to = {i: rng.choice(neighbours(at[i])) for i in walkers}
        learn([at[i] for i in walkers] + list(to.values()))
        for i, q in to.items():
            ratio = e * (known[q] - known[at[i]]) / 2 + math.log(len(neighbours(at[i])) / len(neighbours(q)))
            if q not in banned and (ratio >= 0 or rng.random() < math.exp(ratio)):
                at[i] = q

    for _ in range(steps):
        step(range(k), set())
    released, left = {}, list(range(k))
    while True:
        for i in left:
            released.setdefault(at[i], i)
        left = [i for i in left if released[at[i]] != i]
        free = [p for p in singles if p not in released] or sorted({q for p in released for q in neighbours(p)} - released.keys())
        if not left or not free:
            break
        for i in left:
            at[i] = rng.choice(free)
        for _ in range(steps):
            step(left, set(released))
    return [(family.key(p), family.size(p), known[p] + noise.laplace_at(noise.key_at(seed, "walk", family.key(p)), 1 / e)) for p in sorted(released)]


def mine_walk(records, family: Graphs, domain, k: int, eps: float, max_size: int, steps: int = 40, seed: int | noise.Secret | None = None) -> DataFrame:
    seed = noise.fresh() if seed is None else seed
    return local(records.sparkSession, walk_rows(records, family, domain, k, eps, max_size, steps, seed), "key string, size int, ns double")


def split_growth_rows(records, domain, theta: float, eps: float, max_len: int, seed=0, known: dict | None = None) -> list[tuple[str, int, float]]:
    """Private growth on long records split into weighted pieces (re-created): a record's pieces have weights that sum to 1, so its influence stays 1. known: weighted supports at this length, shared by the runs of a sweep."""
    known = {} if known is None else known
    pieces = F.expr(f"transform(sequence(0, cast((size(items) - 1) / {max_len} as int)), i -> slice(items, i * {max_len} + 1, {max_len}))")
    times = F.col("n") if "n" in records.columns else F.lit(1)
    split = records.where(F.size("items") > 0).select(pieces.alias("p"), times.alias("n")).select(F.explode("p").alias("items"), F.size("p").alias("parts"), "n")
    family, level, out = Itemsets(), Itemsets().singles(domain), []
    for size in range(1, max_len + 1):
        if not level:
            break
        new = [c for c in level if c not in known]
        if new:  # pieces of records that fall into equally many parts are counted together and weighted at the end
            if "parts" not in known:
                known["parts"] = [r[0] for r in split.select("parts").distinct().collect()]
            known.update((c, 0.0) for c in new)
            for parts in known["parts"]:
                s = supports(family, split.where(F.col("parts") == parts).select("items", "n"), new)
                known.update((c, known[c] + s[family.key(c)] / parts) for c in new)
        b = sensitivity("supports", len(level)) * max_len / eps
        noisy = {p: known[p] + noise.laplace_at(noise.key_at(seed, "split", family.key(p)), b) for p in level}
        level = [p for p in level if noisy[p] >= theta]
        out += [(family.key(p), size, noisy[p]) for p in level]
        level = family.grow(level, level)
    return out


def mine_split_growth(records, domain, theta: float, eps: float, max_len: int, seed: int | noise.Secret | None = None) -> DataFrame:
    seed = noise.fresh() if seed is None else seed
    return local(records.sparkSession, split_growth_rows(records, domain, theta, eps, max_len, seed), "key string, size int, ns double")


def maximal_cliques(linked: set[tuple[str, str]], items: list[str], longest: int) -> list[tuple[str, ...]]:
    """All maximal cliques. Those of more than ``longest`` items are cut into blocks of half that size, and every two blocks make a base, so that all their pairs stay together somewhere."""
    near = {x: set() for x in items}
    for a, b in linked:
        near[a].add(b)
        near[b].add(a)
    out: set[tuple[str, ...]] = set()

    def grow(clique, some, done):
        if not some and not done:
            all_ = sorted(clique)
            half = longest // 2
            blocks = [all_[i : i + half] for i in range(0, len(all_), half)]
            out.update([tuple(all_)] if len(all_) <= longest else [tuple(a + b) for a, b in combinations(blocks, 2)])
            return
        hub = max(sorted(some | done), key=lambda x: len(near[x] & some))
        for x in sorted(some - near[hub]):
            grow(clique | {x}, some & near[x], done & near[x])
            some, done = some - {x}, done | {x}

    grow(frozenset(), set(items), set())
    return sorted(out)


def basis_rows(records, domain, k: int, eps: float, seed=0, longest: int = 12, family=None, bins: dict | None = None, most_bases: int = 64) -> list[tuple[str, int, float]]:
    """Top-k itemsets from basis sets (re-created): the noisy top k items, noisy pairs among them, maximal cliques of the frequent pairs as overlapping bases of at most ``longest`` items, a noisy histogram of record and basis over all subsets, supports as sums over supersets, averaged over bases by inverse variance.

    Where the cliques are more than ``most_bases``, which would leave each with hardly any
    budget, a greedy cover of the linked pairs by them is used. bins: histograms by basis,
    shared by the runs of a sweep.
    """
    fam, e, bins = family or Itemsets(), eps / 3, {} if bins is None else bins
    ones = supports(fam, records, fam.singles(domain))
    noisy = {x: s + noise.laplace_at(noise.key_at(seed, "b1", x), sensitivity("supports", len(ones)) / e) for x, s in ones.items()}
    top = sorted(noisy, key=lambda x: (-noisy[x], x))[: max(2, k)]
    pairs = fam.grow([(x,) for x in sorted(top)], None)
    twos = supports(fam, records, pairs)
    noisy_pairs = {p: twos[fam.key(p)] + noise.laplace_at(noise.key_at(seed, "b2", fam.key(p)), sensitivity("supports", len(pairs)) / e) for p in pairs}
    floor = sorted([*(noisy[x] for x in top), *noisy_pairs.values()])[-min(k, len(top) + len(pairs))]
    linked = {p for p in pairs if noisy_pairs[p] >= floor}
    bases = maximal_cliques(linked, sorted(top), longest)
    if len(bases) > most_bases:
        bases = _covering(bases, linked, top)
    est: dict = {}
    times = F.col("n") if "n" in records.columns else F.lit(1)
    new = [b for b in bases if b not in bins]
    if new:  # all new bases in one job; at most 2 ** longest rows each
        masks = [F.struct(F.lit(j).alias("j"), sum((F.when(F.array_contains("items", x), 1 << i).otherwise(0) for i, x in enumerate(b)), F.lit(0)).alias("m")) for j, b in enumerate(new)]
        bins.update((b, {}) for b in new)
        for r in records.select(F.explode(F.array(*masks)).alias("x"), times.alias("n")).groupBy("x").agg(F.sum("n").alias("s")).collect():
            bins[new[r["x"]["j"]]][r["x"]["m"]] = r["s"]
    for b in bases:
        cells = [bins[b].get(m, 0) + noise.laplace_at(noise.key_at(seed, "b3", fam.key(b), str(m)), len(bases) / e) for m in range(1 << len(b))]
        for i in range(len(b)):  # sums over supersets, one item at a time
            for m in range(1 << len(b)):
                if not m >> i & 1:
                    cells[m] += cells[m | 1 << i]
        for m in range(1, 1 << len(b)):
            est.setdefault(tuple(x for i, x in enumerate(b) if m >> i & 1), []).append((cells[m], 1 << (len(b) - m.bit_count())))
    rows = [(fam.key(p), len(p), sum(s / v for s, v in xs) / sum(1 / v for _, v in xs)) for p, xs in est.items()]
    return sorted(rows, key=lambda r: (-r[2], r[0]))[:k]


def _covering(bases, linked, items):
    left, out = {*linked, *((x, x) for x in items)}, []
    own = {b: {p for p in combinations(b, 2) if p in linked} | {(x, x) for x in b} for b in bases}
    while left:
        best = max(bases, key=lambda b: (len(own[b] & left), b))
        left -= own[best]
        out.append(best)
    return sorted(out)


def mine_basis(records, domain, k: int, eps: float, seed: int | noise.Secret | None = None, longest: int = 12) -> DataFrame:
    seed = noise.fresh() if seed is None else seed
    return local(records.sparkSession, basis_rows(records, domain, k, eps, seed, longest), "key string, size int, ns double")


def sample_prune_rows(records, domain, theta: float, eps: float, max_len: int, seed=0, longest: int | None = None, family=None, known: dict | None = None) -> list[tuple[str, int, float]]:
    """Sequences with candidates pruned on samples (re-created): one disjoint sample a length, cut to likely items, a relaxed local threshold, then noisy supports over all records for what is left.

    The number of records is public, as everywhere, and so are the samples' sizes, which are
    N / max_len by expectation. longest: cuts a sample's records. known: the samples' supports,
    shared by the runs of a sweep.
    """
    fam, known, out, eps_l = Sequences(), {} if known is None else known, [], eps / max_len
    sampled = records.withColumn("part", F.pmod(F.xxhash64("record_id"), F.lit(max_len)))
    level, first = fam.singles(domain), None
    for size in range(1, max_len + 1):
        if not level:
            break
        likely_items = tuple(sorted({x for p in level for x in p}))
        kept = likely_items if longest is not None else ()  # uncut, the support of a candidate doesn't depend on what else was dropped
        new = [p for p in level if (size, kept, p) not in known]
        if new:
            items = F.filter("items", lambda x: x.isin(list(likely_items)))
            own = sampled.where(F.col("part") == size - 1).select("record_id", (items if longest is None else F.slice(items, 1, longest)).alias("items"))
            s = supports(fam, own, new)
            known.update(((size, kept, p), s[fam.key(p)]) for p in new)
        b = sensitivity("supports", len(level)) / (0.5 * eps_l)
        likely = [p for p in level if known[size, kept, p] + noise.laplace_at(noise.key_at(seed, "loc", fam.key(p)), b) >= 0.8 * theta / max_len]
        s = supports(family or fam, records, likely) if likely else {}
        noisy = {p: s[fam.key(p)] + noise.laplace_at(noise.key_at(seed, "all", fam.key(p)), sensitivity("supports", len(likely)) / (0.5 * eps_l)) for p in likely}
        level = [p for p in likely if noisy[p] >= theta]
        out += [(fam.key(p), size, noisy[p]) for p in level]
        first = first or level
        level = fam.grow(level, first)
    return out


def mine_sample_prune(records, domain, theta: float, eps: float, max_len: int, seed: int | noise.Secret | None = None, longest: int | None = None) -> DataFrame:
    seed = noise.fresh() if seed is None else seed
    return local(records.sparkSession, sample_prune_rows(records, domain, theta, eps, max_len, seed, longest), "key string, size int, ns double")


def zeta_of(records, family, domain, max_size: int, floor: float = 1) -> list[int]:
    """Greatest support of each size up to the public bound: exact mining with a tiny threshold, offline."""
    rows = mine_exact(compacted(records), family, domain, floor, max_size, True)[1]
    return [max((r[2] for r in rows if r[1] == k), default=0) for k in range(1, max_size + 1)]
