"""The lattice of the identified patterns, and covers of it by chains or trees. Public data only."""

from __future__ import annotations

from collections import defaultdict


class Lattice:
    """nodes: {key: size}; below[key]: all patterns of the set that it contains, itself left out."""

    def __init__(self, patterns: list, family):
        keys = {family.key(p): p for p in patterns}
        self.sizes = {k: family.size(p) for k, p in keys.items()}
        self.edges = [(k, family.key(c)) for k, p in keys.items() for c in family.children(p) if family.key(c) in keys]
        child = defaultdict(list)
        for a, b in self.edges:
            child[a].append(b)
        self.below: dict[str, set[str]] = {}
        for k in sorted(self.sizes, key=self.sizes.get):
            self.below[k] = set(child[k]).union(*(self.below[c] for c in child[k])) if child[k] else set()
        has_parent = {b for _, b in self.edges}
        self.roots = sorted(k for k in self.sizes if k not in has_parent)
        #: All children of all patterns are there, too.
        self.closed = all(family.key(c) in keys for p in patterns for c in family.children(p))

    def order(self) -> list[str]:
        return sorted(self.sizes, key=lambda k: (-self.sizes[k], k))


def greedy_chains(lat: Lattice) -> list[list[str]]:
    """Node by node, largest first: a chain of its own, the end of a chain, or a fork of one; whichever leaves the least total variance.

    The total is z^2 times the sum over patterns of 1 / (sum over its chains of 1 / depth); the first of equal choices wins.
    Chains are looked up by their last patterns, so a node meets only those that end above it.
    """
    chains: list[list[str]] = []
    q: dict[str, float] = {}
    total = 0.0
    above: dict[str, list[str]] = defaultdict(list)
    for x, below in lat.below.items():
        for y in below:
            above[y].append(x)
    ends: dict[str, set[int]] = defaultdict(set)  # chains by their last pattern, and by the one before it
    forks: dict[str, set[int]] = defaultdict(set)
    for v in lat.order():
        z = len(chains)
        best, what = (z + 1) ** 2 * (total + 1), None
        for k in sorted(set().union(*(ends[a] | forks[a] for a in above[v]))):
            c = chains[k]
            tail = c[-1]
            if lat.sizes[tail] > lat.sizes[v]:
                if v in lat.below[tail] and (cost := z**2 * (total + len(c) + 1)) < best - 1e-9:
                    best, what = cost, ("append", k)
            elif len(c) > 1 and lat.sizes[tail] == lat.sizes[v] and v in lat.below[c[-2]]:
                change = sum(1 / (q[u] + 1 / d) - 1 / q[u] for d, u in enumerate(c[:-1], 1))
                if (cost := (z + 1) ** 2 * (total + change + len(c))) < best - 1e-9:
                    best, what = cost, ("fork", k)
        if what is None:
            chains.append([v])
            own = len(chains) - 1
        elif what[0] == "append":
            own = what[1]
            ends[chains[own][-1]].discard(own)
            if len(chains[own]) > 1:
                forks[chains[own][-2]].discard(own)
            chains[own].append(v)
        else:
            chains.append(chains[what[1]][:-1] + [v])
            own = len(chains) - 1
        ends[v].add(own)
        if len(chains[own]) > 1:
            forks[chains[own][-2]].add(own)
        for d, u in enumerate(chains[-1] if what is None or what[0] == "fork" else [], 1):
            if u != v:
                total -= 1 / q[u]
                q[u] += 1 / d
                total += 1 / q[u]
        depth = len(chains[what[1]]) if what and what[0] == "append" else len(chains[-1])
        q[v] = 1 / depth
        total += depth
    return chains


def variance_units(chains: list[list[str]]) -> float:
    """Total merged variance of a chain cover in units of 2 / eps^2."""
    q: dict[str, float] = defaultdict(float)
    for c in chains:
        for d, u in enumerate(c, 1):
            q[u] += 1 / d
    return len(chains) ** 2 * sum(1 / x for x in q.values())


def tree_units(lat: Lattice) -> float:
    """The same for trees: each node sums its own cell and those of its supersets within the root."""
    q: dict[str, float] = defaultdict(float)
    for r in lat.roots:
        nodes = lat.below[r] | {r}
        for x in nodes:
            q[x] += 1 / (1 + sum(x in lat.below[y] for y in nodes))
    return len(lat.roots) ** 2 * sum(1 / v for v in q.values())


def direct_units(lat: Lattice) -> float:
    return float(len(lat.sizes)) ** 3


def min_chains(lat: Lattice) -> list[list[str]]:
    """Fewest disjoint chains, by matching each pattern with at most one below it."""
    order = lat.order()
    up: dict[str, str] = {}

    def augment(a: str, seen: set[str]) -> bool:
        for b in sorted(lat.below[a], key=lambda k: (-lat.sizes[k], k)):
            if b not in seen:
                seen.add(b)
                if b not in up or augment(up[b], seen):
                    up[b] = a
                    return True
        return False

    for a in order:
        augment(a, set())
    down = {a: b for b, a in up.items()}
    chains = []
    for v in order:
        if v not in up:
            c = [v]
            while c[-1] in down:
                c.append(down[c[-1]])
            chains.append(c)
    return chains


def min_extended_chains(lat: Lattice) -> list[list[str]]:
    """Fewest chains, then each lengthened at either end while the total variance falls (re-created competitor). The number of chains stays, so only the sum over patterns counts."""
    chains = min_chains(lat)
    q: dict[str, float] = defaultdict(float)
    for c in chains:
        for d, u in enumerate(c, 1):
            q[u] += 1 / d
    above: dict[str, list[str]] = defaultdict(list)
    order = lat.order()
    for x in order:
        for y in lat.below[x]:
            above[y].append(x)
    below = {x: sorted(lat.below[x], key=lambda y: (-lat.sizes[y], y)) for x in order}

    def gain(c: list[str], x: str, front: bool) -> float:
        if not front:
            return 1 / q[x] - 1 / (q[x] + 1 / (len(c) + 1))
        out = 1 / q[x] - 1 / (q[x] + 1)
        return out + sum(1 / q[u] - 1 / (q[u] - 1 / d + 1 / (d + 1)) for d, u in enumerate(c, 1))

    while True:
        best, found = 1e-9, None
        for k, c in enumerate(chains):
            for front, ends in ((True, above[c[0]]), (False, below[c[-1]])):
                for x in ends:
                    if (g := gain(c, x, front)) > best:
                        best, found = g, (k, x, front)
        if not found:
            return chains
        k, x, front = found
        for d, u in enumerate(chains[k], 1):
            q[u] -= 1 / d
        chains[k] = [x] + chains[k] if front else chains[k] + [x]
        for d, u in enumerate(chains[k], 1):
            q[u] += 1 / d


CHAINS = {"greedy": greedy_chains, "min": min_chains, "min_extend": min_extended_chains}


def covered(lat: Lattice, cover: str, trees: bool) -> tuple[str, int]:
    """(the cover that is used, how many parts share its budget)."""
    cover = cheapest(lat, trees) if cover == "auto" else cover
    return cover, len(lat.roots) if cover == "tree" else len(lat.sizes) if cover == "direct" else len(CHAINS[cover](lat))


def cheapest(lat: Lattice, trees: bool) -> str:
    """Name of the cover with the least closed-form variance; costs no budget, as it depends on the patterns alone."""
    units = {"greedy": variance_units(greedy_chains(lat)), "min": variance_units(min_chains(lat)), "direct": direct_units(lat)}
    if trees and lat.closed:
        units["tree"] = tree_units(lat)
    return min(units, key=units.get)
