"""Pattern families: what differs between itemsets, sequences and labelled graphs.

A family grows candidates from a level's patterns, lists a pattern's one-unit
sub-patterns and counts supports over its records; all else is family-agnostic.
Patterns are tuples on the driver (private output, never data) and text keys in frames.

Counting never joins records with candidates nor shuffles records: each task counts all
candidates over the records that it has, and only a count for each candidate and task is
shuffled. Records may have a column ``n``, how often the record occurs (``compacted``), so
that equal records are looked at once.
"""

from __future__ import annotations

from bisect import bisect_left
from functools import lru_cache
from itertools import accumulate, chain, combinations, groupby, permutations, product
from operator import lt
from typing import Protocol

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .frames import local

SUPPORT = "key string, size int, s long"


class Family(Protocol):
    def singles(self, domain: list[str]) -> list: ...
    def grow(self, level: list, singles: list) -> list: ...
    def children(self, pattern) -> list: ...
    def key(self, pattern) -> str: ...
    def size(self, pattern) -> int: ...
    def count(self, records: DataFrame, candidates: list) -> DataFrame: ...


def compacted(records: DataFrame) -> DataFrame:
    """Distinct records without their ids, and how often each occurs, summed before the shuffle."""
    content = [c for c in records.columns if c not in ("record_id", "n")]
    return records.groupBy(*content).agg(F.sum(_times(records)).alias("n"))


def _times(records: DataFrame) -> Column:
    return F.col("n") if "n" in records.columns else F.lit(1).cast("long")


def supports(family, records: DataFrame, candidates: list) -> dict[str, int]:
    """Support of each candidate, on the driver, where the candidates are."""
    if hasattr(family, "supports"):
        return family.supports(records, candidates)
    return {r["key"]: r["s"] for r in family.count(records, candidates).collect()}


def _counted(records: DataFrame, columns: list[str], keys: list[str], task) -> DataFrame:
    """(key, s): task(batches of columns and n) returns an array with a count for each candidate."""

    def run(batches):
        s = task(batches)
        some = np.flatnonzero(s)
        yield pa.RecordBatch.from_pydict({"nth": pa.array(some, pa.int64()), "s": pa.array(s[some], pa.int64())})

    own = records.select(*columns, _times(records).cast("long").alias("n")).mapInArrow(run, "nth long, s long")
    names = local(records.sparkSession, list(enumerate(keys)), "nth long, key string")
    return own.groupBy("nth").agg(F.sum("s").alias("s")).join(names, "nth").select("key", "s")


def closed(candidates: list, level: list, children) -> list:
    """Downward closure: all one-unit sub-patterns are in the level."""
    have = set(level)
    return [c for c in candidates if all(x in have for x in children(c))]


def _candidate_frame(records: DataFrame, family, candidates: list) -> DataFrame:
    return local(records.sparkSession, [(family.key(c), family.size(c), list(c)) for c in candidates], "key string, size int, items array<string>")


def _zero_filled(candidates: DataFrame, counted: DataFrame) -> DataFrame:
    """Candidates without a record keep support 0: the candidate set must not depend on the data."""
    return candidates.select("key", "size").join(counted, "key", "left").select("key", "size", F.coalesce("s", F.lit(0).cast("long")).alias("s"))


class Itemsets:
    """Records: (record_id, items sorted distinct). Patterns: sorted tuples."""

    unordered = True

    def singles(self, domain):
        return [(x,) for x in sorted(domain)]

    def grow(self, level, singles):
        by_prefix: dict = {}
        for p in sorted(level):
            by_prefix.setdefault(p[:-1], []).append(p)
        joined = [a + b[-1:] for own in by_prefix.values() for a, b in combinations(own, 2)]
        return closed(joined, level, self.children)

    def children(self, p):
        return [p[:k] + p[k + 1 :] for k in range(len(p))] if len(p) > 1 else []

    def key(self, p):
        return ",".join(p)

    def size(self, p):
        return len(p)

    def count(self, records, candidates, strategy: str = "local"):
        """strategy: "local" (a bit for each record of a batch and item, candidates AND them), "bitmap" (the same by Spark's bitmap aggregates) or "inverted" (a join by item)."""
        cand = _candidate_frame(records, self, candidates)
        if strategy == "local":
            return _zero_filled(cand, _counted(records, ["items"], [self.key(c) for c in candidates], _bit_rows(records.sparkSession, candidates)))
        if strategy == "bitmap":
            return _zero_filled(cand, bitmap_supports(records, cand))
        wanted = cand.select("key", "size", F.explode("items").alias("item"))
        hits = records.select("record_id", F.explode("items").alias("item")).join(wanted, "item").groupBy("record_id", "key", "size").agg(F.count(F.lit(1)).alias("n"))
        return _zero_filled(cand, hits.where("n = size").groupBy("key").agg(F.count(F.lit(1)).alias("s")))

    @staticmethod
    def grow_frame(level: DataFrame) -> DataFrame:
        """level: (items) of one size, sorted arrays. (items) of the next size whose sub-patterns are all in the level: two joins, for levels too large for the driver."""
        a = level.select(F.slice("items", 1, F.size("items") - 1).alias("p"), F.col("items").alias("a"))
        b = level.select(F.slice("items", 1, F.size("items") - 1).alias("p"), F.element_at("items", -1).alias("x"))
        joined = a.join(b, "p").where(F.element_at("a", -1) < F.col("x")).select(F.concat("a", F.array("x")).alias("items"))
        return _closed_frame(joined, level)


def _without(items: Column, at: Column) -> Column:
    return F.filter(items, lambda x, i: i != at)


def _closed_frame(joined: DataFrame, level: DataFrame) -> DataFrame:
    """Downward closure on frames: as many different sub-patterns in the level as there are."""
    parts = joined.select("items", F.explode(F.array_distinct(F.transform("items", lambda x, i: _without(F.col("items"), i)))).alias("part"))
    n = F.size(F.array_distinct(F.transform("items", lambda x, i: _without(F.col("items"), i))))
    have = parts.join(level.select(F.col("items").alias("part")).distinct(), "part", "left_semi").groupBy("items").agg(F.count(F.lit(1)).alias("have"))
    return have.where(F.col("have") == n).select("items")


def _bit_rows(spark, candidates: list):
    """A task that counts itemsets on a batch's bits: one row of bits for each item, one bit for each record."""
    items = sorted({x for c in candidates for x in c})
    code = {x: k for k, x in enumerate(items)}
    sizes = sorted({len(c) for c in candidates})
    by_size = [(np.array([k for k, c in enumerate(candidates) if len(c) == n]), np.array([[code[x] for x in c] for c in candidates if len(c) == n], np.int32)) for n in sizes]
    send = spark.sparkContext.broadcast((code, by_size))  # one level's candidates: bounded by the public domain and the patterns released before
    total = len(candidates)

    def task(batches):
        code, by_size = send.value
        s = np.zeros(total, np.int64)
        for batch in batches:
            lists = batch.column(0)
            ends = lists.offsets.to_numpy().astype(np.int64)
            numbered = lists.flatten().dictionary_encode()
            known = np.array([code.get(x, -1) for x in numbered.dictionary.to_pylist()] or [-1], np.int64)
            row = np.repeat(np.arange(batch.num_rows), np.diff(ends))
            item = known[numbered.indices.to_numpy(zero_copy_only=False).astype(np.int64)] if len(row) else np.zeros(0, np.int64)
            row, item = row[item >= 0], item[item >= 0]
            width = -(-batch.num_rows // 64) * 8
            bits = np.zeros(len(code) * width, np.uint8)
            np.bitwise_or.at(bits, item * width + (row >> 3), (1 << (row & 7)).astype(np.uint8))
            _and_rows(bits.view(np.uint64).reshape(len(code), width // 8), batch.column(1).to_numpy(), by_size, s)
        return s

    return task


def _and_rows(bits: np.ndarray, n: np.ndarray, by_size: list, s: np.ndarray) -> None:
    """Add to s how many records have all of a candidate's rows. n: how often each record occurs. by_size: (numbers of candidates, their rows), one for each size."""
    for plane, weight in _planes(n, 8 * bits.shape[1]):
        own = bits & plane[None, :]
        for at, members in by_size:
            for low in range(0, len(at), 2_048):
                some = members[low : low + 2_048]
                both = own[some[:, 0]]
                for k in range(1, some.shape[1]):
                    both &= bits[some[:, k]]
                s[at[low : low + 2_048]] += weight * np.bitwise_count(both).sum(1, dtype=np.int64)


def _planes(n: np.ndarray, width: int):
    """How often records occur, in binary: (bits of the records whose count has that digit, its weight)."""
    for digit in range(int(n.max()).bit_length() if len(n) else 0):
        has = np.zeros(width * 8, np.uint8)
        has[: len(n)] = n >> digit & 1
        if has.any():
            yield np.packbits(has, bitorder="little").view(np.uint64), 1 << digit


def bitmap_supports(records: DataFrame, cand: DataFrame) -> DataFrame:
    """Vertical counting: each bucket of 32,768 record numbers keeps a bitmap an item, candidates AND them. record_id: a number, dense for small maps."""
    numbered = records.select(F.col("record_id").cast("long").alias("n"), "items")
    bits = numbered.select(F.bitmap_bucket_number("n").alias("bucket"), F.bitmap_bit_position("n").alias("bit"), F.explode("items").alias("item"))
    maps = bits.groupBy("bucket", "item").agg(F.bitmap_construct_agg("bit").alias("m"))
    wanted = cand.select("key", "size", F.explode("items").alias("item"))
    both = maps.join(wanted, "item").groupBy("bucket", "key", "size").agg(F.count(F.lit(1)).alias("k"), F.bitmap_and_agg("m").alias("m"))
    return both.where("k = size").groupBy("key").agg(F.sum(F.bitmap_count("m")).alias("s"))


class Sequences:
    """Records: (record_id, items in order). Patterns: tuples, repeats allowed; gapped unless contiguous."""

    unordered = False

    def __init__(self, contiguous: bool = False):
        self.contiguous = contiguous

    def singles(self, domain):
        return [(x,) for x in sorted(domain)]

    def grow(self, level, singles):
        by_prefix: dict = {}
        for p in level:
            by_prefix.setdefault(p[:-1], []).append(p)
        joined = [a + b[-1:] for a in sorted(level) for b in sorted(by_prefix.get(a[1:], []))]
        return closed(joined, level, self.children)

    def children(self, p):
        if len(p) < 2:
            return []
        return sorted({p[1:], p[:-1]} if self.contiguous else {p[:k] + p[k + 1 :] for k in range(len(p))})

    def key(self, p):
        return ">".join(p)

    def size(self, p):
        return len(p)

    def count(self, records, candidates):
        """Candidates are a prefix tree, which each record walks down only as far as it holds the prefix."""
        send = records.sparkSession.sparkContext.broadcast(_prefix_tree(candidates))  # one level's candidates, bounded as for itemsets
        walk, total = (_walk_runs if self.contiguous else _walk_gapped), len(candidates)

        def task(batches):
            s = np.zeros(total, np.int64)
            for batch in batches:
                for items, n in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                    for k in walk(items, send.value):
                        s[k] += n
            return s

        cand = _candidate_frame(records, self, candidates)
        return _zero_filled(cand, _counted(records, ["items"], [self.key(c) for c in candidates], task))

    def grow_frame(self, level: DataFrame) -> DataFrame:
        """As for itemsets: patterns that overlap in all but their ends, then the closure (gapped sequences)."""
        a = level.select(F.slice("items", 2, F.size("items") - 1).alias("p"), F.col("items").alias("a"))
        b = level.select(F.slice("items", 1, F.size("items") - 1).alias("p"), F.element_at("items", -1).alias("x"))
        joined = a.join(b, "p").select(F.concat("a", F.array("x")).alias("items"))
        return _closed_frame(joined, level)


def _prefix_tree(candidates: list) -> dict:
    """item -> [number of the candidate that ends here or -1, the tree behind it]."""
    root: dict = {}
    for k, c in enumerate(candidates):
        at = root
        for x in c[:-1]:
            at = at.setdefault(x, [-1, {}])[1]
        at.setdefault(c[-1], [-1, {}])[0] = k
    return root


def _walk_gapped(items: list, tree: dict):
    """Numbers of the candidates that are subsequences: the earliest place of each next item is the best."""
    places: dict = {}
    for k, x in enumerate(items):
        places.setdefault(x, []).append(k)
    todo = [(tree, 0)]
    while todo:
        at, low = todo.pop()
        for x in at.keys() & places.keys():
            own = places[x]
            k = bisect_left(own, low)
            if k < len(own):
                nth, below = at[x]
                if nth >= 0:
                    yield nth
                if below:
                    todo.append((below, own[k] + 1))


def _walk_runs(items: list, tree: dict):
    found = set()
    for low in range(len(items)):
        at = tree
        for x in items[low:]:
            if x not in at:
                break
            nth, at = at[x]
            if nth >= 0:
                found.add(nth)
    return found


def _canonical(directed: bool, labels: tuple, edges: tuple):
    order = sorted(range(len(labels)), key=labels.__getitem__)
    names = tuple([labels[i] for i in order])
    same = () if _distinct(names) else tuple([len([*own]) for _, own in groupby(names)])
    return names, _least(directed, tuple(order), same, edges)


@lru_cache(maxsize=1 << 16)
def _least(directed: bool, order: tuple, same: tuple, edges: tuple) -> tuple:
    """Least edges with their vertices numbered by this order; those of equal labels, so many one after another, may change places. Patterns of one form share the result, whatever their labels are."""
    if not same:
        return _renamed(directed, order, edges)
    ends = [*accumulate(same)]
    groups = [order[end - n : end] for end, n in zip(ends, same)]
    return min(_renamed(directed, [*chain.from_iterable(own)], edges) for own in product(*map(permutations, groups)))


def _renamed(directed: bool, order, edges: tuple) -> tuple:
    """Edges with their vertices numbered by this order."""
    new = [0] * len(order)
    for i, old in enumerate(order):
        new[old] = i
    if directed:
        return tuple(sorted([(new[e[0]], new[e[1]], *e[2:]) for e in edges]))
    return tuple(sorted([(new[e[0]], new[e[1]], *e[2:]) if new[e[0]] < new[e[1]] else (new[e[1]], new[e[0]], *e[2:]) for e in edges]))


def _distinct(labels: tuple) -> bool:
    """Labels that rise: vertices then have one order only, and whatever is left of them keeps it."""
    return all(map(lt, labels, labels[1:]))


@lru_cache(maxsize=1 << 14)
def _attached(edges: tuple, i: int, at: int) -> tuple:
    """Edges with a new vertex on vertex i, which is put before vertex ``at``."""
    own = i + (i >= at)
    return tuple(sorted([*((a + (a >= at), b + (b >= at)) for a, b in edges), (own, at) if own < at else (at, own)]))


@lru_cache(maxsize=1 << 14)
def _pieces(edges: tuple) -> list:
    """What is connected without one edge: (vertices that are left, edges numbered by them)."""
    out = []
    for drop in range(len(edges)) if len(edges) > 1 else ():
        rest = edges[:drop] + edges[drop + 1 :]
        reach, left = set(rest[0][:2]), rest[1:]
        while left:
            apart = [e for e in left if e[0] not in reach and e[1] not in reach]
            if len(apart) == len(left):
                break
            for e in left:
                if e not in apart:
                    reach.update(e[:2])
            left = apart
        if not left:
            used = sorted(reach)
            new = {old: i for i, old in enumerate(used)}
            out.append((used, tuple(sorted([(new[e[0]], new[e[1]], *e[2:]) for e in rest]))))
    return out


@lru_cache(maxsize=1 << 16)
def _graph_children(directed: bool, p) -> list:
    labels, edges = p
    return sorted({_canonical(directed, tuple([labels[i] for i in used]), rest) for used, rest in _pieces(edges)})


@lru_cache(maxsize=1 << 16)
def _edge_text(sign: str, edges: tuple) -> str:
    return ",".join(f"{a}{sign}{b}" + "".join(f"/{x}" for x in rest) for a, b, *rest in edges)


class Graphs:
    """Records: (record_id, labels, edges). Patterns: (labels, edges) in canonical form, connected, every vertex on an edge.

    directed: edges lead from u to v. edge_labels: the public labels of edges; records' and patterns'
    edges then have a third part.
    """

    unordered = False

    def __init__(self, injective: bool = True, same_label: bool = True, directed: bool = False, edge_labels: list[str] | None = None):
        self.injective, self.same_label, self.directed, self.edge_labels = injective, same_label, directed, edge_labels

    def canonical(self, labels, edges):
        """Least renaming among those that sort the labels."""
        return _canonical(self.directed, labels, edges)

    def attached(self, p, i: int, y: str):
        """A pattern of undirected edges without labels, with a new vertex of label y on vertex i."""
        labels, edges = p
        if y in labels or not _distinct(labels):
            return self.canonical(labels + (y,), edges + ((i, len(labels)),))
        at = bisect_left(labels, y)
        return labels[:at] + (y,) + labels[at:], _attached(edges, i, at)

    def _edge(self, a, b, *rest):
        return (a, b, *rest) if self.directed or a < b else (b, a, *rest)

    def _kinds(self):
        """What an edge may have besides its ends."""
        return [()] if self.edge_labels is None else [(x,) for x in sorted(self.edge_labels)]

    def singles(self, domain):
        d = sorted(domain)
        pairs = [(a, b) for a in d for b in d if (self.directed or a <= b) and (self.same_label or a != b)]
        return sorted({self.canonical(p, ((0, 1, *rest),)) for p in pairs for rest in self._kinds()})

    def grow(self, level, singles):
        ways: dict = {}  # label of a vertex -> (label of the other, whether the edge leads to it, rest)
        for labels, ((a, b, *rest),) in singles:
            ways.setdefault(labels[a], set()).add((labels[b], True, *rest))
            ways.setdefault(labels[b], set()).add((labels[a], not self.directed, *rest))
        out, simple = set(), not self.directed and self.edge_labels is None
        for labels, edges in level:
            n = len(labels)
            have = {frozenset(e[:2]) for e in edges} if not self.directed else {e[:2] for e in edges}
            for i in range(n):
                for y, forth, *rest in ways.get(labels[i], ()):
                    if simple:  # a new vertex
                        out.add(self.attached((labels, edges), i, y))
                    else:
                        out.add(self.canonical(labels + (y,), edges + (self._edge(*((i, n) if forth else (n, i)), *rest),)))
                    for j in range(n):  # a closed cycle
                        e = (i, j) if forth else (j, i)
                        if j != i and labels[j] == y and (e if self.directed else frozenset(e)) not in have:
                            out.add(self.canonical(labels, edges + (self._edge(*e, *rest),)))
        return closed(sorted(out), level, self.children)

    def children(self, p):
        labels, edges = p
        if _distinct(labels):
            return sorted([(tuple([labels[i] for i in used]), rest) for used, rest in _pieces(edges)])
        return _graph_children(self.directed, p)

    def key(self, p):
        return "-".join(p[0]) + ":" + _edge_text(">" if self.directed else ".", p[1])

    def size(self, p):
        return len(p[1])

    def _seen(self, edges) -> set:
        out = {tuple(e) for e in edges}
        return out if self.directed else out | {(b, a, *rest) for a, b, *rest in out}

    def contains(self, record, pattern) -> bool:
        """Backtracking over pattern vertices in an order that keeps them connected. record: (labels, neighbours of each vertex, edges, both ways if undirected)."""
        (rl, near, seen_edges), (pl, pe) = record, pattern
        order, seen = [0], {0}
        while len(order) < len(pl):
            nxt = next(y for a, b, *_ in pe for x, y in ((a, b), (b, a)) if x in seen and y not in seen)
            order.append(nxt)
            seen.add(nxt)
        back = [[(e, e[1] if e[0] == v else e[0]) for e in pe if v in e[:2] and (e[1] if e[0] == v else e[0]) in order[:k]] for k, v in enumerate(order)]
        put: dict[int, int] = {}

        def fits(k):
            if k == len(order):
                return True
            v = order[k]
            for x in near[put[back[k][0][1]]] if back[k] else range(len(rl)):
                if rl[x] == pl[v] and (not self.injective or x not in put.values()):
                    put[v] = x
                    if all((put[a], put[b], *rest) in seen_edges for (a, b, *rest), _ in back[k]) and fits(k + 1):
                        return True
                    del put[v]
            return False

        return fits(0)

    def shape(self, p) -> str | None:
        """Key of a pattern by its form and labels, None for forms that aren't counted by array functions."""
        labels, edges = p
        if self.directed or self.edge_labels is not None or len(edges) > 3:
            return None
        near: list[list[int]] = [[] for _ in labels]
        for a, b in edges:
            near[a].append(b)
            near[b].append(a)
        if len(edges) == 1:
            return "|".join(("E", *sorted(labels)))
        mid = max(range(len(labels)), key=lambda v: len(near[v]))
        if len(labels) == 3:
            return "|".join(("T", *sorted(labels))) if len(edges) == 3 else "|".join(("P", labels[mid], *sorted(labels[v] for v in near[mid])))
        if len(near[mid]) == 3:
            return "|".join(("S", labels[mid], *sorted(labels[v] for v in near[mid])))
        end = next(v for v in range(4) if len(near[v]) == 1)
        line = [end]
        while len(line) < 4:
            line.append(next(v for v in near[line[-1]] if v not in line))
        names = [labels[v] for v in line]
        return "|".join(("Q", *min(names, names[::-1])))

    def shapes(self, records, forms: set[str]) -> DataFrame:
        """(shape, s): supports of all patterns of these forms (E edge, P path and T triangle, S star, Q path of three edges), each record's found by array functions within its row."""
        both = F.expr(
            "transform(edges, e -> named_struct('c', e.u, 'o', e.v, 'lc', labels[e.u], 'lo', labels[e.v]))"
            " || transform(edges, e -> named_struct('c', e.v, 'o', e.u, 'lc', labels[e.v], 'lo', labels[e.u]))"
        )
        later = ">" if self.injective else ">="  # without injectivity a path may fold onto one edge
        found = {
            "E": "transform(filter(h, x -> x.c < x.o), x -> concat_ws('|', 'E', least(x.lc, x.lo), greatest(x.lc, x.lo)))",
            "P": f"flatten(transform(h, x -> transform(filter(h, y -> y.c = x.c AND y.o {later} x.o), y -> concat_ws('|', 'P', x.lc, least(x.lo, y.lo), greatest(x.lo, y.lo)))))",
            "T": "flatten(transform(filter(h, x -> x.c < x.o), x -> transform(filter(h, y -> y.c = x.c AND y.o > x.o AND exists(h, z -> z.c = x.o AND z.o = y.o)), y -> concat_ws('|', 'T', array_join(array_sort(array(x.lc, x.lo, y.lo)), '|')))))",
            "S": f"flatten(flatten(transform(h, x -> transform(filter(h, y -> y.c = x.c AND y.o {later} x.o), y -> transform(filter(h, z -> z.c = x.c AND z.o {later} y.o), z -> concat_ws('|', 'S', x.lc, array_join(array_sort(array(x.lo, y.lo, z.lo)), '|')))))))",
            "Q": "flatten(flatten(transform(filter(h, y -> y.c < y.o), y -> transform(filter(h, x -> x.c = y.c AND "
            + ("x.o <> y.o" if self.injective else "true")
            + "), x -> transform(filter(h, z -> z.c = y.o AND "
            + ("z.o <> y.c AND z.o <> x.o" if self.injective else "true")
            + "), z -> concat_ws('|', 'Q', least(concat_ws('|', x.lo, y.lc, y.lo, z.lo), concat_ws('|', z.lo, y.lo, y.lc, x.lo))))))))",
        }
        keys = F.array_distinct(F.concat(*[F.expr(found[f]) for f in sorted(forms)]))
        rows = records.select("labels", "edges", _times(records).alias("n")).withColumn("h", both)
        return rows.select(F.explode(keys).alias("shape"), "n").groupBy("shape").agg(F.sum("n").alias("s"))

    def count(self, records, candidates):
        """Patterns of up to three edges by array functions, others by backtracking in each task."""
        spark = records.sparkSession
        cand = local(spark, [(self.key(c), self.size(c), self.shape(c)) for c in candidates], "key string, size int, shape string")
        forms = {x[0] for x in map(self.shape, candidates) if x}
        rest = [c for c in candidates if self.shape(c) is None]
        counted = None
        if forms:
            counted = self.shapes(records, forms).join(cand.where("shape IS NOT NULL"), "shape").select("key", "s")
        if rest:
            own = _counted(records, ["labels", "edges"], [self.key(c) for c in rest], self._matcher(spark, rest))
            counted = own if counted is None else counted.unionByName(own)
        if counted is None:
            counted = local(spark, [], "key string, s long")
        return _zero_filled(cand, counted)

    def _matcher(self, spark, candidates):
        pair = lambda labels, e: (labels[e[0]], labels[e[1]], *e[2:]) if self.directed or labels[e[0]] <= labels[e[1]] else (labels[e[1]], labels[e[0]], *e[2:])
        needs = [frozenset(pair(c[0], e) for e in c[1]) for c in candidates]
        rarest: dict = {}  # each candidate is looked at only by records that have its edge of the fewest candidates
        often: dict = {}
        for need in needs:
            for x in need:
                often[x] = often.get(x, 0) + 1
        for k, need in enumerate(needs):
            rarest.setdefault(min(need, key=lambda x: (often[x], x)), []).append(k)
        send = spark.sparkContext.broadcast((candidates, needs, rarest))  # one level's candidates, bounded as for itemsets
        family, total = self, len(candidates)

        def task(batches):
            candidates, needs, rarest = send.value
            s = np.zeros(total, np.int64)
            for batch in batches:
                for labels, edges, n in zip(*(batch.column(k).to_pylist() for k in range(3))):
                    own = [tuple(e.values()) for e in edges]
                    have = {pair(labels, e) for e in own}
                    near: list[set] = [set() for _ in labels]
                    for a, b, *_ in own:
                        near[a].add(b)
                        near[b].add(a)
                    record = labels, near, family._seen(own)
                    for x in have & rarest.keys():
                        for k in rarest[x]:
                            if needs[k] <= have and family.contains(record, candidates[k]):
                                s[k] += n
            return s

        return task


class UniqueGraphs(Graphs):
    """Graphs in which a label is at most once, so that a pattern is contained if its edges are, and one that repeats a label never is.

    Records: (record_id, rows), for each label of ``labels`` (32 at most) the bits of its neighbours. Each
    batch is turned into a row of bits for each pair of labels, which patterns AND.
    """

    def __init__(self, labels: list[str]):
        super().__init__(same_label=False)
        self.labels = labels

    def _members(self, p) -> list[tuple[int, int]] | None:
        """The pattern's edges by the numbers of their labels; None if no record can hold it."""
        names, edges = p
        if len(set(names)) < len(names) or not set(names) <= set(self.labels):
            return None
        at = [self.labels.index(x) for x in names]
        return [(min(at[a], at[b]), max(at[a], at[b])) for a, b in edges]

    def shapes(self, records, forms):
        n = range(len(self.labels))
        edge = lambda a, b: (a, b) if a < b else (b, a)
        ways = {
            "E": lambda: ((x, [x]) for x in combinations(n, 2)),
            "P": lambda: (((m, a, b), [edge(m, a), edge(m, b)]) for m in n for a, b in combinations([x for x in n if x != m], 2)),
            "T": lambda: ((x, [*combinations(x, 2)]) for x in combinations(n, 3)),
            "S": lambda: (((m, *x), [edge(m, y) for y in x]) for m in n for x in combinations([x for x in n if x != m], 3)),
            "Q": lambda: ((x, [edge(*x[:2]), edge(*x[1:3]), edge(*x[2:])]) for x in permutations(n, 4) if self.labels[x[0]] < self.labels[x[3]]),
        }
        some = [("|".join((f, *(self.labels[v] for v in self._sorted(f, at)))), members) for f in sorted(forms) for at, members in ways[f]()]
        return self._counted(records, [x[0] for x in some], [x[1] for x in some]).withColumnRenamed("key", "shape")

    def _sorted(self, form: str, at: tuple) -> list[int]:
        """Numbers of a form's labels in the order of its key."""
        fixed = {"E": 0, "T": 0, "P": 1, "S": 1, "Q": 4}[form]
        return [*at[:fixed], *sorted(at[fixed:], key=lambda v: self.labels[v])]

    def count(self, records, candidates):
        cand = local(records.sparkSession, [(self.key(c), self.size(c)) for c in candidates], "key string, size int")
        some = [(self.key(c), m) for c, m in zip(candidates, map(self._members, candidates)) if m]
        return _zero_filled(cand, self._counted(records, [x[0] for x in some], [x[1] for x in some]))

    def _counted(self, records, keys: list[str], members: list[list[tuple[int, int]]]) -> DataFrame:
        """(key, s) of sets of edges."""
        code = {x: k for k, x in enumerate(combinations(range(len(self.labels)), 2))}
        sizes = sorted({len(m) for m in members})
        by_size = [(np.array([k for k, m in enumerate(members) if len(m) == n]), np.array([[code[x] for x in m] for m in members if len(m) == n], np.int32)) for n in sizes]
        send = records.sparkSession.sparkContext.broadcast((list(code), len(self.labels), by_size))  # of the public labels, or one level's candidates
        total = len(members)

        def task(batches):
            pairs, width, by_size = send.value
            s = np.zeros(total, np.int64)
            for batch in batches:
                rows = batch.column(0).flatten().to_numpy(zero_copy_only=False).view(np.uint32).reshape(batch.num_rows, width).T
                bits = np.zeros((len(pairs), -(-batch.num_rows // 64) * 8), np.uint8)
                for k, (a, b) in enumerate(pairs):
                    own = np.packbits((rows[a] >> np.uint32(b) & 1).astype(np.uint8), bitorder="little")
                    bits[k, : len(own)] = own
                _and_rows(bits.view(np.uint64), batch.column(1).to_numpy(), by_size, s)
            return s

        return _counted(records, ["rows"], keys, task)
