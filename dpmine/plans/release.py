"""Phase 2: noisy supports by sharing noise along chains or trees of nested patterns.

Containment is monotone, so the records whose deepest pattern on a chain is the k-th
number the difference of two supports that phase 1 has counted: no data is read.
All frames have a column run, the number of a repetition, so any number of
repetitions is one job.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..frames import local
from ..functions import noise
from . import lattice as L

Seed = int | noise.Secret


def cover_frame(spark, chains: list[list[str]]) -> DataFrame:
    return local(spark, [(c, p, k) for c, chain in enumerate(chains) for p, k in enumerate(chain, 1)], "chain_id int, pos int, key string")


def runs(spark, seeds: list[Seed]) -> DataFrame:
    """(run, pin): a pinned seed is its own key, a secret one is hashed with what it is for."""
    rows = [(k if isinstance(s, noise.Secret) else s, str(s), isinstance(s, noise.Secret)) for k, s in enumerate(seeds)]
    return local(spark, rows, "run int, seed string, secret boolean")


def chain_cells(sup: DataFrame, cover: DataFrame) -> DataFrame:
    """(chain_id, pos, key, delta), from supports."""
    w = Window.partitionBy("chain_id").orderBy("pos")
    return cover.join(sup.select("key", "s"), "key").select("chain_id", "pos", "key", (F.col("s") - F.coalesce(F.lag("s").over(w), F.lit(0))).alias("delta"))


def _key(tag: str, *parts: Column | str) -> Column:
    key = F.concat_ws("|", F.col("seed"), F.lit(tag), *parts)
    return F.when(F.col("secret"), F.sha2(key, 256)).otherwise(key)


def chain_supports(sup: DataFrame, cover: DataFrame, eps3: float, z: int, seeds: list[Seed] = (0,)) -> DataFrame:
    """(run, chain_id, key, ns, var): noise Lap(z / eps3) on each cell, summed from the largest pattern down."""
    cells = chain_cells(sup, cover).crossJoin(F.broadcast(runs(sup.sparkSession, list(seeds))))
    down = Window.partitionBy("run", "chain_id").orderBy("pos").rowsBetween(Window.unboundedPreceding, 0)
    noisy = cells.withColumn("x", F.col("delta") + noise.laplace(_key("chain", F.col("chain_id").cast("string"), "key"), z / eps3))
    return noisy.select("run", "chain_id", "key", F.sum("x").over(down).alias("ns"), (F.lit(2.0 * z * z / eps3**2) * F.col("pos")).alias("var"))


def combine(noisy: DataFrame) -> DataFrame:
    """(run, key, ns, var): repeats of a pattern merged by inverse variance."""
    return noisy.groupBy("run", "key").agg((F.sum(F.col("ns") / F.col("var")) / F.sum(1 / F.col("var"))).alias("ns"), (1 / F.sum(1 / F.col("var"))).alias("var"))


def tree_frame(spark, lat: L.Lattice) -> DataFrame:
    rows = [(r, o, k) for r in lat.roots for o, k in enumerate(sorted(lat.below[r] | {r}, key=lambda k: (-lat.sizes[k], k)))]
    return local(spark, rows, "root string, ord int, key string")


def reach_frame(spark, lat: L.Lattice) -> DataFrame:
    """(anc, dsc, gap), each pattern reaching itself with gap 0."""
    rows = [(a, b, lat.sizes[a] - lat.sizes[b]) for a in lat.sizes for b in lat.below[a] | {a}]
    return local(spark, rows, "anc string, dsc string, gap int")


def tree_cells(sup: DataFrame, tree: DataFrame, reach: DataFrame) -> DataFrame:
    """(root, key, cell): records whose items within the root are exactly the key's, by inclusion and exclusion over supports."""
    within = tree.select("root", F.col("key").alias("anc"))
    up = tree.select("root", "key").join(reach, F.col("key") == F.col("dsc")).join(within, ["root", "anc"]).join(sup.select(F.col("key").alias("anc"), "s"), "anc")
    return up.groupBy("root", "key").agg(F.sum(F.when(F.col("gap") % 2 == 0, F.col("s")).otherwise(-F.col("s"))).alias("cell"))


def tree_supports(sup: DataFrame, lat: L.Lattice, eps3: float, seeds: list[Seed] = (0,)) -> DataFrame:
    """(run, root, key, ns, var): noise Lap(roots / eps3) on each cell; a pattern is the sum of all its supersets' cells within the root."""
    if not lat.closed:
        raise ValueError("trees need all sub-patterns of each pattern")
    spark, b = sup.sparkSession, len(lat.roots) / eps3
    tree, reach = tree_frame(spark, lat), reach_frame(spark, lat)
    cells = tree_cells(sup, tree, reach).crossJoin(F.broadcast(runs(spark, list(seeds))))
    noisy = cells.withColumn("x", F.col("cell") + noise.laplace(_key("tree", "root", "key"), b)).select("run", "root", F.col("key").alias("anc"), "x")
    return noisy.join(reach, "anc").groupBy("run", "root", F.col("dsc").alias("key")).agg(F.sum("x").alias("ns"), (F.lit(2.0 * b * b) * F.count(F.lit(1))).alias("var"))


def direct_supports(sup: DataFrame, eps3: float, n: int, seeds: list[Seed] = (0,)) -> DataFrame:
    """(run, key, ns, var): every pattern pays for all n."""
    both = sup.crossJoin(F.broadcast(runs(sup.sparkSession, list(seeds))))
    return both.select("run", "key", (F.col("s") + noise.laplace(_key("direct", "key"), n / eps3)).alias("ns"), F.lit(2.0 * n * n / eps3**2).alias("var"))


def _allowed(cover: str, unordered: bool) -> None:
    if cover == "tree" and not unordered:
        raise ValueError("trees hold for itemsets only: a sequence or graph may contain the parts of a pattern in several ways")


def release_supports(sup: DataFrame, lat: L.Lattice, eps3: float, cover: str = "greedy", seeds: list[Seed] = (0,), unordered: bool = False) -> DataFrame:
    """(run, key, ns, var). cover: greedy, min, min_extend, tree, direct, auto."""
    if cover == "auto":
        cover = L.cheapest(lat, unordered)
    _allowed(cover, unordered)
    if cover == "tree":
        return combine(tree_supports(sup, lat, eps3, seeds))
    if cover == "direct":
        return direct_supports(sup, eps3, len(lat.sizes), seeds)
    chains = L.CHAINS[cover](lat)
    return combine(chain_supports(sup, cover_frame(sup.sparkSession, chains), eps3, len(chains), seeds))


def release_rows(rows: list[tuple[str, int, int]], lat: L.Lattice, eps3: float, cover: str = "greedy", seed: Seed = 0, unordered: bool = False) -> list[tuple[str, float, float]]:
    """(key, ns, var): release_supports() on the driver, where patterns and their supports are; draw for draw the same."""
    cover = L.cheapest(lat, unordered) if cover == "auto" else cover
    _allowed(cover, unordered)
    s = {key: x for key, _, x in rows}
    draw = lambda tag, scale, *parts: noise.laplace_at(noise.key_at(seed, tag, *parts), scale)
    if cover == "direct":
        n = len(lat.sizes)
        return [(k, s[k] + draw("direct", n / eps3, k), 2.0 * n * n / eps3**2) for k in sorted(s)]
    found: dict[str, list[tuple[float, float]]] = {}
    if cover == "tree":
        if not lat.closed:
            raise ValueError("trees need all sub-patterns of each pattern")
        b = len(lat.roots) / eps3
        for root in lat.roots:
            nodes = lat.below[root] | {root}
            over = {k: [x for x in nodes if x == k or k in lat.below[x]] for k in nodes}
            cell = {k: sum(s[x] if (lat.sizes[x] - lat.sizes[k]) % 2 == 0 else -s[x] for x in over[k]) + draw("tree", b, root, k) for k in nodes}
            for k in nodes:
                found.setdefault(k, []).append((sum(cell[x] for x in over[k]), 2.0 * b * b * len(over[k])))
    else:
        chains = L.CHAINS[cover](lat)
        b = len(chains) / eps3
        for c, chain in enumerate(chains):
            total = last = 0.0
            for d, k in enumerate(chain, 1):
                total, last = total + s[k] - last + draw("chain", b, str(c), k), s[k]
                found.setdefault(k, []).append((total, 2.0 * b * b * d))
    return [(k, sum(x / v for x, v in own) / sum(1 / v for _, v in own), 1 / sum(1 / v for _, v in own)) for k, own in sorted(found.items())]
