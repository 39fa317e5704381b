"""Near copies: pairs of texts whose sets of five-word shingles have a Jaccard similarity of 0.8 or more.

Fingerprints come first: majority bits over the same shingles, linked through pigeonhole
blocks at three differing bits or fewer (``simhash``), which joins families of nearly equal
texts. A pair at a similarity of 0.8 differs in ten of 64 bits on average, beyond what blocks
of any useful size can hold, so the rest comes from MinHash: 240 least hashes a text in 40
bands of six, so that a pair at exactly 0.8 shares no band with a chance of 5e-6, and a more
similar one with less. Every candidate of either kind is verified by the exact similarity of its
shingle sets before it is a link. In buckets that still hold more than one component
members are first held against one of them (twice, with different ones), which settles families
with few comparisons; then all pairs across components are compared; a large
bucket is cut into blocks and every pair of blocks compared, so its size doesn't decide
which pairs are.

Defined results: texts of equal words (ASCII case and white space aside) are one node;
a text of less than five words has one shingle; null and wordless texts are copies of
each other; an empty table gives no rows.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import simhash
from .common import BATCH_BYTES, text_or_empty, tidied, written
from .components import components

SEED, WORDS = 42, 5
BANDS, ROWS = 40, 6
STARS = 2
BLOCK = 1_024
_ODD = np.random.default_rng(SEED).integers(0, 1 << 63, BANDS * ROWS, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_MIX = np.uint64(0x9E3779B97F4A7C15)


def shingles(text: str) -> np.ndarray:
    """Sorted distinct hashes of a text's five-word shingles."""
    from xxhash import xxh64_intdigest

    w = text.encode().lower().split()  # of bytes: ASCII letters and white space only
    if not w:
        return np.zeros(0, np.uint64)
    grams = map(b" ".join, zip(*(w[k:] for k in range(WORDS)))) if len(w) >= WORDS else [b" ".join(w)]
    return np.unique(np.fromiter((xxh64_intdigest(g, SEED) for g in grams), np.uint64))


def band_keys(grams: np.ndarray) -> list[int]:
    """A key for each band, its number mixed in; none without shingles."""
    if not grams.size:
        return []
    low = np.full(BANDS * ROWS, np.iinfo(np.uint64).max)
    for k in range(0, len(grams), 4_096):
        x = grams[k : k + 4_096]
        np.minimum(low, ((x ^ (x >> np.uint64(29)))[None, :] * _ODD[:, None]).min(1), out=low)
    key = np.arange(BANDS, dtype=np.uint64)
    for column in low.reshape(BANDS, ROWS).T:
        key = (key ^ column) * _MIX
        key ^= key >> np.uint64(32)
    return key.view(np.int64).tolist()


def alike(common, n, m):
    """Whether sets of n and m elements with so many in common have a Jaccard similarity of 0.8 or more."""
    return 9 * common >= 4 * (n + m)


def signatures(docs: DataFrame, id_column: str, text_column: str) -> DataFrame:
    """(id, node: hash of the words, n: number of shingles, fp: fingerprint, keys: of the bands)."""
    from xxhash import xxh64_intdigest

    def run(batches):
        for batch in batches:
            texts = batch.column(1).to_pylist()
            grams = [shingles(t) for t in texts]
            node = np.fromiter((xxh64_intdigest(b" ".join(t.encode().lower().split()), SEED) for t in texts), np.uint64, len(texts)).view(np.int64)
            keys = pa.array([band_keys(g) for g in grams], pa.list_(pa.int64()))
            fps = np.fromiter((simhash.majority(g) if len(g) else 0 for g in grams), np.uint64, len(grams)).view(np.int64)
            yield pa.RecordBatch.from_pydict({id_column: batch.column(0), "node": pa.array(node), "n": pa.array([len(g) for g in grams], pa.int64()), "fp": pa.array(fps), "keys": keys})

    return docs.select(F.col(id_column).cast("long"), text_or_empty(text_column)).mapInArrow(tidied(run), f"{id_column} long, node long, n long, fp long, keys array<long>")


def _verify(batches):
    for batch in batches:
        sets = [[shingles(t) for t in batch.column(k).to_pylist()] for k in (2, 3)]
        good = [alike(len(np.intersect1d(x, y, True)), len(x), len(y)) for x, y in zip(*sets)]
        yield batch.select(["a", "b"]).filter(pa.array(good, pa.bool_()))


def across(nodes: list[int], labels: list[int], texts: list[str]) -> list[tuple[int, int]]:
    """Links among a bucket's members that join its components: each pair of different components is compared, until it is one."""
    sets = [shingles(t) for t in texts]
    sizes = np.array([len(s) for s in sets])
    _, at = np.unique(np.concatenate(sets), return_inverse=True)
    starts = np.concatenate([[0], np.cumsum(sizes)[:-1]])
    _, group = np.unique(np.array(labels), return_inverse=True)
    out, own = [], np.zeros(at.max() + 1, np.int64)
    for i in range(len(nodes) - 1):
        if (group == group[0]).all():
            break
        own[:] = 0
        own[at[starts[i] : starts[i] + sizes[i]]] = 1
        common = np.add.reduceat(own[at[starts[i + 1] :]], starts[i + 1 :] - starts[i + 1])
        for j in np.flatnonzero(alike(common, sizes[i], sizes[i + 1 :])) + i + 1:
            if group[i] != group[j]:
                out.append((nodes[i], nodes[j]))
                group[group == group[j]] = group[i]
    return out


def _walk(batches):
    """Rows (key, part, node, label, text), sorted by key and part."""
    held = None
    for batch in batches:
        held = batch if held is None else pa.concat_batches([held, batch])
        key, part = (held.column(k).to_numpy() for k in (0, 1))
        new = np.flatnonzero((np.diff(key) != 0) | (np.diff(part) != 0)) + 1
        if new.size:
            yield from _settled(held, [0, *new.tolist()])
            held = held.slice(int(new[-1]))
    if held is not None and held.num_rows:
        yield from _settled(held, [0, held.num_rows])


def _settled(rows, cuts):
    found = []
    for low, high in zip(cuts, cuts[1:]):
        found += across(*(rows.column(k).slice(low, high - low).to_pylist() for k in (2, 3, 4)))
    if found:
        a, b = zip(*found)
        yield pa.RecordBatch.from_pydict({"a": pa.array(a, pa.int64()), "b": pa.array(b, pa.int64())})


def in_parts(rows: DataFrame, block: int) -> DataFrame:
    """rows with their bucket's size in ``many``, once for each pair of blocks they belong to; part numbers the pair."""
    q = F.ceil(F.col("many") / F.lit(2 * block)) * 2
    q = F.when(F.col("many") <= 2 * block, F.lit(1)).otherwise(q).cast("long")
    mine = F.pmod(F.xxhash64("node", F.lit("block")), q)
    pairs = F.transform(F.sequence(F.lit(0).cast("long"), q - 1), lambda k: F.least(k, mine) * q + F.greatest(k, mine))
    return rows.withColumn("part", F.explode(pairs))


def verified(pairs: DataFrame, words: DataFrame) -> DataFrame:
    """The pairs (a, b) of nodes that are alike. words: (node, text)."""
    both = pairs.join(words.select(F.col("node").alias("a"), F.col("text").alias("ta")), "a").join(words.select(F.col("node").alias("b"), F.col("text").alias("tb")), "b")
    return both.select("a", "b", "ta", "tb").mapInArrow(tidied(_verify), "a long, b long")


def by_fingerprint(nodes: DataFrame) -> DataFrame:
    """Pairs (a, b) of nodes: each with the least of its fingerprint, and those with one another where fingerprints link."""
    first = written(nodes.groupBy("fp").agg(F.min("node").alias("rep")), "fingerprint-nodes")
    equal = nodes.join(first, "fp").where("node <> rep").select(F.col("rep").alias("a"), F.col("node").alias("b"))
    linked = simhash.links(first.select("fp"))
    a, b = first.select(F.col("fp").alias("a"), F.col("rep").alias("ra")), first.select(F.col("fp").alias("b"), F.col("rep").alias("rb"))
    apart = linked.join(a, "a").join(b, "b").select(F.least("ra", "rb").alias("a"), F.greatest("ra", "rb").alias("b"))
    return written(equal.unionByName(apart).distinct(), "pairs")


def links(nodes: DataFrame, texts: DataFrame, block: int = BLOCK) -> DataFrame:
    """Edges (a, b), all of verified pairs, whose components are those of all candidate pairs that are alike. nodes: (node, n, fp, keys); texts: (node, text)."""
    near = by_fingerprint(nodes.select("node", "fp"))
    ends = near.select(F.explode(F.array("a", "b")).alias("node")).distinct()
    found = written(verified(near, texts.join(ends, "node")), "links", batch_bytes=BATCH_BYTES)
    roots = components(found)
    rows = nodes.select("node", "n", F.explode("keys").alias("key"))
    shared = rows.groupBy("key").agg(F.count(F.lit(1)).alias("many")).where("many > 1")
    held = written(rows.join(shared, "key"), "buckets")
    words = written(texts.join(held.select("node").distinct(), "node"), "texts")
    for turn in range(STARS + 1):
        known = held.join(roots, "node", "left").withColumn("label", F.coalesce("root", "node")).drop("root")
        hub = F.min(F.struct(F.xxhash64("node", F.lit(turn)).alias("h"), "node", "n", "label")).alias("hub")
        same = [F.bit_xor(F.xxhash64("node", F.lit(x))).alias(f"x{x}") for x in (0, 1)]
        open_ = known.groupBy("key").agg(hub, F.min("label").alias("low"), F.max("label").alias("high"), F.first("many").alias("many"), *same).where("low <> high")
        if turn:
            open_ = open_.where("many > 2")
        open_ = written(open_.groupBy("many", "x0", "x1").agg(F.min("key").alias("key"), F.min_by("hub", "key").alias("hub")), "open")  # of buckets with the same members one
        if turn == STARS:
            left = in_parts(known.join(open_.select("key"), "key"), block).join(words, "node").select("key", "part", "node", "label", "text")
            new = left.repartition("key", "part").sortWithinPartitions("key", "part").mapInArrow(tidied(_walk), "a long, b long")
        else:
            near = (F.col("label") != F.col("hub.label")) & (5 * F.least("n", "hub.n") >= 4 * F.greatest("n", "hub.n"))
            star = known.join(open_.select("key", "hub"), "key").where(near).select(F.least("node", "hub.node").alias("a"), F.greatest("node", "hub.node").alias("b"))
            pairs = written(star.distinct(), "pairs")
            new = verified(pairs, words)
        found = written(found.unionByName(new), "links", batch_bytes=BATCH_BYTES)
        if turn < STARS:
            roots = components(found)
    return found


def groups(docs: DataFrame, id_column: str = "doc_id", text_column: str = "text", block: int = BLOCK) -> DataFrame:
    """(id, component_id): the least id of all that are near copies, by any number of steps. Ids are distinct longs."""
    found = written(signatures(docs, id_column, text_column), "signatures", batch_bytes=BATCH_BYTES)
    nodes = written(found.groupBy("node").agg(F.min(id_column).alias("least"), F.first("n").alias("n"), F.first("fp").alias("fp"), F.first("keys").alias("keys")), "nodes")
    texts = docs.select(F.col(id_column).cast("long").alias("least"), text_or_empty(text_column).alias("text")).join(nodes.select("least", "node"), "least").select("node", "text")
    linked = components(links(nodes.select("node", "n", "fp", "keys"), texts, block))
    root = written(nodes.join(linked, "node", "left").select("node", "least", F.coalesce("root", "node").alias("root")), "roots")
    ids = written(root.groupBy("root").agg(F.min("least").alias("component_id")), "component-ids")  # a table of its own, so that Spark can split a large component in the join
    return found.select(id_column, "node").join(root.join(ids, "root").select("node", "component_id"), "node").select(id_column, "component_id")
