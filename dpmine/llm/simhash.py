"""Near duplicates by 64-bit SimHash fingerprints, linked through pigeonhole blocks.

Two fingerprints that differ in at most r bits agree on one of any r+1 blocks of
bits. With r = 3 the bits are cut into six blocks; the pair agrees on some three of
them, so each fingerprint goes into 20 buckets of about 32 fixed bits, which stay
small at any size of corpus. Candidates are verified by Hamming distance. Equal
fingerprints are one node from the start. A bucket of two is settled by its least
and greatest member, without a join. A bucket of up to ``BUCKET`` members is walked
in one task, which returns a spanning forest, not all pairs. A larger one is split:
its free bits are cut into blocks, one more than the bits a link may differ in, and the pigeonhole argument holds again, until
buckets are small or so few bits are free that they must be. No link is lost.

Defined results: a null or wordless text has fingerprint zero and links like any
other; a null id never becomes a component's id (a component with null ids only has
a null id); repeated rows are kept; an empty table gives no rows; other columns are
ignored.
"""

from __future__ import annotations

from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import spare, text_or_empty, written
from .components import components

SEED = 42
BUCKET = 2_048
#: With so few bits free a bucket has 4,096 members at most.
FREE = 12


def fingerprint(text: str, words: int = 3) -> int:
    from xxhash import xxh64_intdigest

    w = text.encode().lower().split()  # of bytes: ASCII letters and white space only
    if not w:
        return 0
    grams = map(b" ".join, zip(*(w[k:] for k in range(words)))) if len(w) >= words else [b" ".join(w)]
    return majority(np.fromiter((xxh64_intdigest(g, SEED) for g in grams), np.uint64))


def majority(h: np.ndarray) -> int:
    """The fingerprint of shingle hashes: each bit that over half of them have."""
    ones = np.unpackbits(h.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int(np.packbits(2 * ones > len(h), bitorder="little").view(np.uint64)[0])


def fingerprints(docs: DataFrame, words: int = 3, id_column: str = "doc_id", text_column: str = "text") -> DataFrame:
    """(id, fp long: the 64 bits)."""

    def run(batches):
        for batch in batches:
            fps = np.fromiter((fingerprint(t.as_py(), words) for t in batch.column(1)), np.uint64, batch.num_rows)
            yield pa.RecordBatch.from_pydict({id_column: batch.column(0), "fp": pa.array(fps.view(np.int64))})

    return docs.select(F.col(id_column).cast("long"), text_or_empty(text_column)).mapInArrow(run, f"{id_column} long, fp long")


def signed(mask: int) -> int:
    return mask - (1 << 64) if mask >> 63 else mask


def blocks_of(bits: list[int], n: int) -> list[int]:
    """Masks of n nearly equal blocks of the given bits."""
    cuts = [len(bits) * k // n for k in range(n + 1)]
    return [sum(1 << b for b in bits[low:high]) for low, high in zip(cuts, cuts[1:])]


def forest(v: np.ndarray, radius: int, sketches: np.ndarray | None = None, most: int = 0) -> list[tuple[np.ndarray, np.ndarray]]:
    """Edges of a spanning forest of the links among the distinct fingerprints v. sketches (n x 4 words) must differ in at most ``most`` bits too."""
    out, front, left = [], np.arange(min(1, len(v))), np.arange(1, len(v))
    while left.size:
        near = np.bitwise_count(v[front][:, None] ^ v[left][None, :]) <= radius
        if sketches is not None:
            apart = np.zeros(near.shape, np.int16)
            for k in range(sketches.shape[1]):
                apart += np.bitwise_count(sketches[front, k][:, None] ^ sketches[left, k][None, :])
            near &= apart <= most
        hit = near.any(0)
        if hit.any():
            out.append((v[front[near.argmax(0)[hit]]], v[left[hit]]))
            front, left = left[hit], left[~hit]
        else:
            front, left = left[:1], left[1:]
    return out


def paired(v: np.ndarray, reach: int) -> np.ndarray:
    """Which of the distinct fingerprints v have another within reach."""
    return np.concatenate([(np.bitwise_count(part[:, None] ^ v[None, :]) <= reach).sum(1) > 1 for part in np.array_split(v, -(-len(v) // 512))])


def _by_bucket(settle):
    """Run settle(batch, cuts) on whole buckets; rows are sorted by mask and key."""

    def run(batches):
        held = None
        for batch in batches:
            held = batch if held is None else pa.concat_batches([held, batch])
            mask, key = (held.column(k).to_numpy() for k in (0, 1))
            new = np.flatnonzero((np.diff(mask) != 0) | (np.diff(key) != 0)) + 1
            if new.size:
                yield from settle(held.slice(0, int(new[-1])), new[:-1])
                held = held.slice(int(new[-1]))
        if held is not None and held.num_rows:
            yield from settle(held, np.zeros(0, np.int64))

    return run


def _edges(found):
    if found:
        yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(z).view(np.int64)) for z in zip(*found)], names=["a", "b"])


def _walk(radius: int):
    def settle(rows, cuts):
        yield from _edges([e for v in np.split(rows.column(2).to_numpy().view(np.uint64), cuts) for e in forest(v, radius)])

    return _by_bucket(settle)


def _members(reach: int):
    def settle(rows, cuts):
        hit = np.concatenate([paired(v, reach) for v in np.split(rows.column(2).to_numpy().view(np.uint64), cuts)])
        if hit.any():
            yield rows.filter(pa.array(hit))

    return _by_bucket(settle)


def _verify(reach: int, most: int):
    def settle(rows, cuts):
        words = np.frombuffer(b"".join(rows.column(3).to_pylist()), np.uint64).reshape(rows.num_rows, -1)
        parts = zip(np.split(rows.column(2).to_numpy().view(np.uint64), cuts), np.split(words, cuts))
        yield from _edges([e for v, w in parts for e in forest(v, reach, w, most)])

    return _by_bucket(settle)


def links(fps: DataFrame, radius: int = 3, n_blocks: int = 6, bucket: int = BUCKET, reach: int | None = None, most: int | None = None) -> DataFrame:
    """fps: (fp) distinct. Edges (a, b) whose components are those of all pairs at distance radius or less.

    With ``most``, fps is (fp, sketch): pairs that share a bucket are linked if their
    fingerprints differ in ``reach`` bits or less and their sketches in ``most`` or less.
    Only fingerprints with a neighbour in their bucket meet their sketches.
    """
    masks = [sum(c) for c in combinations(blocks_of(list(range(64)), n_blocks), n_blocks - radius)]
    reach = radius if reach is None else reach
    settle, fields = (_walk(reach), "a long, b long") if most is None else (_members(reach), "mask long, key long, fp long")
    rows = fps.select("fp", F.explode(F.array(*[F.lit(signed(m)) for m in masks])).alias("mask"))
    out = None
    while True:
        rows = rows.withColumn("key", F.col("fp").bitwiseAND(F.col("mask")))
        sizes = written(rows.groupBy("mask", "key").agg(F.count(F.lit(1)).alias("n"), F.min("fp").alias("a"), F.max("fp").alias("b")).where("n > 1"), "buckets")
        near = F.bit_count(F.col("a").bitwiseXOR(F.col("b"))) <= reach
        twos = sizes.where((F.col("n") == 2) & near)
        found = twos.select("a", "b") if most is None else twos.select("mask", "key", F.explode(F.array("a", "b")).alias("fp"))
        walkable = (F.col("n") <= bucket) | (F.bit_count("mask") >= 64 - max(FREE, reach))
        some = sizes.where((F.col("n") > 2) & walkable).select("mask", "key")
        walked = rows.join(some, ["mask", "key"]).select("mask", "key", "fp").repartition("mask", "key").sortWithinPartitions("mask", "key").mapInArrow(settle, fields)
        out = written((found if out is None else out.unionByName(found)).unionByName(walked), "links")
        large = sizes.where(~walkable)
        kinds = [r["mask"] & (1 << 64) - 1 for r in large.select("mask").distinct().collect()]  # a mask is a choice of blocks: their number doesn't grow with the rows
        if not kinds:
            break
        finer = {m: [m | x for x in blocks_of([b for b in range(64) if not m >> b & 1], reach + 1)] for m in kinds}
        to = F.create_map(*[x for m, f in finer.items() for x in (F.lit(signed(m)), F.array(*[F.lit(signed(y)) for y in f]))])
        rows = written(rows.join(large.select("mask", "key"), ["mask", "key"]).select("fp", F.explode(to[F.col("mask")]).alias("mask")).distinct(), "buckets")
    if most is None:
        return out
    known = out.distinct().join(fps.select("fp", "sketch"), "fp").select("mask", "key", "fp", "sketch")
    return known.repartition("mask", "key").sortWithinPartitions("mask", "key").mapInArrow(_verify(reach, most), "a long, b long")


def near_duplicates(docs: DataFrame, words: int = 3, radius: int = 3, id_column: str = "doc_id", text_column: str = "text") -> DataFrame:
    """(id, fingerprint, component_id)."""
    found = written(fingerprints(docs, words, id_column, text_column), "fingerprints")
    nodes = written(found.groupBy("fp").agg(F.min(id_column).alias("least")), "nodes")
    linked = components(links(nodes.select("fp"), radius))
    root = written(nodes.join(linked.withColumnRenamed("node", "fp"), "fp", "left").select("fp", "least", F.coalesce("root", "fp").alias("root")), "roots")
    ids = written(root.groupBy("root").agg(F.min("least").alias("component_id")), "component-ids")  # a table of its own, so that Spark can split a large component in the join
    return found.join(root.join(ids, "root").select("fp", "component_id"), "fp").select(id_column, F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def one_of_each(docs: DataFrame, words: int = 3, radius: int = 3, id_column: str = "doc_id", text_column: str = "text", wide: bool = True) -> DataFrame:
    """docs with one document of each component, that of the smallest id; same columns.

    wide: links by fingerprints and by MinHash bands, all verified by similarity (near_copies), instead of by fingerprints alone (words and radius).

    Where ids are null or repeated, rows are told apart by a hash of id and text, and of
    rows equal in both one stays; a row without an id stays only if no copy has one.
    """
    from . import near_copies

    key, columns = F.col(id_column).cast("long"), docs.columns
    odd = not docs.groupBy(id_column).count().where(F.col(id_column).isNull() | (F.col("count") > 1)).isEmpty()
    if odd:
        key = F.xxhash64(F.col(id_column), text_or_empty(text_column))
        docs = docs.dropDuplicates([id_column, text_column])
    (name,) = spare(docs, "key")
    marked = docs.withColumn(name, key)
    own = marked.select(F.col(name).alias("key"), F.col(text_column).alias("text"))
    found = near_copies.groups(own, "key") if wide else near_duplicates(own, words, radius, "key")
    if odd:
        found = written(found, "near-copies")
        order = F.struct(F.col("id").isNull(), "id", "key")
        stay = found.join(marked.select(F.col(name).alias("key"), F.col(id_column).alias("id")), "key").groupBy("component_id").agg(F.min_by("key", order).alias("key")).select("key")
        gone = found.join(written(stay, "near-copies"), "key", "left_anti")
    else:
        gone = found.where(F.col("key") != F.col("component_id"))
    drop = written(gone.select(F.col("key").alias(name)), "near-copies")
    return marked.join(drop, name, "left_anti").select(*columns)
