"""Constant-time placement of keys on shards by a permutation-filled lookup table.

Each shard has its own order of preference over the slots of a table of prime size
(an offset and a step, both from a hash of its name, walk all slots). Shards take
turns; each claims the first slot of its order that is still free. All get almost
equally many slots, and taking a shard away moves few keys other than its own. A key goes
to slot hash mod size; the table, whose size is a parameter and not of the data, is
broadcast.

Defined results: a null key has a fixed hash, so all null keys share a slot; equal
keys share a slot; an empty table gives no rows; other columns are kept as they are
unless they have the names of the new ones, which replace them.
"""

from __future__ import annotations

import hashlib

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import spare

SLOTS = 65_537


def _prime(n: int) -> bool:
    return n > 1 and all(n % k for k in range(2, int(n**0.5) + 1))


def fill_table(shards: list[str], slots: int = SLOTS, weights: list[int] | None = None) -> np.ndarray:
    """Shard number of each slot. weights: turns in a row that a shard gets in each round."""
    if not _prime(slots):
        raise ValueError("the number of slots must be prime")
    if not shards or len(set(shards)) < len(shards) or len(shards) > slots:
        raise ValueError("between 1 and as many shards as slots, all named differently")
    draw = [hashlib.sha256(s.encode()).digest() for s in shards]
    at = [int.from_bytes(d[:8], "big") % slots for d in draw]
    step = [int.from_bytes(d[8:16], "big") % (slots - 1) + 1 for d in draw]
    owner, free = np.full(slots, -1, np.int32), slots
    turns = [k for k, w in enumerate(weights or [1] * len(shards)) for _ in range(w)]
    while free:
        for k in turns:
            if not free:
                break
            while owner[at[k]] >= 0:
                at[k] = (at[k] + step[k]) % slots
            owner[at[k]] = k
            free -= 1
    return owner


def table_frame(spark: SparkSession, owner: np.ndarray) -> DataFrame:
    return spark.createDataFrame(list(enumerate(owner.tolist())), "slot int, shard int")


def slot_of(key: Column, slots: int = SLOTS) -> Column:
    return F.pmod(F.xxhash64(key), F.lit(slots)).cast("int")


def place(df: DataFrame, key: Column, owner: np.ndarray) -> DataFrame:
    """df with (slot, shard)."""
    slots = table_frame(df.sparkSession, owner)
    kept = [F.col(f"`{c}`") for c in df.columns if c.lower() not in ("slot", "shard")]
    return df.select(*kept, slot_of(key, len(owner)).alias("slot")).join(F.broadcast(slots), "slot")  # the key may be a column that goes


def place_by_group(df: DataFrame, group: str, row_key: Column, owner: np.ndarray, n_shards: int) -> DataFrame:
    """Keep a group's rows together, but spread a group with over 1/n_shards of all rows over twice its fair number of shards, by row key."""
    g, parts, salt = spare(df, "hot_group", "hot_parts", "hot_salt")
    sizes = df.groupBy(F.col(group).alias("g")).agg(F.count(F.lit(1)).alias("n"))
    total = sizes.agg(F.sum("n").alias("total"))
    hot = sizes.join(F.broadcast(total)).where(F.col("n") * n_shards > F.col("total")).select(F.col("g").alias(g), F.ceil(F.lit(2 * n_shards) * F.col("n") / F.col("total")).alias(parts))
    # fewer than n_shards groups can hold over 1/n_shards of the rows each
    with_parts = df.join(F.broadcast(hot), F.col(group).eqNullSafe(F.col(g)), "left")
    share = F.when(F.col(parts).isNotNull(), F.pmod(F.xxhash64(row_key), F.col(parts)))
    return place(with_parts.withColumn(salt, share), F.struct(F.col(group), F.col(salt)), owner).drop(g, parts, salt)


def moved_share(before: np.ndarray, after: np.ndarray) -> float:
    """Share of the slots whose shard differs between two tables of one size."""
    return float(np.mean(before != after))
