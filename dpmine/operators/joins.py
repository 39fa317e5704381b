"""Joins that Spark has no operator for."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def as_of(left: DataFrame, right: DataFrame, key: str, ts: str, value: str) -> DataFrame:
    """left with the value of the key's latest right row strictly before its time: one sort by (key, time) of the union, no pairs."""
    both = left.withColumn(value, F.lit(None).cast(right.schema[value].dataType)).withColumn("_side", F.lit(0)).unionByName(right.withColumn("_side", F.lit(1)), allowMissingColumns=True)
    # left rows come first among equal times
    w = Window.partitionBy(key).orderBy(ts, "_side").rowsBetween(Window.unboundedPreceding, -1)
    return both.withColumn(value, F.last(value, ignorenulls=True).over(w)).where("_side = 0").drop("_side")


def within(left: DataFrame, right: DataFrame, key: str, ts: str, seconds: int) -> DataFrame:
    """Pairs of a key with right's time in (t, t + seconds]: an equi-join on time buckets, then the exact test."""
    b = F.floor(F.unix_micros(F.col(ts).cast("timestamp")) / (seconds * 1_000_000))
    l = left.withColumn("_b", F.explode(F.array(b, b + 1))).withColumnRenamed(ts, "_lt")
    r = right.withColumn("_b", b).withColumnRenamed(ts, "_rt")
    gap = F.unix_micros(F.col("_rt").cast("timestamp")) - F.unix_micros(F.col("_lt").cast("timestamp"))
    return l.join(r, [key, "_b"]).where((gap > 0) & (gap <= seconds * 1_000_000)).drop("_b", "_lt", "_rt")


def salted(left: DataFrame, right: DataFrame, key: str, parts: int, by: list[str] | None = None) -> DataFrame:
    """Equi-join with a hot left key dealt over parts by a hash of the row (or of the columns ``by``), the same however often a task runs; right rows are repeated for each. Equal rows share a part: name a column that tells them apart. Always a shuffle join: Spark judges the right side by its size before the repetition, and a broadcast would have it ``parts`` times on the driver."""
    l = left.withColumn("_salt", F.pmod(F.xxhash64(*(by or left.columns)), F.lit(parts)).cast("int"))
    r = right.withColumn("_salt", F.explode(F.array(*[F.lit(k) for k in range(parts)])))
    return l.join(r.hint("merge"), [key, "_salt"]).drop("_salt")


def band(left: DataFrame, right: DataFrame, at: str, width: float) -> DataFrame:
    """Pairs whose numbers differ by width at most: left in its own and both neighbouring buckets."""
    b = F.floor(F.col(at) / width)
    l = left.withColumn("_b", F.explode(F.array(b - 1, b, b + 1))).withColumnRenamed(at, "_l")
    r = right.withColumn("_b", b).withColumnRenamed(at, "_r")
    return l.join(r, "_b").where(F.abs(F.col("_l") - F.col("_r")) <= width).drop("_b")
