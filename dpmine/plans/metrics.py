"""Accuracy and cost measures of a release against exact supports."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def f_score(released: DataFrame, truth: DataFrame) -> DataFrame:
    """(precision, recall, fscore) over pattern keys."""
    both = released.select("key", F.lit(1).alias("r")).join(truth.select("key", F.lit(1).alias("t")), "key", "full")
    c = both.agg(F.count("r").alias("nr"), F.count("t").alias("nt"), F.count_if(F.col("r").isNotNull() & F.col("t").isNotNull()).alias("hit"))
    p, r = F.coalesce(F.col("hit") / F.nullif("nr", F.lit(0)), F.lit(0.0)), F.coalesce(F.col("hit") / F.nullif("nt", F.lit(0)), F.lit(0.0))
    return c.select(p.alias("precision"), r.alias("recall"), F.coalesce(2 * p * r / F.nullif(p + r, F.lit(0.0)), F.lit(0.0)).alias("fscore"))


def relative_error(released: DataFrame, exact: DataFrame) -> DataFrame:
    """(n, n_zero, re_median, re_mean) over released patterns; those of support 0 are counted apart."""
    e = released.select("key", "ns").join(exact.select("key", "s"), "key").withColumn("re", F.when(F.col("s") > 0, F.abs(F.col("ns") - F.col("s")) / F.col("s")))
    return e.agg(F.count(F.lit(1)).alias("n"), F.count_if(F.col("s") == 0).alias("n_zero"), F.median("re").alias("re_median"), F.avg("re").alias("re_mean"))


def total_variance(released: DataFrame) -> DataFrame:
    return released.agg(F.sum("var").alias("total_var"))
