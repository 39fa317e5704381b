"""Connected components of an edge table by alternating star contraction.

Each round points every neighbour of a node at the smallest node around: first the
larger neighbours, then the smaller ones. Edges never grow in number, the diameter
of what is left shrinks fast, and nothing but two aggregates per round reaches the
driver. Every round is written to the shared folder, so a lost executor costs one
round at most.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import written


#: Edges that a single task joins in no time; the result doesn't depend on it.
FEW = 20_000


def components(edges: DataFrame) -> DataFrame:
    """edges: (a, b) longs. Returns (node, root) for each node that isn't its own root; root is the smallest node reachable."""
    tidy = edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
    e, before = written(tidy.distinct(), "edges"), None
    while True:
        print_ = e.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if print_ == before or not print_[0]:
            return e.select(F.col("a").alias("node"), F.col("b").alias("root"))
        before = print_
        both = e.select(F.col("a").alias("u"), F.col("b").alias("v")).unionByName(e.select(F.col("b").alias("u"), F.col("a").alias("v")))
        # of many edges, least neighbours are tables of their own, so that Spark can split a giant star in the joins
        apart = (lambda df: written(df, "least")) if print_[0] > FEW else (lambda df: df)
        least = apart(both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m")))
        large = both.where("v > u").join(least, "u").select(F.col("v").alias("a"), F.col("m").alias("b")).distinct()
        large = written(large, "edges")
        low = apart(large.groupBy("a").agg(F.min("b").alias("m")))
        small = large.join(low, "a").where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b")).unionByName(low.select("a", F.col("m").alias("b")))
        e = written(small.distinct(), "edges")
