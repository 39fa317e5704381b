"""The engine's functions for SQL text: noise, canonical graph keys, sub-patterns, growth, a noisy median."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql.functions import pandas_udf, udf, udtf
from pyspark.sql.types import DoubleType, StringType, StructField, StructType

from ..patterns import Graphs, Itemsets
from . import noise


@udf(StringType(), useArrow=True)  # types as objects: text would need a running session on import
def graph_key(labels, edges):
    """Canonical key of a labelled graph: the same for all numberings of its vertices."""
    if labels is None or edges is None:
        return None
    fam = Graphs()
    return fam.key(fam.canonical(tuple(labels), tuple((int(e["u"]), int(e["v"])) for e in edges)))


@pandas_udf(DoubleType())
def dp_median(values: pd.Series) -> float:
    """A median by the exponential mechanism over the group's own values with a budget of 1, clipped to [0, 1e6]; the noise is a function of the group's values, for illustration."""
    v = values.dropna().clip(0, 1e6).sort_values().reset_index(drop=True)
    if v.empty:
        return float("nan")
    score = -(v.index.to_series() - (len(v) - 1) / 2).abs() / 2
    draws = pd.Series([noise.gumbel_at(f"median|{len(v)}|{k}|{x}") for k, x in enumerate(v)])
    return float(v[(score + draws).idxmax()])


@udtf(returnType=StructType([StructField("child", StringType())]))
class Children:
    """The one-unit sub-patterns of an itemset's key."""

    def eval(self, key: str):
        fam = Itemsets()
        for c in fam.children(tuple(key.split(","))):
            yield (fam.key(c),)


@udtf(returnType=StructType([StructField("key", StringType())]))
class Grow:
    """Candidates of the next size from a level's keys, separated by semicolons."""

    def eval(self, level: str):
        fam = Itemsets()
        for c in fam.grow([tuple(k.split(",")) for k in level.split(";") if k], None):
            yield (fam.key(c),)


def register(spark: SparkSession) -> None:
    noise.register(spark)
    spark.udf.register("graph_key", graph_key)
    spark.udf.register("dp_median", dp_median)
    spark.udtf.register("children", Children)
    spark.udtf.register("grow", Grow)
