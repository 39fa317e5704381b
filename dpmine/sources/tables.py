"""Tables out and in again: file formats, a layout for packed records, the sink of releases."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..work import new_dir


def round_trip(df: DataFrame, form: str) -> DataFrame:
    """df written as csv, json, orc or parquet and read back with its own schema."""
    path, options = new_dir(df.sparkSession, form), {"header": "true"} if form == "csv" else {}
    df.write.format(form).options(**options).save(path)
    return df.sparkSession.read.format(form).schema(df.schema).options(**options).load(path)


def write_packed(records: DataFrame, path: str, buckets: int = 16) -> None:
    """Packed records in folders by a hash of their id, sorted within files: a reader of one bucket reads one folder, and levels of mining read only the packed column."""
    bucket = F.pmod(F.xxhash64("record_id"), F.lit(buckets)).cast("int")
    records.withColumn("bucket", bucket).repartition(buckets, "bucket").sortWithinPartitions("bucket", "record_id").write.partitionBy("bucket").parquet(path)


def bucketed(df: DataFrame, key: str, buckets: int = 8) -> DataFrame:
    """df as a bucketed table in the shared folder: joins and aggregates by the key need no shuffle."""
    spark, name = df.sparkSession, "packed_" + uuid.uuid4().hex
    df.write.bucketBy(buckets, key).sortBy(key).option("path", new_dir(spark, name)).format("parquet").saveAsTable(name)
    return spark.table(name)


def append_release(release: DataFrame, path: str, run: str) -> None:
    """Append a release, partitioned by run. What a run has released stays as it is: a run that is there already is refused, as a second noisy copy would cost budget anew."""
    spark = release.sparkSession
    out = release.drop("run").withColumn("run", F.lit(run))
    try:
        there = not spark.read.parquet(path).where(F.col("run") == run).isEmpty()
    except Exception as e:
        if "PATH_NOT_FOUND" not in str(e):
            raise
        there = False
    if there:
        raise ValueError(f"run {run} has been released")
    out.write.mode("append").partitionBy("run").parquet(path)


def plan_facts(df: DataFrame) -> dict[str, bool]:
    """What a physical plan does: filters pushed to the scan, a broadcast join, generated code, a nested loop."""
    text = df._jdf.queryExecution().toString()
    planned = text[text.index("== Physical Plan ==") :]
    return {
        "pushed": "PushedFilters: [Is" in planned,
        "broadcast": "BroadcastHashJoin" in planned,
        "nested_loop": "NestedLoop" in planned or "CartesianProduct" in planned,
        "python": "MapInArrow" in planned or "Python" in planned,
        "exchanges": planned.count("Exchange ") > 0,
    }


def plan_as_run(df: DataFrame) -> dict[str, bool]:
    """The same of a plan that has run and whose few rows were fetched: adaptive execution may have changed it."""
    df.collect()
    return plan_facts(df)


def counted_while_written(df: DataFrame, path: str) -> dict[str, int]:
    """Write df and return what an observation counted on the way: no second pass."""
    from pyspark.sql import Observation

    seen = Observation()
    df.observe(seen, F.count(F.lit(1)).alias("rows")).write.parquet(path)
    return seen.get
