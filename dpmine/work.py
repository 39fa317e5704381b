"""The folder that the driver and all executors see, for tables that are written and read again."""

from __future__ import annotations

import posixpath
import tempfile
import uuid

from pyspark.sql import SparkSession


def new_dir(spark: SparkSession, tag: str) -> str:
    """A new path below spark.checkpoint.dir; where that is unset below the warehouse on a cluster, or in a temporary folder if everything runs in this one process."""
    context = spark.sparkContext
    root = context.getConf().get("spark.checkpoint.dir") or getattr(context, "_dpmine_work", None)
    if not root:
        single = context.master.startswith("local") and not context.master.startswith("local-cluster")
        root = "file://" + tempfile.mkdtemp(prefix="dpmine-") if single else posixpath.join(spark.conf.get("spark.sql.warehouse.dir"), "_work")
        context._dpmine_work = root
    return f"{root.rstrip('/')}/{tag}-{uuid.uuid4().hex}"
