"""What the operators share: tables, the shared folder, written intermediate tables."""

from __future__ import annotations

import ctypes
import posixpath
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


#: Tasks that a stage over files or blocks gets at most; beyond it a task has several.
MOST_TASKS = 20_000
#: Bytes of an Arrow batch, about, where a task works on whole texts: Spark's own limit holds one several times in the JVM and in Python.
BATCH_BYTES = 4 << 20


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that the driver and all executors see: spark.checkpoint.dir.

    Only where that is unset one is chosen: below the warehouse on a cluster, a
    temporary folder when everything runs in this one process.
    """
    context = spark.sparkContext
    root = context.getConf().get("spark.checkpoint.dir")
    if not root:
        root = getattr(context, "_dpmine_shared", None)
    if not root:
        if context.master.startswith("local") and not context.master.startswith("local-cluster"):
            root = "file://" + tempfile.mkdtemp(prefix="dpmine-")
        else:
            root = posixpath.join(spark.conf.get("spark.sql.warehouse.dir"), "_work")
        context._dpmine_shared = root
        if context.getCheckpointDir() is None:
            context.setCheckpointDir(root)
    return root.rstrip("/")


def new_dir(spark: SparkSession, tag: str) -> str:
    return f"{shared_dir(spark)}/{tag}-{uuid.uuid4().hex}"


def written(df: DataFrame, tag: str, compression: str = "zstd", batch_bytes: int | None = None) -> DataFrame:
    """Cut lineage: write ``df`` to the shared folder and read it back. Its shuffle files go when the write has ended. batch_bytes: of the Arrow batches that Python gets meanwhile, whole rows only."""
    spark = df.sparkSession
    path, options = new_dir(spark, tag), {"spark.sql.classic.shuffleDependency.fileCleanup.enabled": "true"}
    if batch_bytes:
        options["spark.sql.execution.arrow.maxBytesPerBatch"] = str(batch_bytes)
    before = {name: spark.conf.get(name, None) for name in options}
    try:
        for name, value in options.items():
            spark.conf.set(name, value)
        df.write.option("compression", compression).parquet(path)
    finally:
        for name, value in before.items():
            spark.conf.unset(name) if value is None else spark.conf.set(name, value)
    return spark.read.schema(df.schema).parquet(path)


def trim() -> None:
    """Give back memory that this process holds unused. Arrow's pool and the C library keep it otherwise, and Spark keeps a worker from task to task and stage to stage."""
    import pyarrow as pa

    pa.default_memory_pool().release_unused()
    give_back = getattr(ctypes.CDLL(None), "malloc_trim", None)  # glibc's alone
    if give_back:
        give_back(0)


def tidied(run):
    """``run``, a function over Arrow batches, with trim() when its task ends."""

    def tidy(batches):
        try:
            yield from run(batches)
        finally:
            trim()

    return tidy


def spare(df: DataFrame, *names: str) -> list[str]:
    """Names like these that no column of df has, whatever the case."""
    taken, out = {c.lower() for c in df.columns}, []
    for name in names:
        while name.lower() in taken:
            name += "_"
        taken.add(name.lower())
        out.append(name)
    return out


def dealt(df: DataFrame, n: int) -> DataFrame:
    """df's rows, one unit of work each, dealt one by one over n tasks; unlike a partitioning by key it isn't coalesced by size."""
    return df.repartition(max(1, min(n, MOST_TASKS)))


def text_or_empty(name: str = "text"):
    return F.coalesce(F.col(name).cast("string"), F.lit(""))


def open_fs(uri: str):
    """(file system, path in it) of a URI of any store that pyarrow knows."""
    from pyarrow import fs

    return fs.FileSystem.from_uri(uri if "://" in uri else "file://" + uri.removeprefix("file:"))


def put_file(uri: str, parts) -> int:
    """Write the byte strings ``parts`` to a file; returns its length."""
    store, path = open_fs(uri)
    store.create_dir(posixpath.dirname(path), recursive=True)
    n = 0
    with store.open_output_stream(path) as out:
        for part in parts:
            out.write(part)
            n += len(part)
    return n
