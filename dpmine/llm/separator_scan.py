"""Token counts from flat token files by a separator scan.

``write_flat`` makes what a tokenising job leaves behind: files that hold nothing
but token ids, each document followed by the end id, without any index.
``separator_scan`` cuts such files into blocks of equal size, looks for the end id
in each block with one vectorised comparison, and stitches documents that cross
block borders with a prefix scan (running maximum of the last end seen, running
sum of ends) over one small row a block. ``count_tokens`` does both and puts the
documents' keys back beside the counts.

Defined results: a null text counts as empty (0 tokens); a null id stays null; equal
rows are counted each; an empty table gives no rows; other columns are ignored. Ids
behind a file's last end id form a document with ``complete`` false. A document's
length excludes its end id. Blocks may be shorter than a document. An id that the file's
width can't hold is an error.
"""

from __future__ import annotations

import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import dealt, new_dir, open_fs, put_file, text_or_empty, written
from .tokens import encoder, slices

BLOCK_BYTES = 4 << 20
WIDTH = {"<u2": 2, "<u4": 4}


def write_flat(docs: DataFrame, path: str, cut: str | None, end_id: int, id_column: str = "doc_id", text_column: str = "text", dtype: str = "<u2") -> DataFrame:
    """One flat file for each partition that has rows; returns (file_no, path, n_bytes, keys), keys being the documents' ids in file order, kept beside the files, not in them."""
    spark = docs.sparkSession
    root = new_dir(spark, "flat-tokens")

    def write(batches):
        from pyspark import TaskContext

        enc, part, most = encoder(path, cut, True), TaskContext.get().partitionId(), np.iinfo(dtype).max
        name, keys, end = f"{root}/tokens-{part:07d}-{uuid.uuid4().hex}.bin", [], np.asarray([end_id], dtype).tobytes()

        def pieces():
            for batch in batches:
                keys.extend(batch.column(0).to_pylist())
                for _, texts in slices(batch.column(1).to_pylist()):
                    for ids in enc.encode_many(texts):
                        wide = np.frombuffer(ids, "<u4")
                        if len(wide) and wide.max() > most:
                            raise ValueError(f"an id of {wide.max()} doesn't fit {dtype}")
                        yield wide.astype(dtype).tobytes() + end

        n = put_file(name, pieces())
        if keys:
            yield pa.RecordBatch.from_pydict({"file_no": pa.array([part], pa.int64()), "path": [name], "n_bytes": pa.array([n], pa.int64()), "keys": pa.array([keys], pa.list_(pa.int64()))})

    rows = docs.select(F.col(id_column).cast("long"), text_or_empty(text_column))
    return written(rows.mapInArrow(write, "file_no long, path string, n_bytes long, keys array<long>"), "flat-manifest")


def separator_scan(files: DataFrame, end_id: int, dtype: str = "<u2", block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """files: (file_no, path, n_bytes). Returns (file_no, ordinal, start, n_tokens, complete), one row a document."""
    width = WIDTH[dtype]
    if block_bytes % width:
        raise ValueError("a block must hold whole ids")
    blocks = files.where("n_bytes > 0").select("file_no", "path", "n_bytes", F.explode(F.sequence(F.lit(0).cast("long"), F.expr(f"(n_bytes - 1) div {block_bytes}"))).alias("block"))

    def scan(batches):
        for batch in batches:
            rows = batch.to_pylist()
            ends, counts = [], []
            for r in rows:
                store, path = open_fs(r["path"])
                with store.open_input_file(path) as f:
                    f.seek(r["block"] * block_bytes)
                    ids = np.frombuffer(f.read(min(block_bytes, r["n_bytes"] - r["block"] * block_bytes)), dtype)
                ends.append(np.flatnonzero(ids == end_id) + r["block"] * (block_bytes // width))
                counts.append(len(ids))
            yield pa.RecordBatch.from_pydict({
                "file_no": batch.column(0), "block": batch.column(3), "n_ids": pa.array(counts, pa.int64()),
                "ends": pa.array(ends, pa.list_(pa.int64())),
            })

    n_blocks = files.agg(F.sum(F.ceil(F.col("n_bytes") / block_bytes))).first()[0]
    found = dealt(blocks, n_blocks or 1).mapInArrow(scan, "file_no long, block long, n_ids long, ends array<long>")
    before = Window.partitionBy("file_no").orderBy("block").rowsBetween(Window.unboundedPreceding, -1)
    stitched = found.select(
        "file_no", "block", "ends", "n_ids",
        F.coalesce(F.max(F.array_max("ends")).over(before), F.lit(-1).cast("long")).alias("last_end"),
        F.coalesce(F.sum(F.size("ends")).over(before), F.lit(0).cast("long")).alias("ordinal0"),
    )
    done = stitched.select("file_no", "ordinal0", "last_end", "ends", F.posexplode("ends").alias("k", "end")).select(
        "file_no",
        (F.col("ordinal0") + F.col("k")).alias("ordinal"),
        (F.when(F.col("k") == 0, F.col("last_end")).otherwise(F.get("ends", F.col("k") - 1)) + 1).alias("start"),
        F.col("end"), F.lit(True).alias("complete"),
    )
    tail = (
        stitched.groupBy("file_no")
        .agg(F.sum("n_ids").alias("end"), F.sum(F.size("ends")).alias("ordinal"), (F.coalesce(F.max(F.array_max("ends")), F.lit(-1)) + 1).alias("start"))
        .where("end > start")
        .select("file_no", "ordinal", F.col("start").cast("long"), "end", F.lit(False).alias("complete"))
    )
    return done.unionByName(tail).select("file_no", "ordinal", "start", (F.col("end") - F.col("start")).alias("n_tokens"), "complete")


def count_tokens(docs: DataFrame, path: str, cut: str | None, end_id: int, id_column: str = "doc_id", text_column: str = "text", block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """(id, n_tokens, file_no, start, complete) of each document, counted in the flat files."""
    files = write_flat(docs, path, cut, end_id, id_column, text_column)
    counts = separator_scan(files, end_id, block_bytes=block_bytes)
    keys = files.select("file_no", F.posexplode("keys").alias("ordinal", id_column)).withColumn("ordinal", F.col("ordinal").cast("long"))
    # both sides have a row for each document, behind small files: neither may be broadcast
    return keys.hint("merge").join(counts.hint("merge"), ["file_no", "ordinal"]).select(id_column, "n_tokens", "file_no", "start", "complete")


def totals(counts: DataFrame) -> DataFrame:
    """Corpus totals of a count: documents, tokens, longest document."""
    return counts.agg(F.count(F.lit(1)).alias("n_docs"), F.sum("n_tokens").alias("n_tokens"), F.max("n_tokens").alias("longest"))
