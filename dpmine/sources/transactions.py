"""Readers of transaction text files: itemsets, sequences, labelled graphs.

As functions over Spark's text reader, and as data sources for ``spark.read.format`` after
``register``: ``itemset_text``, ``sequence_text`` (options ``separator``) and ``graph_text``.
A data source deals its files over tasks, whole files each; the functions also split files.
"""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


def _lines(spark: SparkSession, path: str) -> DataFrame:
    """(record_id, value): the id is a hash of the file's name and the line's place in it, the same however often a task runs."""
    rows = spark.read.text(path).select("value", F.col("_metadata.file_name").alias("f"), F.col("_metadata.file_block_start").alias("b"), F.monotonically_increasing_id().alias("m"))
    return rows.select(F.xxhash64("f", "b", "m").alias("record_id"), "value")


def read_itemsets(spark: SparkSession, path: str, separator: str = " ") -> DataFrame:
    """One record a line, items separated. (record_id, items): sorted distinct."""
    items = F.filter(F.split(F.trim("value"), re.escape(separator)), lambda x: x != "")
    return _lines(spark, path).select("record_id", F.array_sort(F.array_distinct(items)).alias("items"))


def read_sequences(spark: SparkSession, path: str, separator: str = ",") -> DataFrame:
    return _lines(spark, path).select("record_id", F.filter(F.split(F.trim("value"), re.escape(separator)), lambda x: x != "").alias("items"))


def read_graphs(spark: SparkSession, path: str) -> DataFrame:
    """Records between lines "t # n", vertices "v i label", edges "e u v [label]". (record_id, labels, edges)."""
    blocks = spark.read.option("lineSep", "\nt # ").text(path).where(F.trim("value") != "")
    lines = blocks.select(F.split(F.regexp_replace("value", "^t # ", ""), "\n").alias("l")).select(F.trim(F.get("l", 0)).alias("record_id"), "l")
    parts = lambda letter: F.transform(F.filter("l", lambda x: x.startswith(letter + " ")), lambda x: F.split(x, " ", 4 if letter == "e" else 3))
    return lines.select("record_id", F.transform(parts("v"), lambda p: F.get(p, 2)).alias("labels"), F.transform(parts("e"), lambda p: F.struct(F.get(p, 1).cast("int").alias("u"), F.get(p, 2).cast("int").alias("v"))).alias("edges"))


class _Files(DataSourceReader):
    def __init__(self, options: dict):
        self.options = options

    def partitions(self):
        from pyarrow import fs

        store, path = fs.FileSystem.from_uri(self.options["path"]) if "://" in self.options["path"] else (fs.LocalFileSystem(), self.options["path"])
        found = store.get_file_info(path)
        files = [found] if found.is_file else store.get_file_info(fs.FileSelector(path, recursive=True))
        return [InputPartition(f.path) for f in files if f.is_file and not f.base_name.startswith(("_", "."))]

    def lines(self, partition: InputPartition):
        from pyarrow import fs

        store = fs.FileSystem.from_uri(self.options["path"])[0] if "://" in self.options["path"] else fs.LocalFileSystem()
        with store.open_input_stream(partition.value) as f:
            rest = b""
            while data := f.read(1 << 20):
                *whole, rest = (rest + data).split(b"\n")
                yield from (x.decode() for x in whole)
            if rest:
                yield rest.decode()


class _Items(_Files):
    def __init__(self, options: dict, separator: str, unordered: bool):
        super().__init__(options)
        self.separator, self.unordered = options.get("separator", separator), unordered

    def read(self, partition: InputPartition):
        name = partition.value.rsplit("/", 1)[-1]
        for k, line in enumerate(self.lines(partition)):
            items = [x for x in line.strip().split(self.separator) if x]
            yield f"{name}:{k}", sorted(set(items)) if self.unordered else items


class _Graphs(_Files):
    def read(self, partition: InputPartition):
        key, labels, edges = None, [], []
        for line in self.lines(partition):
            if line.startswith("t # "):
                if key is not None:
                    yield key, labels, edges
                key, labels, edges = line[4:].strip(), [], []
            elif line.startswith("v "):
                labels.append(line.split(" ", 2)[2])
            elif line.startswith("e "):
                u, v = line.split(" ")[1:3]
                edges.append((int(u), int(v)))
        if key is not None:
            yield key, labels, edges


class ItemsetText(DataSource):
    @classmethod
    def name(cls):
        return "itemset_text"

    def schema(self):
        return "record_id string, items array<string>"

    def reader(self, schema):
        return _Items(self.options, " ", True)


class SequenceText(ItemsetText):
    @classmethod
    def name(cls):
        return "sequence_text"

    def reader(self, schema):
        return _Items(self.options, ",", False)


class GraphText(DataSource):
    @classmethod
    def name(cls):
        return "graph_text"

    def schema(self):
        return "record_id string, labels array<string>, edges array<struct<u:int,v:int>>"

    def reader(self, schema):
        return _Graphs(self.options)


def register(spark: SparkSession) -> None:
    for source in (ItemsetText, SequenceText, GraphText):
        spark.dataSource.register(source)


def write_items(records: DataFrame, path: str, separator: str) -> None:
    """(.., items) as one line a record."""
    records.select(F.concat_ws(separator, "items").alias("value")).write.text(path)


def write_graphs(records: DataFrame, path: str) -> None:
    """(record_id, labels, edges) in the graph form."""
    head = F.concat(F.lit("t # "), F.col("record_id").cast("string"))
    vs = F.transform("labels", lambda x, i: F.concat_ws(" ", F.lit("v"), i.cast("string"), x))
    es = F.transform("edges", lambda e: F.concat_ws(" ", F.lit("e"), e["u"].cast("string"), e["v"].cast("string")))
    records.select(F.array_join(F.concat(F.array(head), vs, es), "\n").alias("value")).write.text(path)
