"""Record collections (graphs, itemsets, sequences) derived from the tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def labels(spark, sf_dir, name: str, column: str) -> list[str]:
    """The labels that a table holds, sorted. They aren't a public domain: for candidates and plans, not for private miners."""
    return sorted(r[0] for r in load(spark, sf_dir, name).select(column).distinct().collect() if r[0] is not None)


def order_items(spark, sf_dir, column: str) -> DataFrame:
    """(record_id, item): distinct part types or brands of each order."""
    part = load(spark, sf_dir, "part").select("p_partkey", F.col(column).alias("item"))
    lines = load(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("record_id"), "l_partkey")
    return lines.join(part, lines.l_partkey == part.p_partkey).select("record_id", "item").distinct()


def customer_brands(spark, sf_dir) -> DataFrame:
    orders = load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    items = order_items(spark, sf_dir, "p_brand")
    return items.join(orders, items.record_id == orders.o_orderkey).select(F.col("o_custkey").alias("record_id"), "item").distinct()


def document_words(spark, sf_dir) -> DataFrame:
    docs = load(spark, sf_dir, "documents").select(F.col("doc_id").alias("record_id"), F.explode(F.regexp_extract_all(F.lower("text"), F.lit("[a-z]+"), 0)).alias("item"))
    return docs.distinct()


def packed(items: DataFrame) -> DataFrame:
    """(record_id, items): sorted distinct arrays."""
    return items.groupBy("record_id").agg(F.array_sort(F.collect_set("item")).alias("items"))


def user_day_events(spark, sf_dir) -> DataFrame:
    """(record_id, items): event types of a user and day in time order."""
    e = load(spark, sf_dir, "events").select("event_id", "ts", "user_id", "event_type")
    rec = F.concat_ws("|", F.col("user_id").cast("string"), F.date_format("ts", "yyyy-MM-dd")).alias("record_id")
    return e.select(rec, "ts", "event_id", "event_type").groupBy("record_id").agg(F.transform(F.array_sort(F.collect_list(F.struct("ts", "event_id", "event_type"))), lambda x: x["event_type"]).alias("items"))


def document_sentences(spark, sf_dir, length: int | None = None) -> DataFrame:
    """(record_id, items): the words of a document in order, all or the first ``length``."""
    words = F.regexp_extract_all(F.lower("text"), F.lit("[a-z]+"), 0)
    return load(spark, sf_dir, "documents").select(F.col("doc_id").alias("record_id"), (words if length is None else F.slice(words, 1, length)).alias("items"))


def conversation_roles(spark, sf_dir) -> DataFrame:
    c = load(spark, sf_dir, "conversations").select("conv_id", "turn", "role")
    return c.groupBy(F.col("conv_id").alias("record_id")).agg(F.transform(F.array_sort(F.collect_list(F.struct("turn", "role"))), lambda x: x["role"]).alias("items"))


def order_part_vertices(spark, sf_dir, label: str = "p_type") -> DataFrame:
    """(record_id, vid, flag, label): an order's parts by return flag."""
    part = load(spark, sf_dir, "part").select("p_partkey", F.col(label).alias("label"))
    lines = load(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("record_id"), F.col("l_partkey").alias("vid"), F.col("l_returnflag").alias("flag")).distinct()
    return lines.join(part, lines.vid == part.p_partkey).select("record_id", "vid", "flag", "label")


def order_part_edges(spark, sf_dir, label: str = "p_type") -> DataFrame:
    """(record_id, u, v, lu, lv), u < v: parts of an order that share a return flag."""
    v = order_part_vertices(spark, sf_dir, label)
    a, b = v.select("record_id", "flag", F.col("vid").alias("u"), F.col("label").alias("lu")), v.select("record_id", "flag", F.col("vid").alias("v"), F.col("label").alias("lv"))
    return a.join(b, ["record_id", "flag"]).where("u < v").select("record_id", "u", "v", "lu", "lv").distinct()


def customer_brand_edges(spark, sf_dir) -> DataFrame:
    """(record_id, lu, lv), lu < lv: brands bought in one order, by customer; labels are unique in a record."""
    orders = load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    items = order_items(spark, sf_dir, "p_brand")
    a, b = items.withColumnRenamed("item", "lu"), items.withColumnRenamed("item", "lv")
    pairs = a.join(b, "record_id").where("lu < lv")
    return pairs.join(orders, pairs.record_id == orders.o_orderkey).select(F.col("o_custkey").alias("record_id"), "lu", "lv").distinct()


def customer_brand_rows(spark, sf_dir, brands: list[str]) -> DataFrame:
    """(record_id, rows): the same graphs as bits, by customer, those without an edge, too. The i-th number has a bit for each brand (of 32 at most) that was bought in one order with the i-th. Brands that aren't listed have none."""
    part = load(spark, sf_dir, "part").select("p_partkey", F.coalesce(F.array_position(F.array(*map(F.lit, brands)), F.col("p_brand")).cast("int"), F.lit(0)).alias("at"))
    lines = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey").join(part, F.col("l_partkey") == F.col("p_partkey"))
    bit = F.when(F.col("at") > 0, F.expr("shiftleft(1, at - 1)")).otherwise(0)
    sets = lines.groupBy("l_orderkey").agg(F.bit_or(bit).alias("set"))
    orders = load(spark, sf_dir, "orders").select("o_orderkey", F.col("o_custkey").alias("record_id"))
    own = sets.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).select("record_id", "set")
    one = [(1 << k) - (1 << 32) * (k > 30) for k in range(len(brands))]
    rows = own.groupBy("record_id").agg(*[F.bit_or(F.when(F.col("set").bitwiseAND(F.lit(x)) != 0, F.col("set").bitwiseAND(F.lit(~x))).otherwise(0)).alias(f"r{k}") for k, x in enumerate(one)])
    return rows.select("record_id", F.array(*[f"r{k}" for k in range(len(brands))]).alias("rows"))


def user_day_edges(spark, sf_dir, fast: int | None = None) -> DataFrame:
    """(record_id, u, v, lu, lv): consecutive events of a user and day, in click order. fast: adds el, "fast" for a step of so many seconds or less, else "slow"."""
    e = load(spark, sf_dir, "events").select("event_id", "ts", "user_id", "event_type")
    rec = F.concat_ws("|", F.col("user_id").cast("string"), F.date_format("ts", "yyyy-MM-dd"))
    w = Window.partitionBy("record_id").orderBy("ts", "event_id")
    e = e.withColumn("record_id", rec).withColumn("v", F.lead("event_id").over(w)).withColumn("lv", F.lead("event_type").over(w))
    gap = F.unix_micros(F.lead("ts").over(w).cast("timestamp")) - F.unix_micros(F.col("ts").cast("timestamp"))
    more = [] if fast is None else [F.when(F.col("gap") <= fast * 1_000_000, "fast").otherwise("slow").alias("el")]
    if more:
        e = e.withColumn("gap", gap)
    return e.where("v IS NOT NULL").select("record_id", F.col("event_id").alias("u"), "v", F.col("event_type").alias("lu"), "lv", *more)


def page_tag_edges(spark, sf_dir) -> DataFrame:
    """(record_id, lu, lv), lu < lv: different start tags that follow each other on a page."""
    tags = load(spark, sf_dir, "pages").select(F.col("page_id").alias("record_id"), F.regexp_extract_all("html", F.lit("<([a-z][a-z0-9]*)"), 1).alias("t"))
    pairs = tags.select("record_id", F.explode(F.arrays_zip(F.expr("slice(t, 1, greatest(size(t) - 1, 0))").alias("a"), F.expr("slice(t, 2, greatest(size(t) - 1, 0))").alias("b"))).alias("p"))
    return pairs.where("p.a <> p.b").select("record_id", F.least("p.a", "p.b").alias("lu"), F.greatest("p.a", "p.b").alias("lv")).distinct()


def packed_graphs(edges: DataFrame, directed: bool = False) -> DataFrame:
    """(record_id, labels, edges): vertices numbered by label, so that many small graphs look the same; edges sorted, and from the lower to the higher number unless directed. A column el (edge label) goes with the edges. One shuffle, by record."""
    own = edges.groupBy("record_id").agg(
        F.array_sort(F.array_union(F.collect_set(F.struct(F.col("lu").alias("l"), F.col("u").alias("x"))), F.collect_set(F.struct(F.col("lv").alias("l"), F.col("v").alias("x"))))).alias("vs"),
        F.collect_list(F.struct("u", "v", *["el"] * ("el" in edges.columns))).alias("es"),
    )

    def renamed(e):
        a, b = ((F.array_position(F.col("vs.x"), e[c]) - 1).cast("int") for c in ("u", "v"))
        more = [e["el"].alias("el")] if "el" in edges.columns else []
        return F.struct(*((a.alias("u"), b.alias("v")) if directed else (F.least(a, b).alias("u"), F.greatest(a, b).alias("v"))), *more)

    return own.select("record_id", F.col("vs.l").alias("labels"), F.array_sort(F.transform("es", renamed)).alias("edges"))


def characteristics(records: DataFrame, name: str) -> DataFrame:
    """records: (record_id, items). One row as in a data-set table."""
    sizes = records.select(F.size("items").alias("n"))
    return sizes.agg(F.lit(name).alias("collection"), F.count(F.lit(1)).alias("n_records"), F.max("n").cast("long").alias("max_size"), F.round(F.avg("n"), 6).alias("avg_size"))


def shape_of(units: DataFrame, labels: list[str], name: str) -> DataFrame:
    """The same from long form, a row for each unit of a record (item, place or edge), with the number of labels. Sums are taken before the shuffles."""
    sizes = units.groupBy("record_id").agg(F.count(F.lit(1)).alias("n"))
    size = sizes.agg(F.lit(name).alias("collection"), F.count(F.lit(1)).alias("n_records"), F.max("n").alias("max_size"), F.round(F.avg("n"), 6).alias("avg_size"))
    kinds = units.select(F.explode(F.array(*labels)).alias("l")).agg(F.countDistinct("l").alias("n_labels"))
    return size.join(F.broadcast(kinds))  # one row each
