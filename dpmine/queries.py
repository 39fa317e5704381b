"""Queries over the methods and operators, and DuckDB SQL for those that SQL can express."""

from __future__ import annotations

import re
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import budget, records as R
from .functions import noise
from .patterns import Graphs, Itemsets, Sequences, compacted
from .plans import identify as I
from .plans import lattice as L
from .plans import metrics as M
from .plans import miner, release
from .plans.experiments import Remembered
from .work import new_dir

QUERIES: dict = {}
ORACLES: dict[str, str] = {}
# fixed values: public label domains
TYPES = ["ECONOMY", "LARGE", "MEDIUM", "PROMO", "SMALL", "STANDARD"]
BRANDS = sorted(f"Brand#{k}" for k in range(1, 26))
EVENTS = ["click", "error", "purchase", "signup", "view"]
TABLES = "region nation customer supplier part orders lineitem events documents pages conversations embeddings labels benchmark".split()

#: Collections in DuckDB SQL.
CTE = {
    "t1": "SELECT DISTINCT l_orderkey AS record_id, p_type AS item FROM lineitem JOIN part ON l_partkey = p_partkey",
    "t2": "SELECT DISTINCT l_orderkey AS record_id, p_brand AS item FROM lineitem JOIN part ON l_partkey = p_partkey",
    "t3": "SELECT DISTINCT o_custkey AS record_id, p_brand AS item FROM lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey",
    "t4": "SELECT DISTINCT doc_id AS record_id, unnest(regexp_extract_all(lower(text), '[a-z]+')) AS item FROM documents",
    "s1": "SELECT user_id || '|' || strftime(ts, '%Y-%m-%d') AS record_id, row_number() OVER (PARTITION BY user_id, strftime(ts, '%Y-%m-%d') ORDER BY ts, event_id) AS pos, event_type AS item, event_id FROM events",
    "g1v": "SELECT DISTINCT l_orderkey AS record_id, l_partkey AS vid, l_returnflag AS flag, p_type AS label FROM lineitem JOIN part ON l_partkey = p_partkey",
    "g1": "SELECT DISTINCT a.record_id, a.vid AS u, b.vid AS v, a.label AS lu, b.label AS lv FROM g1v a JOIN g1v b ON a.record_id = b.record_id AND a.flag = b.flag AND a.vid < b.vid",
    "g1s": "SELECT record_id, u, v, lu, lv FROM g1 UNION ALL SELECT record_id, v, u, lv, lu FROM g1",
    "g2": "SELECT DISTINCT o_custkey AS record_id, a.item AS lu, b.item AS lv FROM t2 a JOIN t2 b ON a.record_id = b.record_id AND a.item < b.item JOIN orders ON a.record_id = o_orderkey",
    "g3": "SELECT record_id, event_id AS u, lead(event_id) OVER w AS v, item AS lu, lead(item) OVER w AS lv FROM s1 WINDOW w AS (PARTITION BY record_id ORDER BY pos)",
    "pairs1": "SELECT a.item || ',' || b.item AS key, count(*) AS s FROM t1 a JOIN t1 b ON a.record_id = b.record_id AND a.item < b.item GROUP BY ALL",
    "pairs2": "SELECT a.item || ',' || b.item AS key, count(*) AS s FROM t2 a JOIN t2 b ON a.record_id = b.record_id AND a.item < b.item GROUP BY ALL",
    "brands": "SELECT DISTINCT p_brand AS b FROM part",
    "sup2": "SELECT key, coalesce(s, 0) AS s FROM (SELECT a.b || ',' || c.b AS key FROM brands a JOIN brands c ON a.b < c.b) LEFT JOIN pairs2 USING (key)",
    "sup1": "SELECT item AS key, 1 AS size, count(*) AS s FROM t1 GROUP BY item UNION ALL SELECT key, 2, s FROM pairs1 UNION ALL SELECT a.item || ',' || b.item || ',' || c.item, 3, count(*) FROM t1 a JOIN t1 b ON a.record_id = b.record_id AND a.item < b.item JOIN t1 c ON a.record_id = c.record_id AND b.item < c.item GROUP BY ALL",
}
NEEDS = {"g1": ["g1v"], "g1s": ["g1v", "g1"], "g2": ["t2"], "g3": ["s1"], "pairs1": ["t1"], "pairs2": ["t2"], "sup2": ["t2", "pairs2", "brands"], "sup1": ["t1", "pairs1"]}
_U = lambda k: f"((('0x' || substr(md5({k}), 1, 12))::BIGINT + 0.5) / 281474976710656.0)"
LAP = lambda k, b: f"(-({b}) * sign({_U(k)} - 0.5) * ln(1 - 2 * abs({_U(k)} - 0.5)))"
GUM = lambda k: f"(-ln(-ln({_U(k)})))"


def sql_with(body: str, *names: str, recursive: bool = False) -> str:
    seen: list[str] = []
    for n in names:
        for x in [*NEEDS.get(n, []), n]:
            if x not in seen:
                seen.append(x)
    return ("WITH RECURSIVE " if recursive else "WITH ") + ",\n".join(f"{n} AS ({CTE[n]})" for n in seen) + ("\n" if not body.startswith(",") else "") + body


def query(oracle: str | None = None, name: str | None = None):
    def add(f):
        QUERIES[name or f.__name__] = f
        if oracle:
            ORACLES[name or f.__name__] = oracle
        return f

    return add


def both(name: str, text: str, oracle: str | None = None) -> None:
    """A query that is the same SQL in either engine."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        for t in TABLES:
            if re.search(rf"\b{t}\b", text):
                R.load(spark, sf_dir, t).createOrReplaceTempView(t)
        return spark.sql(text)

    run.__name__ = name
    QUERIES[name], ORACLES[name] = run, oracle or text


def t1(spark, d):
    return R.packed(R.order_items(spark, d, "p_type"))


def t2(spark, d):
    return R.packed(R.order_items(spark, d, "p_brand"))


def t1_supports(spark, d, sizes=3):
    fam = Itemsets()
    level, out = fam.singles(TYPES), []
    for _ in range(sizes):
        out += level
        level = fam.grow(level, None)
    return fam.count(t1(spark, d), out)


# --- the flagship and the collections


@query()
def chain_release(spark, d):
    """Frequent itemsets of T1 (0.1 of the records), released by chains with pinned noise."""
    _, lat, sup = _t1_frequent(spark, d)
    out = release.release_supports(sup, lat, 0.4)
    return out.select("run", "key", F.round("ns", 6).alias("ns"), F.round("var", 6).alias("var"))


def _collection(name, frame, cte, columns):
    query(sql_with(f"SELECT {columns} FROM {cte}" + (" WHERE v IS NOT NULL" if cte == "g3" else ""), cte), name)(lambda spark, d: frame(spark, d).selectExpr(*columns.split(", ")))


_collection("coll_t1", lambda s, d: R.order_items(s, d, "p_type"), "t1", "record_id, item")
_collection("coll_t2", lambda s, d: R.order_items(s, d, "p_brand"), "t2", "record_id, item")
_collection("coll_t3", R.customer_brands, "t3", "record_id, item")
_collection("coll_t4", R.document_words, "t4", "record_id, item")
_collection("coll_g1_edges", R.order_part_edges, "g1", "record_id, u, v, lu, lv")
_collection("coll_g2_edges", R.customer_brand_edges, "g2", "record_id, lu, lv")
_collection("coll_g3_directed", R.user_day_edges, "g3", "record_id, u, v, lu, lv")


@query(sql_with("SELECT DISTINCT record_id, least(lu, lv) AS la, greatest(lu, lv) AS lb FROM g3 WHERE v IS NOT NULL", "g3"))
def coll_g3_edges(spark, d):
    return R.user_day_edges(spark, d).select("record_id", F.least("lu", "lv").alias("la"), F.greatest("lu", "lv").alias("lb")).distinct()


@query("WITH t AS (SELECT page_id AS record_id, regexp_extract_all(html, '<([a-z][a-z0-9]*)', 1) AS t FROM pages), p AS (SELECT record_id, unnest(list_zip(t[:-2], t[2:])) AS p FROM t) SELECT DISTINCT record_id, least(p[1], p[2]) AS lu, greatest(p[1], p[2]) AS lv FROM p WHERE p[1] <> p[2]")
def coll_g4_edges(spark, d):
    return R.page_tag_edges(spark, d)


@query(sql_with("SELECT record_id, string_agg(item, '>' ORDER BY pos) AS items FROM s1 GROUP BY record_id", "s1"))
def coll_s1(spark, d):
    return R.user_day_events(spark, d).select("record_id", F.concat_ws(">", "items").alias("items"))


@query("SELECT doc_id AS record_id, array_to_string(regexp_extract_all(lower(text), '[a-z]+')[:50], '>') AS items FROM documents")
def coll_s2(spark, d):
    """The first 50 words, as its SQL has it; coll_s2_whole has all."""
    return R.document_sentences(spark, d, 50).select("record_id", F.concat_ws(">", "items").alias("items"))


@query("SELECT doc_id AS record_id, array_to_string(regexp_extract_all(lower(text), '[a-z]+'), '>') AS items FROM documents")
def coll_s2_whole(spark, d):
    return R.document_sentences(spark, d).select("record_id", F.concat_ws(">", "items").alias("items"))


@query("SELECT conv_id AS record_id, string_agg(role, '>' ORDER BY turn) AS items FROM conversations GROUP BY conv_id")
def coll_s3(spark, d):
    return R.conversation_roles(spark, d).select("record_id", F.concat_ws(">", "items").alias("items"))


_UNITS = {
    "t1": ("t1", "item"), "t2": ("t2", "item"), "t3": ("t3", "item"), "t4": ("t4", "item"), "s1": ("s1", "item"), "g1": ("g1", "lu, lv"), "g2": ("g2", "lu, lv"),
    "g3": ("(SELECT * FROM g3 WHERE v IS NOT NULL)", "lu, lv"), "g4": ("g4", "lu, lv"),
    "s2": ("(SELECT doc_id AS record_id, unnest(regexp_extract_all(lower(text), '[a-z]+')) AS item FROM documents)", "item"),
    "s3": ("(SELECT conv_id AS record_id, role AS item FROM conversations)", "item"),
}


def _shape_sql(name: str, source: str, labels: str) -> str:
    return f"SELECT '{name}' AS collection, count(*) AS n_records, max(n) AS max_size, round(avg(n), 6) AS avg_size, (SELECT count(DISTINCT l) FROM (SELECT unnest([{labels}]) AS l FROM {source})) AS n_labels FROM (SELECT count(*) AS n FROM {source} GROUP BY record_id)"


@query(sql_with(", g4 AS (" + ORACLES["coll_g4_edges"] + ") " + " UNION ALL ".join(_shape_sql(n, *x) for n, x in _UNITS.items()), "t1", "t2", "t3", "t4", "s1", "g1", "g2", "g3"))
def coll_characteristics(spark, d):
    """As in the data-set tables, all eleven collections: records with a unit, largest and mean size, labels."""
    words = R.document_sentences(spark, d).select("record_id", F.explode("items").alias("item"))
    long = {
        "t1": R.order_items(spark, d, "p_type"), "t2": R.order_items(spark, d, "p_brand"), "t3": R.customer_brands(spark, d), "t4": R.document_words(spark, d),
        "s1": R.user_day_events(spark, d).select("record_id", F.explode("items").alias("item")), "g1": R.order_part_edges(spark, d), "g2": R.customer_brand_edges(spark, d),
        "g3": R.user_day_edges(spark, d), "g4": R.page_tag_edges(spark, d), "s2": words, "s3": R.conversation_roles(spark, d).select("record_id", F.explode("items").alias("item")),
    }
    return reduce(DataFrame.unionByName, (R.shape_of(units, _UNITS[n][1].split(", "), n) for n, units in long.items()))


# --- supports, candidates, exact mining


@query(sql_with("SELECT key, size, s FROM sup1", "sup1"))
def sup_t1_all_sizes(spark, d):
    return t1_supports(spark, d)


@query(sql_with("SELECT key, 2 AS size, s FROM sup2", "sup2"))
def sup_t2_pairs(spark, d):
    fam = Itemsets()
    return fam.count(t2(spark, d), fam.grow(fam.singles(BRANDS), None))


@query(ORACLES["sup_t2_pairs"])
def sup_t2_pairs_bitmap(spark, d):
    fam = Itemsets()
    return fam.count(t2(spark, d), fam.grow(fam.singles(BRANDS), None), "bitmap")


@query(sql_with("SELECT a.item || ',' || b.item || ',' || c.item AS key, 3 AS size, count(*) AS s FROM t3 a JOIN t3 b ON a.record_id = b.record_id AND a.item < b.item JOIN t3 c ON a.record_id = c.record_id AND b.item < c.item GROUP BY ALL HAVING count(*) >= 750", "t3"))
def sup_t3_triples(spark, d):
    fam = Itemsets()
    two = fam.grow(fam.singles(BRANDS), None)
    return fam.count(R.packed(R.customer_brands(spark, d)), fam.grow(two, None)).where("s >= 750")


_SEQ = "SELECT key, size, count(DISTINCT record_id) AS s FROM (SELECT record_id, item AS key, 1 AS size FROM s1 UNION ALL SELECT a.record_id, a.item || '>' || b.item, 2 FROM s1 a JOIN s1 b ON a.record_id = b.record_id AND a.pos {0} b.pos UNION ALL SELECT a.record_id, a.item || '>' || b.item || '>' || c.item, 3 FROM s1 a JOIN s1 b ON a.record_id = b.record_id AND a.pos {0} b.pos JOIN s1 c ON b.record_id = c.record_id AND b.pos {0} c.pos) GROUP BY ALL"


def _s1_supports(spark, d, fam):
    one = fam.singles(EVENTS)
    two = [a + b for a in one for b in one]
    return fam.count(R.user_day_events(spark, d), one + two + [a + b for a in two for b in one]).where("s > 0")


@query(sql_with(_SEQ.format("<"), "s1"))
def sup_s1_len1_3(spark, d):
    return _s1_supports(spark, d, Sequences())


@query(sql_with(_SEQ.format("+ 1 ="), "s1"))
def sup_s1_contiguous(spark, d):
    return _s1_supports(spark, d, Sequences(contiguous=True))


def _g1(spark, d, level, **options):
    fam = Graphs(**options)
    rec = R.packed_graphs(R.order_part_edges(spark, d))
    cand = one = fam.singles(TYPES)
    for _ in range(level - 1):
        cand = fam.grow(cand, one)
    return fam, rec, cand


@query(sql_with("SELECT least(lu, lv) || '-' || greatest(lu, lv) || ':0.1' AS key, 1 AS size, count(DISTINCT record_id) AS s FROM g1 GROUP BY ALL", "g1"))
def sup_g1_edge(spark, d):
    fam, rec, cand = _g1(spark, d, 1)
    return fam.count(rec, cand)


_PATH2 = "SELECT la AS a, lm AS m, lb AS b, count(DISTINCT record_id) AS s FROM (SELECT x.record_id, least(x.lv, y.lv) AS la, x.lu AS lm, greatest(x.lv, y.lv) AS lb FROM g1s x JOIN g1s y ON x.record_id = y.record_id AND x.u = y.u {0}) GROUP BY ALL"


def _paths(spark, d, **options):
    fam, rec, cand = _g1(spark, d, 2, **options)
    names = []
    for p in cand:
        (labels, edges) = p
        mid = max(range(3), key=lambda v: sum(v in e for e in edges))
        a, b = sorted(labels[v] for v in range(3) if v != mid)
        names.append((fam.key(p), a, labels[mid], b))
    return fam.count(rec, cand).join(F.broadcast(spark.createDataFrame(names, "key string, a string, m string, b string")), "key").select("a", "m", "b", "s")


@query(sql_with(_PATH2.format("AND x.v < y.v"), "g1s"))
def sup_g1_path2(spark, d):
    return _paths(spark, d)


@query(sql_with(_PATH2.format(""), "g1s"))
def sup_g1_homomorphic(spark, d):
    return _paths(spark, d, injective=False)


@query(sql_with("SELECT list_sort([x.lu, x.lv, y.lv])[1] AS a, list_sort([x.lu, x.lv, y.lv])[2] AS b, list_sort([x.lu, x.lv, y.lv])[3] AS c, count(DISTINCT x.record_id) AS s FROM g1 x JOIN g1 y ON x.record_id = y.record_id AND x.v = y.u JOIN g1 z ON z.record_id = x.record_id AND z.u = x.u AND z.v = y.v GROUP BY ALL", "g1"))
def sup_g1_triangle(spark, d):
    fam = Graphs()
    tri = sorted({fam.canonical((a, b, c), ((0, 1), (0, 2), (1, 2))) for a in TYPES for b in TYPES for c in TYPES})
    s = fam.count(R.packed_graphs(R.order_part_edges(spark, d)), tri).where("s > 0")
    at = F.split(F.substring_index("key", ":", 1), "-")
    return s.select(at[0].alias("a"), at[1].alias("b"), at[2].alias("c"), "s")


def _shape_parts(family, records, form, n):
    """Supports of all patterns of one form, its labels as columns."""
    s = family.shapes(records, {form})
    at = F.split("shape", r"\|")
    return s.select(*[at[k + 1].alias("abcd"[k]) for k in range(n)], "s")


_WALK3 = "SELECT least(x.lv || '|' || x.lu || '|' || y.lu || '|' || z.lv, z.lv || '|' || y.lu || '|' || x.lu || '|' || x.lv) AS k, x.record_id FROM g1s e JOIN g1s x ON x.record_id = e.record_id AND x.u = e.u AND x.v <> e.v JOIN g1s z ON z.record_id = e.record_id AND z.u = e.v AND z.v <> e.u AND z.v <> x.v JOIN g1s y ON y.record_id = e.record_id AND y.u = e.v AND y.v = e.u"


@query(sql_with(f"SELECT split_part(k, '|', 1) AS a, split_part(k, '|', 2) AS b, split_part(k, '|', 3) AS c, split_part(k, '|', 4) AS d, count(DISTINCT record_id) AS s FROM ({_WALK3}) GROUP BY k", "g1s"))
def sup_g1_path3(spark, d):
    """Paths of three edges."""
    return _shape_parts(Graphs(), _g1_records(spark, d), "Q", 4)


@query(sql_with("SELECT x.lu AS a, l[1] AS b, l[2] AS c, l[3] AS d, count(DISTINCT record_id) AS s FROM (SELECT x.record_id, x.lu, list_sort([x.lv, y.lv, z.lv]) AS l FROM g1s x JOIN g1s y ON x.record_id = y.record_id AND x.u = y.u AND x.v < y.v JOIN g1s z ON x.record_id = z.record_id AND x.u = z.u AND y.v < z.v) x GROUP BY ALL", "g1s"))
def sup_g1_star3(spark, d):
    """Stars of three edges, the middle first."""
    return _shape_parts(Graphs(), _g1_records(spark, d), "S", 4)


@query(sql_with("SELECT x.lu AS a, least(x.lv, y.lv) AS b, greatest(x.lv, y.lv) AS c, count(DISTINCT x.record_id) AS s FROM (SELECT record_id, lu, lv FROM g2 UNION ALL SELECT record_id, lv, lu FROM g2) x JOIN (SELECT record_id, lu, lv FROM g2 UNION ALL SELECT record_id, lv, lu FROM g2) y ON x.record_id = y.record_id AND x.lu = y.lu AND x.lv < y.lv GROUP BY ALL", "g2"))
def sup_g2_path2(spark, d):
    """Paths of two edges on the graphs of unique labels, the middle first."""
    edges = R.customer_brand_edges(spark, d).select("record_id", F.col("lu").alias("u"), F.col("lv").alias("v"), "lu", "lv")
    return _shape_parts(Graphs(), R.packed_graphs(edges), "P", 3)


@query(sql_with("SELECT x.lu AS a, x.lv AS b, y.lv AS c, count(DISTINCT x.record_id) AS s FROM g3 x JOIN g3 y ON x.record_id = y.record_id AND x.v = y.u WHERE x.v IS NOT NULL AND y.v IS NOT NULL GROUP BY ALL", "g3"))
def sup_g3_directed_path2(spark, d):
    """Directed graphs: one step after another, by the generic matcher."""
    fam, rec = Graphs(directed=True), R.packed_graphs(R.user_day_edges(spark, d), directed=True)
    one = fam.singles(EVENTS)
    lines = {}
    for p in fam.grow(one, one):
        labels, ((a, b), (c, e)) = p
        if len(labels) == 3 and (b == c or e == a):
            first, mid, last = (a, b, e) if b == c else (c, e, b)
            lines[fam.key(p)] = (p, labels[first], labels[mid], labels[last])
    names = spark.createDataFrame([(k, *x[1:]) for k, x in lines.items()], "key string, a string, b string, c string")
    return fam.count(rec, [x[0] for x in lines.values()]).where("s > 0").join(names, "key").select("a", "b", "c", "s")


@query(sql_with("SELECT least(lu, lv) AS a, greatest(lu, lv) AS b, CASE WHEN date_diff('microsecond', t1, t2) <= 7200000000 THEN 'fast' ELSE 'slow' END AS el, count(DISTINCT record_id) AS s FROM (SELECT g3.*, x.ts AS t1, y.ts AS t2 FROM g3 JOIN events x ON x.event_id = u JOIN events y ON y.event_id = v) GROUP BY ALL", "g3"))
def sup_g3_labelled_edge(spark, d):
    """Edge labels: steps of up to two hours are fast, others slow."""
    fam = Graphs(edge_labels=["fast", "slow"])
    s = fam.count(R.packed_graphs(R.user_day_edges(spark, d, 7200)), fam.singles(EVENTS)).where("s > 0")
    labels = F.split(F.substring_index("key", ":", 1), "-")
    return s.select(labels[0].alias("a"), labels[1].alias("b"), F.substring_index("key", "/", -1).alias("el"), "s")


@query("WITH t AS (SELECT DISTINCT p_brand AS x FROM part) SELECT a.x || '-' || b.x || ':0.1' AS key FROM t a JOIN t b ON a.x <= b.x")
def cand_g1_brand_size1(spark, d):
    fam = Graphs()
    return spark.createDataFrame([(fam.key(p),) for p in fam.singles(R.labels(spark, d, "part", "p_brand"))], "key string")


@query(sql_with(", w AS (SELECT item FROM t4 GROUP BY item HAVING count(*) >= 0.2 * (SELECT count(DISTINCT record_id) FROM t4)) SELECT a.item || ',' || b.item AS key FROM w a JOIN w b ON a.item < b.item", "t4"))
def cand_t4_growth(spark, d):
    """Growth by joins, for levels too large for the driver: pairs of the words that a fifth of the documents hold."""
    words = R.document_words(spark, d)
    n = words.select("record_id").distinct().count()
    level = words.groupBy("item").agg(F.count(F.lit(1)).alias("s")).where(F.col("s") >= 0.2 * n).select(F.array("item").alias("items"))
    return Itemsets.grow_frame(level).select(F.concat_ws(",", "items").alias("key"))


@query(sql_with(f", f AS (SELECT key FROM ({_SEQ.format('<')}) WHERE size = 2 AND s >= 0.05 * (SELECT count(DISTINCT record_id) FROM s1)) SELECT a.key || '>' || split_part(b.key, '>', 2) AS key FROM f a JOIN f b ON split_part(a.key, '>', 2) = split_part(b.key, '>', 1) WHERE split_part(a.key, '>', 1) || '>' || split_part(b.key, '>', 2) IN (SELECT key FROM f)", "s1"))
def cand_s1_growth_joins(spark, d):
    two = _s1_supports(spark, d, Sequences()).where("size = 2")
    n = R.user_day_events(spark, d).count()
    return Sequences().grow_frame(two.where(F.col("s") >= 0.05 * n).select(F.split("key", ">").alias("items"))).select(F.concat_ws(">", "items").alias("key"))


@query(sql_with("SELECT lu || '-' || lv AS key, count(*) AS s FROM g2 GROUP BY ALL", "g2"))
def sup_g2_edge_sets(spark, d):
    """Unique labels: containment is that of edge sets, so the itemset counter serves."""
    tokens = R.packed(R.customer_brand_edges(spark, d).select("record_id", F.concat_ws("-", "lu", "lv").alias("item")))
    fam = Itemsets()
    return fam.count(tokens, fam.singles([f"{a}-{b}" for i, a in enumerate(BRANDS) for b in BRANDS[i + 1 :]])).where("s > 0").select("key", "s")


@query(sql_with("SELECT lu, lv, count(DISTINCT record_id) AS s FROM g3 WHERE v IS NOT NULL GROUP BY ALL", "g3"))
def sup_g3_directed_edge(spark, d):
    return R.user_day_edges(spark, d).groupBy("lu", "lv").agg(F.countDistinct("record_id").alias("s"))


@query("WITH t AS (SELECT DISTINCT p_type AS x FROM part) SELECT a.x || '-' || b.x || ':0.1' AS key FROM t a JOIN t b ON a.x <= b.x")
def cand_g1_size1(spark, d):
    fam = Graphs()
    return spark.createDataFrame([(fam.key(p),) for p in fam.singles(R.labels(spark, d, "part", "p_type"))], "key string")


@query("WITH t AS (SELECT DISTINCT p_type AS x FROM part) SELECT a.x || ',' || b.x || ',' || c.x AS key FROM t a JOIN t b ON a.x < b.x JOIN t c ON b.x < c.x")
def cand_t1_growth(spark, d):
    fam = Itemsets()
    return spark.createDataFrame([(fam.key(p),) for p in fam.grow(fam.grow(fam.singles(R.labels(spark, d, "part", "p_type")), None), None)], "key string")


@query("WITH t AS (SELECT DISTINCT event_type AS x FROM events) SELECT a.x || '>' || b.x || '>' || c.x AS key FROM t a, t b, t c")
def cand_s1_growth(spark, d):
    fam = Sequences()
    return spark.createDataFrame([(fam.key(p),) for p in fam.grow(fam.grow(fam.singles(R.labels(spark, d, "events", "event_type")), None), None)], "key string")


@query(sql_with("SELECT x.key FROM sup1 x WHERE x.size = 3 AND (SELECT count(*) FROM sup1 y WHERE y.size = 2 AND y.s >= 3600 AND y.key IN (split_part(x.key, ',', 1) || ',' || split_part(x.key, ',', 2), split_part(x.key, ',', 1) || ',' || split_part(x.key, ',', 3), split_part(x.key, ',', 2) || ',' || split_part(x.key, ',', 3))) = 3", "sup1"))
def closure_filter(spark, d):
    s = t1_supports(spark, d, 2).where("size = 2 AND s >= 3600").collect()
    fam = Itemsets()
    return spark.createDataFrame([(fam.key(p),) for p in fam.grow([tuple(r["key"].split(",")) for r in s], None)], "key string")


@query(sql_with("SELECT g.size::INT AS size, coalesce(max(s), 0) AS s FROM (SELECT unnest([1, 2, 3, 4]) AS size) g LEFT JOIN (SELECT size, s FROM sup1) q ON g.size = q.size GROUP BY g.size", "sup1"))
def zeta_t1(spark, d):
    return I.zeta(t1_supports(spark, d), 4)


@query(sql_with(f"SELECT size, max(s) AS s FROM ({_SEQ.format('<')}) GROUP BY size", "s1"))
def zeta_s1(spark, d):
    return I.zeta(_s1_supports(spark, d, Sequences()), 3)


def _mined(spark, rows):
    return spark.createDataFrame(rows, miner.SUPPORT)


@query(sql_with("SELECT key, size, s FROM sup1 WHERE s >= 0.1 * (SELECT count(DISTINCT record_id) FROM t1)", "sup1"))
def exact_mine_t1(spark, d):
    rec = once(t1(spark, d))
    return _mined(spark, miner.mine_exact(rec, Itemsets(), TYPES, 0.1 * total(rec), 5)[1])


@query(sql_with("SELECT item AS key, 1 AS size, count(*) AS s FROM t2 GROUP BY item HAVING count(*) >= 0.025 * (SELECT count(DISTINCT record_id) FROM t2) UNION ALL SELECT key, 2, s FROM pairs2 WHERE s >= 0.025 * (SELECT count(DISTINCT record_id) FROM t2)", "pairs2"))
def exact_mine_t2(spark, d):
    rec = once(t2(spark, d))
    return _mined(spark, miner.mine_exact(rec, Itemsets(), BRANDS, 0.025 * total(rec), 4)[1])


@query(sql_with(f"SELECT key, size, s FROM ({_SEQ.format('<')}) WHERE s >= 0.02 * (SELECT count(DISTINCT record_id) FROM s1)", "s1"))
def exact_mine_s1(spark, d):
    rec = once(R.user_day_events(spark, d))
    return _mined(spark, miner.mine_exact(rec, Sequences(), EVENTS, 0.02 * total(rec), 4)[1])


@query(sql_with("SELECT least(lu, lv) || '-' || greatest(lu, lv) || ':0.1' AS key, 1 AS size, count(DISTINCT record_id) AS s FROM g1 GROUP BY ALL HAVING count(DISTINCT record_id) >= 0.06 * (SELECT count(DISTINCT record_id) FROM g1v)", "g1"))
def exact_mine_g1(spark, d):
    return _mined(spark, miner.mine_exact(once(_g1_records(spark, d)), Graphs(), TYPES, 0.06 * _g1_n(spark, d), 3)[1])


@query(sql_with("SELECT key, size, s FROM sup1 ORDER BY s DESC, key LIMIT 20", "sup1"))
def topk_exact_t1(spark, d):
    return t1_supports(spark, d).orderBy(F.desc("s"), "key").limit(20)


@query(sql_with(f"SELECT key, size, s FROM ({_SEQ.format('<')}) ORDER BY s DESC, key LIMIT 20", "s1"))
def topk_exact_s1(spark, d):
    return _s1_supports(spark, d, Sequences()).orderBy(F.desc("s"), "key").limit(20)


@query(sql_with("SELECT least(lu, lv) || '-' || greatest(lu, lv) || ':0.1' AS key, 1 AS size, count(DISTINCT record_id) AS s FROM g1 GROUP BY ALL ORDER BY s DESC, key LIMIT 20", "g1"))
def topk_exact_g1(spark, d):
    fam, rec, cand = _g1(spark, d, 1)
    return fam.count(rec, cand).orderBy(F.desc("s"), "key").limit(20)


# --- noise and phase 1, with pinned noise


def _t2_pairs(spark, d):
    return sup_t2_pairs(spark, d)


@query("SELECT p_brand AS key, count(*) AS s, round(count(*) + " + LAP("'7|lap|' || p_brand", "3.0") + ", 6) AS ns FROM part GROUP BY p_brand")
def laplace_supports(spark, d):
    s = R.load(spark, d, "part").groupBy(F.col("p_brand").alias("key")).agg(F.count(F.lit(1)).alias("s"))
    return s.withColumn("ns", F.round(F.col("s") + noise.laplace(noise.key_of(7, "lap", F.col("key")), 3.0), 6))


@query(sql_with("SELECT key, s FROM sup2 ORDER BY s * 0.05 + " + GUM("'3|pick|' || key") + " DESC, key LIMIT 1", "sup2"))
def exp_pick_one(spark, d):
    return I.exp_pick(_t2_pairs(spark, d), "s", 0.1, 1, 3, "pick").select("key", "s")


@query(sql_with("SELECT key, s FROM sup2 ORDER BY s * 0.05 + " + GUM("'3|pick|' || key") + " DESC, key LIMIT 25", "sup2"))
def gumbel_topn(spark, d):
    return I.exp_pick(_t2_pairs(spark, d), "s", 0.1, 1, 3, "pick", 25).select("key", "s")


def _bisect_sql(scale: str, key: str = "'42|bis|' || step", tail: str = "SELECT n - low AS released FROM b, c WHERE low > high") -> str:
    ranked = "ranked AS (SELECT s, row_number() OVER (ORDER BY s, key) - 1 AS r FROM sup2), c AS (SELECT count(*) AS n FROM sup2)"
    value = f"(SELECT s FROM ranked WHERE r = (low + high) // 2) + {LAP(key, scale)}"
    step = f"SELECT step + 1, CASE WHEN {value} >= 400 THEN low ELSE (low + high) // 2 + 1 END, CASE WHEN {value} >= 400 THEN (low + high) // 2 - 1 ELSE high END FROM b WHERE low <= high"
    return sql_with(f", {ranked}, b(step, low, high) AS (SELECT 0, 0::BIGINT, n - 1 FROM c UNION ALL {step}) {tail}", "sup2", recursive=True)


@query(_bisect_sql("9 / 0.05"))
def bisect_t2(spark, d):
    n, _ = I.noisy_count_above(I.histogram(_t2_pairs(spark, d)), 400, 0.05, "42|bis")
    return spark.createDataFrame([(n,)], "released long")


@query(_bisect_sql("9 / 0.5"))
def bisect_printed(spark, d):
    n, _ = I.noisy_count_above(I.histogram(_t2_pairs(spark, d)), 400, 0.5, "42|bis", probes="printed", tie="printed")
    return spark.createDataFrame([(n,)], "released long")


_ZETA = "z AS (SELECT s, row_number() OVER (ORDER BY s) - 1 AS r FROM (SELECT coalesce(max(s), 0) AS s FROM (SELECT unnest(range(1, 7)) AS size) g LEFT JOIN sup1 USING (size) GROUP BY g.size))"
_CAP_STEP = "(SELECT s FROM z WHERE r = (low + high) // 2) + " + LAP("'1|cap|' || step", "3 / eps") + " >= 1474.3"


@query(sql_with(f", {_ZETA}, b(eps, step, low, high) AS (SELECT eps, 0, 0::BIGINT, 5::BIGINT FROM (VALUES (0.02::DOUBLE), (0.1), (1.0)) e(eps) UNION ALL SELECT eps, step + 1, CASE WHEN {_CAP_STEP} THEN low ELSE (low + high) // 2 + 1 END, CASE WHEN {_CAP_STEP} THEN (low + high) // 2 - 1 ELSE high END FROM b WHERE low <= high) SELECT eps, (6 - low)::INT AS size_cap FROM b WHERE low > high", "sup1", recursive=True))
def size_cap_t1(spark, d):
    """Through the stored table: zeta is counted once and read."""
    path = new_dir(spark, "zeta")
    I.store_zeta(t1_supports(spark, d), 6, path)
    z = I.stored_zeta(spark, path)
    return spark.createDataFrame([(float(e), I.estimate_size_cap(z, 1474.3, e, 1)) for e in (0.02, 0.1, 1.0)], "eps double, size_cap int")


@query(sql_with("SELECT key, s FROM (SELECT *, s * 0.7 * 2.0 / 40 + CASE WHEN 350 - s >= 0 THEN ln(0.5) - (350 - s) * 0.3 * 2.0 / 40 ELSE ln(1 - 0.5 * exp((350 - s) * 0.3 * 2.0 / 40)) END + " + GUM("'5|sel|' || key") + " AS w FROM sup2) ORDER BY w DESC, key LIMIT 20", "sup2"))
def select_marginal_t2(spark, d):
    return I.select_marginal(_t2_pairs(spark, d), 20, 350, 2.0, 0.3, 5).select("key", "s")


@query()
def select_printed_t1(spark, d):
    picks, empty = I.select_printed(t1_supports(spark, d, 2).where("size = 2"), 2, 1400, 1.0, 0.3, 5)
    return picks.withColumn("empty_rounds", F.lit(empty))


@query(sql_with("SELECT key, s FROM sup2 ORDER BY s * 2.0 / 40 + " + GUM("'5|plain|' || key") + " DESC, key LIMIT 20", "sup2"))
def select_plain_t2(spark, d):
    return I.select_plain(_t2_pairs(spark, d), 20, 2.0, 5).select("key", "s")


@query(sql_with("SELECT key, round(ns, 6) AS ns FROM (SELECT key, s + " + LAP("'9|naive1|' || key", "6 / 0.25") + " AS ns FROM sup1 WHERE size = 1) WHERE ns >= 7000", "sup1"))
def naive_level1_t1(spark, d):
    return miner.mine_naive(t1(spark, d), Itemsets(), TYPES, 7000, 0.25, 1, 9).select("key", F.round("ns", 6).alias("ns"))


@query(sql_with("SELECT key, round(ns, 6) AS ns FROM (SELECT key, s + " + LAP("'9|naive1|' || key", "5 / 0.25") + " AS ns FROM (SELECT item AS key, count(DISTINCT record_id) AS s FROM s1 GROUP BY item)) WHERE ns >= 1000", "s1"))
def naive_level1_s1(spark, d):
    return miner.mine_naive(R.user_day_events(spark, d), Sequences(), EVENTS, 1000, 0.25, 1, 9).select("key", F.round("ns", 6).alias("ns"))


@query(sql_with("SELECT key, round(ns, 6) AS ns FROM (SELECT key, s + " + LAP("'9|naive1|' || key", "21 / 0.25") + " AS ns FROM (SELECT least(lu, lv) || '-' || greatest(lu, lv) || ':0.1' AS key, count(DISTINCT record_id) AS s FROM g1 GROUP BY ALL)) WHERE ns >= 900", "g1"))
def naive_level1_g1(spark, d):
    return miner.mine_naive(R.packed_graphs(R.order_part_edges(spark, d)), Graphs(), TYPES, 900, 0.25, 1, 9).select("key", F.round("ns", 6).alias("ns"))


@query(sql_with("SELECT count(*) AS n FROM sup2 WHERE s + " + LAP("'4|cnt|' || key", "300 / 5.0") + " >= 400", "sup2"))
def count_naive(spark, d):
    return I.noisy_count_naive(_t2_pairs(spark, d), 400, 5.0, 4)


@query(sql_with("SELECT round((SELECT min(s) FROM (SELECT s FROM sup2 ORDER BY s DESC, key LIMIT 50)) + " + LAP("'2|topk'", "1 / 0.05") + ", 6) AS theta", "sup2"))
def topk_threshold(spark, d):
    return spark.createDataFrame([(round(I.topk_threshold(_t2_pairs(spark, d), 50, 0.05, 2), 6),)], "theta double")


# --- phase 2


def _t1_frequent(spark, d, rho=0.1):
    rec = once(t1(spark, d))
    found, rows = miner.mine_exact(rec, Itemsets(), TYPES, rho * total(rec), 5)
    return rec, L.Lattice(found, Itemsets()), _mined(spark, rows)


_FREQ = "f AS (SELECT key, size, s FROM sup1 WHERE s >= 0.1 * (SELECT count(DISTINCT record_id) FROM t1))"
_SUB = "list_has_all(string_split({0}.key, ','), string_split({1}.key, ','))"


@query(sql_with(f", {_FREQ} SELECT a.key AS parent, b.key AS child FROM f a JOIN f b ON a.size = b.size + 1 AND {_SUB.format('a', 'b')}", "sup1"))
def lattice_t1(spark, d):
    return spark.createDataFrame(_t1_frequent(spark, d)[1].edges, "parent string, child string")


@query(sql_with(f", {_FREQ} SELECT a.key AS anc, b.key AS dsc, (a.size - b.size)::INT AS gap FROM f a JOIN f b ON {_SUB.format('a', 'b')}", "sup1"))
def reach_t1(spark, d):
    return release.reach_frame(spark, _t1_frequent(spark, d)[1])


@query(sql_with(f", {_FREQ} SELECT a.key AS root FROM f a WHERE NOT EXISTS (SELECT 1 FROM f b WHERE b.size > a.size AND {_SUB.format('b', 'a')})", "sup1"))
def roots_t1(spark, d):
    return spark.createDataFrame([(r,) for r in _t1_frequent(spark, d)[1].roots], "root string")


@query(sql_with(f", f AS (SELECT key, size, string_split(key, '>') AS k FROM ({_SEQ.format('<')}) WHERE s >= 0.02 * (SELECT count(DISTINCT record_id) FROM s1)), c AS (SELECT DISTINCT key AS parent, array_to_string(list_concat(k[:i - 1], k[i + 1:]), '>') AS child FROM f, unnest(range(1, 4)) AS u(i) WHERE size > 1 AND i <= size) SELECT parent, child FROM c WHERE child IN (SELECT key FROM f)", "s1"))
def lattice_s1(spark, d):
    rec = once(R.user_day_events(spark, d))
    found, _ = miner.mine_exact(rec, Sequences(), EVENTS, 0.02 * total(rec), 3)
    return spark.createDataFrame(L.Lattice(found, Sequences()).edges, "parent string, child string")


_CHAIN = [["ECONOMY,LARGE,MEDIUM", "ECONOMY,LARGE", "ECONOMY"], ["PROMO,SMALL,STANDARD", "PROMO,SMALL"]]
_CHAIN_SQL = "cover(chain_id, pos, key) AS (VALUES " + ", ".join(f"({c}, {p}, '{k}')" for c, ch in enumerate(_CHAIN) for p, k in enumerate(ch, 1)) + ")"


@query(sql_with(f", {_CHAIN_SQL}, deep AS (SELECT chain_id, record_id, min(pos) AS pos FROM (SELECT c.chain_id, c.pos, t.record_id FROM cover c JOIN t1 t ON list_contains(string_split(c.key, ','), t.item) GROUP BY c.chain_id, c.pos, c.key, t.record_id HAVING count(*) = len(string_split(c.key, ','))) GROUP BY ALL) SELECT chain_id, pos, count(*) AS delta FROM deep GROUP BY ALL", "t1"))
def chain_cells_scan(spark, d):
    """Partition of the records by their deepest pattern on a chain, from the definition: a scan, kept as a check of the next one."""
    cover = release.cover_frame(spark, _CHAIN).withColumn("items", F.split("key", ","))
    hit = t1(spark, d).withColumnRenamed("items", "r").join(F.broadcast(cover), F.size(F.array_except("items", "r")) == 0)
    return hit.groupBy("chain_id", "record_id").agg(F.min("pos").alias("pos")).groupBy("chain_id", "pos").agg(F.count(F.lit(1)).alias("delta"))


@query(ORACLES["chain_cells_scan"])
def chain_cells_from_support(spark, d):
    return release.chain_cells(t1_supports(spark, d), release.cover_frame(spark, _CHAIN)).select("chain_id", "pos", "delta")


@query(sql_with(f", {_CHAIN_SQL} SELECT chain_id, key, round(2.0 * 4 / 0.01 * pos, 6) AS var FROM cover", "t1"))
def cover_variance(spark, d):
    return release.chain_supports(t1_supports(spark, d), release.cover_frame(spark, _CHAIN), 0.1, 2).select("chain_id", "key", F.round("var", 6).alias("var"))


@query(sql_with(f", {_CHAIN_SQL}, x AS (SELECT chain_id, pos, key, s - lag(s, 1, 0) OVER (PARTITION BY chain_id ORDER BY pos) + {LAP(chr(39) + '0|chain|' + chr(39) + ' || chain_id || ' + chr(39) + '|' + chr(39) + ' || key', '2 / 0.1')} AS x FROM cover JOIN sup1 USING (key)) SELECT chain_id, key, round(sum(x) OVER (PARTITION BY chain_id ORDER BY pos), 6) AS ns FROM x", "sup1"))
def chain_release_pinned(spark, d):
    return release.chain_supports(t1_supports(spark, d), release.cover_frame(spark, _CHAIN), 0.1, 2).select("chain_id", "key", F.round("ns", 6).alias("ns"))


@query(sql_with("SELECT key, round(s + " + LAP("'0|direct|' || key", "41 / 0.1") + ", 6) AS ns, round(2.0 * 41 * 41 / 0.01, 6) AS var FROM sup1", "sup1"))
def direct_release(spark, d):
    return release.direct_supports(t1_supports(spark, d), 0.1, 41).select("key", F.round("ns", 6).alias("ns"), F.round("var", 6).alias("var"))


def _release(cover):
    def run(spark, d):
        _, lat, sup = _t1_frequent(spark, d)
        return release.release_supports(sup, lat, 0.4, cover, [0], True).select("key", F.round("ns", 6).alias("ns"), F.round("var", 6).alias("var"))

    return run


_TREE_SQL = (
    f", {_FREQ}, reach AS (SELECT a.key AS anc, b.key AS dsc, a.size - b.size AS gap FROM f a JOIN f b ON {_SUB.format('a', 'b')})"
    ", roots AS (SELECT key AS root FROM f WHERE key NOT IN (SELECT dsc FROM reach WHERE gap > 0)), tree AS (SELECT root, dsc AS key FROM roots JOIN reach ON anc = root)"
    ", up AS (SELECT t.root, t.key, r.anc, r.gap FROM tree t JOIN reach r ON r.dsc = t.key JOIN tree w ON w.root = t.root AND w.key = r.anc)"
    ", cells AS (SELECT root, up.key, sum(CASE WHEN gap % 2 = 0 THEN s ELSE -s END) AS cell FROM up JOIN f ON f.key = up.anc GROUP BY root, up.key)"
    ", noisy AS (SELECT root, key, cell + " + LAP("'0|tree|' || root || '|' || key", "(SELECT count(*) FROM roots) / 0.4") + " AS x FROM cells)"
    ", each AS (SELECT up.root, up.key, sum(x) AS ns, 2.0 * power((SELECT count(*) FROM roots) / 0.4, 2) * count(*) AS var FROM up JOIN noisy n ON n.root = up.root AND n.key = up.anc GROUP BY up.root, up.key)"
)
query(None, "auto_release")(_release("auto"))
query(None, "min_release")(_release("min"))
query(None, "min_extend_release")(_release("min_extend"))
query(sql_with(_TREE_SQL + " SELECT key, round(sum(ns / var) / sum(1 / var), 6) AS ns, round(1 / sum(1 / var), 6) AS var FROM each GROUP BY key", "sup1"), "tree_release")(_release("tree"))


@query(sql_with(_TREE_SQL + " SELECT 'tree' AS cover, round(sum(v), 6) AS units FROM (SELECT power((SELECT count(*) FROM roots), 2) / sum(1.0 / n) AS v FROM (SELECT root, key, count(*) AS n FROM up GROUP BY root, key) GROUP BY key) UNION ALL SELECT 'direct', round(power(count(*), 3), 6) FROM f", "sup1"))
def variance_tree_direct_t1(spark, d):
    """Closed-form total variance in units of 2 / eps squared, of trees and of direct perturbation."""
    lat = _t1_frequent(spark, d)[1]
    return spark.createDataFrame([("tree", round(L.tree_units(lat), 6)), ("direct", round(L.direct_units(lat), 6))], "cover string, units double")


_TWICE = [["ECONOMY,LARGE,MEDIUM", "ECONOMY,LARGE", "ECONOMY"], ["ECONOMY,LARGE,PROMO", "ECONOMY,LARGE"], ["PROMO,SMALL,STANDARD", "PROMO,SMALL", "PROMO"], ["LARGE,PROMO", "PROMO"]]
_TWICE_SQL = "cover(chain_id, pos, key) AS (VALUES " + ", ".join(f"({c}, {p}, '{k}')" for c, ch in enumerate(_TWICE) for p, k in enumerate(ch, 1)) + ")"


@query(sql_with(f", {_TWICE_SQL}, x AS (SELECT chain_id, pos, key, s - lag(s, 1, 0) OVER (PARTITION BY chain_id ORDER BY pos) + {LAP(chr(39) + '0|chain|' + chr(39) + ' || chain_id || ' + chr(39) + '|' + chr(39) + ' || key', '4 / 0.1')} AS x FROM cover JOIN sup1 USING (key)), y AS (SELECT key, sum(x) OVER (PARTITION BY chain_id ORDER BY pos) AS ns, 2.0 * 16 / 0.01 * pos AS var FROM x) SELECT key, round(sum(ns / var) / sum(1 / var), 6) AS ns, round(1 / sum(1 / var), 6) AS var FROM y GROUP BY key", "sup1"))
def combine_release(spark, d):
    """Patterns on several chains: their noisy supports merged by inverse variance."""
    out = release.combine(release.chain_supports(t1_supports(spark, d), release.cover_frame(spark, _TWICE), 0.1, 4))
    return out.select("key", F.round("ns", 6).alias("ns"), F.round("var", 6).alias("var"))


@query(sql_with(f", {_FREQ}, roots AS (SELECT a.key AS root FROM f a WHERE NOT EXISTS (SELECT 1 FROM f b WHERE b.size > a.size AND {_SUB.format('b', 'a')})), tree AS (SELECT root, key, size FROM roots JOIN f ON list_has_all(string_split(root, ','), string_split(key, ','))), hit AS (SELECT t.record_id, root, max_by(key, size) AS key FROM (SELECT r.record_id, x.root, x.key, x.size FROM tree x JOIN t1 r ON list_contains(string_split(x.key, ','), r.item) GROUP BY ALL HAVING count(*) = x.size) t GROUP BY ALL) SELECT root, key, count(h.record_id) AS cell FROM tree LEFT JOIN hit h USING (root, key) GROUP BY ALL", "sup1"))
def tree_cells_mobius(spark, d):
    _, lat, sup = _t1_frequent(spark, d)
    return release.tree_cells(sup, release.tree_frame(spark, lat), release.reach_frame(spark, lat))


@query(ORACLES["tree_cells_mobius"])
def tree_cells_scan(spark, d):
    lat = _t1_frequent(spark, d)[1]
    tree = F.broadcast(release.tree_frame(spark, lat).withColumn("p", F.split("key", ",")))
    hit = t1(spark, d).join(tree, F.size(F.array_except("p", "items")) == 0).groupBy("record_id", "root").agg(F.min_by("key", "ord").alias("key"))
    return release.tree_frame(spark, lat).select("root", "key").join(hit.groupBy("root", "key").agg(F.count(F.lit(1)).alias("n")), ["root", "key"], "left").select("root", "key", F.coalesce("n", F.lit(0).cast("long")).alias("cell"))


@query()
def release_ten_runs(spark, d):
    """Ten repetitions of three covers in one job each: mean relative error."""
    _, lat, sup = _t1_frequent(spark, d)
    out = None
    for c in ("greedy", "min_extend", "tree", "direct"):
        own = release.release_supports(sup, lat, 0.08, c, list(range(10)), True).join(sup, "key")
        row = own.agg(F.lit(c).alias("cover"), F.countDistinct("run").alias("runs"), F.avg(F.abs(F.col("ns") - F.col("s")) / F.col("s")).alias("re_mean"), (F.sum("var") / 10).alias("total_var"))
        out = row if out is None else out.unionByName(row)
    return out


@query("SELECT * FROM (VALUES ('greedy', 160.0), ('min', 108.0), ('tree', 19.0), ('direct', 343.0)) t(cover, units)")
def variance_total(spark, d):
    fam = Itemsets()
    lat = L.Lattice([(x,) for x in "abc"] + [("a", "b"), ("a", "c"), ("b", "c"), ("a", "b", "c")], fam)
    return spark.createDataFrame([("greedy", L.variance_units(L.greedy_chains(lat))), ("min", L.variance_units(L.min_chains(lat))), ("tree", L.tree_units(lat)), ("direct", L.direct_units(lat))], "cover string, units double")


@query("SELECT round(sum(e), 9) AS eps FROM (SELECT max(e) AS e FROM (SELECT o_orderpriority AS grp, o_custkey AS scope, count(*) * 0.0009765625::DOUBLE AS e FROM orders GROUP BY ALL) GROUP BY grp)")
def ledger_total(spark, d):
    """The budget of a ledger with an entry of 1 / 1024 for each order: a release for each priority, for which a customer's orders add up and customers are disjoint."""
    orders = R.load(spark, d, "orders")
    entries = orders.select(F.lit("order").alias("name"), F.col("o_orderpriority").alias("grp"), F.col("o_custkey").cast("string").alias("scope"), F.lit(1 / 1024).alias("eps"))
    return budget.composed(entries).select(F.round("eps", 9).alias("eps"))


# --- whole miners, baselines, measures


def once(records: DataFrame) -> DataFrame:
    """Distinct records and how often they occur, written to the shared folder: every level reads this, and no run leaves cached blocks behind."""
    path = new_dir(records.sparkSession, "records")
    compacted(records).write.parquet(path)
    return records.sparkSession.read.parquet(path)


def total(records: DataFrame) -> int:
    return records.agg(F.sum("n")).first()[0] or 0


def _private(rec_of, fam, domain, rho, cap, eps=2.0, n_of=None, **options):
    def run(spark, d):
        rec = once(rec_of(spark, d))
        n = total(rec) if n_of is None else n_of(spark, d)
        return miner.mine_private(rec, fam, domain, rho * n, eps, miner.zeta_of(rec, fam, domain, cap), seed=1, **options)

    return run


def _g1_records(spark, d):
    return R.packed_graphs(R.order_part_edges(spark, d))


def _g1_n(spark, d):
    """All orders with lines, those without an edge, too."""
    return R.load(spark, d, "lineitem").agg(F.countDistinct("l_orderkey")).first()[0]


def _g3_records(spark, d):
    return R.packed_graphs(R.user_day_edges(spark, d))


def _g3_n(spark, d):
    return R.user_day_events(spark, d).count()


query(None, "mine_private_t1")(_private(t1, Itemsets(), TYPES, 0.1, 4))
query(None, "mine_private_t1_tree")(_private(t1, Itemsets(), TYPES, 0.1, 4, cover="tree"))
query(None, "mine_private_t3")(_private(lambda s, d: R.packed(R.customer_brands(s, d)), Itemsets(), BRANDS, 0.6, 2, 10.0))
query(None, "mine_private_s1")(_private(R.user_day_events, Sequences(), EVENTS, 0.05, 2))
query(None, "mine_private_g1")(_private(_g1_records, Graphs(), TYPES, 0.06, 2, n_of=_g1_n))
query(None, "mine_private_g3")(_private(_g3_records, Graphs(), EVENTS, 0.08, 2, n_of=_g3_n))


def _g3_directed(spark, d):
    return R.packed_graphs(R.user_day_edges(spark, d), directed=True)


query(None, "mine_private_g3_directed")(_private(_g3_directed, Graphs(directed=True), EVENTS, 0.04, 2, n_of=_g3_n))


@query(sql_with("SELECT CASE WHEN lu <= lv THEN lu || '-' || lv || ':0>1' ELSE lv || '-' || lu || ':1>0' END AS key, 1 AS size, count(DISTINCT record_id) AS s FROM g3 WHERE v IS NOT NULL GROUP BY ALL HAVING count(DISTINCT record_id) >= 0.06 * (SELECT count(DISTINCT record_id) FROM s1)", "g3"))
def exact_mine_g3_directed(spark, d):
    """Directed edges; no two of them are frequent together at this threshold."""
    return _mined(spark, miner.mine_exact(once(_g3_directed(spark, d)), Graphs(directed=True), EVENTS, 0.06 * _g3_n(spark, d), 3)[1])


@query()
def mine_private_topk(spark, d):
    rec, fam = once(t1(spark, d)), Itemsets()
    exact = sorted((r[2] for r in miner.mine_exact(rec, fam, TYPES, 1, 3)[1]), reverse=True)
    return miner.mine_private(rec, fam, TYPES, 0, 2.0, miner.zeta_of(rec, fam, TYPES, 3), seed=2, k=20, kth=float(exact[19]))


@query()
def mine_report_t1(spark, d):
    """Counters of one private run: candidates, noisy counts, probes, picks and empty rounds by level, parts of the cover, budget; not for release."""
    rec, fam = once(t1(spark, d)), Itemsets()
    _, report = miner.mine_private(rec, fam, TYPES, 0.1 * total(rec), 2.0, miner.zeta_of(rec, fam, TYPES, 4), seed=1, select="printed", with_report=True)
    return report.to_df(spark).where("name NOT LIKE 'seconds%'")


def _naive_sql() -> str:
    """Three levels of per-candidate Laplace noise, each from what the one before let through."""
    noisy = lambda level, n: f"SELECT key, s + {LAP(chr(39) + f'1|naive{level}|' + chr(39) + ' || key', f'3 * {n} / 2.0')} AS ns FROM c{level}"
    part = "split_part(key, ',', {})".format
    pair = lambda a, b: f"{part(a)} || ',' || {part(b)} IN (SELECT key FROM l2)"
    return sql_with(
        ", c1 AS (SELECT key, s FROM sup1 WHERE size = 1), l1 AS (SELECT * FROM (" + noisy(1, 6) + ") WHERE ns >= 1500)"
        f", c2 AS (SELECT key, s FROM sup1 WHERE size = 2 AND {part(1)} IN (SELECT key FROM l1) AND {part(2)} IN (SELECT key FROM l1)), l2 AS (SELECT * FROM (" + noisy(2, "(SELECT count(*) FROM c2)") + ") WHERE ns >= 1500)"
        f", c3 AS (SELECT key, s FROM sup1 WHERE size = 3 AND {pair(1, 2)} AND {pair(1, 3)} AND {pair(2, 3)}), l3 AS (SELECT * FROM (" + noisy(3, "(SELECT count(*) FROM c3)") + ") WHERE ns >= 1500)"
        " SELECT key, 1 AS size, round(ns, 6) AS ns FROM l1 UNION ALL SELECT key, 2, round(ns, 6) FROM l2 UNION ALL SELECT key, 3, round(ns, 6) FROM l3",
        "sup1",
    )


@query(_naive_sql())
def mine_naive_t1(spark, d):
    return miner.mine_naive(once(t1(spark, d)), Itemsets(), TYPES, 1500, 2.0, 3, 1).withColumn("ns", F.round("ns", 6))


@query()
def mine_walk_g1(spark, d):
    return miner.mine_walk(once(_g1_records(spark, d)), Remembered(Graphs()), TYPES, 6, 2.0, 3, 40, 1)


@query()
def mine_split_growth_t2(spark, d):
    return miner.mine_split_growth(once(t2(spark, d)), BRANDS, 300, 5.0, 4, 1)


@query()
def mine_basis_t3(spark, d):
    return miner.mine_basis(once(R.packed(R.customer_brands(spark, d))), BRANDS, 20, 5.0, 1)


@query()
def mine_sample_prune_s1(spark, d):
    return miner.mine_sample_prune(R.user_day_events(spark, d), EVENTS, 100, 5.0, 3, 1)


_TRUTH = "f AS (SELECT key, s FROM sup1 WHERE s >= 1500), n AS (SELECT key, s, s + " + LAP("'0|direct|' || key", "41.0") + " AS ns FROM sup1), r AS (SELECT key, s, ns FROM n WHERE ns >= 1500)"


@query(sql_with(f", {_TRUTH}, c AS (SELECT (SELECT count(*) FROM r) AS nr, (SELECT count(*) FROM f) AS nt, (SELECT count(*) FROM r JOIN f USING (key)) AS hit) SELECT round(hit / nr, 6) AS precision, round(hit / nt, 6) AS recall, round(2.0 * hit / (nr + nt), 6) AS fscore FROM c", "sup1"))
def fscore(spark, d):
    sup = t1_supports(spark, d)
    out = M.f_score(release.direct_supports(sup, 1.0, 41).where("ns >= 1500"), sup.where("s >= 1500"))
    return out.select(*[F.round(c, 6).alias(c) for c in out.columns])


@query(sql_with(f", {_TRUTH} SELECT count(*) AS n, count(*) FILTER (s = 0) AS n_zero, round(median(abs(ns - s) / s), 6) AS re_median, round(avg(abs(ns - s) / s), 6) AS re_mean FROM r", "sup1"))
def relative_error(spark, d):
    sup = t1_supports(spark, d)
    out = M.relative_error(release.direct_supports(sup, 1.0, 41).where("ns >= 1500"), sup)
    return out.select("n", "n_zero", F.round("re_median", 6).alias("re_median"), F.round("re_mean", 6).alias("re_mean"))


# --- surrounding operators: the same SQL in either engine, unless dialects differ

_REL = {
    "op_project": "SELECT l_orderkey, l_linenumber, round(l_quantity * 2, 2) AS twice FROM lineitem",
    "op_filter": "SELECT p_partkey FROM part WHERE p_brand LIKE '%#2%' AND p_size BETWEEN 5 AND 20 AND p_type IN ('PROMO', 'SMALL')",
    "op_null_safe": "SELECT count(*) AS n FROM customer a JOIN customer b ON a.c_custkey IS NOT DISTINCT FROM b.c_custkey WHERE coalesce(nullif(a.c_mktsegment, 'x'), 'y') <> 'y'",
    "op_buckets": "SELECT CASE WHEN o_totalprice < 50000 THEN 'low' WHEN o_totalprice < 150000 THEN 'mid' ELSE 'high' END AS bucket, count(*) AS n FROM orders GROUP BY 1",
    "join_outer": "SELECT c_custkey, count(o_orderkey) AS n FROM customer LEFT JOIN orders ON c_custkey = o_custkey GROUP BY c_custkey",
    "join_full": "SELECT count(*) AS n, count(a.k) AS na, count(b.k) AS nb FROM (SELECT p_partkey AS k FROM part WHERE p_size < 20) a FULL OUTER JOIN (SELECT p_partkey AS k FROM part WHERE p_size > 10) b ON a.k = b.k",
    "join_semi": "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 150000)",
    "join_anti": "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)",
    "join_theta_self": "SELECT a.l_partkey AS u, b.l_partkey AS v, count(*) AS n FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey AND a.l_partkey < b.l_partkey GROUP BY a.l_partkey, b.l_partkey HAVING count(*) > 1",
    "join_star": "SELECT r_name, count(*) AS n FROM region JOIN nation ON r_regionkey = n_regionkey JOIN customer ON n_nationkey = c_nationkey JOIN orders ON c_custkey = o_custkey GROUP BY r_name",
    "join_cross": "SELECT count(*) AS n FROM region CROSS JOIN nation",
    "agg_keyed": "SELECT p_brand, CAST(sum(p_size) AS BIGINT) AS total, min(p_size) AS lo, max(p_size) AS hi, round(avg(p_size), 6) AS mean, round(stddev_samp(p_size), 6) AS sd FROM part GROUP BY p_brand",
    "agg_distinct": "SELECT p_type, count(DISTINCT p_brand) AS n FROM part GROUP BY p_type",
    "agg_filtered": "SELECT p_brand, count(*) FILTER (WHERE l_returnflag = 'R') AS returned, count(*) AS n FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY p_brand",
    "agg_arg_max": "SELECT p_brand, max_by(p_partkey, p_size * 1000000 + p_partkey) AS largest FROM part GROUP BY p_brand",
    "agg_rollup": "SELECT p_type, p_brand, count(*) AS n FROM part GROUP BY ROLLUP (p_type, p_brand)",
    "agg_cube": "SELECT p_type, p_size > 25 AS large, count(*) AS n FROM part GROUP BY CUBE (p_type, p_size > 25)",
    "agg_grouping_sets": "SELECT p_type, p_brand, count(*) AS n FROM part GROUP BY GROUPING SETS ((p_type), (p_brand), ())",
    "agg_bool": "SELECT p_brand, bool_and(p_size > 0) AS all_positive, bool_or(p_size > 49) AS any_large, bit_or(p_size) AS bits FROM part GROUP BY p_brand",
    "agg_median": "SELECT o_custkey, round(median(o_totalprice), 4) AS med FROM orders GROUP BY o_custkey",
    "agg_histogram": "SELECT s, count(*) AS n FROM (SELECT p_brand, count(*) AS s FROM part GROUP BY p_brand) GROUP BY s",
    "agg_having": "SELECT l_partkey, count(*) AS n FROM lineitem GROUP BY l_partkey HAVING count(*) >= 40",
    "window_rank": "SELECT p_partkey, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, ntile(4) OVER w AS q FROM part WINDOW w AS (PARTITION BY p_brand ORDER BY p_size, p_partkey)",
    "window_offset": "SELECT event_id, lag(event_type) OVER w AS before, lead(event_type) OVER w AS after FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)",
    "window_suffix_sum": "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS n FROM events",
    "window_sliding": "SELECT event_id, round(avg(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 6) AS m FROM events",
    "window_first": "SELECT event_id, first_value(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS first_type FROM events",
    "sort_limit": "SELECT p_partkey, p_size FROM part ORDER BY p_size DESC, p_partkey LIMIT 20 OFFSET 5",
    "topk_per_group": "SELECT p_brand, p_partkey FROM (SELECT p_brand, p_partkey, row_number() OVER (PARTITION BY p_brand ORDER BY p_size DESC, p_partkey) AS k FROM part) WHERE k <= 3",
    "set_union": "SELECT p_brand AS x FROM part UNION SELECT p_type FROM part",
    "set_intersect": "SELECT c_nationkey AS k FROM customer INTERSECT SELECT s_nationkey FROM supplier",
    "set_except": "SELECT c_custkey AS k FROM customer EXCEPT SELECT o_custkey FROM orders",
    "subquery_scalar": "SELECT p_partkey FROM part WHERE p_size > (SELECT avg(p_size) FROM part)",
    "subquery_correlated": "SELECT o_orderkey FROM orders o WHERE o_totalprice > (SELECT avg(o_totalprice) FROM orders i WHERE i.o_custkey = o.o_custkey)",
    "recursive_reach": "WITH RECURSIVE s AS (SELECT p_size AS n, count(*) AS c FROM part GROUP BY p_size), r(n, m) AS (SELECT n, c FROM s WHERE n = 1 UNION ALL SELECT s.n, r.m + s.c FROM r JOIN s ON s.n = r.n + 1 WHERE r.n < 10) SELECT n, m FROM r",
    "deduplicate": "SELECT DISTINCT p_type, p_brand FROM part",
}
for _n, _t in _REL.items():
    both(_n, _t)


def _events(spark, d):
    return R.load(spark, d, "events")


@query("SELECT event_id, sum(CASE WHEN gap IS NULL OR gap > 1800 THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts, event_id)::BIGINT AS session FROM (SELECT *, epoch(ts) - epoch(lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id)) AS gap FROM events)")
def window_sessions(spark, d):
    w = _window("user_id")
    e = _events(spark, d).withColumn("gap", F.unix_micros(F.col("ts").cast("timestamp")) - F.unix_micros(F.lag("ts").over(w).cast("timestamp")))
    return e.select("event_id", F.sum(F.when(F.col("gap").isNull() | (F.col("gap") > 1_800_000_000), 1).otherwise(0)).over(w).alias("session"))


def _window(key):
    from pyspark.sql import Window

    return Window.partitionBy(key).orderBy("ts", "event_id")


@query("SELECT event_type, count(*) FILTER (dayofweek(ts) = 0) AS sun, count(*) FILTER (dayofweek(ts) = 3) AS wed FROM events GROUP BY event_type")
def agg_pivot(spark, d):
    e = _events(spark, d).withColumn("day", F.date_format("ts", "E"))
    return e.groupBy("event_type").pivot("day", ["Sun", "Wed"]).count().select("event_type", *[F.coalesce(c, F.lit(0).cast("long")).alias(c.lower()) for c in ("Sun", "Wed")])


@query("SELECT e.event_id, max(p.event_id) AS last_purchase FROM events e LEFT JOIN events p ON p.user_id = e.user_id AND p.event_type = 'purchase' AND (p.ts < e.ts) AND NOT EXISTS (SELECT 1 FROM events q WHERE q.user_id = e.user_id AND q.event_type = 'purchase' AND q.ts < e.ts AND q.ts > p.ts) WHERE e.event_type = 'error' GROUP BY e.event_id HAVING max(p.event_id) IS NOT NULL")
def join_as_of(spark, d):
    """Last purchase before each error of a user: one window over both, no join."""
    from .operators.joins import as_of

    e = _events(spark, d).select("event_id", "ts", "user_id", "event_type")
    out = as_of(e.where("event_type = 'error'"), e.where("event_type = 'purchase'").select("user_id", "ts", F.col("event_id").alias("last_purchase")), "user_id", "ts", "last_purchase")
    return out.where("last_purchase IS NOT NULL").select("event_id", "last_purchase")


@query("SELECT a.event_id AS e1, b.event_id AS e2 FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_id <> b.event_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
def join_interval(spark, d):
    from .operators.joins import within

    e = _events(spark, d)
    return within(e.select("user_id", "ts", F.col("event_id").alias("e1")), e.select("user_id", "ts", F.col("event_id").alias("e2")), "user_id", "ts", 3600).where("e1 <> e2").select("e1", "e2")


@query("SELECT p_brand, count(*) AS n FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY p_brand")
def join_salted(spark, d):
    from .operators.joins import salted

    lines, part = R.load(spark, d, "lineitem").select(F.col("l_partkey").alias("k"), "l_orderkey", "l_linenumber"), R.load(spark, d, "part").select(F.col("p_partkey").alias("k"), "p_brand")
    return salted(lines, part, "k", 8, ["l_orderkey", "l_linenumber"]).groupBy("p_brand").agg(F.count(F.lit(1)).alias("n"))


for _hint in ("broadcast", "merge", "shuffle_hash"):

    def _hinted(spark, d, hint=_hint):
        o, c = R.load(spark, d, "orders").select("o_custkey"), R.load(spark, d, "customer").select("c_custkey", "c_mktsegment")
        return o.join(c.hint(hint), F.col("o_custkey") == F.col("c_custkey")).groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n"))

    query("SELECT c_mktsegment, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY c_mktsegment", f"join_{_hint}")(_hinted)


@query("SELECT event_id, json_extract_string(props, '$.k') AS k FROM events")
def fn_json(spark, d):
    return _events(spark, d).select("event_id", F.get_json_object("props", "$.k").alias("k"))


@query("SELECT p_partkey, length(p_brand) AS n, upper(p_type) AS u, md5(p_brand) AS h, regexp_extract(p_brand, '([0-9]+)', 1) AS num FROM part")
def fn_strings(spark, d):
    return R.load(spark, d, "part").select("p_partkey", F.length("p_brand").cast("long").alias("n"), F.upper("p_type").alias("u"), F.md5("p_brand").alias("h"), F.regexp_extract("p_brand", "([0-9]+)", 1).alias("num"))


@query("SELECT user_id, date_trunc('day', ts)::TIMESTAMP AS day, count(*) AS n FROM events GROUP BY ALL")
def stream_daily_counts(spark, d):
    from .streaming.events import daily_counts

    return daily_counts(spark, d)


@query("SELECT event_type, count(DISTINCT event_id) AS n FROM events GROUP BY event_type")
def stream_deduplicated(spark, d):
    from .streaming.events import deduplicated_counts

    return deduplicated_counts(spark, d)
