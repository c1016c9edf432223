"""Workloads on the given tables: each becomes transactions (tid, y, items), most also a wide form."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.itemize import bin_width, itemize_arrays, itemize_conversation, itemize_groups, itemize_page, itemize_text, transactions
from ..sources.tables import read_table


def _text(c) -> F.col:
    return c.cast("string")


def _tag(name: str, c):
    return F.concat(F.lit(f"{name}="), _text(c))


def orders_star(spark: SparkSession, sf: str) -> DataFrame:
    """Orders with customer, nation and region attributes; large orders are positive. Dimensions join on keys."""
    o = read_table(spark, sf, "orders", ["o_orderkey", "o_custkey", "o_totalprice", "o_orderstatus", "o_orderdate"])
    c = read_table(spark, sf, "customer", ["c_custkey", "c_nationkey", "c_mktsegment", "c_acctbal"])
    n = read_table(spark, sf, "nation", ["n_nationkey", "n_name", "n_regionkey"])
    r = read_table(spark, sf, "region", ["r_regionkey", "r_name"])
    places = F.broadcast(n.join(r, n.n_regionkey == r.r_regionkey))  # 25 rows by definition
    j = o.join(c, o.o_custkey == c.c_custkey).join(places, c.c_nationkey == F.col("n_nationkey"))
    return j.select(
        F.col("o_orderkey").alias("tid"), (F.col("o_totalprice") >= 300000).alias("y"), _tag("seg", F.col("c_mktsegment")).alias("a1"), _tag("nat", F.col("n_name")).alias("a2"), _tag("nk", F.col("n_nationkey")).alias("a3"),
        _tag("reg", F.col("r_name")).alias("a4"), _tag("bal", bin_width(F.col("c_acctbal"), 2500)).alias("a5"), _tag("st", F.col("o_orderstatus")).alias("a6"), _tag("yr", F.year("o_orderdate")).alias("a7"),
    )


ORDERS_STAR = """SELECT o_orderkey AS tid, o_totalprice >= 300000 AS y, 'seg='||c_mktsegment AS a1, 'nat='||n_name AS a2, 'nk='||CAST(n_nationkey AS VARCHAR) AS a3,
 'reg='||r_name AS a4, 'bal='||CAST(CAST(floor(c_acctbal/2500) AS INT) AS VARCHAR) AS a5, 'st='||o_orderstatus AS a6, 'yr='||CAST(year(o_orderdate) AS VARCHAR) AS a7
 FROM orders JOIN customer ON o_custkey=c_custkey JOIN nation ON n_nationkey=c_nationkey JOIN region ON r_regionkey=n_regionkey"""


def orders_signal(spark: SparkSession, sf: str) -> DataFrame:
    """The same attributes with a label that depends on them: an order is positive above a limit of its segment and place."""
    o = read_table(spark, sf, "orders", ["o_orderkey", "o_totalprice"])
    wide = orders_star(spark, sf).drop("y").join(o, F.col("tid") == F.col("o_orderkey"))
    limit = F.when(F.col("a1") == "seg=BUILDING", 100000).when((F.col("a4") == "reg=ASIA") & (F.col("a6") == "st=F"), 150000).otherwise(420000)
    return wide.select("tid", (F.col("o_totalprice") >= limit).alias("y"), *[f"a{i}" for i in range(1, 8)])


ORDERS_SIGNAL = f"""SELECT tid, o_totalprice >= CASE WHEN a1 = 'seg=BUILDING' THEN 100000 WHEN a4 = 'reg=ASIA' AND a6 = 'st=F' THEN 150000 ELSE 420000 END AS y, a1, a2, a3, a4, a5, a6, a7
 FROM ({ORDERS_STAR}) s JOIN orders ON o_orderkey = tid"""


def emb_sign(spark: SparkSession, sf: str, dims: int = 12) -> DataFrame:
    """Signs of the first components; label 0 is positive."""
    e = read_table(spark, sf, "embeddings", ["vec_id", "embedding", "label"])
    signs = [F.concat(F.lit(f"d{j:02d}="), F.when(F.element_at("embedding", j) > 0, "p").otherwise("n")).alias(f"a{j}") for j in range(1, dims + 1)]
    return e.select(F.col("vec_id").alias("tid"), (F.col("label") == 0).alias("y"), *signs)


def emb_sign_sql(dims: int) -> str:
    return "SELECT vec_id AS tid, label = 0 AS y, " + ", ".join(f"'d{j:02d}='||CASE WHEN embedding[{j}] > 0 THEN 'p' ELSE 'n' END AS a{j}" for j in range(1, dims + 1)) + " FROM embeddings"


def lineitem_attrs(spark: SparkSession, sf: str) -> DataFrame:
    """Line items; returned ones are positive. Mining needs no id, so none is made."""
    x = read_table(spark, sf, "lineitem", ["l_returnflag", "l_linestatus", "l_tax", "l_discount", "l_quantity", "l_linenumber", "l_shipdate"])
    return x.select(F.lit(None).cast("bigint").alias("tid"), (F.col("l_returnflag") == "R").alias("y"), *_line_attributes())


def _line_attributes() -> list:
    cents = lambda c: F.round(F.col(c) * 100).cast("int")
    return [
        _tag("ls", F.col("l_linestatus")).alias("a1"), _tag("tax", cents("l_tax")).alias("a2"), _tag("dc", cents("l_discount")).alias("a3"),
        _tag("q", bin_width(F.col("l_quantity"), 10, 1)).alias("a4"), _tag("ln", F.col("l_linenumber")).alias("a5"), _tag("yr", F.year("l_shipdate")).alias("a6"),
    ]


LINEITEM_ATTRS = """SELECT 0 AS tid, l_returnflag='R' AS y, 'ls='||l_linestatus AS a1, 'tax='||CAST(CAST(round(l_tax*100) AS INT) AS VARCHAR) AS a2, 'dc='||CAST(CAST(round(l_discount*100) AS INT) AS VARCHAR) AS a3,
 'q='||CAST(CAST(floor((l_quantity-1)/10) AS INT) AS VARCHAR) AS a4, 'ln='||CAST(l_linenumber AS VARCHAR) AS a5, 'yr='||CAST(year(l_shipdate) AS VARCHAR) AS a6 FROM lineitem"""


def lineitem_signal(spark: SparkSession, sf: str) -> DataFrame:
    """The same attributes with a label that depends on them: a line is positive above a price limit of its status and discount."""
    x = read_table(spark, sf, "lineitem", ["l_extendedprice", "l_linestatus", "l_tax", "l_discount", "l_quantity", "l_linenumber", "l_shipdate"])
    limit = F.when(F.col("l_linestatus") == "O", 10000).when(F.col("l_discount") >= 0.05, 60000).otherwise(85000)
    return x.select(F.lit(None).cast("bigint").alias("tid"), (F.col("l_extendedprice") >= limit).alias("y"), *_line_attributes())


LINEITEM_SIGNAL = LINEITEM_ATTRS.replace("l_returnflag='R' AS y", "l_extendedprice >= CASE WHEN l_linestatus='O' THEN 10000 WHEN l_discount >= 0.05 THEN 60000 ELSE 85000 END AS y")


def doc_features(spark: SparkSession, sf: str, label: str = "quality") -> DataFrame:
    """Surface features of labelled documents; low quality (or toxicity) is positive."""
    d = read_table(spark, sf, "documents", ["doc_id", "text", "lang", "source", "n_chars"]).join(read_table(spark, sf, "labels"), "doc_id")
    y = F.col("quality") == 0 if label == "quality" else F.col("toxic") == 1
    n = F.col("n_chars")
    length = F.when(n < 500, "xs").when(n < 2000, "s").when(n < 8000, "m").otherwise("l")
    odd = F.length(F.regexp_replace("text", "[A-Za-z ]", ""))
    flag = lambda test, name: F.when(test, F.lit(name))
    return d.select(
        F.col("doc_id").alias("tid"), y.alias("y"), _tag("len", length).alias("a1"), _tag("lang", F.col("lang")).alias("a2"), _tag("src", F.col("source")).alias("a3"), flag(F.contains(F.lower("text"), F.lit("license")), "license").alias("a4"),
        flag(odd > 0.1 * F.length("text"), "symbols").alias("a5"), flag(F.length("text") - F.length(F.replace("text", F.lit("\n"), F.lit(""))) > 20, "manylines").alias("a6"), flag(F.length(F.regexp_replace("text", "[^0-9]", "")) >= 3, "digits").alias("a7"),
    )


def doc_features_sql(label: str = "quality") -> str:
    y = "quality = 0" if label == "quality" else "toxic = 1"
    return f"""SELECT d.doc_id AS tid, {y} AS y, 'len='||CASE WHEN n_chars<500 THEN 'xs' WHEN n_chars<2000 THEN 's' WHEN n_chars<8000 THEN 'm' ELSE 'l' END AS a1, 'lang='||lang AS a2, 'src='||source AS a3,
 CASE WHEN contains(lower(text), 'license') THEN 'license' END AS a4, CASE WHEN length(regexp_replace(text, '[A-Za-z ]', '', 'g')) > 0.1*length(text) THEN 'symbols' END AS a5,
 CASE WHEN length(text)-length(replace(text, chr(10), '')) > 20 THEN 'manylines' END AS a6, CASE WHEN length(regexp_replace(text, '[^0-9]', '', 'g')) >= 3 THEN 'digits' END AS a7
 FROM documents d JOIN labels l ON d.doc_id = l.doc_id"""


def order_baskets(spark: SparkSession, sf: str) -> DataFrame:
    """Brands and types of an order's parts; urgent orders are positive."""
    o = read_table(spark, sf, "orders", ["o_orderkey", "o_orderpriority"])
    x = read_table(spark, sf, "lineitem", ["l_orderkey", "l_partkey"]).join(read_table(spark, sf, "part", ["p_partkey", "p_brand", "p_type"]), F.col("l_partkey") == F.col("p_partkey"))
    j = x.join(o, F.col("l_orderkey") == F.col("o_orderkey"))
    return itemize_groups(j, "o_orderkey", [F.concat(F.lit("b="), "p_brand"), F.concat(F.lit("t="), "p_type")], F.bool_or(F.col("o_orderpriority") == "1-URGENT"))


ORDER_BASKETS = """SELECT o_orderkey AS tid, bool_or(o_orderpriority='1-URGENT') AS y, list_sort(list_distinct(flatten([list('b='||p_brand), list('t='||p_type)]))) AS items
 FROM orders JOIN lineitem ON l_orderkey=o_orderkey JOIN part ON p_partkey=l_partkey GROUP BY o_orderkey"""


def event_userday(spark: SparkSession, sf: str) -> DataFrame:
    """A user's day: kinds of events with high or low value; a purchase makes it positive. May be empty."""
    e = read_table(spark, sf, "events", ["user_id", "ts", "event_type", "value"]).withColumn("day", F.to_date("ts"))
    item = F.when(F.col("event_type") != "purchase", F.concat("event_type", F.when(F.col("value") > 50, "_hi").otherwise("_lo")))
    return itemize_groups(e, ["user_id", "day"], [item], F.bool_or(F.col("event_type") == "purchase"))


EVENT_USERDAY = """SELECT CAST(user_id AS VARCHAR)||'/'||CAST(CAST(ts AS DATE) AS VARCHAR) AS tid, bool_or(event_type='purchase') AS y,
 list_sort(coalesce(list_distinct(list(event_type||CASE WHEN value>50 THEN '_hi' ELSE '_lo' END) FILTER (WHERE event_type<>'purchase')), [])) AS items FROM events GROUP BY user_id, CAST(ts AS DATE)"""


def doc_tokens(spark: SparkSession, sf: str, top: int | None = None) -> DataFrame:
    """Words and the language of labelled documents; low quality is positive. Rare words are left to the support."""
    d = read_table(spark, sf, "documents", ["doc_id", "text", "lang"]).join(read_table(spark, sf, "labels", ["doc_id", "quality"]), "doc_id")
    return itemize_text(d, "doc_id", F.col("quality") == 0, "text", top=top, extra=[F.concat(F.lit("lang="), F.col("lang"))])


DOC_TOKENS = """SELECT tid, y, list_sort(list_concat(list_intersect(w, (SELECT list(word) FROM topw)), CASE WHEN lang IS NULL THEN [] ELSE ['lang='||lang] END)) AS items
 FROM (SELECT d.doc_id AS tid, quality = 0 AS y, lang, list_distinct(regexp_extract_all(lower(text), '[a-z]{4,}')) AS w FROM documents d JOIN labels l ON d.doc_id=l.doc_id)"""
DOC_TOKENS_WITH = """topw AS (SELECT word FROM (SELECT unnest(list_distinct(regexp_extract_all(lower(text), '[a-z]{4,}'))) AS word FROM documents d JOIN labels l ON d.doc_id=l.doc_id WHERE quality IS NOT NULL) GROUP BY word ORDER BY count(*) DESC, word LIMIT 24), """


def pages(spark: SparkSession, sf: str) -> DataFrame:
    return itemize_page(read_table(spark, sf, "pages", ["page_id", "url", "html"]))


PAGES = """SELECT page_id AS tid, contains(url, 'ref=') AS y, list_sort(list_distinct(list_filter([
 CASE WHEN regexp_extract(html, '<html[^>]*lang="?([a-zA-Z-]+)', 1) <> '' THEN 'lang='||regexp_extract(html, '<html[^>]*lang="?([a-zA-Z-]+)', 1) END,
 'tld='||regexp_extract(regexp_extract(url, '^[a-z]+://([^/?#]+)', 1), '\\.([a-z]+)$', 1), CASE WHEN contains(url, '#') THEN 'fragment' END, CASE WHEN contains(url, 'page=') THEN 'page' END,
 'scheme='||regexp_extract(url, '^([a-z]+):', 1)], lambda x: x IS NOT NULL))) AS items FROM pages WHERE url IS NOT NULL"""


def conversations(spark: SparkSession, sf: str) -> DataFrame:
    return itemize_conversation(read_table(spark, sf, "conversations", ["conv_id", "role", "text"]))


CONVERSATIONS = """SELECT conv_id AS tid, bool_or(role='system') AS y, list_sort(list_concat(list_transform(coalesce(list_distinct(list(role) FILTER (WHERE role<>'system')), []), lambda r: 'role='||r),
 ['turns='||CASE WHEN count(*)<=2 THEN 's' WHEN count(*)<=6 THEN 'm' ELSE 'l' END, 'longest='||CASE WHEN max(length(text))<200 THEN 's' WHEN max(length(text))<800 THEN 'm' ELSE 'l' END])) AS items FROM conversations GROUP BY conv_id"""


def part_attrs(spark: SparkSession, sf: str) -> DataFrame:
    """Parts; those at or above a fixed price are positive."""
    p = read_table(spark, sf, "part", ["p_partkey", "p_name", "p_brand", "p_type", "p_size", "p_retailprice"])
    return p.select(
        F.col("p_partkey").alias("tid"), (F.col("p_retailprice") >= 974.925).alias("y"), _tag("b", F.col("p_brand")).alias("a1"), _tag("t", F.col("p_type")).alias("a2"), _tag("s", bin_width(F.col("p_size"), 10, 1)).alias("a3"),
        F.concat(F.lit("w1="), F.split_part("p_name", F.lit(" "), F.lit(1))).alias("a4"), F.concat(F.lit("w2="), F.split_part("p_name", F.lit(" "), F.lit(2))).alias("a5"),
    )


PART_ATTRS = """SELECT p_partkey AS tid, p_retailprice >= 974.925 AS y, 'b='||p_brand AS a1, 't='||p_type AS a2, 's='||CAST(CAST(floor((p_size-1)/10) AS INT) AS VARCHAR) AS a3,
 'w1='||split_part(p_name, ' ', 1) AS a4, 'w2='||split_part(p_name, ' ', 2) AS a5 FROM part"""


def supplier_attrs(spark: SparkSession, sf: str) -> DataFrame:
    """Suppliers by place; overdrawn ones are positive."""
    s = read_table(spark, sf, "supplier", ["s_suppkey", "s_nationkey", "s_acctbal"])
    n, r = read_table(spark, sf, "nation"), read_table(spark, sf, "region")
    j = s.join(F.broadcast(n.join(r, n.n_regionkey == r.r_regionkey)), F.col("s_nationkey") == F.col("n_nationkey"))
    return j.select(F.col("s_suppkey").alias("tid"), (F.col("s_acctbal") < 0).alias("y"), _tag("nat", F.col("n_name")).alias("a1"), _tag("reg", F.col("r_name")).alias("a2"))


SUPPLIER_ATTRS = """SELECT s_suppkey AS tid, s_acctbal < 0 AS y, 'nat='||n_name AS a1, 'reg='||r_name AS a2 FROM supplier JOIN nation ON n_nationkey=s_nationkey JOIN region ON r_regionkey=n_regionkey"""

#: The worked example: eight transactions over three items, two of them empty.
EXAMPLE = [(1, True, "A", "B", "C"), (2, True, "A", "B", "C"), (3, True, "A", None, None), (4, True, "A", None, None), (5, False, "A", "B", "C"), (6, False, "A", "B", None), (7, False, None, None, None), (8, False, None, None, None)]


def example(spark: SparkSession, sf: str) -> DataFrame:
    """The worked example itself, which reads no table: for tests and warming up."""
    return spark.createDataFrame(EXAMPLE, "tid bigint, y boolean, a1 string, a2 string, a3 string")


def example_orders(spark: SparkSession, sf: str) -> DataFrame:
    """Orders in the form of the worked example: A, B and C mark rising priority, each within the one before, and an order is
    positive above a price that depends on them, so that A and A, B, C raise the odds and A, B does not."""
    o = read_table(spark, sf, "orders", ["o_orderkey", "o_orderpriority", "o_totalprice"])
    level = F.substring("o_orderpriority", 1, 1)
    limit = F.when(level.isin("1", "2"), 200000).when(level == "4", 50000).otherwise(475000)
    mark = lambda name, *levels: F.when(level.isin(*levels), F.lit(name))
    return o.select(F.col("o_orderkey").alias("tid"), (F.col("o_totalprice") >= limit).alias("y"), mark("A", "1", "2", "3", "4").alias("a1"), mark("B", "1", "2", "3").alias("a2"), mark("C", "1", "2").alias("a3"))


EXAMPLE_ORDERS = """SELECT o_orderkey AS tid, o_totalprice >= CASE WHEN level IN ('1', '2') THEN 200000 WHEN level = '4' THEN 50000 ELSE 475000 END AS y,
 CASE WHEN level IN ('1', '2', '3', '4') THEN 'A' END AS a1, CASE WHEN level IN ('1', '2', '3') THEN 'B' END AS a2, CASE WHEN level IN ('1', '2') THEN 'C' END AS a3
 FROM (SELECT *, substring(o_orderpriority, 1, 1) AS level FROM orders)"""


@dataclass(frozen=True)
class Workload:
    name: str
    make: Callable[[SparkSession, str], DataFrame]
    sql: str | None  # None: no oracle
    attrs: int | None  # number of attributes of the wide form; None where items are a set
    ms: float
    supports: tuple[float, ...]
    ratio: float  # threshold for odds ratio and relative risk in single queries
    before: str = ""  # further WITH members of the SQL

    def tx(self, spark: SparkSession, sf: str) -> DataFrame:
        made = self.make(spark, sf)
        return made if self.attrs is None else transactions(made)


#: The worked example as a workload of its own; no query is registered for it.
WORKED = Workload("example", example, None, 3, 2, (2, 1), 2)

WORKLOADS = {
    w.name: w
    for w in (
        Workload("fig2", example_orders, EXAMPLE_ORDERS, 3, 2, (2, 1), 2),
        Workload("orders_star", orders_star, ORDERS_STAR, 7, 0.01, (0.05, 0.01, 0.002), 1.2),
        Workload("orders_signal", orders_signal, ORDERS_SIGNAL, 7, 0.01, (0.05, 0.01, 0.002), 2.5),
        Workload("lineitem_signal", lineitem_signal, LINEITEM_SIGNAL, 6, 0.05, (0.2, 0.05, 0.01), 2.5),
        Workload("emb_sign", emb_sign, emb_sign_sql(12), 12, 0.1, (0.2, 0.1, 0.05), 2.5),
        Workload("emb_sign8", lambda s, d: emb_sign(s, d, 8), emb_sign_sql(8), 8, 0.02, (0.05, 0.02, 0.01), 2.5),
        Workload("lineitem_attrs", lineitem_attrs, LINEITEM_ATTRS, 6, 0.05, (0.2, 0.05, 0.01), 1.05),
        Workload("doc_features", doc_features, doc_features_sql(), 7, 0.02, (0.1, 0.05, 0.02), 2.5),
        Workload("doc_features_toxic", lambda s, d: doc_features(s, d, "toxic"), doc_features_sql("toxic"), 7, 0.02, (0.1, 0.05, 0.02), 2.5),
        Workload("order_baskets", order_baskets, ORDER_BASKETS, None, 0.05, (0.05, 0.01), 1.05),
        Workload("event_userday", event_userday, EVENT_USERDAY, None, 0.01, (0.05, 0.01), 1.05),
        Workload("doc_tokens", doc_tokens, None, None, 0.2, (0.2, 0.1), 1.5),
        Workload("doc_tokens24", lambda s, d: doc_tokens(s, d, 24), DOC_TOKENS, None, 0.2, (0.2,), 1.05, DOC_TOKENS_WITH),
        Workload("pages", pages, PAGES, None, 0.05, (0.1, 0.05), 1.2),
        Workload("conversations", conversations, CONVERSATIONS, None, 0.1, (0.1,), 1.2),
        Workload("part", part_attrs, PART_ATTRS, 5, 0.05, (0.05,), 1.05),
        Workload("supplier", supplier_attrs, SUPPLIER_ATTRS, 2, 0.05, (0.05,), 1.05),
    )
}

__all__ = ["EXAMPLE", "WORKED", "WORKLOADS", "Workload", "itemize_arrays"]
