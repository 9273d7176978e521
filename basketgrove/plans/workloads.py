"""The experiment workloads on the given tables: each makes transactions (tid, items, slot)."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from fractions import Fraction

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from basketgrove.operators import transactions as t
from basketgrove.sources.tables import dealt, table

# The eight chunk counts of the small worked example, most frequent item first. No query reads it; the
# tests compare the operators with what is worked out by hand.
EXAMPLE = {"111": 14, "110": 12, "101": 10, "100": 6, "011": 4, "010": 5, "001": 5, "000": 24}


def example(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = spark.createDataFrame([(bits, n, 0) for bits, n in EXAMPLE.items()], "bits string, n int, place int")
    rows = rows.select("bits", F.explode(F.sequence(F.lit(1), F.col("n"))).alias("i"))
    before = F.lit(0)
    done = 0
    for bits, n in EXAMPLE.items():
        before = F.when(F.col("bits") == bits, F.lit(done)).otherwise(before)
        done += n
    items = F.filter(F.array(*(F.when(F.substring("bits", k + 1, 1) == "1", F.lit(x)) for k, x in enumerate("ABC"))), lambda x: x.isNotNull())
    return rows.select((before + F.col("i")).cast("long").alias("tid"), items.alias("items"))


def _lines(spark: SparkSession, d: str, *columns: str) -> DataFrame:
    return dealt(spark, d, "lineitem", *columns)


def order_flags(spark: SparkSession, d: str) -> DataFrame:
    """The return flags of an order's lines of 20 and more: three items in all eight combinations, as in the worked
    example."""
    rows = _lines(spark, d, "l_orderkey", "l_quantity", "l_returnflag").filter("l_orderkey IS NOT NULL")
    return t.from_long(rows, "l_orderkey", F.when(F.col("l_quantity") >= 20, F.col("l_returnflag")))


def basket_brand(spark: SparkSession, d: str) -> DataFrame:
    rows = _lines(spark, d, "l_orderkey", "l_partkey").join(table(spark, d, "part", "p_partkey", "p_brand"), F.col("l_partkey") == F.col("p_partkey"))
    return t.from_long(rows, "l_orderkey", "p_brand")


def basket_part(spark: SparkSession, d: str) -> DataFrame:
    return t.from_long(_lines(spark, d, "l_orderkey", "l_partkey"), "l_orderkey", "l_partkey")


def basket_supp(spark: SparkSession, d: str) -> DataFrame:
    return t.from_long(_lines(spark, d, "l_orderkey", "l_suppkey"), "l_orderkey", "l_suppkey")


def line_attrs(spark: SparkSession, d: str) -> DataFrame:
    rows = _lines(spark, d, "l_orderkey", "l_partkey", "l_quantity", "l_discount", "l_tax", "l_returnflag", "l_linestatus")
    rows = rows.join(table(spark, d, "orders", "o_orderkey", "o_custkey", "o_orderstatus", "o_orderpriority"), F.col("l_orderkey") == F.col("o_orderkey"))
    rows = rows.join(table(spark, d, "customer", "c_custkey", "c_mktsegment", "c_nationkey"), F.col("o_custkey") == F.col("c_custkey"))
    rows = rows.join(table(spark, d, "part", "p_partkey", "p_brand", "p_type", "p_size"), F.col("l_partkey") == F.col("p_partkey"))
    whole = lambda c: F.round(F.col(c) * 100).cast("int")
    made = {"rf": F.col("l_returnflag"), "ls": F.col("l_linestatus"), "disc": whole("l_discount"), "tax": whole("l_tax"), "qty": F.floor(F.col("l_quantity") / 10).cast("int"), "os": F.col("o_orderstatus"), "op": F.col("o_orderpriority"), "seg": F.col("c_mktsegment"), "br": F.col("p_brand"), "ty": F.col("p_type"), "sz": F.floor(F.col("p_size") / 10).cast("int"), "nat": F.col("c_nationkey")}
    made_tx = t.from_attributes(rows.withColumn("tid", F.monotonically_increasing_id()), "tid", made, "l_orderkey")
    return made_tx.withColumnRenamed("l_orderkey", "slot")


def user_day(spark: SparkSession, d: str) -> DataFrame:
    rows = table(spark, d, "events", "ts", "user_id", "event_type", "props")
    item = F.concat_ws(":", "event_type", F.get_json_object("props", "$.k"))
    return t.from_long(rows, F.col("user_id") * 100 + F.dayofmonth("ts"), item)


def docs_small(spark: SparkSession, d: str) -> DataFrame:
    """All documents, as in docs_big; only the slots differ."""
    return docs_big(spark, d)


def docs_big(spark: SparkSession, d: str) -> DataFrame:
    return t.from_text(dealt(spark, d, "documents", "doc_id", "text"), "doc_id", "text")


def page_links(spark: SparkSession, d: str) -> DataFrame:
    return t.from_html_links(dealt(spark, d, "pages", "page_id", "html"), "page_id", "html")


def cust_brandtype(spark: SparkSession, d: str) -> DataFrame:
    rows = _lines(spark, d, "l_orderkey", "l_partkey").join(table(spark, d, "part", "p_partkey", "p_type", "p_brand"), F.col("l_partkey") == F.col("p_partkey"))
    rows = rows.join(table(spark, d, "orders", "o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey"))
    return t.from_long(rows, "o_custkey", F.concat_ws("|", "p_type", "p_brand"))


def page_text(spark: SparkSession, d: str) -> DataFrame:
    return t.from_html_text(dealt(spark, d, "pages", "page_id", "html"), "page_id", "html")


def conv_tokens(spark: SparkSession, d: str) -> DataFrame:
    rows = t.to_long(t.from_text(dealt(spark, d, "conversations", "conv_id", "text"), "conv_id", "text"))
    return t.from_long(rows, "tid", "item")


@dataclass(frozen=True)
class Workload:
    """``support``: minimum share of transactions, exact. ``sql``: the rows (tid, item), for checking;
    ``ids``: the rows (tid) of all transactions, with items or not."""

    make: Callable[[SparkSession, str], DataFrame]
    support: Fraction
    sql: str
    ids: str
    slot: str = "tid"


_TOKENS = "SELECT DISTINCT {id} AS tid, unnest(regexp_extract_all(lower({text}), '[a-z]+')) AS item FROM {table}"
_PART = "lineitem JOIN part ON l_partkey = p_partkey"
_ATTRS = "['rf=' || l_returnflag, 'ls=' || l_linestatus, 'disc=' || round(l_discount * 100)::INT, 'tax=' || round(l_tax * 100)::INT, 'qty=' || floor(l_quantity / 10)::INT, 'os=' || o_orderstatus, 'op=' || o_orderpriority, 'seg=' || c_mktsegment, 'br=' || p_brand, 'ty=' || p_type, 'sz=' || (p_size // 10), 'nat=' || c_nationkey]"
_ROWS = f"SELECT row_number() OVER () * 4294967296 + l_orderkey AS tid, {_ATTRS} AS items FROM {_PART} JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey"
_FROM_TX = "SELECT DISTINCT tid FROM tx"

WORKLOADS = {
    "example": Workload(order_flags, Fraction(1, 8), "SELECT DISTINCT l_orderkey AS tid, l_returnflag AS item FROM lineitem WHERE l_quantity >= 20 AND l_orderkey IS NOT NULL AND l_returnflag IS NOT NULL", "SELECT DISTINCT l_orderkey AS tid FROM lineitem WHERE l_orderkey IS NOT NULL"),
    "basket_brand": Workload(basket_brand, Fraction(1, 200), f"SELECT DISTINCT l_orderkey AS tid, p_brand AS item FROM {_PART}", _FROM_TX),
    "basket_part": Workload(basket_part, Fraction(1, 5000), "SELECT DISTINCT l_orderkey AS tid, l_partkey::VARCHAR AS item FROM lineitem", _FROM_TX),
    "line_attrs": Workload(line_attrs, Fraction(1, 20), f"SELECT tid, unnest(items) AS item FROM ({_ROWS})", _FROM_TX, "slot"),
    "user_day": Workload(user_day, Fraction(1, 200), "SELECT DISTINCT user_id * 100 + day(ts) AS tid, event_type || ':' || json_extract_string(props, '$.k') AS item FROM events", _FROM_TX),
    "docs_small": Workload(docs_small, Fraction(2, 5), _TOKENS.format(id="doc_id", text="text", table="documents"), "SELECT doc_id AS tid FROM documents", "tid div 4"),
    "docs_big": Workload(docs_big, Fraction(2, 5), _TOKENS.format(id="doc_id", text="text", table="documents"), "SELECT doc_id AS tid FROM documents"),
    "page_links": Workload(page_links, Fraction(1, 10), "SELECT DISTINCT page_id AS tid, unnest(regexp_extract_all(html, 'href=\"/([a-z]+)', 1)) AS item FROM pages", "SELECT page_id AS tid FROM pages"),
    "cust_brandtype": Workload(cust_brandtype, Fraction(1, 10), f"SELECT DISTINCT o_custkey AS tid, p_type || '|' || p_brand AS item FROM {_PART} JOIN orders ON l_orderkey = o_orderkey", _FROM_TX),
    "page_text": Workload(page_text, Fraction(4, 5), _TOKENS.format(id="page_id", text="regexp_replace(html, '<[^>]*>', '', 'g')", table="pages"), "SELECT page_id AS tid FROM pages"),
    "conv_tokens": Workload(conv_tokens, Fraction(7, 10), _TOKENS.format(id="conv_id", text="text", table="conversations"), _FROM_TX),
    "basket_supp": Workload(basket_supp, Fraction(1, 1000), "SELECT DISTINCT l_orderkey AS tid, l_suppkey::VARCHAR AS item FROM lineitem", _FROM_TX),
}
