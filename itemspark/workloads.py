"""The experiment workloads on the given tables: baskets, their SQL, and their thresholds."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from itemspark.baskets import Baskets, Threshold
from itemspark.session import table
from itemspark.toy import ROWS, toy


def _lines(spark: SparkSession, d: str) -> DataFrame:
    orders, part = table(spark, d, "orders"), table(spark, d, "part")
    lines = table(spark, d, "lineitem")
    return lines.join(orders, lines.l_orderkey == orders.o_orderkey).join(part, lines.l_partkey == part.p_partkey)


def cust_brand(spark: SparkSession, d: str) -> Baskets:
    return Baskets.from_columns(_lines(spark, d), "o_custkey", "p_brand")


def cust_mix(spark: SparkSession, d: str) -> Baskets:
    items = F.array(F.concat(F.lit("b:"), "p_brand"), F.concat(F.lit("t:"), "p_type"), F.concat(F.lit("n:"), "p_name"))
    return Baskets.from_columns(_lines(spark, d).select("o_custkey", F.explode(items).alias("item")), "o_custkey", "item")


#: Attribute -> (Spark expression, the same for DuckDB).
_RECORD = {
    "rf": "l_returnflag",
    "ls": "l_linestatus",
    "disc": "CAST(round(l_discount * 100) AS INT)",
    "tax": "CAST(round(l_tax * 100) AS INT)",
    "qty": "CAST(floor(l_quantity / 10) AS INT)",
    "sy": "year(l_shipdate)",
    "st": "o_orderstatus",
    "pr": "o_orderpriority",
    "oy": "year(o_orderdate)",
    "br": "p_brand",
    "ty": "p_type",
    "sz": "CAST(floor(p_size / 10) AS INT)",
    "seg": "c_mktsegment",
    "cb": "CAST(floor(c_acctbal / 2000) AS INT)",
    "tp": "CAST(floor(o_totalprice / 100000) AS INT)",
}


def line_record(spark: SparkSession, d: str) -> Baskets:
    cust = table(spark, d, "customer")
    lines = table(spark, d, "lineitem").withColumn("row", F.monotonically_increasing_id())
    orders, part = table(spark, d, "orders"), table(spark, d, "part")
    rows = lines.join(orders, lines.l_orderkey == orders.o_orderkey).join(part, lines.l_partkey == part.p_partkey).join(cust, orders.o_custkey == cust.c_custkey)
    return Baskets.from_record(rows, "row", {k: F.expr(v) for k, v in _RECORD.items()}, unique=True)


def en_words(spark: SparkSession, d: str) -> Baskets:
    return Baskets.from_text(table(spark, d, "documents").filter("lang = 'en'"), "doc_id", "text")


def doc_words(spark: SparkSession, d: str) -> Baskets:
    return Baskets.from_text(table(spark, d, "documents"), "doc_id", "text")


def conv_words(spark: SparkSession, d: str) -> Baskets:
    return Baskets.from_text(table(spark, d, "conversations"), "conv_id", "text")


def embed_sign(spark: SparkSession, d: str) -> Baskets:
    return Baskets.from_array(table(spark, d, "embeddings"), "vec_id", "embedding", lambda v: v > 0)


def order_part(spark: SparkSession, d: str) -> Baskets:
    return Baskets.from_columns(table(spark, d, "lineitem"), "l_orderkey", "l_partkey")


def order_brand(spark: SparkSession, d: str) -> Baskets:
    lines, part = table(spark, d, "lineitem"), table(spark, d, "part")
    return Baskets.from_columns(lines.join(part, lines.l_partkey == part.p_partkey), "l_orderkey", "p_brand")


def user_day(spark: SparkSession, d: str) -> Baskets:
    day = F.date_format("ts", "yyyy-MM-dd")
    return Baskets.from_columns(table(spark, d, "events"), F.concat_ws("/", F.col("user_id").cast("string"), day), "event_type")


def user_props(spark: SparkSession, d: str) -> Baskets:
    return Baskets.from_columns(table(spark, d, "events"), "user_id", F.get_json_object("props", "$.k"))


def en_words_star(spark: SparkSession, d: str) -> Baskets:
    return en_words(spark, d).drop_ubiquitous()


def cust_mix_star(spark: SparkSession, d: str) -> Baskets:
    return cust_mix(spark, d).drop_ubiquitous()


def toy_baskets(spark: SparkSession, d: str) -> Baskets:
    return toy(spark)


MAKE = {f.__name__: f for f in (cust_brand, cust_mix, line_record, en_words, doc_words, conv_words, embed_sign, order_part, order_brand, user_day, user_props, en_words_star, cust_mix_star)} | {"toy": toy_baskets}

_JOIN = "lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey"
_WORDS = "SELECT DISTINCT {tid} AS tid, item FROM (SELECT {tid}, unnest(string_split_regex(lower(text), '[^\\p{{L}}]+')) AS item FROM {table} {where}) WHERE item <> ''"
SQL = {
    "toy": "SELECT * FROM (VALUES " + ", ".join(f"({t}, '{i}')" for t, items in ROWS.items() for i in items) + ") v(tid, item)",
    "cust_brand": f"SELECT DISTINCT o_custkey AS tid, p_brand AS item FROM {_JOIN}",
    "cust_mix": f"SELECT DISTINCT tid, item FROM (SELECT o_custkey AS tid, unnest(['b:' || p_brand, 't:' || p_type, 'n:' || p_name]) AS item FROM {_JOIN})",
    "line_record": "SELECT tid, unnest([" + ", ".join(f"'{k}=' || {v}" for k, v in _RECORD.items()) + "]) AS item FROM (SELECT *, row_number() OVER () AS tid FROM lineitem) JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey JOIN customer ON o_custkey = c_custkey",
    "en_words": _WORDS.format(tid="doc_id", table="documents", where="WHERE lang = 'en'"),
    "doc_words": _WORDS.format(tid="doc_id", table="documents", where=""),
    "conv_words": _WORDS.format(tid="conv_id", table="conversations", where=""),
    "embed_sign": "SELECT vec_id AS tid, CAST(pos AS VARCHAR) AS item FROM (SELECT vec_id, generate_subscripts(embedding, 1) AS pos, unnest(embedding) AS value FROM embeddings) WHERE value > 0",
    "order_part": "SELECT DISTINCT l_orderkey AS tid, CAST(l_partkey AS VARCHAR) AS item FROM lineitem",
    "order_brand": "SELECT DISTINCT l_orderkey AS tid, p_brand AS item FROM lineitem JOIN part ON l_partkey = p_partkey",
    "user_day": "SELECT DISTINCT user_id || '/' || strftime(ts, '%Y-%m-%d') AS tid, event_type AS item FROM events",
    "user_props": "SELECT DISTINCT user_id AS tid, json_extract_string(props, '$.k') AS item FROM events",
}
#: Workloads whose common items are removed after the number of transactions is taken.
STAR = {"en_words_star": "en_words", "cust_mix_star": "cust_mix"}


def basket_sql(name: str) -> str:
    """CTEs ``b`` (tid, item) and ``n`` (n): the workload in DuckDB."""
    base = SQL[STAR.get(name, name)]
    out = f"b0 AS MATERIALIZED ({base}), n AS MATERIALIZED (SELECT count(DISTINCT tid) AS n FROM b0), "
    if name in STAR:
        return out + "b AS MATERIALIZED (SELECT * FROM b0 WHERE item NOT IN (SELECT item FROM b0 GROUP BY item HAVING count(*) * 5 >= 4 * (SELECT n FROM n)))"
    return out + "b AS (SELECT * FROM b0)"


def threshold_sql(t: Threshold) -> str:
    return f"{t.count}" if t.count is not None else f"(SELECT ({t.num} * n + {t.den} - 1) // {t.den} FROM n)"


def freq_sql(name: str, t: Threshold, width: int = 65_536) -> str:
    """CTE ``freq`` (itemset, k, support): every frequent set by extending with a later item."""
    return f"""{basket_sql(name)},
m AS MATERIALIZED (SELECT {threshold_sql(t)} AS m),
t AS MATERIALIZED (SELECT tid, row_number() OVER (ORDER BY tid) AS t FROM (SELECT DISTINCT tid FROM b0)),
v AS MATERIALIZED (SELECT item, bitstring_agg(CAST(t AS INT), 1, {width}) AS bits FROM b JOIN t USING (tid) GROUP BY item HAVING count(*) >= (SELECT m FROM m)),
freq0 AS (
  SELECT item AS itemset, item AS last, 1 AS k, bits FROM v
  UNION ALL SELECT r.itemset || ',' || v.item, v.item, r.k + 1, r.bits & v.bits FROM freq0 r JOIN v ON v.item > r.last WHERE bit_count(r.bits & v.bits) >= (SELECT m FROM m)),
freq AS MATERIALIZED (SELECT itemset, CAST(k AS INT) AS k, CAST(bit_count(bits) AS BIGINT) AS support FROM freq0)"""


def mined_sql(name: str, t: Threshold, tail: str = "SELECT itemset, k, support FROM freq", width: int = 65_536) -> str:
    return f"WITH RECURSIVE {freq_sql(name, t, width)} {tail}"
