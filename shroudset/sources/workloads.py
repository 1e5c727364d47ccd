"""Transaction builders over the given tables, with a public universe for each, and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from shroudset.sources.tables import Transactions, from_rows, read_table

WORD_PATTERN = "[a-z]+"


def _words(df: DataFrame, tid: str, text: str = "text") -> DataFrame:
    found = F.regexp_extract_all(F.lower(F.coalesce(F.col(text), F.lit(""))), F.lit(WORD_PATTERN), F.lit(0))
    return df.select(F.col(tid).alias("tid"), F.explode(F.array_distinct(found)).alias("item"))


def public_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Words of the benchmark table: they do not depend on the private documents."""
    return _words(read_table(spark, sf_dir, "benchmark"), "item_id").select("item").distinct()


def _lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    line = read_table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey")
    part = read_table(spark, sf_dir, "part").select("p_partkey", "p_brand", "p_type")
    return line.join(part, line.l_partkey == part.p_partkey)


def doc_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _words(read_table(spark, sf_dir, "documents"), "doc_id")


def conv_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _words(read_table(spark, sf_dir, "conversations"), "conv_id")


def page_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Words of pages with all markup: those of tags occur in every page, so very many itemsets tie."""
    return _words(read_table(spark, sf_dir, "pages"), "page_id", "html")


def page_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Words of pages outside scripts, styles and tags."""
    pages = read_table(spark, sf_dir, "pages")
    bare = F.regexp_replace(F.regexp_replace(F.col("html"), "(?is)<(script|style)[^>]*>.*?</(script|style)>", " "), "<[^>]*>", " ")
    return _words(pages.select("page_id", bare.alias("text")), "page_id")


def order_brands(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _lines(spark, sf_dir).select(F.col("l_orderkey").alias("tid"), F.col("p_brand").alias("item"))


def order_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read_table(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("tid"), F.col("l_partkey").cast("string").alias("item"))


def _customer_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    orders = read_table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    lines = _lines(spark, sf_dir)
    return lines.join(orders, lines.l_orderkey == orders.o_orderkey)


def cust_brands(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _customer_lines(spark, sf_dir).select(F.col("o_custkey").alias("tid"), F.col("p_brand").alias("item"))


def cust_brand_type(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _customer_lines(spark, sf_dir).select(F.col("o_custkey").alias("tid"), F.concat_ws("/", "p_brand", "p_type").alias("item"))


def order_attrs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ten attribute=value items for each order."""
    orders, customer = read_table(spark, sf_dir, "orders"), read_table(spark, sf_dir, "customer")
    nation, region = read_table(spark, sf_dir, "nation"), read_table(spark, sf_dir, "region")
    wide = orders.join(customer, orders.o_custkey == customer.c_custkey).join(F.broadcast(nation), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(region), F.col("n_regionkey") == F.col("r_regionkey"))
    values = {
        "status": F.col("o_orderstatus"), "priority": F.col("o_orderpriority"), "year": F.year("o_orderdate"), "quarter": F.quarter("o_orderdate"), "weekday": F.dayofweek("o_orderdate"),
        "segment": F.col("c_mktsegment"), "region": F.col("r_name"), "nation": F.col("n_name"), "balance": F.floor(F.col("c_acctbal") / 2000), "price": F.floor(F.least(F.col("o_totalprice"), F.lit(499999.0)) / 50000),
    }
    items = F.array(*[F.concat(F.lit(f"{k}="), v.cast("string")) for k, v in values.items()])
    return wide.select(F.col("o_orderkey").alias("tid"), F.explode(items).alias("item"))


def emb_signs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Dimension and sign of each coordinate."""
    at = read_table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("tid"), F.posexplode("embedding").alias("d", "x"))
    return at.select("tid", F.concat(F.col("d").cast("string"), F.when(F.col("x") < 0, "-").otherwise("+")).alias("item"))


def user_event_hours(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read_table(spark, sf_dir, "events").select(F.col("user_id").alias("tid"), F.concat_ws(":", "event_type", F.hour("ts").cast("string")).alias("item"))


BUILDERS: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f for f in (doc_words, conv_words, page_words, page_text, order_brands, order_parts, cust_brands, cust_brand_type, order_attrs, emb_signs, user_event_hours)
}


#: Declared domains of order attributes; names of nations and regions come from their tables. Fixed values.
ATTRIBUTE_DOMAINS: dict[str, tuple[str, ...] | range] = {
    "status": ("F", "O", "P"),
    "priority": ("1-URGENT", "2-HIGH", "3-MEDIUM", "4-NOT SPECIFIED", "5-LOW"),
    "year": range(1990, 2011),
    "quarter": range(1, 5),
    "weekday": range(1, 8),
    "segment": ("AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY"),
    "balance": range(-1, 6),
    "price": range(10),
}


#: Declared types of events. Fixed values.
EVENT_TYPES = ("click", "error", "purchase", "signup", "view")


def universe(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """Public items of a workload, from tables or domains that hold no transaction."""
    if name in ("doc_words", "conv_words", "page_words", "page_text"):
        return public_words(spark, sf_dir)
    part = read_table(spark, sf_dir, "part")
    if name in ("order_brands", "cust_brands"):
        return part.select(F.col("p_brand").alias("item")).distinct()
    if name == "cust_brand_type":
        brands, types = part.select("p_brand").distinct(), part.select("p_type").distinct()
        return brands.groupBy().agg(F.collect_set("p_brand").alias("b")).select(F.explode("b").alias("p_brand")).join(types, F.lit(True)).select(F.concat_ws("/", "p_brand", "p_type").alias("item"))
    if name == "order_parts":
        return part.select(F.col("p_partkey").cast("string").alias("item"))
    if name == "emb_signs":
        return spark.range(64).select(F.explode(F.array(*[F.concat(F.col("id").cast("string"), F.lit(s)) for s in "+-"])).alias("item"))
    if name == "user_event_hours":
        return spark.createDataFrame([(f"{kind}:{hour}",) for kind in EVENT_TYPES for hour in range(24)], "item string")
    if name == "order_attrs":
        declared = spark.createDataFrame([(f"{k}={v}",) for k, values in ATTRIBUTE_DOMAINS.items() for v in values], "item string")
        named = read_table(spark, sf_dir, "nation").select(F.concat(F.lit("nation="), "n_name").alias("item")).union(read_table(spark, sf_dir, "region").select(F.concat(F.lit("region="), "r_name").alias("item")))
        return declared.union(named.distinct())
    raise KeyError(name)


def workload(spark: SparkSession, sf_dir: str, name: str, public: bool = True) -> Transactions:
    """public=False keeps every item that occurs (for exact statistics only)."""
    return from_rows(BUILDERS[name](spark, sf_dir), "tid", "item", universe(spark, sf_dir, name) if public else None, name)


def _sql_words(table: str, tid: str, text: str = "text") -> str:
    return f"SELECT DISTINCT {tid}::VARCHAR AS tid, unnest(regexp_extract_all(lower(coalesce({text}, '')), '{WORD_PATTERN}')) AS item FROM {table}"


_SQL_LINES = "lineitem JOIN part ON l_partkey = p_partkey"
_SQL_CUST = f"{_SQL_LINES} JOIN orders ON l_orderkey = o_orderkey"

#: (tid, item), distinct, for each workload.
SQL: dict[str, str] = {
    "doc_words": _sql_words("documents", "doc_id"),
    "conv_words": _sql_words("conversations", "conv_id"),
    "page_words": _sql_words("pages", "page_id", "html"),
    "page_text": _sql_words("(SELECT page_id, regexp_replace(regexp_replace(html, '(?is)<(script|style)[^>]*>.*?</(script|style)>', ' ', 'g'), '<[^>]*>', ' ', 'g') AS text FROM pages)", "page_id"),
    "order_brands": f"SELECT DISTINCT l_orderkey::VARCHAR AS tid, p_brand AS item FROM {_SQL_LINES}",
    "order_parts": "SELECT DISTINCT l_orderkey::VARCHAR AS tid, l_partkey::VARCHAR AS item FROM lineitem",
    "cust_brands": f"SELECT DISTINCT o_custkey::VARCHAR AS tid, p_brand AS item FROM {_SQL_CUST}",
    "cust_brand_type": f"SELECT DISTINCT o_custkey::VARCHAR AS tid, p_brand || '/' || p_type AS item FROM {_SQL_CUST}",
    "order_attrs": """SELECT o_orderkey::VARCHAR AS tid, unnest(['status=' || o_orderstatus, 'priority=' || o_orderpriority, 'year=' || year(o_orderdate), 'quarter=' || quarter(o_orderdate),
 'weekday=' || (dayofweek(o_orderdate) + 1), 'segment=' || c_mktsegment, 'region=' || r_name, 'nation=' || n_name, 'balance=' || floor(c_acctbal / 2000)::BIGINT, 'price=' || floor(least(o_totalprice, 499999) / 50000)::BIGINT]) AS item
 FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey""",
    "emb_signs": "SELECT vec_id::VARCHAR AS tid, (d - 1)::VARCHAR || CASE WHEN embedding[d] < 0 THEN '-' ELSE '+' END AS item FROM embeddings, range(1, 65) AS r(d)",
    "user_event_hours": "SELECT DISTINCT user_id::VARCHAR AS tid, event_type || ':' || hour(ts) AS item FROM events",
}

#: (item): the public universe.
SQL_UNIVERSE: dict[str, str] = {
    "doc_words": f"SELECT DISTINCT item FROM ({_sql_words('benchmark', 'item_id')})",
    "order_brands": "SELECT DISTINCT p_brand AS item FROM part",
    "cust_brands": "SELECT DISTINCT p_brand AS item FROM part",
}


def sql_transactions(name: str, public: bool = True) -> str:
    if public and name in SQL_UNIVERSE:
        return f"SELECT tid, item FROM ({SQL[name]}) WHERE item IN ({SQL_UNIVERSE[name]})"
    return SQL[name]
