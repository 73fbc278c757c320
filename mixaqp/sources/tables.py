"""Base tables with explicit schemas, and the views that templates read.

A view is a lazy frame: columns that a template doesn't use are pruned from the scan.
"""
from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.columns import day_offset, hour_offset

BASE_DAY, BASE_HOUR = "1995-01-01", "2024-01-01 00:00:00"
SCHEMAS = {
    "region": "r_regionkey int, r_name string",
    "nation": "n_nationkey int, n_name string, n_regionkey int",
    "customer": "c_custkey bigint, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string",
    "supplier": "s_suppkey bigint, s_name string, s_nationkey int, s_acctbal double",
    "part": "p_partkey bigint, p_name string, p_brand string, p_type string, p_size int, p_retailprice double",
    "orders": "o_orderkey bigint, o_custkey bigint, o_orderstatus string, o_totalprice double, o_orderdate timestamp_ntz, o_orderpriority string",
    "lineitem": "l_orderkey bigint, l_partkey bigint, l_suppkey bigint, l_linenumber int, l_quantity double, l_extendedprice double, l_discount double, l_tax double, l_returnflag string, l_linestatus string, l_shipdate timestamp_ntz",
    "events": "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string",
    "documents": "doc_id bigint, text string, lang string, source string, n_chars bigint",
    "embeddings": "vec_id bigint, embedding array<float>, label int",
    "pages": "page_id bigint, url string, html string",
    "benchmark": "item_id bigint, text string",
    "labels": "doc_id bigint, quality int, toxic int",
    "conversations": "conv_id bigint, turn bigint, role string, text string",
}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.schema(SCHEMAS[name]).parquet(f"{sf_dir}/{name}.parquet")


def words(text: Column) -> Column:
    """Blank-separated pieces of a text."""
    return F.size(F.split(text, " ")).cast("double")


def row_key(*parts: Column) -> Column:
    return F.concat_ws("|", *[p.cast("string") for p in parts])


def cents(c: str) -> Column:
    return F.round(F.col(c) * 100).cast("bigint")


def lineitem(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = table(spark, sf_dir, "lineitem").withColumn("ship_day", day_offset(F.col("l_shipdate"), BASE_DAY))
    key = row_key(F.col("l_orderkey"), F.col("l_linenumber"), F.col("l_partkey"), F.col("l_suppkey"), cents("l_extendedprice"), F.col("ship_day"))
    return df.withColumn("row_key", key)


def line_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    part = table(spark, sf_dir, "part").select("p_partkey", "p_retailprice")
    return lineitem(spark, sf_dir).join(part, F.col("l_partkey") == F.col("p_partkey")).withColumn("line_value", F.col("l_quantity") * F.col("p_retailprice"))


def orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = table(spark, sf_dir, "orders")
    return df.withColumns({"order_day": day_offset(F.col("o_orderdate"), BASE_DAY), "row_key": F.col("o_orderkey").cast("string")})


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "events").withColumns({"event_hour": hour_offset(F.col("ts"), BASE_HOUR), "row_key": F.col("event_id").cast("string")})


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "documents").withColumns({"n_words": words(F.col("text")), "row_key": F.col("doc_id").cast("string")})


def order_star(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Facts stay in place; dimensions come to them by key."""
    customer = table(spark, sf_dir, "customer").join(table(spark, sf_dir, "nation"), F.col("c_nationkey") == F.col("n_nationkey"))
    customer = customer.join(table(spark, sf_dir, "region"), F.col("n_regionkey") == F.col("r_regionkey")).select("c_custkey", "c_acctbal", "c_mktsegment", "n_name", "r_name")
    return orders(spark, sf_dir).join(customer, F.col("o_custkey") == F.col("c_custkey"))


def part(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "part").withColumn("row_key", F.col("p_partkey").cast("string"))


def conversations(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = table(spark, sf_dir, "conversations")
    return df.withColumns({"text_len": F.length("text").cast("double"), "row_key": row_key(F.col("conv_id"), F.col("turn"))})


def embeddings(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = F.col("embedding").cast("array<double>")
    norm = F.sqrt(F.aggregate(v, F.lit(0.0), lambda a, x: a + x * x))
    return table(spark, sf_dir, "embeddings").withColumns({"vec_first": F.get(v, 0), "vec_norm": norm, "row_key": F.col("vec_id").cast("string")})


def pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    host = F.regexp_extract("url", "://([^/?#]*)", 1)
    return table(spark, sf_dir, "pages").withColumns(
        {
            "host_suffix": F.regexp_extract(host, r"([^.]*)$", 1),
            "html_len": F.length("html").cast("double"),
            "n_links": ((F.length("html") - F.length(F.replace("html", F.lit("<a ")))) / 3).cast("double"),
            "row_key": F.col("page_id").cast("string"),
        }
    )


def doc_labels(spark: SparkSession, sf_dir: str) -> DataFrame:
    return documents(spark, sf_dir).join(table(spark, sf_dir, "labels"), "doc_id")


def suppliers(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = table(spark, sf_dir, "supplier").join(table(spark, sf_dir, "nation"), F.col("s_nationkey") == F.col("n_nationkey"))
    return df.withColumn("row_key", F.col("s_suppkey").cast("string"))


def benchmark(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = table(spark, sf_dir, "benchmark")
    return df.withColumns({"text_len": F.length("text").cast("double"), "n_words": words(F.col("text")), "row_key": F.col("item_id").cast("string")})


VIEWS = {f.__name__: f for f in (lineitem, line_parts, orders, events, documents, order_star, part, conversations, embeddings, pages, doc_labels, suppliers, benchmark)}

# The same views for the SQL oracles.
DAYS = "CAST(date_diff('day', DATE '1995-01-01', CAST({} AS DATE)) AS BIGINT)"
LINE_KEY = "concat_ws('|', l_orderkey, l_linenumber, l_partkey, l_suppkey, CAST(round(l_extendedprice * 100) AS BIGINT), " + DAYS.format("l_shipdate") + ")"
LINE_SQL = f"SELECT *, {DAYS.format('l_shipdate')} AS ship_day, {LINE_KEY} AS row_key FROM lineitem"
SQL_VIEWS = {
    "lineitem": LINE_SQL,
    "line_parts": f"SELECT l.*, p_retailprice, l_quantity * p_retailprice AS line_value FROM ({LINE_SQL}) l JOIN part ON l_partkey = p_partkey",
    "orders": f"SELECT *, {DAYS.format('o_orderdate')} AS order_day, CAST(o_orderkey AS VARCHAR) AS row_key FROM orders",
    "events": "SELECT *, (epoch_us(ts) - epoch_us(TIMESTAMP '2024-01-01 00:00:00')) / 3.6e9 AS event_hour, CAST(event_id AS VARCHAR) AS row_key FROM events",
    "documents": "SELECT *, CAST(len(string_split(text, ' ')) AS DOUBLE) AS n_words, CAST(doc_id AS VARCHAR) AS row_key FROM documents",
    "order_star": f"SELECT o.*, {DAYS.format('o_orderdate')} AS order_day, CAST(o_orderkey AS VARCHAR) AS row_key, c_acctbal, c_mktsegment, n_name, r_name FROM orders o JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey",
    "part": "SELECT *, CAST(p_partkey AS VARCHAR) AS row_key FROM part",
    "conversations": "SELECT *, CAST(length(text) AS DOUBLE) AS text_len, concat_ws('|', conv_id, turn) AS row_key FROM conversations",
    "embeddings": "SELECT *, CAST(embedding[1] AS DOUBLE) AS vec_first, sqrt(list_sum(list_transform(embedding, lambda v: CAST(v AS DOUBLE) * CAST(v AS DOUBLE)))) AS vec_norm, CAST(vec_id AS VARCHAR) AS row_key FROM embeddings",
    "pages": "SELECT *, regexp_extract(regexp_extract(url, '://([^/?#]*)', 1), '([^.]*)$', 1) AS host_suffix, CAST(length(html) AS DOUBLE) AS html_len, (length(html) - length(replace(html, '<a ', ''))) / 3.0 AS n_links, CAST(page_id AS VARCHAR) AS row_key FROM pages",
    "doc_labels": "SELECT d.*, CAST(len(string_split(text, ' ')) AS DOUBLE) AS n_words, CAST(d.doc_id AS VARCHAR) AS row_key, quality, toxic FROM documents d JOIN labels l ON d.doc_id = l.doc_id",
    "suppliers": "SELECT *, CAST(s_suppkey AS VARCHAR) AS row_key FROM supplier JOIN nation ON s_nationkey = n_nationkey",
    "benchmark": "SELECT *, CAST(length(text) AS DOUBLE) AS text_len, CAST(len(string_split(text, ' ')) AS DOUBLE) AS n_words, CAST(item_id AS VARCHAR) AS row_key FROM benchmark",
}


def view(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return VIEWS[name](spark, sf_dir)
