"""The workload matrices on the given tables, in DataFrames and as SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..matrix import MatrixHandle
from ..sources.tables import BROADCAST_KEYS, bigrams, cells, from_columns, from_html, from_table, from_text, from_vectors, json_property, load_table

#: Numeric columns of the line table that make a dense matrix of four columns.
LINE_COLUMNS = ["l_quantity", "l_extendedprice", "l_discount", "l_tax"]


def events_hour(spark: SparkSession, d: str) -> MatrixHandle:
    """user x (event type, hour) -> cents: whole numbers, so sums are exact."""
    e = load_table(spark, d, "events").select("user_id", "event_type", F.hour("ts").alias("hour"), F.round(F.col("value") * 100).alias("cents"))
    return from_table(e, "user_id", ["event_type", "hour"], "cents")


def events_daytime(spark: SparkSession, d: str) -> MatrixHandle:
    return events_hour(spark, d).only_columns("hour between 8 and 17")


def region_customers(spark: SparkSession, d: str, region: str) -> DataFrame:
    nations = load_table(spark, d, "nation").join(F.broadcast(load_table(spark, d, "region").where(F.col("r_name") == region)), F.col("n_regionkey") == F.col("r_regionkey"))
    return load_table(spark, d, "customer").join(F.broadcast(nations), F.col("c_nationkey") == F.col("n_nationkey")).select(F.col("c_custkey").alias("row_id"))


def keyed(a: MatrixHandle) -> DataFrame:
    """The dictionary with one text key."""
    keys = [c for c in a.columns.columns if c != "col_id"]
    out = a.columns.select("col_id", F.concat_ws("|", *(F.col(k).cast("string") for k in keys)).alias("col"))
    return out if a.n <= BROADCAST_KEYS else out.hint("merge")


def line_sales(spark: SparkSession, d: str) -> DataFrame:
    line = load_table(spark, d, "lineitem").select("l_orderkey", "l_partkey", "l_quantity")
    orders = load_table(spark, d, "orders").select("o_orderkey", "o_custkey")
    part = load_table(spark, d, "part").select("p_partkey", "p_brand", "p_type")
    return line.join(orders, line.l_orderkey == orders.o_orderkey).join(part, line.l_partkey == part.p_partkey)


def customer_brandtype(spark: SparkSession, d: str) -> MatrixHandle:
    return from_table(line_sales(spark, d), "o_custkey", ["p_brand", "p_type"], "l_quantity")


def document_bigram(spark: SparkSession, d: str) -> MatrixHandle:
    return from_text(load_table(spark, d, "documents"), "doc_id", "text")


def order_part(spark: SparkSession, d: str) -> MatrixHandle:
    return from_table(load_table(spark, d, "lineitem"), "l_orderkey", ["l_partkey"], "l_quantity")


def part_supplier(spark: SparkSession, d: str) -> MatrixHandle:
    return from_table(load_table(spark, d, "lineitem"), "l_partkey", ["l_suppkey"], "l_quantity")


def embedding(spark: SparkSession, d: str) -> MatrixHandle:
    return from_vectors(load_table(spark, d, "embeddings"), "vec_id", "embedding", 64)


def lineitem_numeric(spark: SparkSession, d: str) -> MatrixHandle:
    # the row id never enters a result
    return from_columns(load_table(spark, d, "lineitem").withColumn("_row", F.monotonically_increasing_id()), "_row", LINE_COLUMNS)


def page_tag(spark: SparkSession, d: str) -> MatrixHandle:
    return from_html(load_table(spark, d, "pages"), "page_id", "html")


def conversation_bigram(spark: SparkSession, d: str) -> MatrixHandle:
    return from_text(load_table(spark, d, "conversations"), "conv_id", "text")


def benchmark_bigram(spark: SparkSession, d: str) -> MatrixHandle:
    return from_text(load_table(spark, d, "benchmark"), "item_id", "text")


def events_kind(spark: SparkSession, d: str) -> MatrixHandle:
    e = json_property(load_table(spark, d, "events"), "props", "$.k").select("user_id", "event_type", "prop", F.round(F.col("value") * 100).alias("cents"))
    return from_table(e, "user_id", ["event_type", "prop"], "cents")


def bigram_cells(spark: SparkSession, d: str, table: str, row: str) -> DataFrame:
    return cells(bigrams(load_table(spark, d, table), row, "text"), "row_id", ["key1", "key2"])


_BIGRAM = "SELECT {row}::BIGINT i, substr(w, 1, 1) k1, substr(w, 2, 1) k2, count(*)::DOUBLE v FROM (SELECT {row}, unnest(regexp_extract_all(lower(coalesce(text, '')), '[a-z]{{2,}}')) w FROM {table}) GROUP BY 1, 2, 3"
#: Cells (i, k1, k2, v) of each workload as SQL.
CELLS = {
    "bigram": _BIGRAM.format(row="doc_id", table="documents"),
    "conv": _BIGRAM.format(row="conv_id", table="conversations"),
    "bench": _BIGRAM.format(row="item_id", table="benchmark"),
    "events": "SELECT user_id::BIGINT i, event_type k1, hour(ts)::BIGINT k2, sum(round(value * 100))::DOUBLE v FROM events GROUP BY 1, 2, 3 HAVING sum(round(value * 100)) <> 0",
    "brandtype": "SELECT o_custkey::BIGINT i, p_brand k1, p_type k2, sum(l_quantity)::DOUBLE v FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey GROUP BY 1, 2, 3",
    "orderpart": "SELECT l_orderkey::BIGINT i, l_partkey::BIGINT k1, 0 k2, sum(l_quantity)::DOUBLE v FROM lineitem GROUP BY 1, 2",
    "partsupp": "SELECT l_partkey::BIGINT i, l_suppkey::BIGINT k1, 0 k2, sum(l_quantity)::DOUBLE v FROM lineitem GROUP BY 1, 2",
}
#: How many rows each has, those without a nonzero too.
ROWS = {
    "bigram": "SELECT count(DISTINCT doc_id) FROM documents",
    "conv": "SELECT count(DISTINCT conv_id) FROM conversations",
    "bench": "SELECT count(DISTINCT item_id) FROM benchmark",
    "events": "SELECT count(DISTINCT user_id) FROM events",
    "brandtype": "SELECT count(DISTINCT o_custkey) FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey",
    "orderpart": "SELECT count(DISTINCT l_orderkey) FROM lineitem",
    "partsupp": "SELECT count(DISTINCT l_partkey) FROM lineitem",
}
#: A band of hours of the events matrix.
CELLS["daytime"] = f"SELECT * FROM ({CELLS['events']}) WHERE k2 BETWEEN 8 AND 17"
MATRICES = {"bigram": document_bigram, "events": events_hour, "brandtype": customer_brandtype, "orderpart": order_part, "partsupp": part_supplier, "conv": conversation_bigram, "bench": benchmark_bigram, "daytime": events_daytime}
