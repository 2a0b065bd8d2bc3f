"""Record adapters: each source table as rec_id, arrival_key, ts, sort_key, payload, n_bytes.

Rows with a null payload are dropped; null_payloads() counts them.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Bytes of a document-index entry (document number and block number).
DOC_INDEX_ENTRY = 12


def _shape(df: DataFrame, rec_id: Column, payload: Column, sort_key: Column, ts: Column | None = None) -> DataFrame:
    out = df.select(rec_id.cast("long").alias("rec_id"), rec_id.cast("long").alias("arrival_key"), (F.lit(None) if ts is None else ts).cast("timestamp").alias("ts"), sort_key.cast("string").alias("sort_key"), payload.alias("payload"))
    return out.where(F.col("payload").isNotNull()).withColumn("n_bytes", F.octet_length("payload").cast("long"))


def utf8(col: Column) -> Column:
    return F.encode(col, "UTF-8")


def url_key(url: Column) -> Column:
    """Host labels reversed, then path and query, so that pages of a site are neighbours."""
    host = F.lower(F.coalesce(F.parse_url(url, F.lit("HOST")), F.lit("")))
    rest = F.regexp_replace(url, "^[a-zA-Z]+://[^/]*", "")
    return F.concat(F.array_join(F.reverse(F.split(host, "\\.")), "."), rest)


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return _shape(df, F.col("doc_id"), utf8(F.col("text")), F.concat_ws("|", "source", "lang", F.lpad(F.col("doc_id").cast("string"), 19, "0")))


def pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/pages.parquet")
    return _shape(df, F.col("page_id"), utf8(F.col("html")), url_key(F.col("url")))


def conversations(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One record per conversation: its turns in order, as `role: text` lines."""
    df = spark.read.parquet(f"{sf_dir}/conversations.parquet")
    line = F.concat(F.coalesce("role", F.lit("")), F.lit(": "), F.coalesce("text", F.lit("")), F.lit("\n"))
    joined = df.groupBy("conv_id").agg(F.array_sort(F.collect_list(F.struct("turn", line.alias("line")))).alias("turns"))
    return _shape(joined, F.col("conv_id"), utf8(F.array_join(F.col("turns.line"), "")), F.lpad(F.col("conv_id").cast("string"), 19, "0"))


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One log line per event."""
    df = spark.read.parquet(f"{sf_dir}/events.parquet")
    line = F.concat_ws(" ", F.date_format("ts", "yyyy-MM-dd HH:mm:ss"), F.col("user_id").cast("string"), "event_type", "props")
    return _shape(df, F.col("event_id"), utf8(F.concat(line, F.lit("\n"))), F.lpad(F.col("user_id").cast("string"), 19, "0"), F.col("ts"))


def orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One record per order: key, customer and date, then its lines as part|quantity, in line order."""
    o = spark.read.parquet(f"{sf_dir}/orders.parquet").select("o_orderkey", "o_custkey", "o_orderdate")
    l = spark.read.parquet(f"{sf_dir}/lineitem.parquet").select("l_orderkey", "l_linenumber", "l_partkey", "l_quantity")
    item = F.concat_ws("|", F.col("l_partkey").cast("string"), F.col("l_quantity").cast("int").cast("string"))
    lines = l.groupBy("l_orderkey").agg(F.array_sort(F.collect_list(F.struct("l_linenumber", item.alias("item")))).alias("items"))
    df = o.join(lines, F.col("o_orderkey") == F.col("l_orderkey"), "left")
    text = F.concat(F.concat_ws(",", F.col("o_orderkey").cast("string"), F.col("o_custkey").cast("string"), F.date_format("o_orderdate", "yyyy-MM-dd"), F.array_join(F.coalesce(F.col("items.item"), F.array().cast("array<string>")), ";")), F.lit("\n"))
    return _shape(df, F.col("o_orderkey"), utf8(text), F.date_format("o_orderdate", "yyyy-MM-dd"), F.col("o_orderdate"))


def benchmark(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/benchmark.parquet")
    return _shape(df, F.col("item_id"), utf8(F.col("text")), F.lpad(F.col("item_id").cast("string"), 19, "0"))


SOURCES = {"benchmark": benchmark, "documents": documents, "pages": pages, "conversations": conversations, "events": events, "orders": orders}


def records(spark: SparkSession, table: str, sf_dir: str) -> DataFrame:
    return SOURCES[table](spark, sf_dir)


def null_payloads(df: DataFrame, column: str) -> DataFrame:
    """How many rows of a source table records() leaves out."""
    return df.agg(F.count_if(F.col(column).isNull()).alias("dropped"), F.count(F.lit(1)).alias("rows"))
