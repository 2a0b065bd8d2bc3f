"""Records, orders, offsets, bales, blocks, indexes and lifecycles."""

from __future__ import annotations

from pyspark.sql import functions as F

from coldstore.operators import bales
from coldstore.params import BaleConfig
from coldstore.queries.common import REC, Registry, blocks, offsets
from coldstore.sources.records import null_payloads, records

register = Registry()
BALE, BLOCK = 256 << 10, 16 << 10


def digest(col="payload"):
    return F.md5(F.hex(col).cast("binary"))


def placed(spark, sf, table="documents", order="arrival", bale=BALE, align="bytes"):
    return bales.assign_bales(bales.byte_offsets(records(spark, table, sf), order), bale, align)


for _t in REC:

    def _digests(spark, sf, t=_t):
        return records(spark, t, sf).select("rec_id", "n_bytes", digest().alias("digest"))

    register(f"records_{_t}", f"SELECT CAST(rec_id AS BIGINT) AS rec_id, CAST(length(h)//2 AS BIGINT) AS n_bytes, md5(h) AS digest FROM ({REC[_t]})")(_digests)


@register("records_events", "SELECT event_id AS rec_id, md5(strftime(ts, '%Y-%m-%d %H:%M:%S') || ' ' || user_id || ' ' || event_type || ' ' || props || chr(10)) AS digest FROM events")
def records_events(spark, sf):
    return records(spark, "events", sf).select("rec_id", F.md5("payload").alias("digest"))


@register("null_payloads", "SELECT count(*) FILTER (text IS NULL) AS dropped, count(*) AS rows FROM documents")
def null_rows(spark, sf):
    return null_payloads(spark.read.parquet(f"{sf}/documents.parquet"), "text")


@register("order_homogenised", "WITH " + offsets("documents", "homogenised") + " SELECT rec_id, off, n AS n_bytes FROM off")
def order_homogenised(spark, sf):
    return bales.byte_offsets(records(spark, "documents", sf), "homogenised").select("rec_id", "off", "n_bytes")


@register("order_url", """WITH k AS (SELECT page_id AS rec_id, octet_length(encode(html)) AS n, array_to_string(list_reverse(string_split(lower(regexp_extract(url, '^[a-zA-Z]+://([^/:?#]*)', 1)), '.')), '.') || regexp_replace(url, '^[a-zA-Z]+://[^/]*', '') AS k FROM pages)
SELECT rec_id, k AS sort_key, CAST(coalesce(sum(n) OVER (ORDER BY k, rec_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS off FROM k""")
def order_url(spark, sf):
    return bales.byte_offsets(records(spark, "pages", sf), "url").select("rec_id", "sort_key", "off")


@register("byte_offsets", "WITH " + offsets("documents") + " SELECT rec_id, off, n AS n_bytes FROM off")
def byte_offsets(spark, sf):
    return bales.byte_offsets(records(spark, "documents", sf)).select("rec_id", "off", "n_bytes")


@register("assign_bales", f"WITH {offsets('documents')}, e AS (SELECT *, unnest(range(off//{BALE}, (off+greatest(n,1)-1)//{BALE}+1)) AS b FROM off) SELECT rec_id, b AS bale_id, greatest(off, b*{BALE}) - b*{BALE} AS start, greatest(0, b*{BALE}-off) AS skip, least(off+n, (b+1)*{BALE}) - greatest(off, b*{BALE}) AS take FROM e")
def assign_bales(spark, sf):
    return placed(spark, sf).select("rec_id", "bale_id", "start", "skip", "take")


@register("assign_bales_whole_records", f"WITH {offsets('documents')}, b AS (SELECT *, off//{BALE} AS bale_id FROM off) SELECT rec_id, bale_id, off - min(off) OVER (PARTITION BY bale_id) AS start FROM b")
def assign_bales_whole(spark, sf):
    return placed(spark, sf, align="record").select("rec_id", "bale_id", "start")


@register("bales_by_day", "SELECT CAST(datediff('day', DATE '1970-01-01', CAST(ts AS DATE)) AS BIGINT) AS bale_id, count(*) AS records, CAST(sum(octet_length(encode(strftime(ts, '%Y-%m-%d %H:%M:%S') || ' ' || user_id || ' ' || event_type || ' ' || props)) + 1) AS BIGINT) AS raw_bytes FROM events GROUP BY 1")
def bales_by_day(spark, sf):
    return bales.bales_by_time(records(spark, "events", sf)).groupBy("bale_id").agg(F.count(F.lit(1)).alias("records"), F.sum("take").alias("raw_bytes"))


def _cut(name, table, bale, block, order="arrival"):
    @register(name, f"WITH {blocks(table, bale, block, order)} SELECT bale_id, block_no, CAST(length(h)//2 AS INT) AS raw_len, md5(h) AS digest FROM blk")
    def query(spark, sf):
        return bales.build_blocks(records(spark, table, sf), BaleConfig(bale, block, order)).select("bale_id", "block_no", "raw_len", digest().alias("digest"))


_cut("cut_blocks", "documents", BALE, BLOCK)
_cut("cut_blocks_homogenised", "documents", BALE, BLOCK, "homogenised")
_cut("cut_blocks_pages", "pages", BALE, 4 << 10)
_cut("cut_blocks_uneven", "documents", 100_003, 4_099)


for _name, _order, _bale, _block in (("cut_blocks_streamed", "homogenised", BALE, BLOCK), ("cut_blocks_streamed_uneven", "arrival", 100_003, 4_099)):

    def _streamed(spark, sf, order=_order, bale=_bale, block=_block):
        return bales.cut_blocks_streamed(records(spark, "documents", sf), BaleConfig(bale, block, order)).select("bale_id", "block_no", "raw_len", digest().alias("digest"))

    register(_name, f"WITH {blocks('documents', _bale, _block, _order)} SELECT bale_id, block_no, CAST(length(h)//2 AS INT) AS raw_len, md5(h) AS digest FROM blk")(_streamed)


@register("block_index", f"WITH {blocks('documents', BALE, BLOCK)}, n AS (SELECT bale_id, block_no, CAST(length(h)//2 AS INT) AS raw_len FROM blk) SELECT bale_id, block_no, CAST(coalesce(sum(raw_len) OVER (PARTITION BY bale_id ORDER BY block_no ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS raw_start, raw_len, CAST(coalesce(sum(raw_len) OVER (PARTITION BY bale_id ORDER BY block_no ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS stored_start, raw_len AS stored_len FROM n")
def block_index(spark, sf):
    from coldstore.operators.codecs import codec_of, encode_blocks

    return bales.block_index(encode_blocks(bales.cut_blocks(placed(spark, sf), BLOCK), codec_of("none")))


@register("doc_index", f"WITH {offsets('documents')}, e AS (SELECT *, unnest(range(off//{BALE}, (off+greatest(n,1)-1)//{BALE}+1)) AS b FROM off), p AS (SELECT rec_id, b AS bale_id, greatest(off, b*{BALE}) - b*{BALE} AS s, least(off+n, (b+1)*{BALE}) - greatest(off, b*{BALE}) AS t FROM e) SELECT rec_id, bale_id, s AS raw_start, t AS n_bytes, s//{BLOCK} AS first_block, (s+greatest(t,1)-1)//{BLOCK} AS last_block FROM p")
def doc_index(spark, sf):
    return bales.doc_index(placed(spark, sf), BLOCK).drop("skip")


NOW = "2024-02-10 12:00:00"


def _life(spark, sf):
    days = spark.read.parquet(f"{sf}/events.parquet").select(F.date_trunc("day", F.col("ts").cast("timestamp")).alias("opened")).distinct()
    ids = days.withColumn("bale_id", (F.unix_date(F.to_date("opened")) - 19723).cast("long"))
    return bales.lifecycle(ids, 1.0, 1.0, 31.0, F.lit(NOW).cast("timestamp"))


LIFE_SQL = f"d AS (SELECT DISTINCT date_trunc('day', ts) AS t0 FROM events), l AS (SELECT CAST(datediff('day', DATE '2024-01-01', CAST(t0 AS DATE)) AS BIGINT) AS bale_id, t0, t0 + INTERVAL 1 DAY AS t1, t0 + INTERVAL 2 DAY AS t2, t0 + INTERVAL 33 DAY AS t3 FROM d), st AS (SELECT *, CASE WHEN TIMESTAMP '{NOW}' < t0 THEN 'future' WHEN TIMESTAMP '{NOW}' < t1 THEN 'open' WHEN TIMESTAMP '{NOW}' < t2 THEN 'compressing' WHEN TIMESTAMP '{NOW}' < t3 THEN 'serving' ELSE 'expired' END AS state FROM l)"
STAMP = "yyyy-MM-dd HH:mm:ss"


@register("lifecycle", f"WITH {LIFE_SQL} SELECT bale_id, strftime(t1, '%Y-%m-%d %H:%M:%S') AS t1, strftime(t3, '%Y-%m-%d %H:%M:%S') AS t3, state FROM st")
def lifecycle(spark, sf):
    return _life(spark, sf).select("bale_id", F.date_format("t1", STAMP).alias("t1"), F.date_format("t3", STAMP).alias("t3"), "state")


@register("dict_lifetime", f"WITH {LIFE_SQL} SELECT a.bale_id, strftime(max(b.t3), '%Y-%m-%d %H:%M:%S') AS dict_until, count(*) AS users FROM st a JOIN st b ON b.bale_id BETWEEN a.bale_id AND a.bale_id + 3 GROUP BY 1")
def dict_lifetime(spark, sf):
    return bales.dict_lifetime(_life(spark, sf), 4).select("bale_id", F.date_format("dict_until", STAMP).alias("dict_until"), "users")


@register("expire", f"WITH {LIFE_SQL}, u AS (SELECT a.bale_id, max(b.t3) AS du FROM st a JOIN st b ON b.bale_id BETWEEN a.bale_id AND a.bale_id + 3 GROUP BY 1) SELECT bale_id, t3 <= TIMESTAMP '{NOW}' AS drop_blocks, du <= TIMESTAMP '{NOW}' AS drop_dictionary FROM st JOIN u USING (bale_id)")
def expire(spark, sf):
    return bales.expire(_life(spark, sf), 4, F.lit(NOW).cast("timestamp"))


QUERIES, ORACLES = register.queries, register.oracles
