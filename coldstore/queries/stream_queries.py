"""Streaming operators: each run over the event table as a stream, or in its batch form."""

from __future__ import annotations

from pyspark.sql import functions as F

from coldstore.queries.common import Registry
from coldstore.runtime import scratch_path
from coldstore.streaming import ingest

register = Registry()
STAMP = "yyyy-MM-dd HH:mm:ss"
LINE = "octet_length(encode(strftime(ts, '%Y-%m-%d %H:%M:%S') || ' ' || user_id || ' ' || event_type || ' ' || props)) + 1"


def batch(spark, sf):
    return ingest.log_records(spark.read.parquet(f"{sf}/events.parquet"))


def _stream(spark, sf):
    """The event table as a stream of one file."""
    return ingest.log_records(spark.readStream.schema(ingest.EVENTS).option("pathGlobFilter", "events.parquet").parquet(sf))


def stamped(df):
    return df.withColumns({c: F.date_format(c, STAMP) for c in ("t0", "t1")})


@register("windows_tumbling", f"SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS t0, strftime(date_trunc('day', ts) + INTERVAL 1 DAY, '%Y-%m-%d %H:%M:%S') AS t1, CAST(sum({LINE}) AS BIGINT) AS raw_bytes, count(*) AS records FROM events GROUP BY 1, 2")
def windows_tumbling(spark, sf):
    return stamped(ingest.time_bales(batch(spark, sf)))


@register("windows_sliding", f"WITH h AS (SELECT *, date_trunc('day', ts) + INTERVAL (6*(hour(ts)//6)) HOUR AS last FROM events), w AS (SELECT *, last - INTERVAL (6*k) HOUR AS s FROM h, range(4) r(k)) SELECT strftime(s, '%Y-%m-%d %H:%M:%S') AS t0, strftime(s + INTERVAL 1 DAY, '%Y-%m-%d %H:%M:%S') AS t1, CAST(sum({LINE}) AS BIGINT) AS raw_bytes, count(*) AS requests FROM w GROUP BY 1, 2")
def windows_sliding(spark, sf):
    return stamped(ingest.rate_monitor(batch(spark, sf)))


@register("windows_session", f"WITH g AS (SELECT *, CASE WHEN ts < lag(ts) OVER w + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)), s AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS sess FROM g) SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS t0, strftime(max(ts) + INTERVAL 30 MINUTE, '%Y-%m-%d %H:%M:%S') AS t1, count(*) AS requests, CAST(sum({LINE}) AS BIGINT) AS bytes FROM s GROUP BY user_id, sess")
def windows_session(spark, sf):
    return stamped(ingest.sessions(batch(spark, sf)))


@register("stream_time_bales", f"SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS t0, strftime(date_trunc('day', ts) + INTERVAL 1 DAY, '%Y-%m-%d %H:%M:%S') AS t1, CAST(sum({LINE}) AS BIGINT) AS raw_bytes, count(*) AS records FROM events GROUP BY 1, 2")
def stream_time_bales(spark, sf):
    """The tumbling cut run as a stream."""
    import uuid

    name = "bales_" + uuid.uuid4().hex
    ingest.run_to_table(ingest.time_bales(_stream(spark, sf)), name, scratch_path(spark, "stream"), "complete")
    return stamped(spark.table(name))


@register("stream_dedup", "SELECT count(DISTINCT event_id) AS records FROM events")
def stream_dedup(spark, sf):
    out, ck = scratch_path(spark, "dedup"), scratch_path(spark, "dedup-ck")
    ingest.run_to_table(ingest.without_resent(_stream(spark, sf)).select("rec_id"), out, ck)
    return spark.read.parquet(out).agg(F.count(F.lit(1)).alias("records"))


def _files(spark, sf, n):
    """The event table in n files in order of time, so that a stream of one file per batch has n batches."""
    out = scratch_path(spark, "event-files")
    spark.read.parquet(f"{sf}/events.parquet").repartitionByRange(n, "ts").sortWithinPartitions("ts").write.parquet(out)
    return ingest.event_stream(spark, out)


@register("stream_publish", f"SELECT CAST(4 AS BIGINT) AS bales, CAST(sum({LINE}) AS BIGINT) AS raw_bytes, CAST(0 AS BIGINT) AS corrupt FROM events")
def stream_publish(spark, sf):
    """Four micro-batches published as four bales of one archive, run again from the start (a replay), then verified."""
    from coldstore.operators import archive as ar

    root, src = scratch_path(spark, "published"), _files(spark, sf, 4)
    for _ in range(2):
        ingest.publish_batches(src, root, scratch_path(spark, "publish-ck")).start().awaitTermination()
    a = ar.Archive(spark, root, "zlib", 16 << 10)
    return a.published().agg(F.count(F.lit(1)).alias("bales"), F.sum("raw_bytes").alias("raw_bytes")).crossJoin(ar.verify(a).agg(F.sum("corrupt").alias("corrupt")))


@register("stream_pool", f"SELECT bale_id, CAST(least(bale_id + 1, 3) AS BIGINT) AS sections, CAST(0 AS BIGINT) AS corrupt FROM range(4) r(bale_id), (SELECT 1 FROM events LIMIT 1)")
def stream_pool(spark, sf):
    """Bales of a stream, each with a dictionary built in view of the two published before it, verified."""
    from coldstore.operators import archive as ar
    from coldstore.params import RdConfig

    root, rd = scratch_path(spark, "pool"), RdConfig(dict_bytes=2 << 10, segment_bytes=255, k=3, shrink=1)
    ingest.publish_batches(_files(spark, sf, 4), root, scratch_path(spark, "pool-ck"), "rd-zzz", 4096, rd).start().awaitTermination()
    a = ar.Archive(spark, root, "rd-zzz", 4096, rd)
    return a.published().select("bale_id", F.size("pool").cast("long").alias("sections")).join(ar.verify(a).select("bale_id", "corrupt"), "bale_id")


@register("late_records", "WITH m AS (SELECT *, max(ts) OVER (ORDER BY event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS seen FROM events) SELECT event_id AS rec_id, coalesce(ts < seen - INTERVAL 2 HOUR, false) AS late, CAST(datediff('day', DATE '1970-01-01', CAST(greatest(ts, coalesce(seen, ts)) AS DATE)) AS BIGINT) AS bale_id FROM m")
def late_records(spark, sf):
    """Events in order of arrival (event_id): one that comes over two hours after a later one is late and joins the open bale."""
    return ingest.route_late(batch(spark, sf).withColumn("arrival", F.col("rec_id")), "arrival", "2 HOURS").select("rec_id", "late", "bale_id")


QUERIES, ORACLES = register.queries, register.oracles
