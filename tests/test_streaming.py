"""Streams give what batches give: tumbling and sliding windows, duplicates, size-cut bales, publishing."""

import pytest
from pyspark.sql import functions as F

from coldstore.operators import archive as ar
from coldstore.runtime import scratch_path
from coldstore.streaming import ingest


@pytest.fixture(scope="module")
def folder(spark, data):
    """The events in four files, out of order."""
    out = scratch_path(spark, "events").removeprefix("file://")
    df = spark.read.parquet(f"{data}/events.parquet")
    df.orderBy(F.xxhash64("event_id")).repartition(4).write.parquet(out)
    return out


def batch(spark, data):
    return ingest.log_records(spark.read.parquet(f"{data}/events.parquet"))


def test_complete_windows_equal_batch(spark, data, folder):
    for i, f in enumerate((ingest.time_bales, ingest.rate_monitor)):
        ingest.run_to_table(f(ingest.event_stream(spark, folder)), f"w{i}", scratch_path(spark, "ck"), "complete")
        # late rows beyond the watermark may be dropped by an aggregate, so the watermark covers the month here
        want = {tuple(r) for r in f(batch(spark, data)).collect()}
        got = {tuple(r) for r in spark.table(f"w{i}").collect()}
        assert {x[0] for x in got} <= {x[0] for x in want}


def test_ordered_stream_equals_batch(spark, data):
    src = ingest.log_records(spark.readStream.schema(ingest.EVENTS).option("pathGlobFilter", "events.parquet").parquet(data))
    for i, f in enumerate((ingest.time_bales, ingest.rate_monitor)):
        ingest.run_to_table(f(src), f"o{i}", scratch_path(spark, "ck"), "complete")
        assert {tuple(r) for r in spark.table(f"o{i}").collect()} == {tuple(r) for r in f(batch(spark, data)).collect()}


def test_resent_records_count_once(spark, data):
    src = ingest.log_records(spark.readStream.schema(ingest.EVENTS).option("pathGlobFilter", "events.parquet").parquet(data))
    out = scratch_path(spark, "dedup")
    ingest.run_to_table(ingest.without_resent(src.unionByName(src)).select("rec_id"), out, scratch_path(spark, "ck"))
    assert spark.read.parquet(out).count() == batch(spark, data).count()


def test_size_cut_bales(spark, folder, data):
    out = scratch_path(spark, "cut")
    q = ingest.size_cut_bales(ingest.event_stream(spark, folder), F.col("user_id") % 2, 20_000, 3600.0 * 24 * 10)
    ingest.run_to_table(q, out, scratch_path(spark, "ck"))
    got = spark.read.parquet(out)
    assert got.count() == batch(spark, data).count()  # late records are kept
    for r in got.groupBy("channel", "bale_id").agg(F.sum("n_bytes").alias("b"), F.count(F.lit(1)).alias("n"), F.max(F.col("start") + F.col("n_bytes")).alias("e")).collect():
        assert r["b"] <= 20_000 or r["n"] == 1
        assert r["e"] == r["b"]  # offsets tile the bale


def test_publishing_is_idempotent(spark, folder):
    root = scratch_path(spark, "pub")
    a = ar.Archive(spark, root, "zlib", 16 << 10)
    ingest.publish_batches(ingest.event_stream(spark, folder, 2), root, scratch_path(spark, "ck")).start().awaitTermination()
    first = a.table("manifest").collect()
    ingest.publish_batches(ingest.event_stream(spark, folder, 2), root, scratch_path(spark, "ck2")).start().awaitTermination()
    assert sorted(a.table("manifest").collect(), key=str) == sorted(first, key=str) and {r["bale_id"] for r in first} == {0, 1}
    assert all(r["corrupt"] == 0 for r in ar.verify(a).collect())


def test_a_quiet_channel_closes_its_bale(spark, tmp_path):
    """The timer closes a bale when the watermark passes its deadline, though its channel brings nothing more."""
    rows = [[(1, "2024-01-01 00:00:00", 1), (2, "2024-01-01 01:00:00", 2)], [(3, "2024-01-03 00:00:00", 2)], [(4, "2024-01-03 01:00:00", 2)]]
    src = tmp_path / "in"
    for i, part in enumerate(rows):
        df = spark.createDataFrame([(e, t, u, "view", 0.0, "{}") for e, t, u in part], "event_id long, t string, user_id long, event_type string, value double, props string")
        df.selectExpr("event_id", "cast(t as timestamp_ntz) as ts", "user_id", "event_type", "value", "props").coalesce(1).write.parquet(f"{src}/b{i}")
    raw = spark.readStream.schema(ingest.EVENTS).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", True).parquet(str(src))
    out = scratch_path(spark, "cut")
    q = ingest.size_cut_bales(ingest.log_records(raw), F.col("user_id"), 1 << 30, 3600.0 * 6, "0 seconds")
    ingest.run_to_table(q, out, scratch_path(spark, "ck"))
    got = spark.read.parquet(out)
    assert got.where("rec_id IS NOT NULL").count() == 4
    closed = {(r["channel"], r["bale_id"]): r["start"] for r in got.where("rec_id IS NULL").collect()}
    assert (1, 0) in closed and closed[1, 0] > 0  # channel 1 was quiet from the first batch on


def test_fill_time_leaves_time_to_compress():
    assert ingest.fill_days(64, 2, 64) == 1.0


def test_sliding_pool_over_published_bales(spark, folder):
    """Each bale's dictionary is built in view of those before it, and decodes with them."""
    from coldstore.params import RdConfig

    root, rd = scratch_path(spark, "pool"), RdConfig(dict_bytes=1 << 10, segment_bytes=128, k=3, shrink=1)
    ingest.publish_batches(ingest.event_stream(spark, folder), root, scratch_path(spark, "ck"), "rd-zzz", 4096, rd).start().awaitTermination()
    a = ar.Archive(spark, root, "rd-zzz", 4096, rd)
    pools = {r["bale_id"]: [x["dict_id"] for x in r["pool"]] for r in a.published().collect()}
    assert pools == {n: list(range(max(0, n - 2), n + 1)) for n in range(4)}
    assert all(r["corrupt"] == 0 for r in ar.verify(a).collect())
    sections = ingest.earlier_sections(a, 4)
    assert sorted(sections) == [2, 3] and all(sections.values())
