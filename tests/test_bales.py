"""Partition laws of orders, offsets, bales and blocks."""

import pytest
from pyspark.sql import functions as F

from coldstore.operators import bales
from coldstore.params import BaleConfig
from coldstore.sources.records import SOURCES, records, url_key


@pytest.mark.parametrize("table", sorted(SOURCES))
def test_sources(spark, data, table):
    r = records(spark, table, data)
    assert r.columns == ["rec_id", "arrival_key", "ts", "sort_key", "payload", "n_bytes"]
    assert r.where("n_bytes <> octet_length(payload)").count() == 0 and r.count() > 0


@pytest.mark.parametrize("order", ["arrival", "homogenised", "clustered"])
@pytest.mark.parametrize("parts", [1, 7])
def test_offsets_equal_a_single_pass(spark, data, order, parts):
    r = records(spark, "documents", data).repartition(parts)
    got = {x["rec_id"]: (x["okey"], x["off"], x["n_bytes"]) for x in bales.byte_offsets(r, order).collect()}
    at = 0
    for i in sorted(got, key=lambda i: (got[i][0], i)):
        assert got[i][1] == at
        at += got[i][2]


def test_offsets_plan_has_no_single_partition(spark, data):
    plan = bales.byte_offsets(records(spark, "documents", data))._jdf.queryExecution().toString()
    assert "SinglePartition" not in plan


@pytest.mark.parametrize(("bale", "block", "align"), [(64 << 10, 4096, "bytes"), (50_001, 1_234, "bytes"), (64 << 10, 4096, "record")])
def test_blocks_tile_bales(spark, data, bale, block, align):
    r = records(spark, "documents", data)
    raw = b"".join(bytes(x["payload"]) for x in r.orderBy("rec_id").collect())
    rows = bales.build_blocks(r, BaleConfig(bale, block, align=align)).orderBy("bale_id", "block_no").collect()
    assert b"".join(bytes(x["payload"]) for x in rows) == raw
    by = {}
    for x in rows:
        by.setdefault(x["bale_id"], []).append(x["raw_len"])
    for n, sizes in by.items():
        assert all(s == block for s in sizes[:-1]) and 0 < sizes[-1] <= block
        if align == "bytes" and n < max(by):
            assert sum(sizes) == bale


@pytest.mark.parametrize(("bale", "block", "order"), [(64 << 10, 4096, "homogenised"), (50_001, 1_234, "arrival"), (1 << 30, 64 << 10, "clustered")])
def test_streamed_cut_equals_shuffled_cut(spark, data, bale, block, order):
    r, c = records(spark, "documents", data), BaleConfig(bale, block, order)
    key = lambda df: sorted((x["bale_id"], x["block_no"], bytes(x["payload"])) for x in df.collect())
    assert key(bales.cut_blocks_streamed(r, c)) == key(bales.build_blocks(r, c))


def test_small_and_odd_records(spark):
    rows = [(1, "", b""), (2, "", b"a"), (3, "", "é" * 10), (4, "", b"x" * 300), (5, "", b"")]
    rows = [(i, i, None, s, p if isinstance(p, bytes) else p.encode()) for i, s, p in rows]
    r = spark.createDataFrame(rows, "rec_id long, arrival_key long, ts timestamp, sort_key string, payload binary").withColumn("n_bytes", F.octet_length("payload").cast("long"))
    got = bales.build_blocks(r, BaleConfig(100, 7)).orderBy("bale_id", "block_no").collect()
    assert b"".join(bytes(x["payload"]) for x in got) == b"".join(x[4] for x in rows)
    assert bales.byte_offsets(r.limit(0)).count() == 0


def test_url_key(spark):
    r = spark.createDataFrame([("http://www.b.example.org/x?y=1",), ("https://a.org",)], "u string").select(url_key(F.col("u")).alias("k"))
    assert [x["k"] for x in r.collect()] == ["org.example.b.www/x?y=1", "org.a"]


def test_bucket_of_agrees_with_bisect(spark):
    cuts = ["b", "d", "dd", "x"]
    keys = ["a", "b", "c", "d", "dc", "dd", "w", "x", "z"]
    got = spark.createDataFrame([(k,) for k in keys], "k string").select("k", bales.bucket_of(F.col("k"), cuts).alias("b")).collect()
    assert all(r["b"] == bales.bucket_for(r["k"], cuts) for r in got)


def test_lifecycle_and_dictionary_expiry(spark):
    b = spark.range(6).select(F.col("id").alias("bale_id"), F.expr("timestamp'2024-01-01 00:00:00' + make_dt_interval(cast(id as int))").alias("opened"))
    life = bales.lifecycle(b, 1.0, 1.0, 3.0, F.lit("2024-01-06 12:00:00").cast("timestamp"))
    assert {r["bale_id"]: r["state"] for r in life.collect()} == {0: "expired", 1: "serving", 2: "serving", 3: "serving", 4: "compressing", 5: "open"}
    t3 = {r["bale_id"]: r["t3"] for r in life.collect()}
    for r in bales.dict_lifetime(life, 3).collect():
        users = [n for n in range(r["bale_id"], r["bale_id"] + 3) if n in t3]
        assert r["dict_until"] == max(t3[n] for n in users) and r["users"] == len(users)


def test_offsets_do_not_depend_on_buckets(spark, data):
    """Two thousand buckets, in groups, or a few: the same offsets."""
    r = records(spark, "documents", data)
    get = lambda n: {x["rec_id"]: x["off"] for x in bales.byte_offsets(r, "homogenised", buckets=n).select("rec_id", "off").collect()}
    assert get(2000) == get(3) and len(bales.boundaries(bales.ordered(r, "homogenised"), 2000)) >= 150
