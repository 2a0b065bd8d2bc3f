"""Access laws: ranges, records, residency, expiry, verification, the data source."""

import pytest
from pyspark.sql import functions as F

from coldstore.operators import archive as ar
from coldstore.operators import bales
from coldstore.operators import dictionary as dc
from coldstore.params import RdConfig
from coldstore.runtime import scratch_path
from coldstore.sources.records import records

BALE, BLOCK = 64 << 10, 4096


@pytest.fixture(scope="module")
def raw(spark, data):
    return b"".join(bytes(r["payload"]) for r in records(spark, "documents", data).orderBy("rec_id").collect())


@pytest.fixture(scope="module", params=["zlib", "rd-zzz"])
def archive(request, spark, data):
    p = bales.assign_bales(bales.byte_offsets(records(spark, "documents", data)), BALE).cache()
    c = RdConfig(dict_bytes=4 << 10, segment_bytes=255, k=2)
    a = ar.Archive(spark, scratch_path(spark, "archive"), request.param, BLOCK, c)
    a.sections = {r["dict_id"]: bytes(r["bytes"]) for r in dc.uniform_dictionary(p, BALE, c.dict_bytes, c.segment_bytes).collect()}
    return ar.publish(a, bales.cut_blocks(p, BLOCK), bales.doc_index(p, BLOCK))


def ask(spark, archive, rows, **o):
    df = spark.createDataFrame([(i, *r) for i, r in enumerate(rows)], "req_id long, bale_id long, start long, n long")
    return {r["req_id"]: None if r["bytes"] is None else bytes(r["bytes"]) for r in ar.read_range(archive, df, **o).collect()}


@pytest.mark.parametrize("residency", ["memory", "disk"])
def test_ranges(spark, archive, raw, residency):
    rows = [(0, 0, 10), (0, 4090, 20), (1, 0, BALE), (1, BALE - 5, 5), (0, 0, 0), (0, BALE, 0), (0, BALE - 5, 6), (0, -1, 3), (99, 0, 1), (2, 5000, 9000)]
    got = ask(spark, archive, rows, residency=residency)
    for i, (b, s, n) in enumerate(rows):
        inside = s >= 0 and s + n <= BALE and (b + 1) * BALE <= len(raw)
        assert got[i] == (raw[b * BALE + s : b * BALE + s + n] if inside else None), rows[i]


def test_every_record(spark, data, archive):
    r = records(spark, "documents", data).where("n_bytes > 0")
    got = {x["rec_id"]: bytes(x["payload"]) for x in ar.read_records(archive, r.select("rec_id")).collect()}
    assert got == {x["rec_id"]: bytes(x["payload"]) for x in r.collect()}


def test_verify_and_restore(archive, raw):
    assert archive.table("manifest").agg(F.sum("raw_bytes")).first()[0] == len(raw)
    assert all(r["corrupt"] == 0 for r in ar.verify(archive).collect())
    rows = ar.restore(archive, [1]).orderBy("block_no").collect()
    assert b"".join(bytes(r["payload"]) for r in rows) == raw[BALE : 2 * BALE]


def test_data_source(spark, archive, raw):
    from coldstore.sources.datasource import register

    register(spark)
    df = spark.read.format("coldstore").option("path", archive.root).option("codec", archive.codec).load()
    got = df.where((F.col("bale_id") == 1) & (F.col("block_no") == 2)).collect()
    assert [bytes(r["payload"]) for r in got] == [raw[BALE + 2 * BLOCK : BALE + 3 * BLOCK]]
    assert df.where("bale_id = 77").count() == 0


@pytest.fixture
def parts(spark, data):
    """Sections, blocks and document index of all bales, to publish as one likes."""
    p = bales.assign_bales(bales.byte_offsets(records(spark, "documents", data)), BALE).cache()
    c = RdConfig(dict_bytes=2 << 10, segment_bytes=255, k=2)
    sections = {r["dict_id"]: bytes(r["bytes"]) for r in dc.uniform_dictionary(p, BALE, c.dict_bytes, c.segment_bytes).collect()}
    return c, sections, bales.cut_blocks(p, BLOCK), bales.doc_index(p, BLOCK), scratch_path(spark, "archive")


def test_a_replay_changes_nothing(spark, parts, raw):
    c, sections, blocks, docs, root = parts
    a = ar.Archive(spark, root, "rd-zzz", BLOCK, c, sections)
    for _ in range(2):
        ar.publish(a, blocks.where("bale_id = 0"), docs.where("bale_id = 0"))
    assert a.blocks().count() == BALE // BLOCK and ask(spark, a, [(0, 50, 100)])[0] == raw[50:150]


def test_bales_are_appended_by_other_publishers(spark, parts, raw):
    c, sections, blocks, docs, root = parts
    for n in (0, 1):  # with the same batch name, and each with its own section only
        ar.publish(ar.Archive(spark, root, "rd-zzz", BLOCK, c, {n: sections[n]}), blocks.where(F.col("bale_id") == n), docs.where(F.col("bale_id") == n))
    a = ar.Archive(spark, root, "rd-zzz", BLOCK, c)
    got = ask(spark, a, [(0, 50, 100), (1, BALE - 70, 70)])
    assert got[0] == raw[50:150] and got[1] == raw[2 * BALE - 70 : 2 * BALE]
    assert {r["bale_id"] for r in a.served("doc_index").select("bale_id").distinct().collect()} == {0, 1}
    assert {r["bale_id"]: [x["dict_id"] for x in r["pool"]] for r in a.published().collect()} == {0: [0], 1: [0, 1]}


def test_a_bale_published_again_replaces_the_old_one(spark, parts, raw):
    """And its new section leaves the next bale, which was encoded with the old one, as it is."""
    c, sections, blocks, docs, root = parts
    two = blocks.where("bale_id < 2")
    ar.publish(ar.Archive(spark, root, "rd-zzz", BLOCK, c, sections), two, docs.where("bale_id < 2"))
    ar.publish(ar.Archive(spark, root, "rd-zzz", BLOCK, c, {0: raw[:2048]}), blocks.where("bale_id = 0"), docs.where("bale_id = 0"), batch="1")
    a = ar.Archive(spark, root, "rd-zzz", BLOCK, c)
    assert ask(spark, a, [(0, 0, BALE), (1, 0, BALE)]) == {0: raw[:BALE], 1: raw[BALE : 2 * BALE]}
    assert all(r["corrupt"] == 0 for r in ar.verify(a).collect())


def test_a_failed_attempt_leaves_nothing_to_read(spark, parts, raw):
    c, sections, blocks, docs, root = parts
    a = ar.Archive(spark, root, "zlib", BLOCK, c)
    ar.publish(a, blocks.where("bale_id = 0"), docs.where("bale_id = 0"))
    a.table("blocks").where("bale_id = 0").drop("attempt").write.partitionBy("bale_id").parquet(f"{root}/blocks/attempt=pcrashed")
    assert a.blocks().count() == BALE // BLOCK and ask(spark, a, [(0, 0, 5000)])[0] == raw[:5000]


def test_expired_bales_are_not_served(spark, archive, raw):
    n = archive.published().count()
    ar.expire_bales(archive, [0], 1)
    assert archive.published().count() == n - 1 and archive.blocks().where("bale_id = 0").count() == 0
    assert ask(spark, archive, [(0, 0, 10), (1, 0, 10)]) == {0: None, 1: raw[BALE : BALE + 10]}
    assert spark.read.format("coldstore").option("path", archive.root).option("codec", archive.codec).load().where("bale_id = 0").count() == 0


def test_payload_is_not_read_by_row_udf(archive):
    plan = ar.restore(archive)._jdf.queryExecution().toString()
    assert "BatchEvalPython" not in plan and "MapInArrow" in plan


def test_functions(spark):
    from coldstore.functions import udfs

    udfs.register(spark)
    r = spark.sql("SELECT zlib_decode(zlib_encode(cast('abc' AS binary))) AS a, xz_decode(xz_encode(cast('' AS binary))) AS b, bz2_encode(cast(null AS binary)) AS c, block_digest(cast('abc' AS binary)) AS d").first()
    assert bytes(r["a"]) == b"abc" and bytes(r["b"]) == b"" and r["c"] is None and r["d"] == "900150983cd24fb0d6963f7d28e17f72"
