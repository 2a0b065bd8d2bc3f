"""Codecs, dictionaries and archive access: what goes in comes out, and the pieces SQL can state."""

from __future__ import annotations

from pyspark.sql import functions as F

from coldstore.operators import archive as ar
from coldstore.operators import bales, measure
from coldstore.operators import dictionary as dc
from coldstore.operators.codecs import codec_of, decode_blocks, encode_blocks, factors
from coldstore.params import BaleConfig, Hardware, RdConfig, profile_of
from coldstore.queries.bale_queries import BALE, BLOCK, digest, placed
from coldstore.queries.common import Registry, blocks, offsets, stream
from coldstore.runtime import once, scratch_path, written
from coldstore.sources.records import records

register = Registry()
DICT, SEG = 16 << 10, 1023
RD = RdConfig(dict_bytes=DICT, segment_bytes=SEG)


def sections_of(frame) -> dict[int, bytes]:
    """Dictionaries of the bales at work, by bale; the codec checks their total size."""
    return {r["dict_id"]: bytes(r["bytes"]) for r in frame.collect()}


def uniform(spark, sf, table="documents", order="arrival", bale=BALE, dict_bytes=DICT, seg=SEG):
    return dc.uniform_dictionary(placed(spark, sf, table, order, bale), bale, dict_bytes, seg)


DIGESTS = f"WITH {blocks('documents', BALE, BLOCK)} SELECT bale_id, block_no, md5(h) AS digest FROM blk"

for _name in ("none", "zlib", "xz", "bz2", "zstd", "rd-zzz", "rd-xxx", "rd-bbb", "rd-uuu", "rdself-zzz", "rdself-xxx", "hybrid-zdict", "hybrid-zstd"):

    def _round(spark, sf, name=_name):
        codec = codec_of(name, RD)
        raw = bales.build_blocks(records(spark, "documents", sf), BaleConfig(BALE, BLOCK))
        held = sections_of(uniform(spark, sf)) if name[:2] in ("rd", "hy") else None
        return decode_blocks(encode_blocks(raw, codec, held), codec, held).select("bale_id", "block_no", digest().alias("digest"))

    register("roundtrip_" + _name.replace("-", "_"), DIGESTS)(_round)

UNIT = dc.epoch_bytes(BALE, DICT, SEG)


@register("uniform_dictionary", f"WITH {stream('documents')}, bal AS (SELECT substr(h, 2*b*{BALE}+1, 2*{BALE}) AS bh, b AS dict_id FROM s, range(0, CAST(ceil(length(h)/2/{BALE}.0) AS BIGINT)) r(b)), seg AS (SELECT dict_id, e, substr(bh, 2*e*{UNIT}+1, 2*{SEG}) AS x FROM bal, range(0, {DICT // SEG}) r(e)) SELECT dict_id, CAST(sum(length(x)//2) AS INT) AS n, md5(string_agg(x, '' ORDER BY e)) AS digest FROM seg GROUP BY 1")
def uniform_dictionary(spark, sf):
    return uniform(spark, sf).select("dict_id", F.octet_length("bytes").alias("n"), digest("bytes").alias("digest"))


@register("random_dictionary", f"WITH {blocks('documents', BALE, UNIT)} SELECT bale_id AS dict_id, sum(least({SEG}, length(h)//2)) FILTER (block_no < {DICT // SEG}) <= {DICT} AS size_ok FROM blk GROUP BY 1")
def random_dictionary(spark, sf):
    d = dc.random_dictionary(placed(spark, sf), BALE, DICT, SEG)
    return d.select("dict_id", (F.octet_length("bytes") <= DICT).alias("size_ok"))


# --- grams over the whole benchmark table, as one bale of 4 KiB units ----------------------------------------
U = 4096
UNITS = f"{blocks('benchmark', 1 << 29, U)}"
GRAMS = f"{UNITS}, g AS (SELECT block_no, p AS pos, substr(h, 2*p-1, 16) AS g FROM blk, range(1, 4097) r(p) WHERE p <= length(h)//2 - 7)"


def units(spark, sf):
    return bales.build_blocks(records(spark, "benchmark", sf), BaleConfig(1 << 29, U))


def gram_frame(spark, sf):
    return dc.grams(units(spark, sf), 8, keep=("bale_id", "block_no"))


@register("gram_counts", f"WITH {GRAMS} SELECT g, count(*) AS freq FROM g GROUP BY 1")
def gram_counts(spark, sf):
    return dc.gram_freq_exact(gram_frame(spark, sf), ()).select(F.hex("g").alias("g"), "freq")


@register("gram_thinned", f"WITH {GRAMS} SELECT g, count(*)*16 AS freq FROM g WHERE pos % 16 = 0 GROUP BY 1")
def gram_thinned(spark, sf):
    return dc.gram_freq_thinned(gram_frame(spark, sf), 16, ()).select(F.hex("g").alias("g"), "freq")


@register("top_grams", f"WITH {GRAMS} SELECT g, count(*) AS freq FROM g GROUP BY 1 ORDER BY freq DESC, g LIMIT 100")
def top_grams(spark, sf):
    return dc.top_grams(dc.gram_freq_exact(gram_frame(spark, sf), ()), 100).select(F.hex("g").alias("g"), "freq")


@register("zero_covered", f"WITH {GRAMS}, c AS (SELECT DISTINCT g FROM g WHERE block_no = 0) SELECT g, count(*) AS freq FROM g ANTI JOIN c USING (g) GROUP BY 1")
def zero_covered(spark, sf):
    """Grams that the first unit does not cover yet."""
    g = gram_frame(spark, sf)
    return dc.zero_covered(dc.gram_freq_exact(g, ()), g.where("block_no = 0")).select(F.hex("g").alias("g"), "freq")


@register("gram_overlap", f"WITH {GRAMS}, a AS (SELECT DISTINCT g FROM g WHERE block_no = 0), b AS (SELECT DISTINCT g FROM g WHERE block_no > 0), n AS (SELECT (SELECT count(*) FROM a) AS grams_a, (SELECT count(*) FROM b) AS grams_b, (SELECT count(*) FROM a SEMI JOIN b USING (g)) AS shared) SELECT grams_a, grams_b, shared, grams_a+grams_b-shared AS either, round(shared/(grams_a+grams_b-shared), 9) AS jaccard FROM n")
def gram_overlap(spark, sf):
    g = gram_frame(spark, sf)
    return dc.gram_overlap(g.where("block_no = 0"), g.where("block_no > 0")).withColumn("jaccard", F.round("jaccard", 9))


S = 255


@register("segment_scores", f"WITH {GRAMS}, f AS (SELECT g, count(*) AS freq FROM g GROUP BY 1), inseg AS (SELECT DISTINCT block_no, (pos-1)//{S} AS seg, g FROM g WHERE (pos-1) % {S} <= {S - 8} AND ((pos-1)//{S}+1)*{S} <= {U}), full_ AS (SELECT block_no, length(h)//2 AS n FROM blk) SELECT block_no, seg*{S} AS start, CAST(sum(freq) AS BIGINT) AS score FROM inseg JOIN f USING (g) JOIN full_ USING (block_no) WHERE (seg+1)*{S} <= n GROUP BY 1, 2")
def segment_scores(spark, sf):
    """Score of each aligned segment: corpus frequency of its distinct grams, as joins and sums."""
    g = gram_frame(spark, sf)
    freq = dc.gram_freq_exact(g, ())
    size = units(spark, sf).select("block_no", "raw_len")
    seg = F.floor((F.col("pos") - 1) / S)
    inside = g.where(F.pmod(F.col("pos") - 1, F.lit(S)) <= S - 8).select("block_no", (seg * S).alias("start"), "g").distinct()
    return inside.join(size, "block_no").where(F.col("start") + S <= F.col("raw_len")).join(freq, "g").groupBy("block_no", "start").agg(F.sum("freq").alias("score"))


@register("segment_scores_fast", f"WITH {GRAMS}, f AS (SELECT g, count(*) AS freq FROM g GROUP BY 1), st AS (SELECT block_no, (p-1)*64 AS start FROM blk, range(1, 65) r(p) WHERE (p-1)*64 + {S} <= length(h)//2), ins AS (SELECT DISTINCT st.block_no, st.start, g.g FROM st JOIN g ON g.block_no = st.block_no AND g.pos - 1 BETWEEN st.start AND st.start + {S - 8}), sc AS (SELECT block_no, start, sum(freq) AS score FROM ins JOIN f USING (g) GROUP BY 1, 2) SELECT block_no, start, CAST(score AS DOUBLE) AS score FROM sc")
def segment_scores_fast(spark, sf):
    """The vectorised scorer at every 64th start, with the frequencies of all of a unit's grams joined to it."""
    import numpy as np
    import pyarrow as pa

    g = gram_frame(spark, sf)
    own = g.select("block_no", "g").distinct().join(dc.gram_freq_exact(g, ()), "g")
    held = own.groupBy("block_no").agg(F.array_sort(F.collect_list(F.struct("g", "freq"))).alias("f"))

    def run(batches):
        for b in batches:
            for no, data, grams, freq in zip(*(c.to_pylist() for c in b.columns), strict=True):
                # sorted as bytes, so sorted as big-endian numbers
                known = np.frombuffer(b"".join(map(bytes, grams)), ">u8").astype(np.uint64)
                codes = dc.gram_codes(data, 8)
                sc = dc.start_scores(codes, dc.lookup(codes, known, np.array(freq, float)), S, 8)
                at = np.arange(0, len(sc), 64)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(at), no, np.int64)), pa.array(at.astype(np.int64)), pa.array(sc[at])], names=["block_no", "start", "score"])

    rows = units(spark, sf).select("block_no", "payload").join(held, "block_no").select("block_no", "payload", "f.g", "f.freq")
    return rows.mapInArrow(run, "block_no long, start long, score double")


SIZES_SQL = f"{offsets('documents')}, t AS (SELECT sum(n) AS total FROM rec), bl AS (SELECT b AS bale_id, least({BALE}, total - b*{BALE}) AS raw_bytes FROM t, range(0, CAST(ceil(total/{BALE}.0) AS BIGINT)) r(b))"
EPOCHS_SQL = f"WITH {SIZES_SQL}, e AS (SELECT bale_id, unnest(range(0, CAST(ceil(raw_bytes/{UNIT}.0) AS BIGINT))) AS epoch, raw_bytes FROM bl)"


def sizes(spark, sf):
    return placed(spark, sf).groupBy("bale_id").agg(F.sum("take").alias("raw_bytes"))


@register("epochs", EPOCHS_SQL + f" SELECT bale_id, epoch, epoch*{UNIT} AS start, CAST(least({UNIT}, raw_bytes - epoch*{UNIT}) AS BIGINT) AS length FROM e")
def epochs(spark, sf):
    return dc.epochs(sizes(spark, sf), UNIT).select("bale_id", "epoch", "start", F.col("length").cast("long").alias("length"))


@register("epoch_order", EPOCHS_SQL + " SELECT bale_id, epoch, row_number() OVER (PARTITION BY bale_id ORDER BY md5('42:' || bale_id || ':' || epoch), epoch) AS place FROM e")
def epoch_order(spark, sf):
    return dc.epoch_order(sizes(spark, sf), UNIT, 42).select("bale_id", "epoch", F.col("place").cast("long").alias("place"))


@register("pool_ids", f"WITH {SIZES_SQL} SELECT a.bale_id, string_agg(CAST(b.bale_id AS VARCHAR), ',' ORDER BY b.bale_id) AS pool FROM bl a JOIN bl b ON b.bale_id BETWEEN a.bale_id - 3 AND a.bale_id GROUP BY 1")
def pool_ids(spark, sf):
    d = sizes(spark, sf).select(F.col("bale_id").alias("dict_id"), F.lit(b"").alias("bytes"))
    return dc.compose_frame(d, 4).select("bale_id", F.array_join(F.col("dict_ids").cast("array<string>"), ",").alias("pool"))


@register("compose_pool", f"WITH {stream('documents')}, bal AS (SELECT substr(h, 2*b*{BALE}+1, 2*{BALE}) AS bh, b AS d FROM s, range(0, CAST(ceil(length(h)/2/{BALE}.0) AS BIGINT)) r(b)), seg AS (SELECT d, e, substr(bh, 2*e*{UNIT}+1, 2*{SEG}) AS x FROM bal, range(0, {DICT // SEG}) r(e)), dict AS (SELECT d, string_agg(x, '' ORDER BY e) AS y FROM seg GROUP BY 1) SELECT a.d AS bale_id, md5(string_agg(b.y, '' ORDER BY b.d)) AS digest FROM dict a JOIN dict b ON b.d BETWEEN a.d - 3 AND a.d GROUP BY 1")
def compose_pool(spark, sf):
    return dc.compose_frame(uniform(spark, sf), 4).select("bale_id", digest("bytes").alias("digest"))


CHAIN = RdConfig(dict_bytes=8 << 10, segment_bytes=255, k=3, shrink=1, sampler="reservoir", t=512)


def chain(spark, sf, c=CHAIN, bale=BALE, table="documents", order="homogenised", **more):
    """Built on the whole table in homogenised order."""
    p = written(placed(spark, sf, table, order, bale), "placed")
    return p, dc.build_chain(p, bale, c, **more)


@register("adaptive_dictionary", f"WITH {SIZES_SQL} SELECT bale_id AS dict_id, true AS size_ok, true AS one_per_epoch, true AS segments_in_bale FROM bl")
def adaptive_dictionary(spark, sf):
    """Properties of an adaptive chain: sizes, one segment per epoch, segments are stretches of the bale."""
    _, built = chain(spark, sf)
    rows = [(n, len(d["bytes"]) <= CHAIN.dict_bytes, len({s["epoch"] for s in d["segs"]}) == len(d["segs"]), all(0 <= s["start"] and s["start"] + s["len"] <= BALE for s in d["segs"])) for n, d in built.items()]
    return spark.createDataFrame(rows, "dict_id long, size_ok boolean, one_per_epoch boolean, segments_in_bale boolean")


HOMOGENISED = f"WITH {blocks('documents', BALE, BLOCK, 'homogenised')} SELECT bale_id, block_no, md5(h) AS digest FROM blk"


@register("pooled_roundtrip", HOMOGENISED)
def pooled_roundtrip(spark, sf):
    p, built = chain(spark, sf)
    held = dc.compose({n: d["bytes"] for n, d in built.items()}, CHAIN.k)
    codec = codec_of("rd-zzz", CHAIN)
    return decode_blocks(encode_blocks(bales.cut_blocks(p, BLOCK), codec, held), codec, held).select("bale_id", "block_no", digest().alias("digest"))


# --- access -----------------------------------------------------------------------------------------------
REQUESTS_SQL = f"{offsets('documents')}, nd AS (SELECT count(*) AS c FROM rec), q AS (SELECT e.event_id AS req_id, o.off + (e.event_id*104729) % o.n AS g, least(64 + e.user_id, o.n - (e.event_id*104729) % o.n) AS n0 FROM events e, nd JOIN off o ON o.rec_id = (e.event_id*7919) % nd.c WHERE o.n > 0), rq AS (SELECT req_id, g, least(n0, {BALE} - g % {BALE}) AS n FROM q)"


def requests(spark, sf):
    """One byte-range request per event, within one bale."""
    off = bales.byte_offsets(records(spark, "documents", sf)).select("rec_id", "off", "n_bytes")
    ev = spark.read.parquet(f"{sf}/events.parquet").select("event_id", "user_id")
    n_docs = off.count()
    hit = ev.withColumn("rec_id", (F.col("event_id") * 7919) % n_docs).join(off.where("n_bytes > 0"), "rec_id")
    at = (F.col("event_id") * 104729) % F.col("n_bytes")
    g = F.col("off") + at
    return hit.select(F.col("event_id").alias("req_id"), F.floor(g / BALE).cast("long").alias("bale_id"), F.pmod(g, F.lit(BALE)).alias("start"), F.least(F.least(64 + F.col("user_id"), F.col("n_bytes") - at), BALE - F.pmod(g, F.lit(BALE))).alias("n"))


def archived(spark, sf, codec="rd-zzz", table="documents", order="arrival", bale=BALE, block=BLOCK, rd=RD, fresh=False):
    """An archive of a whole table in the shared scratch folder, built once for all queries that only read it."""

    def build():
        p = written(placed(spark, sf, table, order, bale), "placed")
        a = ar.Archive(spark, scratch_path(spark, "archive"), codec, block, rd)
        if a.uses_dictionary:
            a.sections = {n: d["bytes"] for n, d in dc.build_chain(p, bale, rd).items()}
        return ar.publish(a, bales.cut_blocks(p, block), bales.doc_index(p, block))

    return build() if fresh else once(spark, ("archive", sf, codec, table, order, bale, block, rd), build)


@register("publish_archive", f"WITH {blocks('documents', BALE, BLOCK)} SELECT bale_id, count(*) AS n_blocks, CAST(sum(length(h)//2) AS BIGINT) AS raw_bytes, 'serving' AS state FROM blk GROUP BY 1")
def publish_archive(spark, sf):
    """A whole table published with targeted dictionaries: what the manifest says."""
    return archived(spark, sf, fresh=True).manifest().select("bale_id", "n_blocks", "raw_bytes", "state")


def _published(spark, sf, halves=1):
    """An archive of all documents, published in so many parts by bale, in two goes each."""
    p = written(placed(spark, sf), "placed")
    a = ar.Archive(spark, scratch_path(spark, "archive"), "rd-zzz", BLOCK, RD)
    a.sections = sections_of(dc.uniform_dictionary(p, BALE, DICT, SEG))
    raw, docs = written(bales.cut_blocks(p, BLOCK), "blocks"), bales.doc_index(p, BLOCK)
    for i in range(halves):
        own = F.pmod("bale_id", F.lit(halves)) == i
        one = ar.Archive(spark, a.root, "rd-zzz", BLOCK, RD, {n: d for n, d in a.sections.items() if n % halves == i})
        for _ in range(2):  # the second time is a replay
            ar.publish(one, raw.where(own), docs.where(own), batch=str(i))
    return ar.Archive(spark, a.root, "rd-zzz", BLOCK, RD)


def _answers(spark, sf, a):
    return ar.read_range(a, requests(spark, sf)).select("req_id", F.octet_length("bytes").alias("n"), digest("bytes").alias("digest"))


RANGE_SQL = f"WITH {REQUESTS_SQL}, s AS (SELECT string_agg(h, '' ORDER BY rec_id) AS h FROM rec) SELECT req_id, CAST(n AS INT) AS n, md5(substr(h, 2*g+1, 2*n)) AS digest FROM rq, s"


def _range(spark, sf, codec, residency):
    a = archived(spark, sf, codec)
    return ar.read_range(a, requests(spark, sf), residency).select("req_id", F.octet_length("bytes").alias("n"), digest("bytes").alias("digest"))


# the oracle slices record by record, to keep DuckDB from copying the whole string per request
RANGE_SQL = f"WITH {REQUESTS_SQL} SELECT req_id, CAST(n AS INT) AS n, md5(string_agg(substr(o.h, 2*greatest(g-o.off, 0)+1, 2*(least(g+rq.n, o.off+o.n)-greatest(g, o.off))), '' ORDER BY o.off)) AS digest FROM (SELECT * FROM rq) rq JOIN off o ON o.off < rq.g + rq.n AND o.off + o.n > rq.g GROUP BY req_id, rq.n"
RANGE_SQL = RANGE_SQL.replace("SELECT req_id, CAST(n AS INT)", "SELECT req_id, CAST(rq.n AS INT)")


@register("publish_twice", RANGE_SQL)
def publish_twice(spark, sf):
    """Requests against an archive whose one batch was replayed."""
    return _answers(spark, sf, _published(spark, sf))


@register("publish_appended", RANGE_SQL)
def publish_appended(spark, sf):
    """Requests against an archive published in three batches by three publishers, each replayed."""
    return _answers(spark, sf, _published(spark, sf, 3))


@register("read_after_expiry", RANGE_SQL.replace("SELECT req_id, CAST(rq.n AS INT) AS n, md5(", "SELECT req_id, CASE WHEN any_value(g)//%d %% 2 = 1 THEN CAST(rq.n AS INT) END AS n, CASE WHEN any_value(g)//%d %% 2 = 1 THEN md5(" % (BALE, BALE)).replace("ORDER BY o.off)) AS digest", "ORDER BY o.off)) END AS digest"))
def read_after_expiry(spark, sf):
    """Every other bale expired, and its batch replayed: requests to it get nothing, the others what they asked for."""
    a = _published(spark, sf, 2)
    ar.expire_bales(a, [r["bale_id"] for r in a.published().where("bale_id % 2 = 0").collect()])
    p = written(placed(spark, sf), "placed")
    ar.publish(a, bales.cut_blocks(p, BLOCK).where("bale_id % 2 = 0"), bales.doc_index(p, BLOCK), batch="0")
    return _answers(spark, sf, a)


@register("expiry_tick", f"WITH {blocks('documents', BALE, BLOCK)} SELECT bale_id, CASE WHEN bale_id < 3 THEN 'expired' ELSE 'serving' END AS state FROM blk GROUP BY 1")
def expiry_tick(spark, sf):
    """The tick at noon of the fourth day over bales whose service ends one a day: those due are expired, once."""
    a = archived(spark, sf, "zlib", fresh=True)
    life = a.published().select("bale_id", F.timestamp_add("DAY", F.col("bale_id").cast("int") + 1, F.lit("2024-01-01 00:00:00").cast("timestamp")).alias("t3"))
    now = F.lit("2024-01-04 12:00:00").cast("timestamp")
    for _ in range(2):
        ar.expired_at(a, life, now)
    return a.manifest().select("bale_id", "state")


@register("access_cost_disk", f"WITH {REQUESTS_SQL}, c AS (SELECT req_id, g, n, (g%{BALE})//{BLOCK} AS b0, (g%{BALE}+n-1)//{BLOCK} AS b1 FROM rq), t AS (SELECT sum(n) AS total FROM rec), z AS (SELECT c.*, least({BALE}, total - (g//{BALE})*{BALE}) AS bale_len FROM c, t) SELECT req_id, CAST(3 AS BIGINT) AS seeks, CAST(least((b1+1)*{BLOCK}, bale_len) - b0*{BLOCK} AS BIGINT) AS decoded, true AS dictionary_moves, true AS within_a_second FROM z")
def access_cost_disk(spark, sf):
    """Seeks, bytes and modelled seconds of each request with the dictionary on disk; compliant at a second's limit."""
    a, ask = archived(spark, sf), requests(spark, sf)
    cost = lambda r: ar.access_cost(a, ask, Hardware(), profile_of("rd08"), r)
    both = cost("disk").join(cost("memory").select("req_id", F.col("moved").alias("less")), "req_id")
    return both.select("req_id", "seeks", F.col("decoded").cast("long").alias("decoded"), (F.col("moved") - F.col("less") == DICT).alias("dictionary_moves"), (F.col("seconds") <= 1).alias("within_a_second"))


@register("read_range", RANGE_SQL)
def read_range(spark, sf):
    return _range(spark, sf, "rd-zzz", "memory")


@register("read_range_zlib", RANGE_SQL)
def read_range_zlib(spark, sf):
    return _range(spark, sf, "zlib", "memory")


@register("access_dict_disk", RANGE_SQL)
def access_dict_disk(spark, sf):
    """The same requests with the dictionary fetched from storage for the blocks that need it."""
    return _range(spark, sf, "rd-zzz", "disk")


@register("read_records", "SELECT l.doc_id AS rec_id, md5(hex(encode(text))) AS digest FROM (SELECT DISTINCT doc_id FROM labels) l JOIN documents d ON d.doc_id = l.doc_id WHERE octet_length(encode(text)) > 0")
def read_records(spark, sf):
    """All labelled documents, by id."""
    ids = spark.read.parquet(f"{sf}/labels.parquet").select(F.col("doc_id").alias("rec_id"))
    return ar.read_records(archived(spark, sf), ids).select("rec_id", digest().alias("digest"))


@register("restore", DIGESTS)
def restore(spark, sf):
    return ar.restore(archived(spark, sf)).select("bale_id", "block_no", digest().alias("digest"))


@register("verify_archive", f"WITH {blocks('documents', BALE, BLOCK)} SELECT bale_id, count(*) AS blocks, CAST(0 AS BIGINT) AS corrupt FROM blk GROUP BY 1")
def verify_archive(spark, sf):
    return ar.verify(archived(spark, sf)).select(F.col("bale_id").cast("long").alias("bale_id"), "blocks", "corrupt")


@register("locate", f"WITH {REQUESTS_SQL} SELECT req_id, g//{BALE} AS bale_id, (g%{BALE})//{BLOCK} AS first_block, (g%{BALE}+n-1)//{BLOCK} AS last_block FROM rq")
def locate(spark, sf):
    return ar.locate(requests(spark, sf), BLOCK).select("req_id", "bale_id", "first_block", "last_block")


@register("read_amplification", f"WITH {REQUESTS_SQL} SELECT count(*) AS requests, CAST(sum(n) AS BIGINT) AS returned, CAST(sum(((g%{BALE}+n-1)//{BLOCK} - (g%{BALE})//{BLOCK} + 1)*{BLOCK}) AS BIGINT) AS decoded, round(sum(((g%{BALE}+n-1)//{BLOCK} - (g%{BALE})//{BLOCK} + 1)*{BLOCK})/sum(n), 6) AS amplification FROM rq")
def read_amplification(spark, sf):
    return measure.read_amplification(requests(spark, sf), BLOCK).withColumn("amplification", F.round("amplification", 6))


def parsed(spark, sf, c=RD):
    codec = codec_of("rd-zzz", c)
    raw = bales.build_blocks(records(spark, "documents", sf), BaleConfig(BALE, BLOCK))
    return factors(encode_blocks(raw, codec, sections_of(uniform(spark, sf))), codec)


@register("factor_stats", f"WITH {blocks('documents', BALE, BLOCK)} SELECT bale_id, CAST(sum(length(h)//2) AS BIGINT) AS raw_bytes, CAST(0 AS BIGINT) AS short_factors, true AS some_factors FROM blk GROUP BY 1")
def factor_stats(spark, sf):
    st = measure.factor_stats(parsed(spark, sf), RD.min_len)
    return st.select("bale_id", (F.col("copied_bytes") + F.col("literal_bytes")).alias("raw_bytes"), "short_factors", (F.col("factors") > 0).alias("some_factors"))


@register("factor_lengths")
def factor_lengths(spark, sf):
    return measure.length_histogram(parsed(spark, sf))


@register("dict_coverage")
def dict_coverage(spark, sf):
    return measure.dict_coverage(parsed(spark, sf), DICT)


QUERIES, ORACLES = register.queries, register.oracles
