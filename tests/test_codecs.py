"""Lossless codecs, greedy maximal parses, suffix arrays, file streams."""

import random

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from coldstore.operators import measure
from coldstore.operators.codecs import RelativeCodec, codec_of, decode_blocks, encode_blocks, factors
from coldstore.operators.factor import SuffixIndex, expand, parse, suffix_array, unvbyte, vbyte
from coldstore.params import RdConfig
from coldstore.queries.codec_queries import chain, parsed, uniform

EDGES = [b"", b"a", b"ab", b"a" * 500, bytes(range(256)) * 3, "éüñ漢字🙂".encode() * 20, random.Random(1).randbytes(3000), b"short"]
NAMES = ["none", "zlib", "zlib-1", "xz", "xz-9", "bz2", "zstd", "rd-uuu", "rd-zzz", "rd-xxx", "rd-bbb", "hybrid-zdict", "hybrid-zstd"]


@pytest.mark.parametrize("name", NAMES)
@pytest.mark.parametrize("dictionary", [b"", b"abcabcabc" * 40, bytes(range(256)) * 4])
def test_edges_round_trip(name, dictionary):
    index = SuffixIndex(dictionary)
    codec = codec_of(name)
    for raw in EDGES:
        if name == "hybrid-zstd" and not dictionary:
            continue
        assert codec.decode(codec.encode(raw, index), len(raw), index) == raw


@settings(max_examples=60, deadline=None)
@given(st.binary(max_size=300), st.binary(max_size=300), st.sampled_from(["fixed", "vbyte", "planes"]), st.integers(1, 20))
def test_any_bytes_round_trip(raw, dictionary, layout, min_len):
    codec, index = RelativeCodec(RdConfig(layout=layout, min_len=min_len, backend="u")), SuffixIndex(dictionary)
    assert codec.decode(codec.encode(raw, index), len(raw), index) == raw


@settings(max_examples=60, deadline=None)
@given(st.lists(st.sampled_from([0, 97, 98, 255]), max_size=80).map(bytes))
def test_suffix_array(data):
    assert suffix_array(data).tolist() == sorted(range(len(data)), key=lambda i: data[i:])


def longest(block, dictionary, at):
    best = 0
    while at + best < len(block) and block[at : at + best + 1] in dictionary:
        best += 1
    return best


@settings(max_examples=80, deadline=None)
@given(st.lists(st.sampled_from([0, 97, 98]), max_size=90).map(bytes), st.lists(st.sampled_from([0, 97, 98]), max_size=120).map(bytes), st.sampled_from([1, 3, 8, 12]))
def test_parse_is_greedy_and_maximal(block, dictionary, min_len):
    offs, sizes, runs, lits = parse(block, SuffixIndex(dictionary), min_len)
    assert expand(offs, sizes, runs, lits, dictionary) == block
    at = 0
    for o, s, r in zip(offs.tolist(), sizes.tolist(), runs.tolist(), strict=False):
        assert all(longest(block, dictionary, p) < min_len for p in range(at, at + r))
        at += r
        assert s == longest(block, dictionary, at) >= min_len and dictionary[o : o + s] == block[at : at + s]
        at += s


def test_long_matches():
    rng = random.Random(5)
    d = rng.randbytes(4000)
    block = d[100:2100] + b"!" + d[1000:3999] + d[:10]
    offs, sizes, _, _ = parse(block, SuffixIndex(d), 12)
    assert sizes.tolist() == [2000, 2999] and offs.tolist() == [100, 1000]


@settings(max_examples=50, deadline=None)
@given(st.lists(st.integers(0, 2**62), max_size=50))
def test_vbyte(values):
    assert unvbyte(vbyte(values)).tolist() == values


def test_sql_parse_agrees_with_codec(spark, tmp_path):
    from coldstore.queries.relational_queries import PARSE_DICT, recursive_parse_greedy

    names = ["abradabracadabrab", "Large Ring", "small bolts", "large ring", "", None, "odd?"]
    spark.createDataFrame(list(enumerate(names)), "p_partkey long, p_name string").write.parquet(f"{tmp_path}/part.parquet")
    got = recursive_parse_greedy(spark, str(tmp_path)).orderBy("p_partkey", "pos").collect()
    for i, name in enumerate(names):
        want = parse((name or "").lower().partition("?")[0].encode(), SuffixIndex(PARSE_DICT.encode()), 1)[1].tolist()
        assert [r["len"] for r in got if r["p_partkey"] == i] == want


def test_pure_spark_decoder(spark, data):
    """Factors exploded and put together by listagg give the blocks that the codec decodes."""
    d = {r["dict_id"]: bytes(r["bytes"]) for r in uniform(spark, data).collect()}
    rows = spark.createDataFrame([(0, 0, d[0][50:900] + b"literal bytes" + d[0][3000:5000])], "bale_id long, block_no long, payload binary")
    codec = codec_of("rd-zzz", RdConfig())
    stored = encode_blocks(rows, codec, d)
    f = factors(stored, codec).join(spark.createDataFrame([(0, d[0])], "bale_id long, dictionary binary"), "bale_id")
    pieces = f.select("bale_id", "block_no", "literals", "dictionary", "runs", F.posexplode("factors").alias("i", "f"))
    before = F.aggregate(F.slice("runs", 1, F.col("i")), F.lit(0), lambda a, x: a + x)
    lit = F.substring("literals", before + 1, F.get("runs", F.col("i")))
    joined = pieces.select("bale_id", "block_no", "i", F.concat(lit, F.substring("dictionary", F.col("f.src") + 1, F.col("f.len"))).alias("p")).groupBy("bale_id", "block_no").agg(F.expr("listagg(p) WITHIN GROUP (ORDER BY i)").alias("p"))
    got = bytes(joined.first()["p"])
    want = bytes(decode_blocks(stored, codec, d).first()["payload"])
    assert want.startswith(got) and want == bytes(rows.first()["payload"])


def test_measures(spark, data):
    p = parsed(spark, data)
    assert measure.factor_stats(p, 12).agg(F.sum("short_factors")).first()[0] == 0
    used = measure.dict_coverage(p, 16 << 10).collect()
    f = p.select("bale_id", F.explode("factors").alias("f")).collect()
    for r in used:
        touched = set()
        for x in f:
            if x["bale_id"] == r["bale_id"]:
                touched.update(range(x["f"]["src"], x["f"]["src"] + x["f"]["len"]))
        assert r["used"] == len(touched)


def test_pooled_chain_round_trip_and_overlap(spark, data):
    import numpy as np

    from coldstore.operators import dictionary as dc

    c = RdConfig(dict_bytes=2 << 10, segment_bytes=255, k=3, shrink=1)
    _, pooled = chain(spark, data, c, 64 << 10)
    _, naive = chain(spark, data, c, 64 << 10, independent=True)

    def shared(built):
        g = {n: np.unique(dc.gram_codes(d["bytes"], 8)) for n, d in built.items()}
        return sum(len(np.intersect1d(g[n], g[n - 1])) for n in g if n)

    assert shared(pooled) <= shared(naive)
    _, again = chain(spark, data, c, 64 << 10)
    assert {n: d["bytes"] for n, d in again.items()} == {n: d["bytes"] for n, d in pooled.items()}


@settings(max_examples=80, deadline=None)
@given(st.lists(st.integers(0, 3), max_size=300), st.lists(st.integers(0, 3), max_size=200), st.sampled_from([3, 5, 12]))
def test_parse_over_dictionary_and_own_past(symbols, dictionary, min_len):
    """Lossless, and no factor from the block's past could have been one symbol longer."""
    from coldstore.operators.factor import SuffixIndex, expand_both, own_matches, parse_both

    block, d = bytes(symbols), bytes(dictionary)
    offs, sizes, runs, lits = parse_both(block, SuffixIndex(d), min_len)
    assert expand_both(offs, sizes, runs, lits, d) == block and (sizes >= min_len).all()
    length, start = own_matches(block, min_len)
    for p in range(len(block)):
        if length[p]:
            s, n = int(start[p]), int(length[p])
            assert s < p and all(block[s + i] == block[p + i] for i in range(n)) and (p + n == len(block) or block[s + n] != block[p + n])


def test_no_match_is_filtered_out():
    """Positions that may_match leaves out begin no match of the minimal length."""
    rng = np.random.default_rng(1)
    for size in (5, 40, 3000):
        data, block = (bytes(rng.integers(97, 99, n, dtype=np.uint8)) for n in (size, 2000))
        index = SuffixIndex(data)
        full = index.matches(block)[0]
        for m in (8, 12, 20):
            got = index.matches(block, m)[0]
            assert (np.where(got >= m, got, 0) == np.where(full >= m, full, 0)).all()


def test_lengths_of_many_codecs_from_one_parse(spark):
    from coldstore.operators.codecs import stored_lengths

    rng = np.random.default_rng(2)
    words = [bytes(rng.integers(97, 123, 9, dtype=np.uint8)) for _ in range(50)]
    text = lambda n: b" ".join(words[i] for i in rng.integers(0, 50, n))
    held = {b: text(300) for b in (0, 1)}
    blocks = spark.createDataFrame([(b, i, bytearray(text(400))) for b in (0, 1) for i in range(3)], "bale_id long, block_no long, payload binary")
    codecs = {f"{n}{m}{l}": codec_of(n, RdConfig(min_len=m, layout=l)) for n in ("rd-zzz", "rd-bbb", "rdself-zzz", "hybrid-zdict", "zlib") for m in (8, 20) for l in ("fixed", "planes")}
    got = sorted(map(tuple, stored_lengths(blocks, codecs, held).collect()))
    want = sorted((n, r["bale_id"], r["raw_len"], r["stored_len"]) for n, c in codecs.items() for r in encode_blocks(blocks, c, held).collect())
    assert got == want
