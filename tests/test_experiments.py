"""What the experiments share: lookups of many blocks at once, tiles, screened grams, calls side by side."""

import numpy as np
import pytest

from coldstore.operators import codecs, measure
from coldstore.operators import dictionary as dc
from coldstore.operators.codecs import codec_of, encode_blocks, stored_lengths
from coldstore.operators.factor import SuffixIndex, suffix_array
from coldstore.params import RdConfig
from coldstore.queries import workload_queries as w
from coldstore.runtime import side_by_side


def _texts():
    rng = np.random.default_rng(5)
    words = [bytes(rng.integers(97, 101, n).astype(np.uint8)) for n in rng.integers(1, 40, 30)]
    return b" ".join(words[i] for i in rng.integers(0, 30, 150))[:2000], b" ".join(words[i] for i in rng.integers(0, 30, 300))


def test_suffix_array_is_sorted():
    for data in (b"", b"a", b"\0" * 50, b"ab" * 40, _texts()[0]):
        assert suffix_array(data).tolist() == sorted(range(len(data)), key=lambda i: data[i:])


@pytest.mark.parametrize("min_len", [1, 8, 12, 20])
@pytest.mark.parametrize("size", [10, 28, 64, 1000])
def test_tiles_get_the_matches_they_get_alone(min_len, size):
    dictionary, block = _texts()
    index = SuffixIndex(dictionary)
    tiles = [block[i : i + size] for i in range(0, len(block), size)]
    shared = index.tile_matches(block, size, min_len, index.matches(block, min_len))
    for tile, found, together in zip(tiles, shared, index.matches_of(tiles, min_len), strict=True):
        for a, b, c in zip(index.matches(tile, min_len), found, together, strict=True):
            assert a.tolist() == b.tolist() == c.tolist()


def test_screened_grams_are_those_searched_for():
    dictionary, block = _texts()
    known = np.unique(dc.gram_codes(dictionary, 8))[::3]
    c = RdConfig(dict_bytes=1 << 10, segment_bytes=64)
    at, _, hi = dc.prepared(block, known, RdConfig(dict_bytes=1 << 10, segment_bytes=64, multiplicity=True), dc.screen(known))
    codes = dc.gram_codes(block, 8)
    assert known[at].tolist() == codes[np.isin(codes, known)].tolist()
    for x, y in zip(dc.prepared(block, known, c), dc.prepared(block, known, c, dc.screen(known)), strict=True):
        assert x.tolist() == y.tolist()


def test_tiled_lengths_are_those_of_smaller_blocks(spark):
    dictionary, block = _texts()
    names = ("zlib", "rd-zzz", "rdself-zzz", "hybrid-zdict")
    big = spark.createDataFrame([(0, 0, bytearray(block[:4096])), (0, 1, bytearray(block[4096:]))], "bale_id long, block_no long, payload binary")
    rows = [(0, i, bytearray(p[j : j + 512])) for i, p in enumerate((block[:4096], block[4096:])) for j in range(0, len(p), 512)]
    small = spark.createDataFrame(rows, "bale_id long, block_no long, payload binary")
    got = stored_lengths(big, {n: codec_of(n) for n in names}, {0: dictionary}, dict.fromkeys(names, 512)).collect()
    for n in names:
        want = encode_blocks(small, codec_of(n), {0: dictionary}).collect()
        assert sorted((r["raw_len"], r["stored_len"]) for r in got if r["name"] == n) == sorted((r["raw_len"], r["stored_len"]) for r in want)


def test_bales_are_encoded_by_many_tasks(spark):
    raw = spark.createDataFrame([(b, 0, bytearray(b"text %d " % b * 50)) for b in range(64)], "bale_id long, block_no long, payload binary").coalesce(1)
    assert w.spread(raw).rdd.getNumPartitions() >= 4 * spark.sparkContext.defaultParallelism
    assert w.lengths(raw, {"zlib": codec_of("zlib")}).count() == 64


def _lengths(frame):
    return sorted((r["name"], r["bale_id"], r["raw_len"], r["stored_len"]) for r in frame.collect())


def test_sections_made_in_place_are_those_of_the_chain(spark, data):
    x = w.Bench(spark, data, bale=64 << 10)
    c = RdConfig(dict_bytes=8 << 10, segment_bytes=255)
    rows = x.whole().collect()
    array = lambda b, t: np.frombuffer(b or b"", t)
    made = {r["bale_id"]: dc.targeted_section(r["bale_id"], bytes(r["payload"]), array(r["known"], np.uint64), array(r["freq"], float), 64 << 10, c) for r in rows}
    assert made == x.targeted(8 << 10, segment=255) and len(made) > 3
    assert {r["bale_id"]: dc.uniform_section(bytes(r["payload"]), 64 << 10, c) for r in rows} == x.uniform(8 << 10, segment=255)


def test_chains_in_steps_are_those_of_one_go(spark, data):
    bale, plan = 32 << 10, {f"k {k}": (("rd-zzz",), RdConfig(dict_bytes=2 << 10, segment_bytes=w.SEG, k=k), {}) for k in (1, 3)}
    x, want = w.Bench(spark, data, bale=bale), []
    for label, (_, c, _) in plan.items():
        sections = x.targeted(c.dict_bytes, c.k)
        want += _lengths(stored_lengths(x.blocks(w.TILED), {f"{label} rd-zzz-16384": codec_of("rd-zzz", c)}, dc.compose(sections, c.k), {f"{label} rd-zzz-16384": 16384}))
        want += [(f"held {label}", n, 0, measure.dictionary_cost({n: d})) for n, d in sections.items()]
    assert _lengths(w.pooled_lengths(x, (16384,), plan, step_bytes=2 * bale)) == sorted(want) and len(want) > 12


def test_grids_take_more_dictionaries_than_travel_at_once(spark, data, monkeypatch):
    monkeypatch.setattr(codecs, "DICTIONARY_BYTES", 1 << 10)
    assert w.ratio_grid(spark, data).count() == 27
    assert w.pooled_ratio_grid(spark, data).count() == 12


def test_ratio_by_dict_has_its_whole_grid(spark, data):
    got = {tuple(r) for r in w.QUERIES["ratio_by_dict"](spark, data).select("records", "kind", "dict_bytes", "block_bytes").collect()}
    sizes = [x << 10 for x in (4, 8, 16, 32, 64, 128, 256)]
    assert got == {(t, k, d, b) for t in ("documents", "pages") for k in ("targeted", "uniform") for d in sizes for b in (4 << 10, 64 << 10)}


def test_side_by_side_keeps_the_order():
    assert side_by_side(lambda a, b: a * b, [(i, 2) for i in range(9)]) == [2 * i for i in range(9)]


def test_memory_is_not_faulted_in_for_each_call():
    import lzma
    import resource

    from coldstore.runtime import kept_memory

    with kept_memory():
        lzma.compress(b"text", preset=9)
        before = resource.getrusage(resource.RUSAGE_SELF).ru_minflt
        lzma.compress(b"text", preset=9)
        assert resource.getrusage(resource.RUSAGE_SELF).ru_minflt - before < 1000
