"""Dictionary construction: laws, samplers, and the lazy merge against an eager run."""

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from coldstore.operators import bales
from coldstore.operators import dictionary as dc
from coldstore.params import RdConfig
from coldstore.sources.records import records


def naive_scores(codes, f, segment, m, multiplicity):
    width = segment - m + 1
    out = []
    for s in range(len(codes) - width + 1):
        win = range(s, s + width)
        seen = {}
        for p in win:
            seen.setdefault(int(codes[p]), f[p])
        out.append(sum(f[p] for p in win) if multiplicity else sum(seen.values()))
    return out


@settings(max_examples=60, deadline=None)
@given(st.lists(st.integers(0, 3), min_size=1, max_size=60), st.integers(2, 20), st.booleans())
def test_scores(symbols, segment, multiplicity):
    data = bytes(symbols)
    codes = dc.gram_codes(data, 2)
    known = np.arange(0, 1024, dtype=np.uint64)
    f = dc.lookup(codes, known, known.astype(float) % 7)
    got = dc.start_scores(codes, f, segment, 2, multiplicity)
    assert np.allclose(got, naive_scores(codes, f, segment, 2, multiplicity))


def placed(spark, data, bale=64 << 10, order="homogenised"):
    return bales.assign_bales(bales.byte_offsets(records(spark, "documents", data), order), bale).cache()


@pytest.mark.parametrize(("k", "step", "multiplicity", "keep"), [(1, 1, False, 16), (3, 1, False, 16), (2, 16, False, 1), (2, 1, True, 2)])
def test_lazy_equals_eager(spark, data, monkeypatch, k, step, multiplicity, keep):
    """Few candidates per epoch force full rescoring; picks stay those of the eager run."""
    bale = 64 << 10
    c = RdConfig(dict_bytes=4 << 10, segment_bytes=255, k=k, step=step, shrink=1, sampler="exact", multiplicity=multiplicity)
    monkeypatch.setattr(dc, "CANDIDATES", keep)
    p = placed(spark, data, bale)
    built = dc.build_chain(p, bale, c)
    unit = dc.epoch_bytes(bale, c.dict_bytes, c.segment_bytes, 1)
    sizes = p.groupBy("bale_id").agg(F.sum("take").alias("raw_bytes"))
    order = {(r["bale_id"], r["epoch"]): r["place"] for r in dc.epoch_order(sizes, unit, c.seed, c.dict_bytes // c.segment_bytes).collect()}
    units = {(r["bale_id"], r["epoch"]): bytes(r["payload"]) for r in bales.cut_units(p, unit, None, "epoch").collect()}
    freq = dc.sampled_frequencies(dc.pieces_of(p), c).toPandas()
    for n, d in built.items():
        rows = freq[freq["bale_id"] == n]
        known, f = rows["code"].to_numpy().view(np.uint64), rows["freq"].to_numpy()
        o = np.argsort(known)
        mine = [units[b, e] for (b, e), _ in sorted(((x, y) for x, y in order.items() if x[0] == n), key=lambda t: t[1])]
        pool = [built[b]["bytes"] for b in dc.pool_ids(n, k)[:-1] if b in built]
        assert b"".join(dc.eager(mine, known[o], f[o], pool, c)) == d["bytes"]
        assert len(d["bytes"]) <= c.dict_bytes and len({s["epoch"] for s in d["segs"]}) == len(d["segs"])


def test_shrink_rule_and_epochs():
    assert [dc.shrink_factor(d, 64 << 30) for d in (640 << 10, 8 << 20, 1 << 30)] == [16, 8 if (8 << 20) / (64 << 30) > 1e-4 else 8, 1]
    assert dc.shrink_factor(1, 10, 4) == 4 and dc.epoch_bytes(1 << 20, 1 << 10, 255) == 255 * 1024


def test_front_loading_reads_less(spark, data):
    p = placed(spark, data)
    sizes = p.groupBy("bale_id").agg(F.sum("take").alias("raw_bytes"))
    for shrink in (1, 4):
        unit = dc.epoch_bytes(64 << 10, 4 << 10, 255, shrink)
        looked = dc.epoch_order(sizes, unit, 42, (4 << 10) // 255).groupBy("bale_id").agg(F.sum("length").alias("n")).collect()
        assert all(r["n"] <= (64 << 10) // shrink for r in looked)


def test_samplers_are_unbiased(spark, data):
    pieces = dc.pieces_of(placed(spark, data, 1 << 30))
    total = {s: np.mean([dc.sampled_frequencies(pieces, RdConfig(sampler=s, t=32, seed=i), 1 << 22).agg(F.sum("freq")).first()[0] for i in range(3)]) for s in ("exact", "one_in", "reservoir")}
    assert total["one_in"] == pytest.approx(total["exact"], rel=0.05) and total["reservoir"] == pytest.approx(total["exact"], rel=0.05)


def test_exact_sampler_equals_sql(spark, data):
    p = placed(spark, data, 1 << 30)
    one = dc.pieces_of(p).where("rec_id = 3").withColumnRenamed("piece", "payload")
    sql = {int.from_bytes(bytes(r["g"]), "big"): r["freq"] for r in dc.gram_freq_exact(dc.grams(one, 8)).collect()}
    got = dc.sampled_frequencies(dc.pieces_of(p).where("rec_id = 3"), RdConfig(sampler="exact"), 1 << 22).collect()
    assert {r["code"] % 2**64: r["freq"] for r in got} == sql


def test_covered_grams_count_nothing():
    data = b"abcdefghijklmnop" * 4
    codes = np.unique(dc.gram_codes(data, 8))
    cover = dc.Cover(codes, np.ones(len(codes)), codes)
    assert cover.score(dc.gram_codes(data, 8)) == 0.0


def test_compose(spark):
    parts = {0: b"a", 1: b"b", 2: b"c", 3: b"d"}
    assert dc.compose(parts, 3) == {0: b"a", 1: b"ab", 2: b"abc", 3: b"bcd"}
    df = spark.createDataFrame(list(parts.items()), "dict_id long, bytes binary")
    assert {r["bale_id"]: bytes(r["bytes"]) for r in dc.compose_frame(df, 3).collect()} == dc.compose(parts, 3)


def test_other_epochs_are_dropped_before_the_shuffle(spark, data):
    """The plan of a front-loaded construction joins the chosen epochs below the exchange that puts bytes together."""
    p = placed(spark, data)
    sizes = p.groupBy("bale_id").agg(F.sum("take").alias("raw_bytes"))
    unit = dc.epoch_bytes(64 << 10, 4 << 10, 255, 8)
    only = dc.epoch_order(sizes, unit, 42, 4).select("bale_id", "epoch", "start", "place").cache()
    df = dc.chosen_epochs(p, only, unit)
    plan = df._jdf.queryExecution().optimizedPlan().toString().split("\n")
    semi, agg = (next(i for i, x in enumerate(plan) if w in x) for w in ("LeftSemi", "Aggregate [bale_id"))
    assert semi > agg  # nearer to the scan
    assert df.count() == only.count()


def test_reservoir_depends_on_the_bale_only(spark, data):
    """However bytes are cut into records, the same positions are drawn: about t of each stretch."""
    blob = bytes(np.random.default_rng(0).integers(97, 101, 200_000, dtype=np.uint8))
    c = RdConfig(sampler="reservoir", t=512, m=4)

    def drawn(cuts):
        at = [0, *cuts, len(blob)]
        rows = [(0, i, a, bytearray(blob[a : min(b + 3, len(blob))])) for i, (a, b) in enumerate(zip(at[:-1], at[1:], strict=True))]
        df = spark.createDataFrame(rows, "bale_id long, rec_id long, start long, piece binary")
        return {r["code"]: r["freq"] for r in dc.sampled_frequencies(df, c, 1 << 22).collect()}

    one = drawn([])
    assert one == drawn(range(1000, 200_000, 1000)) and sum(one.values()) == pytest.approx(200_000, rel=0.02)


def test_more_grams_are_kept_for_larger_dictionaries():
    assert dc.grams_kept(1 << 10) == 1 << 17 and dc.grams_kept(1 << 20) == 1 << 21 and dc.grams_kept(1 << 30) == 1 << 23


@pytest.mark.parametrize("k", [1, 3])
def test_a_chain_takes_few_jobs(spark, data, monkeypatch, k):
    """Bales of one chain share a job, and give what a job per bale gives."""
    c = RdConfig(dict_bytes=4 << 10, segment_bytes=255, k=k, shrink=1)
    p, calls, one = placed(spark, data), [], dc.build_in_tasks
    monkeypatch.setattr(dc, "build_in_tasks", lambda *a: calls.append(1) or one(*a))
    built = dc.build_chain(p, 64 << 10, c)
    assert len(built) > 3 and len(calls) == 1
    monkeypatch.setattr(dc, "CHAIN_BYTES", 128 << 10)  # a chain continued from job to job
    assert dc.build_chain(p, 64 << 10, c) == built
    monkeypatch.setattr(dc, "TOGETHER", 0)  # bales too large for a task
    alone = dc.build_chain(p, 64 << 10, c)
    assert {n: (d["bytes"], d["segs"]) for n, d in alone.items()} == {n: (d["bytes"], d["segs"]) for n, d in built.items()}
