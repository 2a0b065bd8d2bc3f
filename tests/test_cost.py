"""Published arithmetic, units, planner and crossovers."""

import pytest
from pyspark.sql import functions as F

from coldstore.functions import units
from coldstore.params import PUBLISHED_GRID, PUBLISHED_TOTALS, candidates, frame, hardware_rows, sla_rows
from coldstore.plans import cost, planner
from coldstore.plans.sla import access_latency_s


def price(spark, slas, cands=None, hw=None, **o):
    return planner.price(frame(spark, slas), frame(spark, hw or hardware_rows()), frame(spark, cands or candidates()), **o)


def cents(df):
    return {r["config"]: 100 * r["total"] for r in df.collect()}


def test_pi_is_two_to_the_fifty(spark):
    got = price(spark, sla_rows()).where("config = 'zlib-1024'").first()
    assert 100 * got["enc_cpu"] == pytest.approx(3.59, abs=0.01)


def test_published_totals(spark):
    for (days, q), row in PUBLISHED_TOTALS.items():
        got = cents(price(spark, sla_rows((float(days),), (float(q),)), compress_days=F.lit(0.0)))
        for config, published in row.items():
            assert got[config] == pytest.approx(published, abs=1.0), config
        named = {c: got[c] for c in row}
        assert min(named, key=named.get) == {(365, 16): "xz-1024", (365, 1024): "rd08-64", (31, 16): "zlib-1024"}[days, q]


def test_published_grid(spark):
    got = cents(price(spark, sla_rows(), compress_days=F.lit(0.0)))
    for codec, row in PUBLISHED_GRID.items():
        for block, published in zip((64, 256, 1024), row, strict=True):
            assert got[f"{codec}-{block}"] == pytest.approx(published, abs=1.0)
    best = {b: min(PUBLISHED_GRID, key=lambda c: got[f"{c}-{b}"]) for b in (64, 256, 1024)}
    assert best == {64: "rd08", 256: "rd08", 1024: "xz"}


def test_components_of_a_worked_example(spark):
    r = price(spark, sla_rows()).where("config = 'xz-1024'").first()
    want = {"raw_disk": 9.50, "enc_cpu": 22.94, "enc_mem": 0.94, "disk": 317.48, "dec_cpu": 5.42, "dec_mem": 0.0}
    assert {k: round(100 * r[k], 2) for k in want} == want


def test_pooled_costs(spark):
    got = cents(price(spark, sla_rows(), candidates(pooled=True), compress_days=F.lit(0.0)))
    assert min(got, key=got.get) == "rd04x6-64" and got["rd04x6-64"] == pytest.approx(345.9, abs=0.05)
    short = cents(price(spark, sla_rows((31.0,)), candidates(pooled=True), compress_days=F.lit(0.0)))
    assert short["rd04x6-64"] == pytest.approx(56, abs=1.0)


def test_golden_plans(spark):
    golden = {0.0: ("xz-1024", 349.9), 16.0: ("xz-1024", 355.3), 64.0: ("xz-1024", 371.6), 117.0: ("rd08-256", 389.5), 128.0: ("rd08-256", 389.9), 512.0: ("rd08-64", 399.9), 4096.0: ("rd08-64", 436.4)}
    df = price(spark, sla_rows(q=tuple(golden)), compress_days=F.lit(0.0))
    for r in planner.plan(df).collect():
        q = float(r["sla"].split("-q")[1].split("-")[0])
        assert (r["config"], round(100 * r["total"], 1)) == golden[q]
    days = {7.0: "zlib-1024", 31.0: "zlib-1024", 90.0: "xz-1024", 365.0: "xz-1024", 2555.0: "xz-1024"}
    for r in planner.plan(price(spark, sla_rows(tuple(days)), compress_days=F.lit(0.0))).collect():
        assert r["config"] == days[float(r["sla"].split("-")[0][1:])]


def test_plan_equals_brute_force(spark):
    df = price(spark, sla_rows((31.0, 365.0), (0.0, 256.0), (0.02, 1.0)))
    rows = [r.asDict() for r in df.collect()]
    for r in planner.plan(df).collect():
        ok = [x for x in rows if x["sla"] == r["sla"] and x["compliant"]]
        assert r["total"] == min(x["total"] for x in ok) and r["compliant_configs"] == len(ok)


@pytest.mark.parametrize(("block", "q"), [(64, 136), (256, 117), (1024, 158)])
def test_crossover_q_changes_the_winner(spark, block, q):
    df = price(spark, sla_rows(q=(0.0, 1024.0)), compress_days=F.lit(0.0))
    x = planner.crossover_q(df, "xz-1024", f"rd08-{block}").first()
    assert round(x["crossing"]) == q and x["cheaper_above"] == f"rd08-{block}"
    for d, cheap in ((-1, "xz-1024"), (1, f"rd08-{block}")):
        got = cents(price(spark, sla_rows(q=(x["crossing"] + d,)), [c for c in candidates() if c["config"] in ("xz-1024", f"rd08-{block}")], compress_days=F.lit(0.0)))
        assert min(got, key=got.get) == cheap


def test_curve_adds_up_to_components(spark):
    df = price(spark, sla_rows((7.0,)), [c for c in candidates(pooled=True) if c["k"] == 4])
    area = cost.expenditure_curve(df, 0.5).groupBy("config").agg(*[(F.sum(f"rate_{z}") * 0.5).alias(z) for z in cost.ZONES])
    got = {r["config"]: r for r in area.collect()}
    for r in df.collect():
        for z in cost.ZONES:
            assert got[r["config"]][z] == pytest.approx(r[z], rel=1e-9, abs=1e-12)


def test_units(spark):
    r = spark.range(1).select(units.kib_per_s(F.lit(1.0)).alias("a"), units.mebiseconds(F.lit(1.0)).alias("b"), units.mib_per_s(F.lit(140.0), F.lit(2.67e9)).alias("c"), units.cycles_per_byte(units.mib_per_s(F.lit(37.0), F.lit(2.67e9)), F.lit(2.67e9)).alias("d")).first()
    assert (round(r["a"], 1), round(r["b"], 1)) == (12.1, 30.1) and 17 < r["c"] < 20 and r["d"] == pytest.approx(37.0)


def test_prices(spark):
    r = cost.derive_prices(frame(spark, [{"price_h": 0.14, "ecu": 6.5, "gib": 8.0}])).first()
    assert round(r["mem_gib_y"], 1) == 51.1 and round(r["cpu_picyc"], 2) == 4.49


def test_pool_overhead(spark):
    got = {(r["retain_days"], r["k"]): r["o"] for r in cost.timeline_reference(frame(spark, [{"retain_days": d, "k": k} for d in (31.0, 365.0) for k in (1, 6, 10)])).select("retain_days", "k", cost.pool_overhead().alias("o")).collect()}
    assert got[31.0, 6] == pytest.approx(0.161, abs=1e-3) and got[365.0, 6] == pytest.approx(0.0137, abs=1e-4) and got[365.0, 10] < 0.03 and got[365.0, 1] == 0


def test_decode_latency_of_a_mebibyte(spark):
    df = price(spark, sla_rows(), [c for c in candidates() if c["config"] == "xz-1024"])
    assert 0.01 < df.select((access_latency_s(0) - F.col("ratio") / 100).alias("l")).first()["l"] < 0.02


def test_more_workers_allow_larger_bales(spark):
    rows = [{"workers": w, "ingest_gib_day": 64.0, "publish_days": 2.0, "block_kib": 1024.0, "enc_cyc_b": 850.0, "enc_ini_micyc": 45.0, "clock_hz": 2.67e9} for w in (1, 8, 64)]
    got = [r["max_bale_gib"] for r in cost.max_bale_gib(frame(spark, rows)).orderBy("workers").collect()]
    assert got[0] < got[1] < got[2] < 128


def test_cost_model_stays_in_codegen(spark):
    plan = price(spark, sla_rows())._jdf.queryExecution().toString()
    assert "Python" not in plan and "SortMergeJoin" not in plan
