"""Retention cost of a bale: eight components as column arithmetic, and what follows from them.

A configuration row has: bale_gib, block_kib, ratio, k, q, retain_days; t0..t3 (days); the prices
cpu_picyc, mem_gib_y, disk_tib_y, io_gib; the profile enc_mem_mib, enc_ini_micyc, enc_cyc_b,
dec_mem_mib, dec_ini_micyc, dec_cyc_b. Everything is a projection: no UDF, no shuffle.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from coldstore.functions import units

COMPONENTS = ("raw_disk", "raw_io", "enc_cpu", "enc_mem", "disk", "serve_io", "dec_cpu", "dec_mem")


def _c(name: str) -> Column:
    return F.col(name)


def _fill() -> Column:
    return _c("t1") - _c("t0")


def _press() -> Column:
    return _c("t2") - _c("t1")


def _serve() -> Column:
    return _c("t3") - _c("t2")


def hits() -> Column:
    """Requests over the bale's service time."""
    return _c("q") * _serve() * _c("bale_gib")


def raw_disk_cost() -> Column:
    return _c("bale_gib") * (_fill() / 2 + _press()) * units.disk_per_gib_day(_c("disk_tib_y"))


def raw_io_cost() -> Column:
    return _c("bale_gib") * 2 * _c("io_gib")


def encode_cpu_cost() -> Column:
    """GiB times cycles per byte gives GiCyc; so do blocks times MiCyc over 1024."""
    blocks = _c("bale_gib") * 2**20 / _c("block_kib")
    return (_c("bale_gib") * _c("enc_cyc_b") + blocks * _c("enc_ini_micyc") / 1024) * units.cpu_per_gicyc(_c("cpu_picyc"))


def encode_mem_cost(compress_days: Column | None = None) -> Column:
    """Encoder memory while compressing; compress_days is the time that the encoder really runs, if less than t2 - t1."""
    return (_press() if compress_days is None else compress_days) * _c("enc_mem_mib") * units.mem_per_mib_day(_c("mem_gib_y"))


def stored_disk_cost() -> Column:
    return _c("bale_gib") * _c("ratio") * (_serve() + _press() / 2) * units.disk_per_gib_day(_c("disk_tib_y"))


def serve_io_cost(compressed: bool = False) -> Column:
    """Publishing write and one block per request; `compressed` charges requests for stored instead of raw bytes."""
    per_hit = _c("block_kib") / 2**20 * (_c("ratio") if compressed else 1)
    return (_c("bale_gib") * _c("ratio") + hits() * per_hit) * _c("io_gib")


def decode_cpu_cost() -> Column:
    return hits() * (_c("dec_ini_micyc") / 1024 + _c("block_kib") / 2**20 * _c("dec_cyc_b")) * units.cpu_per_gicyc(_c("cpu_picyc"))


def pool_overhead() -> Column:
    """Part by which a dictionary outlives its bale when k bales share it."""
    return (_c("k") - 1) * _fill() / _serve()


def decode_mem_cost() -> Column:
    return _serve() * _c("dec_mem_mib") * units.mem_per_mib_day(_c("mem_gib_y")) * (1 + pool_overhead())


def timeline_reference(df: DataFrame) -> DataFrame:
    """One day to fill, one day to compress, then service for the retention time."""
    return df.withColumns({"t0": F.lit(0.0), "t1": F.lit(1.0), "t2": F.lit(2.0), "t3": 2.0 + _c("retain_days")})


def retention_cost(df: DataFrame, compress_days: Column | None = None, compressed_io: bool = False) -> DataFrame:
    """df with the eight components and `total`, in dollars per bale."""
    parts = dict(zip(COMPONENTS, (raw_disk_cost(), raw_io_cost(), encode_cpu_cost(), encode_mem_cost(compress_days), stored_disk_cost(), serve_io_cost(compressed_io), decode_cpu_cost(), decode_mem_cost()), strict=True))
    out = df.withColumns(parts)
    total = F.col(COMPONENTS[0])
    for name in COMPONENTS[1:]:
        total = total + F.col(name)
    return out.withColumn("total", total)


def shares(df: DataFrame) -> DataFrame:
    """Each component's share of the total."""
    return df.withColumns({f"{c}_share": F.col(c) / F.col("total") for c in COMPONENTS})


def normalised_cost(df: DataFrame) -> DataFrame:
    """Cost per GiB, per GiB and day of retention, and per year of steady state (a bale each fill time)."""
    return df.withColumns({"per_gib": F.col("total") / _c("bale_gib"), "per_gib_day": F.col("total") / _c("bale_gib") / _c("retain_days"), "per_year": F.col("total") * units.YEAR_D / _fill()})


def derive_prices(df: DataFrame) -> DataFrame:
    """Price per GiB·year of memory and per PiCyc, from instances (price_h, ecu, gib): two thirds for CPU, one for memory."""
    return df.withColumns({
        "mem_gib_y": F.col("price_h") / 3 / F.col("gib") * 24 * units.YEAR_D,
        "cpu_picyc": F.col("price_h") * 2 / 3 / F.col("ecu") / (3600 * 1e9) * 2.0**50,
    })


def disk_tib_year(gib_month: Column) -> Column:
    return gib_month * 12 * 1024


def bale_gib(df: DataFrame) -> DataFrame:
    return df.withColumn("bale_gib", _c("ingest_gib_day") * _fill())


def max_bale_gib(df: DataFrame) -> DataFrame:
    """Largest bale that is filled and compressed within publish_days with `workers` CPUs."""
    cycles_gib = (_c("enc_cyc_b") + _c("enc_ini_micyc") * 2**20 / (_c("block_kib") * 1024)) * 2.0**30
    return df.withColumn("max_bale_gib", _c("publish_days") / (1 / _c("ingest_gib_day") + cycles_gib / (_c("workers") * _c("clock_hz") * units.DAY_S)))


def steady_state(df: DataFrame) -> DataFrame:
    """Bales alive at once and dictionary memory resident at once."""
    live = F.ceil((_c("t3") - _c("t0")) / _fill())
    return df.withColumns({"live_bales": live, "resident_mib": (live + F.when(_c("dec_mem_mib") > 0, _c("k") - 1).otherwise(0)) * _c("dec_mem_mib")})


def expenditure_curve(df: DataFrame, step: float = 1.0) -> DataFrame:
    """Dollars per day of each zone at the middle of each step of a bale's life; rate * step sums to the area.

    Zone A grows while the bale fills; D grows while it is compressed. Boundaries must fall on steps.
    """
    n = F.ceil((_c("t3") - _c("t0")) / step + (F.when(_c("k") > 1, (_c("k") - 1) * _fill() / step).otherwise(0))).cast("int")
    t = _c("t0") + (F.col("i") + 0.5) * step
    disk = units.disk_per_gib_day(_c("disk_tib_y"))
    within = lambda a, b: (t >= a) & (t < b)
    return df.withColumn("i", F.explode(F.sequence(F.lit(0), n - 1))).withColumns({
        "t": t,
        "rate_raw_disk": F.when(within(_c("t0"), _c("t1")), _c("bale_gib") * (t - _c("t0")) / _fill() * disk).when(within(_c("t1"), _c("t2")), _c("bale_gib") * disk).otherwise(0.0),
        "rate_enc_cpu": F.when(within(_c("t1"), _c("t2")), encode_cpu_cost() / _press()).otherwise(0.0),
        "rate_enc_mem": F.when(within(_c("t1"), _c("t2")), encode_mem_cost() / _press()).otherwise(0.0),
        "rate_disk": F.when(within(_c("t1"), _c("t2")), _c("bale_gib") * _c("ratio") * (t - _c("t1")) / _press() * disk).when(within(_c("t2"), _c("t3")), _c("bale_gib") * _c("ratio") * disk).otherwise(0.0),
        "rate_dec_cpu": F.when(within(_c("t2"), _c("t3")), decode_cpu_cost() / _serve()).otherwise(0.0),
        "rate_dec_mem": F.when(within(_c("t2"), _c("t3") + (_c("k") - 1) * _fill()), _c("dec_mem_mib") * units.mem_per_mib_day(_c("mem_gib_y"))).otherwise(0.0),
    })


ZONES = ("raw_disk", "enc_cpu", "enc_mem", "disk", "dec_cpu", "dec_mem")


def daily_ledger(bales: DataFrame) -> DataFrame:
    """Dollars per day and zone over many overlapping bales (each row a bale with its own t0)."""
    curve = expenditure_curve(bales, 1.0)
    return curve.groupBy(F.floor("t").cast("long").alias("day")).agg(F.count(F.lit(1)).alias("bales"), *[F.sum(f"rate_{z}").alias(z) for z in ZONES])
