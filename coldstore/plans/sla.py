"""Compliance with a service-level agreement, as boolean columns."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def check_publish() -> Column:
    return F.col("t2") <= F.col("t0") + F.col("publish_days")


def check_retain() -> Column:
    return F.col("t3") >= F.col("t1") + F.col("retain_days")


def access_latency_s(seeks: int = 2, dict_mib: Column | None = None) -> Column:
    """Seeks, transfer of the stored block (and of a dictionary kept on disk), decoding and its fixed cost."""
    stored_mib = F.col("block_kib") * F.col("ratio") / 1024 + (F.lit(0.0) if dict_mib is None else dict_mib)
    cycles = F.col("block_kib") * 1024 * F.col("dec_cyc_b") + F.col("dec_ini_micyc") * 2**20
    return seeks * F.col("seek_s") + stored_mib / F.col("disk_mib_s") + cycles / F.col("clock_hz")


def check_latency(seeks: int = 2) -> Column:
    return access_latency_s(seeks) <= F.col("latency_s")


def compliance(df: DataFrame, seeks: int = 2) -> DataFrame:
    """df with the three checks and their conjunction."""
    return df.withColumns({"ok_publish": check_publish(), "ok_retain": check_retain(), "latency": access_latency_s(seeks), "ok_latency": check_latency(seeks)}).withColumn("compliant", F.col("ok_publish") & F.col("ok_retain") & F.col("ok_latency"))
