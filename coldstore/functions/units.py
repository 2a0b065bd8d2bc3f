"""Unit conversions as column functions. Ki, Mi, Gi, Ti and Pi are powers of 2^10; a year has 365 days."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

DAY_S = 86400
YEAR_D = 365


def kib_per_s(gib_per_day: Column) -> Column:
    return gib_per_day * 2**20 / DAY_S


def mebiseconds(years: Column) -> Column:
    return years * YEAR_D * DAY_S / 2**20


def mib_per_s(cycles_per_byte: Column, clock_hz: Column) -> Column:
    return clock_hz / cycles_per_byte / 2**20


def cycles_per_byte(mib_s: Column, clock_hz: Column) -> Column:
    return clock_hz / (mib_s * 2**20)


def disk_per_gib_day(disk_tib_y: Column) -> Column:
    return disk_tib_y / 1024 / YEAR_D


def mem_per_mib_day(mem_gib_y: Column) -> Column:
    return mem_gib_y / 1024 / YEAR_D


def cpu_per_gicyc(cpu_picyc: Column) -> Column:
    return cpu_picyc / 2**20


def cents(dollars: Column, digits: int = 4) -> Column:
    return F.round(dollars * 100, digits)
