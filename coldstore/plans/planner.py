"""Choosing the cheapest compliant configuration, and where the choice changes.

Candidates are a few hundred rows by construction (a configuration grid), so they are broadcast; the
service levels may be many and stay distributed.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from coldstore.plans.cost import retention_cost, timeline_reference
from coldstore.plans.sla import compliance


def price(slas: DataFrame, hw: DataFrame, candidates: DataFrame, timeline=timeline_reference, bale_gib: float | None = 64.0, **options) -> DataFrame:
    """Every candidate under every service level and price list, with checks and cost."""
    grid = slas.crossJoin(F.broadcast(hw)).crossJoin(F.broadcast(candidates))
    grid = timeline(grid)
    grid = grid.withColumn("bale_gib", F.col("ingest_gib_day") * (F.col("t1") - F.col("t0")) if bale_gib is None else F.lit(float(bale_gib)))
    return retention_cost(compliance(grid), **options)


def plan(priced: DataFrame, keys=("sla", "hw")) -> DataFrame:
    """The cheapest compliant configuration of each service level: one hash aggregate, ties by name."""
    best = F.min(F.struct("total", "config", "block_kib", "k"))
    return priced.where("compliant").groupBy(*keys).agg(best.alias("best"), F.count(F.lit(1)).alias("compliant_configs")).select(*keys, "best.config", "best.total", "best.block_kib", "best.k", "compliant_configs")


def rank_plans(priced: DataFrame, n: int, keys=("sla", "hw")) -> DataFrame:
    """The n cheapest compliant configurations with rank and regret against the best."""
    w = Window.partitionBy(*keys).orderBy("total", "config")
    ranked = priced.where("compliant").withColumns({"rank": F.row_number().over(w), "regret": F.col("total") - F.first("total").over(w)})
    return ranked.where(F.col("rank") <= n)


def _linear(priced: DataFrame, over: str, keys) -> DataFrame:
    """Cost as a + b * x of each configuration, from its rows at two values of x."""
    return priced.groupBy(*keys, "config").agg(F.min_by("total", over).alias("y0"), F.max_by("total", over).alias("y1"), F.min(over).alias("x0"), F.max(over).alias("x1")).select(
        *keys, "config", ((F.col("y1") - F.col("y0")) / (F.col("x1") - F.col("x0"))).alias("slope"), (F.col("y0") - F.col("x0") * (F.col("y1") - F.col("y0")) / (F.col("x1") - F.col("x0"))).alias("at_zero"))


def crossover(priced: DataFrame, over: str, a: str, b: str, keys=()) -> DataFrame:
    """Where the costs of configurations a and b meet; total is linear in q, retain_days and mem_gib_y."""
    line = _linear(priced, over, keys)
    left = line.where(F.col("config") == a).select(*keys, F.col("slope").alias("sa"), F.col("at_zero").alias("za"))
    right = line.where(F.col("config") == b).select(*keys, F.col("slope").alias("sb"), F.col("at_zero").alias("zb"))
    joined = left.join(right, list(keys)) if keys else left.crossJoin(right)
    at = F.when(F.col("sa") != F.col("sb"), (F.col("zb") - F.col("za")) / (F.col("sa") - F.col("sb")))
    return joined.select(*keys, F.lit(a).alias("a"), F.lit(b).alias("b"), at.alias("crossing"), F.when(F.col("sa") < F.col("sb"), F.lit(a)).otherwise(F.lit(b)).alias("cheaper_above"))


def crossover_q(priced, a, b, keys=()):
    return crossover(priced, "q", a, b, keys)


def crossover_days(priced, a, b, keys=()):
    return crossover(priced, "retain_days", a, b, keys)


def crossover_mem_price(priced, a, b, keys=()):
    return crossover(priced, "mem_gib_y", a, b, keys)


def best_dict_size(priced: DataFrame, keys=("sla", "hw", "block_kib")) -> DataFrame:
    """Cheapest dictionary size of the relative-dictionary codec per key."""
    return priced.where(F.col("codec").startswith("rd") & F.col("compliant")).groupBy(*keys).agg(F.min(F.struct("total", "dec_mem_mib")).alias("best")).select(*keys, F.col("best.dec_mem_mib").alias("dict_mib"), F.col("best.total").alias("total"))


def family():
    return F.when(F.col("codec").startswith("rd"), "rd").otherwise(F.col("codec"))


def region_map(slas: DataFrame, hw: DataFrame, candidates: DataFrame, **options) -> DataFrame:
    """The winning configuration at each point of a grid over retention, query rate and memory price."""
    priced = price(slas, hw, candidates, **options)
    keys = ("retain_days", "q", "mem_gib_y")
    best = F.min(F.struct("total", "config", "codec"))
    return priced.groupBy(*keys).agg(best.alias("b")).select(*keys, "b.config", F.when(F.col("b.codec").startswith("rd"), "rd").otherwise(F.col("b.codec")).alias("family"), F.col("b.total").alias("total"))


def region_summary(regions: DataFrame) -> DataFrame:
    """How many grid points each family wins, over all subsets of the three factors."""
    return regions.cube("retain_days", "q", "mem_gib_y").agg(*[F.sum((F.col("family") == f).cast("long")).alias(f"{f}_wins") for f in ("zlib", "xz", "rd")])


def sensitivity(df: DataFrame, parameters: list[str], part: float = 0.1) -> DataFrame:
    """Change of the total when one parameter moves down and up by a part of itself: rows of (config, parameter)."""
    moves = F.explode(F.array(*[F.struct(F.lit(p).alias("parameter"), F.lit(d).alias("direction"), F.lit(1 + d * part).alias("factor")) for p in parameters for d in (-1, 0, 1)])).alias("m")
    grid = df.select("*", moves).select("*", "m.parameter", "m.direction", "m.factor").drop("m")
    for p in parameters:
        grid = grid.withColumn(p, F.when(F.col("parameter") == p, F.col(p) * F.col("factor")).otherwise(F.col(p)))
    if "retain_days" in parameters:  # service lasts as long as the retention time says
        grid = grid.withColumn("t3", F.col("t2") + F.col("retain_days"))
    priced = retention_cost(grid)
    at = lambda d: F.max(F.when(F.col("direction") == d, F.col("total")))
    return priced.groupBy("config", "parameter").agg(at(-1).alias("low"), at(0).alias("base"), at(1).alias("high")).withColumns({"swing": F.abs(F.col("high") - F.col("low")), "elasticity": (F.col("high") - F.col("low")) / F.col("base") / (2 * part)})
