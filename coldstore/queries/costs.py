"""Queries of the cost model and the planner over the reference values, each with its DuckDB oracle."""

from __future__ import annotations

from pyspark.sql import functions as F

from coldstore.functions import units
from coldstore.params import PROFILES, PUBLISHED_GRID, PUBLISHED_TOTALS, URL_RATIOS, as_values, candidates, frame, hardware_rows, profile_of, sla_rows
from coldstore.plans import cost, planner

QUERIES, ORACLES = {}, {}

CENT_COLUMNS = (*cost.COMPONENTS, "total")


def register(name, sql):
    def keep(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return keep


# The oracle's own statement of the model: cents with four digits after the point.
PRICED = """
timed AS (SELECT *, 1.0::DOUBLE AS fill, 1.0::DOUBLE AS press, retain_days AS serve, 64.0::DOUBLE AS bale FROM sla, hw, cand),
unit AS (SELECT *, disk_tib_y/1024/365 AS dd, mem_gib_y/1024/365 AS md, cpu_picyc/1048576 AS gc, q*serve*bale AS hits FROM timed),
priced AS (SELECT *,
  bale*(fill/2+press)*dd AS raw_disk,
  bale*2*io_gib AS raw_io,
  (bale*enc_cyc_b + bale*1048576/block_kib*enc_ini_micyc/1024)*gc AS enc_cpu,
  press*enc_mem_mib*md AS enc_mem,
  bale*ratio*(serve+press/2)*dd AS disk,
  (bale*ratio + hits*block_kib/1048576)*io_gib AS serve_io,
  hits*(dec_ini_micyc/1024 + block_kib/1048576*dec_cyc_b)*gc AS dec_cpu,
  serve*dec_mem_mib*md*(1+(k-1)*fill/serve) AS dec_mem,
  2*seek_s + block_kib*ratio/1024/disk_mib_s + (block_kib*1024*dec_cyc_b + dec_ini_micyc*1048576)/clock_hz AS latency
  FROM unit),
cost AS (SELECT *, raw_disk+raw_io+enc_cpu+enc_mem+disk+serve_io+dec_cpu+dec_mem AS total,
  fill+press <= publish_days AS ok_publish, fill+press+serve >= fill+retain_days AS ok_retain, latency <= latency_s AS ok_latency FROM priced)
"""
CENTS_SQL = ", ".join(f"round(100*{c}, 4) AS {c}" for c in CENT_COLUMNS)


def cents():
    return [units.cents(F.col(c)).alias(c) for c in CENT_COLUMNS]


def tables(slas, hw, cands):
    return f"WITH {as_values(slas, 'sla')}, {as_values(hw, 'hw')}, {as_values(cands, 'cand')}, {PRICED}"


def priced(spark, slas, hw, cands, **options):
    return planner.price(frame(spark, slas), frame(spark, hw), frame(spark, cands), **options)


# Service levels of the event log's users: each asks as often as it did on the days it was there (tenths, rounded down).
DEMAND = "demand AS (SELECT user_id, CAST(count(*)*10 // count(DISTINCT CAST(ts AS DATE)) AS DOUBLE)/10 AS q FROM events WHERE ts IS NOT NULL AND user_id IS NOT NULL GROUP BY 1)"


def levels(retain=(365.0,), latency=(1.0,)):
    return [{"level": f"d{d:g}-r{r:g}", "retain_days": d, "latency_s": r} for d in retain for r in latency]


def user_tables(rows, hw, cands, asks="SELECT 'u' || user_id AS who, q FROM demand"):
    """tables() with the service levels of users: every level in rows at every user's rate."""
    sla = "sla AS (SELECT who || '-' || level AS sla, retain_days, q, latency_s, 64.0::DOUBLE AS ingest_gib_day, 2.0::DOUBLE AS publish_days FROM asks, level)"
    return f"WITH {DEMAND}, {as_values(rows, 'level')}, asks AS ({asks}), {sla}, {as_values(hw, 'hw')}, {as_values(cands, 'cand')}, {PRICED}"


def demand(spark, sf):
    ev = spark.read.parquet(f"{sf}/events.parquet").where("ts IS NOT NULL AND user_id IS NOT NULL")
    return ev.groupBy("user_id").agg(F.expr("CAST(count(1) * 10 DIV count(DISTINCT CAST(ts AS DATE)) AS DOUBLE) / 10").alias("q"))


def user_slas(spark, rows, asks):
    """The service levels of user_tables(); asks has who and q."""
    sla = asks.crossJoin(F.broadcast(frame(spark, rows)))
    return sla.select(F.concat_ws("-", "who", "level").alias("sla"), "retain_days", "q", "latency_s", F.lit(64.0).alias("ingest_gib_day"), F.lit(2.0).alias("publish_days"))


def user_priced(spark, sf, rows, hw, cands, **options):
    asks = demand(spark, sf).select(F.concat(F.lit("u"), F.col("user_id").cast("string")).alias("who"), "q")
    return planner.price(user_slas(spark, rows, asks), frame(spark, hw), frame(spark, cands), **options)


HW = hardware_rows()
ALL = candidates()
POOLED = candidates(pooled=True)
THREE = [*sla_rows((365.0,), (16.0,)), *sla_rows((365.0,), (1024.0,)), *sla_rows((31.0,), (16.0,))]
SEVEN = [c for c in ALL if c["config"] in ("none", "zlib-64", "zlib-1024", "xz-64", "xz-1024", "rd08-64", "rd08-1024")]
GRID_SLAS = sla_rows((7.0, 31.0, 90.0, 180.0, 365.0, 2555.0), (0.0, 16.0, 64.0, 128.0, 160.0, 512.0, 1024.0, 4096.0), (0.1, 1.0))
BASE = sla_rows()


@register("retention_cost_reference", tables(BASE, HW, ALL) + f"SELECT config, {CENTS_SQL} FROM cost")
def retention_cost_reference(spark, _):
    return priced(spark, BASE, HW, ALL).select("config", *cents())


@register("retention_cost_short_compress", tables(BASE, HW, ALL) + "SELECT config, round(100*(total-enc_mem+0.1*enc_mem), 4) AS total FROM cost")
def retention_cost_short_compress(spark, _):
    """Encoder memory charged for a tenth of a day only (more workers)."""
    return priced(spark, BASE, HW, ALL, compress_days=F.lit(0.1)).select("config", units.cents(F.col("total")).alias("total"))


def _published_rows():
    return [{"retain_days": float(d), "q": float(q), "config": c, "published": float(v)} for (d, q), row in PUBLISHED_TOTALS.items() for c, v in row.items()]


@register("cost_table_reference", tables(THREE, HW, SEVEN) + f", {as_values(_published_rows(), 'pub')}, best AS (SELECT sla, min(total) AS low FROM cost GROUP BY 1) SELECT c.sla, c.config, {', '.join(f'round(100*c.{x}, 4) AS {x}' for x in CENT_COLUMNS)}, p.published, abs(100*(c.total-c.enc_mem)-p.published) <= 1.0 AS within_a_cent, c.total = b.low AS cheapest FROM cost c JOIN best b USING (sla) JOIN pub p ON p.config = c.config AND p.retain_days = c.retain_days AND p.q = c.q")
def cost_table_reference(spark, _):
    df = priced(spark, THREE, HW, SEVEN)
    best = df.groupBy("sla").agg(F.min("total").alias("low"))
    out = df.join(F.broadcast(best), "sla").join(F.broadcast(frame(spark, _published_rows())), ["retain_days", "q", "config"])
    near = F.abs(100 * (F.col("total") - F.col("enc_mem")) - F.col("published")) <= 1.0
    return out.select("sla", "config", *cents(), "published", near.alias("within_a_cent"), (F.col("total") == F.col("low")).alias("cheapest"))


def _grid_rows():
    return [{"config": f"{c}-{b}", "published": float(v)} for c, row in PUBLISHED_GRID.items() for b, v in zip((64, 256, 1024), row, strict=True)]


@register("cost_grid_reference", tables(BASE, HW, ALL) + f", {as_values(_grid_rows(), 'pub')}, joined AS (SELECT c.*, p.published FROM cost c JOIN pub p USING (config)), best AS (SELECT block_kib, min(total) AS low FROM joined GROUP BY 1) SELECT config, j.block_kib, round(100*total, 4) AS total, published, abs(100*(total-enc_mem)-published) <= 1.0 AS within_a_cent, total = low AS cheapest FROM joined j JOIN best USING (block_kib)")
def cost_grid_reference(spark, _):
    df = priced(spark, BASE, HW, ALL).join(F.broadcast(frame(spark, _grid_rows())), "config")
    best = df.groupBy("block_kib").agg(F.min("total").alias("low"))
    near = F.abs(100 * (F.col("total") - F.col("enc_mem")) - F.col("published")) <= 1.0
    return df.join(F.broadcast(best), "block_kib").select("config", "block_kib", units.cents(F.col("total")).alias("total"), "published", near.alias("within_a_cent"), (F.col("total") == F.col("low")).alias("cheapest"))


PLACES = "sla, config, k, dec_mem_mib AS section_mib, k*dec_mem_mib AS pool_mib, round(100*(total-enc_mem), 4) AS total, rank() OVER (PARTITION BY sla ORDER BY total-enc_mem) AS place FROM cost"


def _places(df):
    from pyspark.sql import Window

    return df.select("sla", "config", "k", F.col("dec_mem_mib").alias("section_mib"), (F.col("k") * F.col("dec_mem_mib")).alias("pool_mib"), units.cents(F.col("total")).alias("total"), F.rank().over(Window.partitionBy("sla").orderBy("total")).cast("long").alias("place"))


@register("pooled_cost_reference", tables(BASE, HW, POOLED) + "SELECT config, k, dec_mem_mib AS section_mib, k*dec_mem_mib AS pool_mib, round(100*(total-enc_mem), 4) AS total, rank() OVER (ORDER BY total-enc_mem) AS place FROM cost")
def pooled_cost_reference(spark, _):
    return _places(priced(spark, BASE, HW, POOLED, compress_days=F.lit(0.0))).drop("sla")


MONTH = levels((31.0,))


@register("pooled_cost_short", user_tables(MONTH, HW, POOLED) + "SELECT " + PLACES)
def pooled_cost_short(spark, sf):
    """Pools kept for a month, at the rate of each user of the event log."""
    return _places(user_priced(spark, sf, MONTH, HW, POOLED, compress_days=F.lit(0.0)))


POOL_SIZES = [{"k": k} for k in (1, 2, 4, 6, 10)]


@register("pool_overhead", "WITH span AS (SELECT o_custkey, CAST(datediff('day', CAST(min(o_orderdate) AS DATE), CAST(max(o_orderdate) AS DATE)) + 1 AS DOUBLE) AS retain_days FROM orders WHERE o_orderdate IS NOT NULL GROUP BY 1), " + as_values(POOL_SIZES, "pool") + " SELECT o_custkey, retain_days, k, round((k-1)/retain_days*100, 4) AS overhead_percent FROM span, pool")
def pool_overhead(spark, sf):
    """Retention as long as a customer's orders span."""
    orders = spark.read.parquet(f"{sf}/orders.parquet").where("o_orderdate IS NOT NULL")
    span = orders.groupBy("o_custkey").agg((F.datediff(F.max("o_orderdate"), F.min("o_orderdate")) + 1).cast("double").alias("retain_days"))
    df = cost.timeline_reference(span.crossJoin(F.broadcast(frame(spark, POOL_SIZES))))
    return df.select("o_custkey", "retain_days", "k", F.round(cost.pool_overhead() * 100, 4).alias("overhead_percent"))


@register("derive_prices", "WITH i AS (SELECT p_partkey AS instance, p_retailprice/5000 AS price_h, CAST(p_size AS DOUBLE) AS ecu, p_size*2.0::DOUBLE AS gib FROM part WHERE p_size > 0) SELECT instance, round(price_h/3/gib*24*365, 4) AS mem_gib_y, round(price_h*2/3/ecu/3.6e12*1125899906842624, 4) AS cpu_picyc, round(0.03::DOUBLE*12*1024, 4) AS disk_tib_y FROM i")
def derive_prices(spark, sf):
    """Every part as a machine on offer: its price an hour, and compute units and memory by its size."""
    size = F.col("p_size").cast("double")
    offers = spark.read.parquet(f"{sf}/part.parquet").where("p_size > 0").select(F.col("p_partkey").alias("instance"), (F.col("p_retailprice") / 5000).alias("price_h"), size.alias("ecu"), (size * 2).alias("gib"))
    return cost.derive_prices(offers).select("instance", F.round("mem_gib_y", 4).alias("mem_gib_y"), F.round("cpu_picyc", 4).alias("cpu_picyc"), F.round(cost.disk_tib_year(F.lit(0.03)), 4).alias("disk_tib_y"))


PROFILE_ROWS = [{"codec": c, "enc": float(p.enc_cyc_b), "dec": float(p.dec_cyc_b), "ini": float(p.enc_ini_micyc)} for c, p in PROFILES.items() if c != "none"]


@register("throughput_units", "WITH " + as_values(PROFILE_ROWS, "p") + " SELECT codec, round(2.67e9/enc/1048576, 4) AS enc_mib_s, round(2.67e9/dec/1048576, 4) AS dec_mib_s, round(2.67e9/(enc+ini*1048576/65536)/1048576, 4) AS enc_mib_s_64k, round(1048576.0::DOUBLE/86400, 4) AS kib_s_per_gib_day, round(31536000.0::DOUBLE/1048576, 4) AS mebisec_per_year FROM p")
def throughput_units(spark, _):
    hz = F.lit(2.67e9)
    return frame(spark, PROFILE_ROWS).select("codec", F.round(units.mib_per_s(F.col("enc"), hz), 4).alias("enc_mib_s"), F.round(units.mib_per_s(F.col("dec"), hz), 4).alias("dec_mib_s"), F.round(units.mib_per_s(F.col("enc") + F.col("ini") * 2**20 / 65536, hz), 4).alias("enc_mib_s_64k"), F.round(units.kib_per_s(F.lit(1.0)), 4).alias("kib_s_per_gib_day"), F.round(units.mebiseconds(F.lit(1.0)), 4).alias("mebisec_per_year"))


COMPLIANCE = levels((31.0, 365.0), (0.02, 0.03, 0.1, 1.0))


@register("compliance", user_tables(COMPLIANCE, HW, ALL) + "SELECT sla, config, ok_publish, ok_retain, round(latency, 6) AS latency, ok_latency, ok_publish AND ok_retain AND ok_latency AS compliant FROM cost")
def compliance(spark, sf):
    return user_priced(spark, sf, COMPLIANCE, HW, ALL).select("sla", "config", "ok_publish", "ok_retain", F.round("latency", 6).alias("latency"), "ok_latency", "compliant")


MAX_BALE = [{"config": c["config"], "workers": w, "publish_days": p, "block_kib": c["block_kib"], "enc_cyc_b": float(c["enc_cyc_b"]), "enc_ini_micyc": float(c["enc_ini_micyc"]), "clock_hz": 2.67e9} for c in SEVEN for w in (1, 8, 64) for p in (1.0, 2.0)]


@register("max_bale", "WITH " + as_values(MAX_BALE, "setting") + ", x AS (SELECT * FROM (SELECT CAST(ts AS DATE) AS day, count(*)/1024.0::DOUBLE AS ingest_gib_day FROM events WHERE ts IS NOT NULL GROUP BY 1), setting) SELECT day, config, workers, publish_days, round(publish_days/(1/ingest_gib_day + (enc_cyc_b + enc_ini_micyc*1048576/(block_kib*1024))*1073741824/(workers*clock_hz*86400)), 4) AS max_bale_gib FROM x")
def max_bale(spark, sf):
    """For the ingest of each day of the event log, an event standing for a MiB."""
    ev = spark.read.parquet(f"{sf}/events.parquet").where("ts IS NOT NULL")
    days = ev.groupBy(F.to_date("ts").alias("day")).agg((F.count(F.lit(1)) / 1024.0).alias("ingest_gib_day"))
    return cost.max_bale_gib(days.crossJoin(F.broadcast(frame(spark, MAX_BALE)))).select("day", "config", "workers", "publish_days", F.round("max_bale_gib", 4).alias("max_bale_gib"))


@register("steady_state", tables(THREE, HW, POOLED) + "SELECT sla, config, k, CAST(ceil((fill+press+serve)/fill) AS BIGINT) AS live_bales, (ceil((fill+press+serve)/fill) + k - 1)*dec_mem_mib AS resident_mib FROM cost")
def steady_state(spark, _):
    df = cost.steady_state(priced(spark, THREE, HW, POOLED))
    return df.select("sla", "config", "k", F.col("live_bales").cast("long").alias("live_bales"), F.col("resident_mib").cast("double").alias("resident_mib"))


@register("normalised_cost", tables(THREE, HW, SEVEN) + "SELECT sla, config, round(total/bale*100, 4) AS per_gib, round(total/bale/retain_days*100, 4) AS per_gib_day, round(total*365/fill, 4) AS per_year, round(disk/total, 6) AS disk_share, round(dec_mem/total, 6) AS dec_mem_share FROM cost")
def normalised_cost(spark, _):
    df = cost.shares(cost.normalised_cost(priced(spark, THREE, HW, SEVEN)))
    return df.select("sla", "config", units.cents(F.col("per_gib")).alias("per_gib"), units.cents(F.col("per_gib_day")).alias("per_gib_day"), F.round("per_year", 4).alias("per_year"), F.round("disk_share", 6).alias("disk_share"), F.round("dec_mem_share", 6).alias("dec_mem_share"))


CURVE = [c for c in POOLED if c["config"] in ("rd04x6-64", "rd08x2-64")]
WEEK = sla_rows((7.0,))


@register("expenditure_curve", tables(WEEK, HW, CURVE) + "SELECT config, round(100*raw_disk, 4) AS raw_disk, round(100*enc_cpu, 4) AS enc_cpu, round(100*enc_mem, 4) AS enc_mem, round(100*disk, 4) AS disk, round(100*dec_cpu, 4) AS dec_cpu, round(100*dec_mem, 4) AS dec_mem FROM cost")
def expenditure_curve(spark, _):
    """The areas under the curve, which are the components."""
    curve = cost.expenditure_curve(priced(spark, WEEK, HW, CURVE), 0.25)
    return curve.groupBy("config").agg(*[units.cents(F.sum(f"rate_{z}") * 0.25).alias(z) for z in cost.ZONES])


@register("daily_ledger", tables(WEEK, HW, [CURVE[0]]) + """, born AS (SELECT DISTINCT CAST(datediff('day', (SELECT CAST(min(ts) AS DATE) FROM events), CAST(ts AS DATE)) AS BIGINT) AS n FROM events WHERE ts IS NOT NULL),
  bale AS (SELECT c.*, n FROM cost c, born),
  d AS (SELECT *, unnest(range(0, CAST(fill+press+serve+(k-1)*fill AS BIGINT))) AS age FROM bale)
SELECT n + age AS day, count(*) AS bales,
  round(sum(CASE WHEN age = 0 THEN 0.5*bale*dd WHEN age = 1 THEN bale*dd ELSE 0 END), 6) AS raw_disk,
  round(sum(CASE WHEN age = 1 THEN enc_cpu ELSE 0 END), 6) AS enc_cpu,
  round(sum(CASE WHEN age = 1 THEN 0.5*bale*ratio*dd WHEN age >= 2 AND age < 2+serve THEN bale*ratio*dd ELSE 0 END), 6) AS disk,
  round(sum(CASE WHEN age >= 2 THEN dec_mem_mib*md ELSE 0 END), 6) AS dec_mem
FROM d GROUP BY 1""")
def daily_ledger(spark, sf):
    """A bale for each day of the event log."""
    ev = spark.read.parquet(f"{sf}/events.parquet").where("ts IS NOT NULL").select(F.to_date("ts").alias("d")).distinct()
    born = ev.crossJoin(F.broadcast(ev.agg(F.min("d").alias("first")))).select(F.datediff("d", "first").cast("long").alias("n"))
    base = priced(spark, WEEK, HW, [CURVE[0]]).crossJoin(born)
    moved = base.withColumns({t: F.col(t) + F.col("n") for t in ("t0", "t1", "t2", "t3")})
    return cost.daily_ledger(moved).select("day", "bales", *[F.round(z, 6).alias(z) for z in ("raw_disk", "enc_cpu", "disk", "dec_mem")])


@register("plan_cheapest", tables(GRID_SLAS, HW, ALL) + "SELECT sla, hw, arg_min(config, total) AS config, round(100*min(total), 4) AS total, count(*) AS compliant_configs FROM cost WHERE ok_publish AND ok_retain AND ok_latency GROUP BY 1, 2")
def plan_cheapest(spark, _):
    return planner.plan(priced(spark, GRID_SLAS, HW, ALL)).select("sla", "hw", "config", units.cents(F.col("total")).alias("total"), "compliant_configs")


RANKED = levels((31.0, 365.0))


@register("rank_plans", user_tables(RANKED, HW, ALL) + ", r AS (SELECT *, row_number() OVER (PARTITION BY sla, hw ORDER BY total, config) AS rank, total - min(total) OVER (PARTITION BY sla, hw) AS regret FROM cost WHERE ok_publish AND ok_retain AND ok_latency) SELECT sla, rank, config, round(100*total, 4) AS total, round(100*regret, 4) AS regret FROM r WHERE rank <= 5")
def rank_plans(spark, sf):
    return planner.rank_plans(user_priced(spark, sf, RANKED, HW, ALL), 5).select("sla", F.col("rank").cast("long").alias("rank"), "config", units.cents(F.col("total")).alias("total"), units.cents(F.col("regret")).alias("regret"))


def _crossing(name, over, slas, hw, pairs, call):
    where = " UNION ALL ".join(f"SELECT '{a}' AS a, '{b}' AS b" for a, b in pairs)
    sql = tables(slas, hw, ALL) + f", line AS (SELECT config, arg_min(total, {over}) AS y0, arg_max(total, {over}) AS y1, min({over}) AS x0, max({over}) AS x1 FROM cost GROUP BY 1), s AS (SELECT config, (y1-y0)/(x1-x0) AS slope, y0-x0*(y1-y0)/(x1-x0) AS z FROM line), pair AS ({where}) SELECT a, b, round((r.z-l.z)/(l.slope-r.slope), 2) AS crossing, CASE WHEN l.slope < r.slope THEN a ELSE b END AS cheaper_above FROM pair JOIN s l ON l.config = a JOIN s r ON r.config = b"

    @register(name, sql)
    def query(spark, _):
        df = priced(spark, slas, hw, ALL)
        out = [call(df, a, b) for a, b in pairs]
        for x in out[1:]:
            out[0] = out[0].unionByName(x)
        return out[0].select("a", "b", F.round("crossing", 2).alias("crossing"), "cheaper_above")


_crossing("crossover_q", "q", sla_rows(q=(0.0, 1024.0)), HW, [("xz-1024", "rd08-64"), ("xz-1024", "rd08-256"), ("xz-1024", "rd08-1024")], planner.crossover_q)
_crossing("crossover_days", "retain_days", sla_rows((31.0, 365.0)), HW, [("zlib-1024", "xz-1024"), ("xz-1024", "rd08-1024")], planner.crossover_days)
_crossing("crossover_mem_price", "mem_gib_y", BASE, hardware_rows((0.1, 2.0)), [("xz-1024", "rd08-1024"), ("zlib-1024", "rd16-1024")], planner.crossover_mem_price)


@register("best_dict_size", tables(THREE, hardware_rows((0.1, 1.0, 4.0)), ALL) + "SELECT sla, hw, block_kib, arg_min(dec_mem_mib, total) AS dict_mib, round(100*min(total), 4) AS total FROM cost WHERE codec LIKE 'rd%' AND ok_publish AND ok_retain AND ok_latency GROUP BY 1, 2, 3")
def best_dict_size(spark, _):
    return planner.best_dict_size(priced(spark, THREE, hardware_rows((0.1, 1.0, 4.0)), ALL)).select("sla", "hw", "block_kib", "dict_mib", units.cents(F.col("total")).alias("total"))


REGION = levels((7.0, 31.0, 90.0, 180.0, 365.0, 2555.0))
REGION_HW = hardware_rows((0.1, 0.25, 0.5, 1.0, 2.0, 4.0, 10.0))
REGION_SQL = user_tables(REGION, REGION_HW, ALL, "SELECT DISTINCT 'q' AS who, q FROM demand") + ", region AS (SELECT retain_days, q, mem_gib_y, arg_min(config, total) AS config, min(total) AS total FROM cost GROUP BY 1, 2, 3), fam AS (SELECT *, CASE WHEN config LIKE 'rd%' THEN 'rd' ELSE split_part(config, '-', 1) END AS family FROM region) "


def _regions(spark, sf):
    """The map over the rates at which users of the event log ask."""
    asks = demand(spark, sf).select(F.lit("q").alias("who"), "q").distinct()
    return planner.region_map(user_slas(spark, REGION, asks), frame(spark, REGION_HW), frame(spark, ALL))


@register("region_map", REGION_SQL + "SELECT retain_days, q, mem_gib_y, config, family, round(100*total, 4) AS total FROM fam")
def region_map(spark, sf):
    return _regions(spark, sf).select("retain_days", "q", "mem_gib_y", "config", "family", units.cents(F.col("total")).alias("total"))


@register("region_summary", REGION_SQL + "SELECT retain_days, q, mem_gib_y, CAST(sum((family='zlib')::INT) AS BIGINT) AS zlib_wins, CAST(sum((family='xz')::INT) AS BIGINT) AS xz_wins, CAST(sum((family='rd')::INT) AS BIGINT) AS rd_wins FROM fam GROUP BY CUBE (retain_days, q, mem_gib_y)")
def region_summary(spark, sf):
    return planner.region_summary(_regions(spark, sf))


MOVED = ["q", "retain_days", "mem_gib_y", "disk_tib_y", "cpu_picyc", "ratio"]


def _sensitivity_sql():
    parts = []
    for p in MOVED:
        for d in (-1, 0, 1):
            cols = lambda rows, p=p, d=d: [{k: v * (1 + d * 0.1) if k == p else v for k, v in r.items()} for r in rows]
            inner = tables(cols(BASE), cols(HW), cols(SEVEN)).replace("WITH ", "", 1)
            parts.append(f"SELECT * FROM (WITH {inner} SELECT config, '{p}' AS parameter, {d} AS direction, total FROM cost)")
    return f"WITH moved AS ({' UNION ALL '.join(parts)}) SELECT config, parameter, round(100*max(total) FILTER (direction=-1), 4) AS low, round(100*max(total) FILTER (direction=0), 4) AS base, round(100*max(total) FILTER (direction=1), 4) AS high, round(abs(max(total) FILTER (direction=1) - max(total) FILTER (direction=-1)), 4) AS swing FROM moved GROUP BY 1, 2"


@register("sensitivity", _sensitivity_sql())
def sensitivity(spark, _):
    base = cost.timeline_reference(frame(spark, BASE).crossJoin(frame(spark, HW)).crossJoin(frame(spark, SEVEN))).withColumn("bale_gib", F.lit(64.0))
    df = planner.sensitivity(base, MOVED)
    return df.select("config", "parameter", *[units.cents(F.col(c)).alias(c) for c in ("low", "base", "high")], F.round("swing", 4).alias("swing"))


URL = [{"config": f"{c}-url", "codec": c, "block_kib": 1024.0, "k": 1, "ratio": r / 100, **{k: float(v) for k, v in vars(profile_of(c)).items()}} for c, r in URL_RATIOS.items()]


@register("url_cost_reference", tables(BASE, HW, URL) + "SELECT config, round(100*(total-enc_mem), 4) AS total FROM cost")
def url_cost_reference(spark, _):
    return priced(spark, BASE, HW, URL, compress_days=F.lit(0.0)).select("config", units.cents(F.col("total")).alias("total"))


@register("pool_gain", "WITH " + as_values([c for c in ALL if c["block_kib"] == 64.0], "one") + ", " + as_values(POOLED, "many") + " SELECT m.config, round(100*(o.ratio - m.ratio), 4) AS gain_same_section, round(100*(t.ratio - m.ratio), 4) AS gain_same_total FROM many m JOIN one o ON o.codec = m.codec LEFT JOIN one t ON t.codec LIKE 'rd%' AND t.dec_mem_mib = m.k*m.dec_mem_mib")
def pool_gain(spark, _):
    one = frame(spark, [c for c in ALL if c["block_kib"] == 64.0])
    many = frame(spark, POOLED).alias("m")
    same = one.select(F.col("codec").alias("oc"), F.col("ratio").alias("orat"))
    total = one.where(F.col("codec").startswith("rd")).select(F.col("dec_mem_mib").alias("tm"), F.col("ratio").alias("trat"))
    j = many.join(F.broadcast(same), F.col("m.codec") == F.col("oc")).join(F.broadcast(total), F.col("tm") == F.col("m.k") * F.col("m.dec_mem_mib"), "left")
    return j.select("m.config", F.round(100 * (F.col("orat") - F.col("m.ratio")), 4).alias("gain_same_section"), F.round(100 * (F.col("trat") - F.col("m.ratio")), 4).alias("gain_same_total"))


@register("residency_tradeoff", tables(THREE, HW, [c for c in ALL if c["codec"].startswith("rd")]) + "SELECT sla, config, round(100*total, 4) AS in_memory, round(100*(total-dec_mem), 4) AS on_disk, round(latency, 6) AS latency_memory, round(latency + seek_s + dec_mem_mib/disk_mib_s, 6) AS latency_disk, latency + seek_s + dec_mem_mib/disk_mib_s <= latency_s AS disk_ok FROM cost")
def residency_tradeoff(spark, _):
    """The dictionary in memory against on disk: its memory is saved, each access pays a seek and its transfer."""
    from coldstore.plans.sla import access_latency_s

    df = priced(spark, THREE, HW, [c for c in ALL if c["codec"].startswith("rd")])
    disk = access_latency_s(3, F.col("dec_mem_mib"))
    return df.select("sla", "config", units.cents(F.col("total")).alias("in_memory"), units.cents(F.col("total") - F.col("dec_mem")).alias("on_disk"), F.round("latency", 6).alias("latency_memory"), F.round(disk, 6).alias("latency_disk"), (disk <= F.col("latency_s")).alias("disk_ok"))
