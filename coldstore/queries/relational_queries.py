"""Relational operators that users of the methods need around them, each on the given tables."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from coldstore.operators import bales
from coldstore.params import BaleConfig, candidates, sla_rows
from coldstore.queries.bale_queries import BALE, BLOCK, LIFE_SQL, _life, digest, placed
from coldstore.queries.codec_queries import DIGESTS, RD, REQUESTS_SQL, archived, requests
from coldstore.queries.common import Registry, blocks, stream
from coldstore.queries.costs import GRID_SLAS, HW, levels, priced, tables, user_priced, user_tables
from coldstore.runtime import scratch_path
from coldstore.sources.records import records, url_key

register = Registry()


def t(spark, sf, name):
    return spark.read.parquet(f"{sf}/{name}.parquet")


@register("scan_parquet_pruned", "SELECT lang, count(*) AS records, CAST(sum(n_chars) AS BIGINT) AS chars FROM documents WHERE source <> 'src0' AND n_chars > 100 GROUP BY 1")
def scan_parquet_pruned(spark, sf):
    """Three columns read, both filters at the scan."""
    return t(spark, sf, "documents").where((F.col("source") != "src0") & (F.col("n_chars") > 100)).groupBy("lang").agg(F.count(F.lit(1)).alias("records"), F.sum("n_chars").alias("chars"))


@register("sink_roundtrip", tables(GRID_SLAS, HW, candidates(("zlib", "xz"))) + "SELECT sla, config, round(100*total, 4) AS total FROM cost")
def sink_roundtrip(spark, sf):
    """Costs written by partition as parquet, JSON and CSV, and read again."""
    df = priced(spark, GRID_SLAS, HW, candidates(("zlib", "xz"))).select("sla", "config", F.round(100 * F.col("total"), 4).alias("total"))
    root = scratch_path(spark, "sink")
    df.write.partitionBy("config").parquet(f"{root}/p")
    spark.read.parquet(f"{root}/p").write.json(f"{root}/j")
    spark.read.schema("sla string, config string, total double").json(f"{root}/j").write.option("header", True).csv(f"{root}/c")
    return spark.read.option("header", True).csv(f"{root}/c").select("sla", "config", F.col("total").cast("double").alias("total"))


@register("source_formats", "SELECT n_nationkey, n_name, n_regionkey FROM nation")
def source_formats(spark, sf):
    """ORC, then text lines parsed as CSV."""
    root = scratch_path(spark, "formats")
    t(spark, sf, "nation").select("n_nationkey", "n_name", "n_regionkey").write.orc(f"{root}/o")
    spark.read.orc(f"{root}/o").select(F.to_csv(F.struct("*")).alias("value")).write.text(f"{root}/t")
    kinds = dict(t(spark, sf, "nation").dtypes)
    return spark.read.text(f"{root}/t").select(F.from_csv("value", f"n_nationkey {kinds['n_nationkey']}, n_name string, n_regionkey {kinds['n_regionkey']}").alias("r")).select("r.*")


@register("filter_documents", "SELECT doc_id, CASE WHEN n_chars < 100 THEN 'short' WHEN n_chars BETWEEN 100 AND 4000 THEN 'middle' ELSE 'long' END AS size FROM documents WHERE lang IN ('de', 'fr') AND text LIKE '%a%' AND regexp_matches(source, '^src1[0-9]$') AND lang IS DISTINCT FROM 'en'")
def filter_documents(spark, sf):
    d = t(spark, sf, "documents").where(F.col("lang").isin("de", "fr") & F.col("text").like("%a%") & F.col("source").rlike("^src1[0-9]$") & ~F.col("lang").eqNullSafe("en"))
    return d.select("doc_id", F.when(F.col("n_chars") < 100, "short").when(F.col("n_chars").between(100, 4000), "middle").otherwise("long").alias("size"))


@register("join_broadcast_nation", "SELECT r_name, count(*) AS customers FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY 1")
def join_broadcast_nation(spark, sf):
    """Dimension tables of fixed size (nations, regions) are broadcast."""
    dim = t(spark, sf, "nation").join(F.broadcast(t(spark, sf, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    return t(spark, sf, "customer").join(F.broadcast(dim), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("r_name").agg(F.count(F.lit(1)).alias("customers"))


@register("join_sortmerge_orders", "SELECT year(o_orderdate) AS y, count(*) AS lines, round(sum(l_quantity), 4) AS quantity FROM orders JOIN lineitem ON l_orderkey = o_orderkey GROUP BY 1")
def join_sortmerge_orders(spark, sf):
    j = t(spark, sf, "orders").hint("merge").join(t(spark, sf, "lineitem"), F.col("l_orderkey") == F.col("o_orderkey"))
    return j.groupBy(F.year("o_orderdate").cast("long").alias("y")).agg(F.count(F.lit(1)).alias("lines"), F.round(F.sum("l_quantity"), 4).alias("quantity"))


@register("join_hash_orders", "SELECT c_mktsegment AS segment, count(*) AS orders FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1")
def join_hash_orders(spark, sf):
    j = t(spark, sf, "orders").join(t(spark, sf, "customer").hint("shuffle_hash"), F.col("o_custkey") == F.col("c_custkey"))
    return j.groupBy(F.col("c_mktsegment").alias("segment")).agg(F.count(F.lit(1)).alias("orders"))


SLICE = 500_000
#: Stretches of a span; a request is compared with those of its own span only.
SPAN = 64


@register("join_theta_blocks", f"WITH {REQUESTS_SQL}, tot AS (SELECT sum(n) AS total FROM rec), sl AS (SELECT k AS part, k*{SLICE} AS lo, (k+1)*{SLICE} AS hi FROM tot, range(0, CAST(ceil(total/{SLICE}.0) AS BIGINT)) r(k)) SELECT part, count(*) AS requests FROM rq JOIN sl ON g BETWEEN lo AND hi - 1 GROUP BY 1")
def join_theta_blocks(spark, sf):
    """Requests by stretch of the byte string: a range condition against stretches that cover all of it."""
    r = requests(spark, sf).withColumn("g", F.col("bale_id") * BALE + F.col("start"))
    total = records(spark, "documents", sf).agg(F.sum("n_bytes")).first()[0] or 0
    part, wide = F.col("id"), SLICE * SPAN
    slices = spark.range(-(-total // SLICE)).select(part.alias("part"), (part * SLICE).alias("lo"), ((part + 1) * SLICE).alias("hi"), F.floor(part / SPAN).alias("span"))
    # a request is compared with the stretches of its span, a fixed number, however long the byte string is
    near = r.withColumn("span", F.floor(F.col("g") / wide))
    return near.join(F.broadcast(slices), (near.span == slices.span) & F.col("g").between(F.col("lo"), F.col("hi") - 1)).groupBy("part").agg(F.count(F.lit(1)).alias("requests"))


@register("join_interval_blocks", f"WITH {REQUESTS_SQL}, tot AS (SELECT sum(n) AS total FROM rec), b AS (SELECT k AS blk, k*{BLOCK} AS lo, least((k+1)*{BLOCK}, total) AS hi FROM tot, range(0, CAST(ceil(total/{BLOCK}.0) AS BIGINT)) r(k)) SELECT blk, count(*) AS requests, CAST(sum(least(g+n, hi) - greatest(g, lo)) AS BIGINT) AS bytes FROM rq JOIN b ON g < hi AND g + n > lo GROUP BY 1")
def join_interval_blocks(spark, sf):
    """Overlap of byte ranges and blocks, as an equi-join on the block number."""
    r = requests(spark, sf).withColumn("g", F.col("bale_id") * BALE + F.col("start"))
    blk = F.explode(F.sequence(F.floor(F.col("g") / BLOCK), F.floor((F.col("g") + F.col("n") - 1) / BLOCK)))
    hit = r.withColumn("blk", blk)
    sizes = bales.build_blocks(records(spark, "documents", sf), BaleConfig(BALE, BLOCK)).select((F.col("bale_id") * (BALE // BLOCK) + F.col("block_no")).alias("blk"), "raw_len")
    part = F.least(F.col("g") + F.col("n"), F.col("blk") * BLOCK + F.col("raw_len")) - F.greatest(F.col("g"), F.col("blk") * BLOCK)
    return hit.join(sizes, "blk").groupBy("blk").agg(F.count(F.lit(1)).alias("requests"), F.sum(part).alias("bytes"))


@register("join_asof_bale", f"WITH {LIFE_SQL} SELECT event_id, bale_id FROM events ASOF LEFT JOIN st ON events.ts >= st.t2")
def join_asof_bale(spark, sf):
    """The bale last published before each event: union and a running last value per day, days carried forward."""
    pub = _life(spark, sf).select("bale_id", F.col("t2").alias("ts"))
    ev = t(spark, sf, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"))
    both = ev.select("event_id", F.lit(None).cast("long").alias("bale_id"), "ts", F.lit(1).alias("side")).unionByName(pub.select(F.lit(None).cast("long").alias("event_id"), "bale_id", "ts", F.lit(0).alias("side")))
    day = F.to_date("ts")
    # the last bale of each earlier day, over days only
    last = pub.groupBy(day.alias("day")).agg(F.max_by("bale_id", "ts").alias("day_last"))
    days = both.select(day.alias("day")).distinct().join(last, "day", "left").withColumn("all", F.lit(0))
    carried = days.select("day", F.last("day_last", True).over(Window.partitionBy("all").orderBy("day").rowsBetween(Window.unboundedPreceding, -1)).alias("before"))
    w = Window.partitionBy("day").orderBy("ts", "side", "event_id").rowsBetween(Window.unboundedPreceding, 0)
    out = both.withColumn("day", day).join(F.broadcast(carried), "day").withColumn("got", F.coalesce(F.last("bale_id", True).over(w), "before"))
    return out.where("side = 1").select("event_id", F.col("got").alias("bale_id"))


@register("join_semi_anti", "SELECT 'labelled' AS kind, count(*) AS n FROM documents SEMI JOIN labels USING (doc_id) UNION ALL SELECT 'unlabelled', count(*) FROM documents ANTI JOIN labels USING (doc_id) UNION ALL SELECT 'either', count(*) FROM documents d FULL JOIN labels l ON d.doc_id = l.doc_id")
def join_semi_anti(spark, sf):
    d, l = t(spark, sf, "documents").select("doc_id"), t(spark, sf, "labels").select("doc_id")
    n = lambda df, kind: df.agg(F.lit(kind).alias("kind"), F.count(F.lit(1)).alias("n"))
    return n(d.join(l, "doc_id", "left_semi"), "labelled").unionByName(n(d.join(l, "doc_id", "left_anti"), "unlabelled")).unionByName(n(d.join(l, "doc_id", "full"), "either"))


@register("agg_rollup_cost", tables(GRID_SLAS, HW, candidates()) + "SELECT codec, block_kib, round(min(100*total), 4) AS low, count(*) AS n FROM cost GROUP BY ROLLUP (codec, block_kib)")
def agg_rollup_cost(spark, sf):
    return priced(spark, GRID_SLAS, HW, candidates()).rollup("codec", "block_kib").agg(F.round(F.min(100 * F.col("total")), 4).alias("low"), F.count(F.lit(1)).alias("n"))


@register("agg_cube_region", "SELECT lang, source, count(*) AS n, grouping_id(lang, source) AS gid FROM documents GROUP BY CUBE (lang, source)")
def agg_cube_region(spark, sf):
    return t(spark, sf, "documents").cube("lang", "source").agg(F.count(F.lit(1)).alias("n"), F.grouping_id("lang", "source").alias("gid"))


@register("agg_distinct_docs", "SELECT source, count(DISTINCT md5(text)) AS distinct_texts, count(*) AS n, CAST(min(n_chars) AS BIGINT) AS low, CAST(max(n_chars) AS BIGINT) AS high, quantile_cont(n_chars, 0.5) AS median FROM documents GROUP BY 1")
def agg_distinct_docs(spark, sf):
    return t(spark, sf, "documents").groupBy("source").agg(F.countDistinct(F.md5(F.col("text").cast("binary"))).alias("distinct_texts"), F.count(F.lit(1)).alias("n"), F.min("n_chars").alias("low"), F.max("n_chars").alias("high"), F.percentile("n_chars", F.lit(0.5)).alias("median"))


PIVOTED = levels((7.0, 31.0, 90.0, 180.0, 365.0, 2555.0), (0.1, 1.0))


@register("agg_pivot_methods", user_tables(PIVOTED, HW, candidates(("zlib", "xz", "rd08"))) + "SELECT sla, round(min(100*total) FILTER (codec='rd08'), 4) AS rd08, round(min(100*total) FILTER (codec='xz'), 4) AS xz, round(min(100*total) FILTER (codec='zlib'), 4) AS zlib FROM cost GROUP BY 1")
def agg_pivot_methods(spark, sf):
    return user_priced(spark, sf, PIVOTED, HW, candidates(("zlib", "xz", "rd08"))).groupBy("sla").pivot("codec", ["rd08", "xz", "zlib"]).agg(F.round(F.min(100 * F.col("total")), 4))


@register("agg_list_best", "SELECT source, arg_max(doc_id, n_chars*1000000 - doc_id) AS longest, (SELECT string_agg(CAST(x AS VARCHAR), ',' ORDER BY x) FROM (SELECT unnest(list_slice(list_sort(list(d.doc_id)), 1, 20)) AS x)) AS ids FROM documents d GROUP BY 1")
def agg_list_best(spark, sf):
    """The longest document of each source and its first twenty ids: a bounded list, whatever the source's size."""
    d = t(spark, sf, "documents")
    first = d.select("source", "doc_id").withColumn("r", F.row_number().over(Window.partitionBy("source").orderBy("doc_id"))).where("r <= 20")
    ids = first.groupBy(F.col("source").alias("s")).agg(F.expr("listagg(cast(doc_id as string), ',') WITHIN GROUP (ORDER BY doc_id)").alias("ids"))
    best = d.groupBy("source").agg(F.max_by("doc_id", F.col("n_chars") * 1000000 - F.col("doc_id")).alias("longest"))
    return best.join(ids, F.col("source").eqNullSafe(F.col("s"))).select("source", "longest", "ids")


RANK_SQL = tables(sla_rows(), HW, candidates()) + "SELECT config, block_kib, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, ntile(3) OVER w AS third, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd, round(100*(total - lag(total) OVER w), 4) AS step_up, lead(config) OVER w AS next_config, first_value(config) OVER w AS best, nth_value(config, 2) OVER (PARTITION BY block_kib ORDER BY total, config ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second FROM cost WINDOW w AS (PARTITION BY block_kib ORDER BY total, config)"


@register("window_rank_plans", RANK_SQL)
def window_rank_plans(spark, sf):
    w = Window.partitionBy("block_kib").orderBy("total", "config")
    whole = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    lng = lambda c: c.cast("long")
    return priced(spark, sla_rows(), HW, candidates()).select("config", "block_kib", lng(F.row_number().over(w)).alias("rn"), lng(F.rank().over(w)).alias("rk"), lng(F.dense_rank().over(w)).alias("dr"), lng(F.ntile(3).over(w)).alias("third"), F.round(F.percent_rank().over(w), 6).alias("pr"), F.round(F.cume_dist().over(w), 6).alias("cd"), F.round(100 * (F.col("total") - F.lag("total").over(w)), 4).alias("step_up"), F.lead("config").over(w).alias("next_config"), F.first("config").over(w).alias("best"), F.nth_value("config", 2).over(whole).alias("second"))


@register("window_prefix_bytes", "SELECT doc_id, source, CAST(sum(n_chars) OVER (PARTITION BY source ORDER BY doc_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS BIGINT) AS upto, CAST(sum(n_chars) OVER (PARTITION BY source ORDER BY doc_id RANGE BETWEEN 50 PRECEDING AND 50 FOLLOWING) AS BIGINT) AS around FROM documents")
def window_prefix_bytes(spark, sf):
    """Running and sliding sums by source in two levels: windows over stretches of ids, and over the stretches' totals."""
    wide = 1 << 10
    d = t(spark, sf, "documents").select("doc_id", "source", "n_chars").withColumn("part", F.floor(F.col("doc_id") / wide))
    totals = d.groupBy("source", "part").agg(F.sum("n_chars").alias("n"))
    before = totals.withColumn("before", F.coalesce(F.sum("n").over(Window.partitionBy("source").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).drop("n")
    # rows within 50 ids of a stretch are lent to it, so that its window sees them
    lent = d.select("doc_id", "source", "n_chars", F.explode(F.array_distinct(F.array(F.floor((F.col("doc_id") - 50) / wide), "part", F.floor((F.col("doc_id") + 50) / wide)))).alias("part"), F.col("part").alias("home"))
    w = Window.partitionBy("source", "part").orderBy("doc_id")
    own = F.when(F.col("home") == F.col("part"), F.col("n_chars")).otherwise(0)
    seen = lent.select("doc_id", "source", "part", "home", F.sum(own).over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("run"), F.sum("n_chars").over(w.rangeBetween(-50, 50)).alias("around")).where("home = part")
    out = seen.alias("x").join(before.alias("b"), F.col("x.source").eqNullSafe(F.col("b.source")) & (F.col("x.part") == F.col("b.part")))
    return out.select("doc_id", "x.source", (F.col("run") + F.col("before")).alias("upto"), "around")


@register("window_pool_frame", f"WITH {LIFE_SQL} SELECT bale_id, string_agg(CAST(bale_id AS VARCHAR), ',') OVER (ORDER BY bale_id ROWS BETWEEN 3 PRECEDING AND CURRENT ROW) AS pool FROM st")
def window_pool_frame(spark, sf):
    """The last k bales as a row frame; bales are few, one archive is one partition."""
    w = Window.partitionBy("archive").orderBy("bale_id").rowsBetween(-3, 0)
    return _life(spark, sf).withColumn("archive", F.lit(0)).select("bale_id", F.array_join(F.collect_list(F.col("bale_id").cast("string")).over(w), ",").alias("pool"))


@register("topk_grams", f"WITH {blocks('benchmark', 1 << 29, 4096)}, g AS (SELECT substr(h, 2*p-1, 8) AS g FROM blk, range(1, 4097) r(p) WHERE p <= length(h)//2 - 3) SELECT g, count(*) AS freq FROM g GROUP BY 1 ORDER BY freq DESC, g LIMIT 20")
def topk_grams(spark, sf):
    from coldstore.operators import dictionary as dc
    from coldstore.queries.codec_queries import units

    return dc.top_grams(dc.gram_freq_exact(dc.grams(units(spark, sf), 4), ()), 20).select(F.hex("g").alias("g"), "freq")


@register("topk_blocks", "SELECT source, doc_id, n_chars FROM (SELECT *, row_number() OVER (PARTITION BY source ORDER BY n_chars DESC, doc_id) AS r FROM documents) WHERE r <= 3")
def topk_blocks(spark, sf):
    """The three largest records of each source."""
    w = Window.partitionBy("source").orderBy(F.desc("n_chars"), "doc_id")
    return t(spark, sf, "documents").select("source", "doc_id", "n_chars").withColumn("r", F.row_number().over(w)).where("r <= 3").drop("r")


@register("sort_offset", "SELECT doc_id, n_chars FROM documents ORDER BY n_chars DESC, doc_id LIMIT 10 OFFSET 5")
def sort_offset(spark, sf):
    return t(spark, sf, "documents").select("doc_id", "n_chars").orderBy(F.desc("n_chars"), "doc_id").offset(5).limit(10)


@register("setop_grams", "WITH a AS (SELECT DISTINCT unnest(string_split(text, ' ')) AS w FROM benchmark), b AS (SELECT DISTINCT unnest(string_split(text, ' ')) AS w FROM documents) SELECT 'both' AS kind, count(*) AS n FROM (SELECT w FROM a INTERSECT SELECT w FROM b) UNION ALL SELECT 'only', count(*) FROM (SELECT w FROM a EXCEPT SELECT w FROM b) UNION ALL SELECT 'either', count(*) FROM (SELECT w FROM a UNION SELECT w FROM b)")
def setop_grams(spark, sf):
    words = lambda n: t(spark, sf, n).select(F.explode(F.split("text", " ")).alias("w")).distinct()
    a, b = words("benchmark"), words("documents")
    n = lambda df, kind: df.agg(F.lit(kind).alias("kind"), F.count(F.lit(1)).alias("n"))
    return n(a.intersect(b), "both").unionByName(n(a.subtract(b), "only")).unionByName(n(a.union(b).distinct(), "either"))


@register("fn_binary", "SELECT doc_id, CAST(octet_length(encode(text)) AS INT) AS bytes, substr(hex(encode(text)), 1, 16) AS head, md5(text) AS m, sha256(text) AS s FROM documents")
def fn_binary(spark, sf):
    raw = F.encode("text", "UTF-8")
    return t(spark, sf, "documents").select("doc_id", F.octet_length(raw).alias("bytes"), F.hex(F.substring(raw, 1, 8)).alias("head"), F.md5(raw).alias("m"), F.sha2(raw, 256).alias("s"))


@register("fn_url", "SELECT page_id, lower(regexp_extract(url, '^[a-zA-Z]+://([^/:?#]*)', 1)) AS host, array_to_string(list_reverse(string_split(lower(regexp_extract(url, '^[a-zA-Z]+://([^/:?#]*)', 1)), '.')), '.') || regexp_replace(url, '^[a-zA-Z]+://[^/]*', '') AS k FROM pages")
def fn_url(spark, sf):
    return t(spark, sf, "pages").select("page_id", F.lower(F.parse_url("url", F.lit("HOST"))).alias("host"), url_key(F.col("url")).alias("k"))


@register("fn_lifecycle_dates", "SELECT o_orderkey, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS month, datediff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS age, strftime(o_orderdate + INTERVAL 7 YEAR, '%Y-%m-%d') AS until, dayofweek(o_orderdate) + 1 AS dow FROM orders")
def fn_lifecycle_dates(spark, sf):
    d = F.col("o_orderdate")
    return t(spark, sf, "orders").select("o_orderkey", F.date_format(F.date_trunc("month", d), "yyyy-MM-dd").alias("month"), F.datediff(F.to_date(d), F.lit("1992-01-01").cast("date")).cast("long").alias("age"), F.date_format(d + F.expr("INTERVAL 7 YEAR"), "yyyy-MM-dd").alias("until"), F.dayofweek(d).cast("long").alias("dow"))


@register("fn_units", "SELECT doc_id, CAST(floor(n_chars/1024) AS BIGINT) AS kib, CAST(ceil(log2(n_chars+1)) AS BIGINT) AS bits, round(pow(n_chars, 0.5), 6) AS root, n_chars % 16 AS rest, n_chars // 16 AS whole FROM documents")
def fn_units(spark, sf):
    n = F.col("n_chars")
    return t(spark, sf, "documents").select("doc_id", F.floor(n / 1024).cast("long").alias("kib"), F.ceil(F.log2(n + 1)).cast("long").alias("bits"), F.round(F.pow(n, F.lit(0.5)), 6).alias("root"), F.pmod(n, F.lit(16)).alias("rest"), F.expr("n_chars div 16").alias("whole"))


@register("fn_arrays", "SELECT page_id, len(string_split(html, '<')) AS tags, list_sum(list_transform(string_split(html, '<'), lambda x: length(x))) AS chars, len(list_filter(string_split(html, '<'), lambda x: length(x) > 20)) AS long_ones FROM pages")
def fn_arrays(spark, sf):
    p = F.split("html", "<")
    return t(spark, sf, "pages").select("page_id", F.size(p).cast("long").alias("tags"), F.aggregate(F.transform(p, lambda x: F.length(x).cast("decimal(38,0)")), F.lit(0).cast("decimal(38,0)"), lambda a, x: (a + x).cast("decimal(38,0)")).cast("long").alias("chars"), F.size(F.filter(p, lambda x: F.length(x) > 20)).cast("long").alias("long_ones"))


register.oracles["fn_arrays"] = register.oracles["fn_arrays"].replace("list_sum(list_transform(string_split(html, '<'), lambda x: length(x)))", "CAST(list_sum(list_transform(string_split(html, '<'), lambda x: length(x))) AS BIGINT)")


@register("fn_json_props", "SELECT event_type, count(json_extract_string(props, '$.page')) AS with_page, count(*) AS n, count(DISTINCT len(json_keys(props))) AS shapes FROM events GROUP BY 1")
def fn_json_props(spark, sf):
    e = t(spark, sf, "events").withColumn("m", F.from_json("props", "map<string,string>"))
    return e.groupBy("event_type").agg(F.count(F.get_json_object("props", "$.page")).alias("with_page"), F.count(F.lit(1)).alias("n"), F.countDistinct(F.size(F.map_keys("m"))).alias("shapes"))


@register("sample_hash", "SELECT doc_id FROM documents WHERE substr(md5('7:' || doc_id), 1, 1) IN ('0', '1')")
def sample_hash(spark, sf):
    """A seeded eighth of the records, the same in every run (the sampling is the feature)."""
    return t(spark, sf, "documents").where(F.substring(F.md5(F.concat(F.lit("7:"), F.col("doc_id").cast("string")).cast("binary")), 1, 1).isin("0", "1")).select("doc_id")


@register("subquery_scalar", "SELECT doc_id FROM documents WHERE n_chars > (SELECT avg(n_chars) FROM documents) AND EXISTS (SELECT 1 FROM labels l WHERE l.doc_id = documents.doc_id AND l.quality = 1)")
def subquery_scalar(spark, sf):
    t(spark, sf, "documents").createOrReplaceTempView("v_documents")
    t(spark, sf, "labels").createOrReplaceTempView("v_labels")
    return spark.sql("SELECT doc_id FROM v_documents d WHERE n_chars > (SELECT avg(n_chars) FROM v_documents) AND EXISTS (SELECT 1 FROM v_labels l WHERE l.doc_id = d.doc_id AND l.quality = 1)")


@register("lateral_blocks", f"SELECT doc_id, b.k AS block_no FROM documents, LATERAL (SELECT unnest(range(0, CAST(ceil(octet_length(encode(text))/{BLOCK}.0) AS BIGINT))) AS k) b")
def lateral_blocks(spark, sf):
    """Blocks of each record cut by itself: a lateral generator."""
    t(spark, sf, "documents").createOrReplaceTempView("v_documents")
    return spark.sql(f"SELECT doc_id, k AS block_no FROM v_documents, LATERAL (SELECT explode(sequence(0L, cast(ceil(octet_length(text)/{BLOCK}.0) AS BIGINT) - 1)) AS k) WHERE octet_length(text) > 0")


PARSE_DICT = "abracadabra large ring small bolt abcdefghijklmnopqrstuvwxyz"
PARSE_SQL = f"""best AS (SELECT s, pos, max(len) AS len FROM cut WHERE instr('{PARSE_DICT}', substr(s, pos, len)) > 0 GROUP BY s, pos),
  w(s, pos, len) AS (SELECT s, pos, len FROM best WHERE pos = 1 UNION ALL SELECT b.s, b.pos, b.len FROM w JOIN best b ON b.s = w.s AND b.pos = w.pos + w.len)
  SELECT p_partkey, CAST(pos AS BIGINT) AS pos, CAST(len AS BIGINT) AS len, CAST(instr('{PARSE_DICT}', substr(w.s, pos, len)) - 1 AS BIGINT) AS src FROM w JOIN {{part}} ON lower(p_name) = w.s"""


@register("recursive_parse", f"WITH RECURSIVE name AS (SELECT DISTINCT lower(p_name) AS s FROM part), spot AS (SELECT s, CAST(unnest(range(1, length(s) + 1)) AS INT) AS pos FROM name), cut AS (SELECT s, pos, CAST(unnest(range(1, length(s) - pos + 2)) AS INT) AS len FROM spot), {PARSE_SQL.format(part='part')}")
def recursive_parse_greedy(spark, sf):
    """A greedy parse of every part's name as a recursive query; the codec must find the same lengths.

    Equal names are parsed once and joined to their parts. A character that the dictionary lacks ends its parse.
    """
    t(spark, sf, "part").createOrReplaceTempView("v_part")
    return spark.sql(f"""WITH RECURSIVE cut AS (SELECT s, pos, explode(sequence(1, length(s) - pos + 1)) AS len FROM (SELECT s, explode(sequence(1, length(s))) AS pos FROM (SELECT DISTINCT lower(p_name) AS s FROM v_part WHERE p_name <> ''))), {PARSE_SQL.format(part='v_part')}""")


@register("datasource_blocks", DIGESTS)
def datasource_blocks(spark, sf):
    """All blocks of an archive through the Python data source."""
    from coldstore.sources.datasource import register as reg

    reg(spark)
    a = archived(spark, sf, "zlib")
    return spark.read.format("coldstore").option("path", a.root).option("codec", "zlib").load().select("bale_id", "block_no", digest().alias("digest"))


@register("datasource_pushdown", f"WITH {blocks('documents', BALE, BLOCK)} SELECT bale_id, block_no, md5(h) AS digest FROM blk WHERE bale_id = 2 AND block_no <= 3")
def datasource_pushdown(spark, sf):
    """A bale and a few blocks of it: the filters reach the files."""
    from coldstore.sources.datasource import register as reg

    reg(spark)
    a = archived(spark, sf, "rd-zzz", rd=RD)
    df = spark.read.format("coldstore").option("path", a.root).option("codec", "rd-zzz").load()
    return df.where((F.col("bale_id") == 2) & (F.col("block_no") <= 3)).select("bale_id", "block_no", digest().alias("digest"))


@register("udf_roundtrip", DIGESTS)
def udf_roundtrip(spark, sf):
    """Codec functions from SQL."""
    from coldstore.functions import udfs

    udfs.register(spark)
    bales.build_blocks(records(spark, "documents", sf), BaleConfig(BALE, BLOCK)).createOrReplaceTempView("v_blocks")
    return spark.sql("SELECT bale_id, block_no, md5(cast(hex(zlib_decode(zlib_encode(payload))) AS binary)) AS digest FROM v_blocks")


@register("udf_rd_roundtrip", DIGESTS)
def udf_rd_roundtrip(spark, sf):
    from coldstore.functions import udfs
    from coldstore.queries.codec_queries import sections_of, uniform

    enc, dec = udfs.rd_pair(sections_of(uniform(spark, sf))[0])
    raw = bales.build_blocks(records(spark, "documents", sf), BaleConfig(BALE, BLOCK))
    return raw.withColumn("e", enc("payload")).select("bale_id", "block_no", digest(dec("e")).alias("digest"))


@register("udtf_read_bytes", f"WITH {stream('documents')} SELECT CAST(40000 AS BIGINT) AS n, md5(substr(h, 2*({BALE}+1000)+1, 80000)) AS digest FROM s")
def udtf_read_bytes(spark, sf):
    from coldstore.functions import udfs

    udfs.register(spark)
    a = archived(spark, sf, "zlib")
    got = spark.sql(f"SELECT * FROM read_bytes('{a.root}', 'zlib', {BLOCK}, 1, 1000, 40000)")
    return got.agg(F.expr("listagg(bytes) WITHIN GROUP (ORDER BY at)").alias("b")).select(F.octet_length("b").cast("long").alias("n"), digest("b").alias("digest"))


QUERIES, ORACLES = register.queries, register.oracles
