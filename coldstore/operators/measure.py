"""Measures over stored blocks: ratios, distributions, factor statistics, coverage, profiles, access cost."""

from __future__ import annotations

import time

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def ratio(stored: DataFrame, keys: tuple[str, ...] = (), dictionary_bytes: int = 0) -> DataFrame:
    """Stored over raw, in percent, as a quotient of sums; `ratio_total` charges a compressed dictionary too."""
    agg = stored.groupBy(*keys).agg(F.sum("raw_len").alias("raw"), F.sum("stored_len").alias("stored"), F.count(F.lit(1)).alias("blocks"))
    return agg.withColumns({"ratio_payload": 100.0 * F.col("stored") / F.col("raw"), "ratio_total": 100.0 * (F.col("stored") + dictionary_bytes) / F.col("raw")})


def distribution(stored: DataFrame, keys: tuple[str, ...] = (), exact: bool = True) -> DataFrame:
    """Mean, median and quartiles of the blocks' ratios; approximate sketches at scale."""
    r = 100.0 * F.col("stored_len") / F.col("raw_len")
    q = (lambda p: F.percentile(r, F.lit(p))) if exact else (lambda p: F.percentile_approx(r, F.lit(p), F.lit(10000)))
    return stored.groupBy(*keys).agg(F.avg(r).alias("mean"), q(0.25).alias("q1"), q(0.5).alias("median"), q(0.75).alias("q3"), F.min(r).alias("low"), F.max(r).alias("high"))


def dictionary_cost(dictionaries: dict[int, bytes], mode: str = "zlib") -> int:
    """Bytes that the dictionaries take in storage."""
    import lzma
    import zlib

    pack = {"zlib": lambda b: zlib.compress(b, 9), "xz": lambda b: lzma.compress(b, preset=9), "raw": lambda b: b}[mode]
    return sum(len(pack(d)) for d in dictionaries.values())


def factor_stats(parsed: DataFrame, min_len: int) -> DataFrame:
    """Per bale: factors, their mean length, share of literals, and factors shorter than allowed (none)."""
    size = lambda f: F.aggregate(f, F.lit(0).cast("long"), lambda a, x: a + x["len"])
    per = parsed.select("bale_id", F.size("factors").cast("long").alias("n"), size(F.col("factors")).alias("copied"), F.octet_length("literals").cast("long").alias("lits"), F.size(F.filter("factors", lambda x: x["len"] < min_len)).cast("long").alias("short"))
    return per.groupBy("bale_id").agg(F.sum("n").alias("factors"), F.sum("copied").alias("copied_bytes"), F.sum("lits").alias("literal_bytes"), F.sum("short").alias("short_factors")).withColumns({"mean_length": F.col("copied_bytes") / F.col("factors"), "literal_percent": 100.0 * F.col("literal_bytes") / (F.col("literal_bytes") + F.col("copied_bytes"))})


def length_histogram(parsed: DataFrame) -> DataFrame:
    """Factors by power-of-two length class."""
    return parsed.select(F.explode("factors").alias("f")).groupBy(F.floor(F.log2(F.col("f.len"))).cast("int").alias("log2_len")).agg(F.count(F.lit(1)).alias("factors"))


def dict_coverage(parsed: DataFrame, dict_bytes: int) -> DataFrame:
    """Bytes of the dictionary that some factor refers to: intervals merged per stretch of the dictionary, none spans two."""
    stretch = 1 << 16
    f = parsed.select("bale_id", F.explode("factors").alias("f")).select("bale_id", F.col("f.src").alias("lo"), (F.col("f.src") + F.col("f.len")).alias("hi")).distinct()
    cut = f.withColumn("part", F.explode(F.sequence(F.floor(F.col("lo") / stretch), F.floor((F.col("hi") - 1) / stretch))))
    cut = cut.select("bale_id", "part", F.greatest("lo", F.col("part") * stretch).alias("lo"), F.least("hi", (F.col("part") + 1) * stretch).alias("hi"))
    w = Window.partitionBy("bale_id", "part").orderBy("lo", "hi").rowsBetween(Window.unboundedPreceding, -1)
    new = F.greatest(F.lit(0), F.col("hi") - F.greatest("lo", F.coalesce(F.max("hi").over(w), F.lit(0))))
    return cut.withColumn("fresh", new).groupBy("bale_id").agg(F.sum("fresh").alias("used")).withColumn("used_percent", 100.0 * F.col("used") / dict_bytes)


def read_amplification(requests: DataFrame, block_bytes: int) -> DataFrame:
    """Bytes decoded for each byte returned, every request decoding its own blocks (whole blocks assumed)."""
    from coldstore.operators.archive import locate

    blocks = F.col("last_block") - F.col("first_block") + 1
    return locate(requests, block_bytes).agg(F.count(F.lit(1)).alias("requests"), F.sum("n").alias("returned"), F.sum(blocks * block_bytes).alias("decoded")).withColumn("amplification", F.col("decoded") / F.col("returned"))


def gram_error(exact: DataFrame, estimate: DataFrame, h: int) -> DataFrame:
    """Precision of the estimated h most frequent grams and mean relative error over the true ones."""
    top = exact.orderBy(F.desc("freq"), "g").limit(h)
    est = estimate.orderBy(F.desc("freq"), "g").limit(h).select("g", F.lit(1).alias("hit"))
    all_est = estimate.select("g", F.col("freq").alias("guess"))
    return top.join(est, "g", "left").join(all_est, "g", "left").agg((F.count("hit") / F.lit(float(h))).alias("precision"), F.avg(F.abs(F.coalesce("guess", F.lit(0)) - F.col("freq")) / F.col("freq")).alias("relative_error"))


def profile_codecs(blocks: DataFrame, codecs: dict[str, object], sizes=(2, 16, 1024, 4096, 16384), repeat: int = 5, clock_hz: float = 2.67e9, dictionary: bytes = b"") -> DataFrame:
    """Seconds of encoding and decoding at several sizes and the line through them: flagfall and cycles per byte; peak memory.

    Times differ from run to run, so nothing checks this result against an oracle. They are those of a process that keeps
    the memory it has once had: a fresh one for each call would cost xz some 50 ms beyond its own work.
    """
    from coldstore.operators.factor import SuffixIndex
    from coldstore.runtime import kept_memory

    arrow = pa.schema([("codec", pa.string()), ("n", pa.int64()), ("enc_s", pa.float64()), ("dec_s", pa.float64()), ("peak_mib", pa.float64())])

    def run(batches):
        import resource

        index = SuffixIndex(dictionary)
        with kept_memory():
            for batch in batches:
                rows = []
                for data in batch.column(0).to_pylist():
                    for name, codec in codecs.items():
                        for n in sizes:
                            part = data[:n]
                            t0 = time.perf_counter()
                            for _ in range(repeat):
                                out = codec.encode(part, index)
                            t1 = time.perf_counter()
                            for _ in range(repeat):
                                codec.decode(out, len(part), index)
                            rows.append({"codec": name, "n": len(part), "enc_s": (t1 - t0) / repeat, "dec_s": (time.perf_counter() - t1) / repeat, "peak_mib": resource.getrusage(resource.RUSAGE_SELF).ru_maxrss / 1024})
                if rows:
                    yield pa.RecordBatch.from_pylist(rows, arrow)

    timed = blocks.select("payload").mapInArrow(run, "codec string, n long, enc_s double, dec_s double, peak_mib double")
    line = lambda y: (F.regr_slope(F.col(y), F.col("n")) * clock_hz, F.regr_intercept(F.col(y), F.col("n")) * clock_hz / 2**20)
    (es, ei), (ds, di) = line("enc_s"), line("dec_s")
    return timed.groupBy("codec").agg(es.alias("enc_cyc_b"), ei.alias("enc_ini_micyc"), ds.alias("dec_cyc_b"), di.alias("dec_ini_micyc"), F.max("peak_mib").alias("peak_mib"))
