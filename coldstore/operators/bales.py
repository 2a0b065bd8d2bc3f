"""Orders, global byte offsets, bales, blocks, indexes and lifecycles.

A bale is a stretch of one long byte string; blocks tile a bale. Offsets come from a two-level prefix
sum: records get an explicit bucket from fixed key boundaries, bucket totals are added up on the driver
(one number per bucket), and a window runs inside each bucket. No window is without a partition.
"""

from __future__ import annotations

from bisect import bisect_right

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from coldstore.params import BaleConfig

#: Buckets of the prefix sum, one number each on the driver: as many as the bytes need, within these bounds.
LEAST_BUCKETS, MOST_BUCKETS, BUCKET_BYTES = 64, 1 << 16, 256 << 20
#: Bytes of a bale whose units one task puts together.
NEAR = 16 << 20
#: Boundaries of a group: a key is placed by its group first, then within it.
GROUP = 256


def order_key(order: str, seed: int = 42) -> Column:
    """The sort key of an arrival order; ties go by rec_id."""
    if order == "homogenised":
        return F.md5(F.concat(F.lit(f"{seed}:"), F.col("rec_id").cast("string")).cast("binary"))
    if order == "arrival":
        return F.lpad(F.col("arrival_key").cast("string"), 20, "0")
    if order in ("url", "clustered", "key"):
        return F.col("sort_key")
    raise ValueError(f"unknown order {order}")


def ordered(records: DataFrame, order: str = "arrival", seed: int = 42) -> DataFrame:
    return records.withColumn("okey", order_key(order, seed))


def boundaries(keyed: DataFrame, buckets: int | None = None) -> list[str]:
    """At most `buckets` - 1 keys that cut the records into stretches of similar size, from a hash-thinned sample."""
    r = keyed.agg(F.count(F.lit(1)).alias("n"), F.sum("n_bytes").alias("b")).first()
    if buckets is None:
        buckets = min(MOST_BUCKETS, max(LEAST_BUCKETS, (r["b"] or 0) // BUCKET_BYTES))
    thin = max(1, r["n"] // (buckets * 16))
    keys = sorted(r[0] for r in keyed.where(F.pmod(F.xxhash64("rec_id"), F.lit(thin)) == 0).select("okey").collect())
    cuts = [keys[i * len(keys) // buckets] for i in range(1, buckets)] if keys else []
    return sorted(set(cuts))


def bucket_of(key: Column, cuts: list[str]) -> Column:
    """Number of boundaries at or below the key: counted over the first of each group, then within the group."""
    if not cuts:
        return F.lit(0)
    groups = [cuts[i : i + GROUP] for i in range(0, len(cuts), GROUP)]
    below = lambda lst: F.size(F.filter(lst, lambda c: c <= key))
    group = F.greatest(below(F.array(*map(F.lit, (g[0] for g in groups)))) - 1, F.lit(0))
    own = F.get(F.array(*(F.array(*map(F.lit, g)) for g in groups)), group)
    return (group * GROUP + below(own)).cast("int")


def byte_offsets(records: DataFrame, order: str = "arrival", seed: int = 42, buckets: int | None = None, keep_bucket: bool = False) -> DataFrame:
    """records with `off`: the bytes before each record in the order (and the bucket of the prefix sum, if wanted)."""
    keyed = ordered(records, order, seed)
    cuts = boundaries(keyed, buckets)
    keyed = keyed.withColumn("bucket", bucket_of(F.col("okey"), cuts))
    totals = {r["bucket"]: r["b"] for r in keyed.groupBy("bucket").agg(F.sum("n_bytes").alias("b")).collect()}
    starts, at = [], 0
    for i in range(len(cuts) + 1):
        starts.append(at)
        at += totals.get(i, 0)
    w = Window.partitionBy("bucket").orderBy("okey", "rec_id").rowsBetween(Window.unboundedPreceding, -1)
    base = F.get(F.lit(starts), F.col("bucket"))
    out = keyed.withColumn("off", base + F.coalesce(F.sum("n_bytes").over(w), F.lit(0)))
    return out if keep_bucket else out.drop("bucket")


def bucket_for(key: str, cuts: list[str]) -> int:
    """What bucket_of computes, on the driver."""
    return bisect_right(cuts, key)


def assign_bales(offsets: DataFrame, bale_bytes: int, align: str = "bytes") -> DataFrame:
    """One row per record and bale it touches: bale_id, `start` in the bale, `skip` into the record, `take` bytes.

    align='bytes' cuts bales at exact byte counts, records may straddle; align='record' keeps a record
    in the bale in which it starts.
    """
    b = F.lit(bale_bytes)
    if align == "record":
        bale = F.floor(F.col("off") / b).cast("long")
        placed = offsets.withColumn("bale_id", bale)
        first = placed.groupBy("bale_id").agg(F.min("off").alias("bale_off"))
        return placed.join(first, "bale_id").select("*", (F.col("off") - F.col("bale_off")).alias("start"), F.lit(0).cast("long").alias("skip"), F.col("n_bytes").alias("take")).drop("bale_off")
    first, last = F.floor(F.col("off") / b).cast("long"), F.floor((F.col("off") + F.greatest(F.col("n_bytes"), F.lit(1)) - 1) / b).cast("long")
    out = offsets.withColumn("bale_id", F.explode(F.sequence(first, last)))
    skip = F.greatest(F.lit(0), F.col("bale_id") * b - F.col("off"))
    end = F.least(F.col("n_bytes"), (F.col("bale_id") + 1) * b - F.col("off"))
    return out.withColumns({"skip": skip, "take": end - skip, "start": F.col("off") + skip - F.col("bale_id") * b})


def bales_by_time(records: DataFrame, days: int = 1) -> DataFrame:
    """Bales by arrival day: bale_id counts windows of so many days since the epoch; records keep arrival order within."""
    day = F.floor(F.unix_date(F.to_date("ts")) / days).cast("long")
    w = Window.partitionBy("bale_id").orderBy("arrival_key", "rec_id").rowsBetween(Window.unboundedPreceding, -1)
    return records.withColumn("bale_id", day).withColumns({"start": F.coalesce(F.sum("n_bytes").over(w), F.lit(0)), "skip": F.lit(0).cast("long"), "take": F.col("n_bytes")})


def cut_units(placed: DataFrame, unit: int, take: int | None = None, name: str = "block_no", only: DataFrame | None = None, tasks: int | None = None) -> DataFrame:
    """bale_id, `name`, raw_len, payload of each unit of `unit` bytes (only its first `take` bytes, if given).

    Records are sliced where they cross a unit and pieces are put together in byte order; a group holds
    one unit, so it is bounded whatever the input. `only` (bale_id, `name`) says which units are wanted: the
    others' bytes are dropped before anything is shuffled. With `tasks`, each of so many tasks puts whole bales together.
    """
    take = take or unit
    u = F.lit(unit)
    first, last = F.floor(F.col("start") / u).cast("long"), F.floor((F.col("start") + F.col("take") - 1) / u).cast("long")
    spread = placed.where("take > 0").select("bale_id", "start", "skip", "take", "payload", F.explode(F.sequence(first, last)).alias(name))
    if only is not None:
        spread = spread.join(only, ["bale_id", name], "left_semi")
    lo = F.greatest(F.col("start"), F.col(name) * u)
    hi = F.least(F.col("start") + F.col("take"), F.col(name) * u + take)
    piece = F.substring("payload", (F.col("skip") + lo - F.col("start") + 1).cast("int"), (hi - lo).cast("int"))
    # units of a stretch of a bale come out together and in order, for who works with something of the bale
    near = F.floor(F.col(name) * u / NEAR).alias("near")
    pieces = spread.where(hi > lo).select("bale_id", near, name, lo.alias("at"), piece.alias("piece"))
    if tasks:
        return pieces.repartition(tasks, "bale_id").groupBy("bale_id", name).agg(F.expr("listagg(piece) WITHIN GROUP (ORDER BY at)").alias("payload")).select("bale_id", name, F.octet_length("payload").alias("raw_len"), "payload")
    pieces = pieces.repartition("bale_id", "near")
    return pieces.groupBy("bale_id", "near", name).agg(F.expr("listagg(piece) WITHIN GROUP (ORDER BY at)").alias("payload")).select("bale_id", name, F.octet_length("payload").alias("raw_len"), "payload")


def cut_blocks(placed: DataFrame, block_bytes: int) -> DataFrame:
    return cut_units(placed, block_bytes)


def cut_blocks_streamed(records: DataFrame, config: BaleConfig) -> DataFrame:
    """The blocks of build_blocks with one shuffle of the payload instead of two.

    Records of a bucket already lie in byte order after the prefix sum, so blocks are cut as they stream by;
    only the pieces at the two ends of a bucket are shuffled to be joined. The cut runs once for whole
    blocks and once for end pieces, over the same (reused) exchange.
    """
    import pyarrow as pa

    bale, unit = config.bale_bytes, config.block_bytes
    rows = byte_offsets(records, config.order, config.seed, keep_bucket=True).where("n_bytes > 0").select("bucket", "off", "payload").sortWithinPartitions("bucket", "off")
    arrow = pa.schema([("bale_id", pa.int64()), ("block_no", pa.int64()), ("at", pa.int64()), ("payload", pa.binary())])

    def cutter(whole: bool):
        def run(batches):
            held, start = bytearray(), 0

            def cut(final: bool):
                nonlocal held, start
                pos, out = 0, []
                while pos < len(held):
                    b = (start + pos) // bale
                    k = (start + pos - b * bale) // unit
                    lo, hi = b * bale + k * unit, min(b * bale + (k + 1) * unit, (b + 1) * bale)
                    if start + len(held) < hi and not final:
                        break
                    end = min(hi - start, len(held))
                    full = start + pos == lo and start + end == hi
                    if full == whole:
                        out.append({"bale_id": b, "block_no": k, "at": start + pos, "payload": bytes(held[pos:end])})
                    pos = end
                held, start = held[pos:], start + pos
                return out

            for batch in batches:
                out = []
                for off, data in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
                    if held and off != start + len(held):
                        out += cut(True)
                    if not held:
                        start = off
                    held += data
                    if len(held) >= 8 * unit:
                        out += cut(False)
                if out:
                    yield pa.RecordBatch.from_pylist(out, arrow)
            if out := cut(True):
                yield pa.RecordBatch.from_pylist(out, arrow)

        return run

    schema = "bale_id long, block_no long, at long, payload binary"
    full = rows.mapInArrow(cutter(True), schema).select("bale_id", "block_no", "payload")
    ends = rows.mapInArrow(cutter(False), schema).groupBy("bale_id", "block_no").agg(F.expr("listagg(payload) WITHIN GROUP (ORDER BY at)").alias("payload"))
    return full.unionByName(ends).select("bale_id", "block_no", F.octet_length("payload").alias("raw_len"), "payload")


def build_blocks(records: DataFrame, config: BaleConfig) -> DataFrame:
    """Order, offsets, bales and blocks in one go."""
    return cut_blocks(assign_bales(byte_offsets(records, config.order, config.seed), config.bale_bytes, config.align), config.block_bytes)


def block_index(stored: DataFrame) -> DataFrame:
    """raw_start, raw_len, stored_start, stored_len of each block; lengths only, no payload is read."""
    w = Window.partitionBy("bale_id").orderBy("block_no").rowsBetween(Window.unboundedPreceding, -1)
    before = lambda c: F.coalesce(F.sum(c).over(w), F.lit(0)).cast("long")
    return stored.select("bale_id", "block_no", before("raw_len").alias("raw_start"), F.col("raw_len").cast("int").alias("raw_len"), before("stored_len").alias("stored_start"), F.col("stored_len").cast("int").alias("stored_len"))


def doc_index(placed: DataFrame, block_bytes: int) -> DataFrame:
    """Where each record lies: bale, start, bytes and the blocks it touches."""
    end = F.col("start") + F.greatest(F.col("take"), F.lit(1)) - 1
    return placed.select("rec_id", "bale_id", F.col("start").alias("raw_start"), F.col("take").alias("n_bytes"), F.floor(F.col("start") / block_bytes).cast("long").alias("first_block"), F.floor(end / block_bytes).cast("long").alias("last_block"), "skip")


def lifecycle(bales: DataFrame, fill_days: float, compress_days: float, retain_days: float, now: Column) -> DataFrame:
    """t0..t3 of bales with `opened` (a timestamp) and the state each has at `now`."""
    day = lambda d: F.make_dt_interval(F.lit(0), F.lit(0), F.lit(0), F.lit(d * 86400.0).cast("decimal(18,6)"))
    out = bales.withColumn("t0", F.col("opened")).withColumn("t1", F.col("t0") + day(fill_days)).withColumn("t2", F.col("t1") + day(compress_days)).withColumn("t3", F.col("t2") + day(retain_days))
    state = F.when(now < F.col("t0"), "future").when(now < F.col("t1"), "open").when(now < F.col("t2"), "compressing").when(now < F.col("t3"), "serving").otherwise("expired")
    return out.withColumn("state", state)


def dict_lifetime(bales: DataFrame, k: int, groups: int = 4096) -> DataFrame:
    """How long each bale's dictionary is needed: until the last of the next k-1 bales expires. bale_id is dense.

    Bales are few (one per fill time), so the frame of k bales is taken by an equi-join, not by a global window.
    """
    later = bales.select((F.col("bale_id")).alias("by"), F.col("t3").alias("by_t3"))
    uses = bales.withColumn("by", F.explode(F.sequence(F.col("bale_id"), F.col("bale_id") + k - 1)))
    return uses.join(later, "by").groupBy("bale_id").agg(F.max("by_t3").alias("dict_until"), F.count(F.lit(1)).alias("users"))


def expire(bales: DataFrame, k: int, now: Column) -> DataFrame:
    """Per bale whether its blocks and its dictionary may go at `now`."""
    life = dict_lifetime(bales, k)
    return bales.join(life, "bale_id").select("bale_id", (F.col("t3") <= now).alias("drop_blocks"), (F.col("dict_until") <= now).alias("drop_dictionary"))
