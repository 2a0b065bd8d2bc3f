"""Ingest as a stream: time-cut and size-cut bales, rate monitors, sessions, late records, publishing.

Bales are defined by arrival, so a late record is never dropped: it goes to the bale that is open.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle
from pyspark.sql.types import LongType, StructField, StructType, TimestampType

from coldstore.operators import archive as ar
from coldstore.operators.bales import assign_bales, byte_offsets, cut_blocks, doc_index
from coldstore.operators.codecs import Lookup
from coldstore.operators.dictionary import build_chain, pool_ids
from coldstore.params import RdConfig
from coldstore.runtime import written

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def event_stream(spark: SparkSession, folder: str, files_per_batch: int = 1) -> DataFrame:
    """Records of event files as they appear in a folder; ts as an instant, so that watermarks apply."""
    raw = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_batch).parquet(folder)
    return log_records(raw)


def log_records(events: DataFrame) -> DataFrame:
    line = F.concat(F.concat_ws(" ", F.date_format("ts", "yyyy-MM-dd HH:mm:ss"), F.col("user_id").cast("string"), "event_type", "props"), F.lit("\n"))
    out = events.select(F.col("event_id").alias("rec_id"), F.col("ts").cast("timestamp").alias("ts"), "user_id", F.encode(line, "UTF-8").alias("payload"))
    return out.withColumn("n_bytes", F.octet_length("payload").cast("long"))


def time_bales(records: DataFrame, length: str = "1 day", late: str = "2 hours") -> DataFrame:
    """Bytes and records of each time-cut bale."""
    r = records.withWatermark("ts", late) if records.isStreaming else records
    return r.groupBy(F.window("ts", length).alias("w")).agg(F.sum("n_bytes").alias("raw_bytes"), F.count(F.lit(1)).alias("records")).select(F.col("w.start").alias("t0"), F.col("w.end").alias("t1"), "raw_bytes", "records")


def rate_monitor(records: DataFrame, length: str = "1 day", slide: str = "6 hours", late: str = "2 hours") -> DataFrame:
    """Sliding ingest rate (bytes) and access rate (requests)."""
    r = records.withWatermark("ts", late) if records.isStreaming else records
    return r.groupBy(F.window("ts", length, slide).alias("w")).agg(F.sum("n_bytes").alias("raw_bytes"), F.count(F.lit(1)).alias("requests")).select(F.col("w.start").alias("t0"), F.col("w.end").alias("t1"), "raw_bytes", "requests")


def sessions(records: DataFrame, gap: str = "30 minutes", late: str = "2 hours") -> DataFrame:
    """Runs of requests of a user with no longer pause than the gap."""
    r = records.withWatermark("ts", late) if records.isStreaming else records
    return r.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count(F.lit(1)).alias("requests"), F.sum("n_bytes").alias("bytes")).select("user_id", F.col("w.start").alias("t0"), F.col("w.end").alias("t1"), "requests", "bytes")


def without_resent(records: DataFrame, late: str = "2 hours") -> DataFrame:
    """Records that a client sent twice, once."""
    if records.isStreaming:
        return records.withWatermark("ts", late).dropDuplicatesWithinWatermark(["rec_id"])
    return records.dropDuplicates(["rec_id"])


class SizeCut(StatefulProcessor):
    """Gives each record of a channel the open bale and its offset there; a bale closes when full or past its deadline.

    Arrival order defines bales, so records count in the order in which batches bring them. With timers, a bale
    whose deadline passes while its channel is quiet is closed too: the row that says so has no record.
    """

    def __init__(self, bale_bytes: int, deadline_s: float, timers: bool = False) -> None:
        self.bale_bytes, self.deadline_s, self.timers = bale_bytes, deadline_s, timers

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.handle = handle
        self.state = handle.getValueState("open", StructType([StructField("bale", LongType()), StructField("used", LongType()), StructField("opened", TimestampType())]))

    def _held(self):
        held = self.state.get()
        return (held[0], held[1], pd.Timestamp(held[2]) if held[1] else None) if held else (0, 0, None)

    def _keep(self, bale, used, opened) -> None:
        self.state.update((bale, used, (opened or pd.Timestamp(0)).to_pydatetime()))
        if self.timers and opened is not None:
            for t in list(self.handle.listTimers()):
                self.handle.deleteTimer(t)
            self.handle.registerTimer(int((opened.timestamp() + self.deadline_s) * 1000))

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        bale, used, opened = self._held()
        for pdf in rows:
            pdf = pdf.sort_values(["ts", "rec_id"])
            out = []
            for rec, ts, n in zip(pdf["rec_id"], pdf["ts"], pdf["n_bytes"], strict=True):
                old = opened is not None and (ts - opened).total_seconds() > self.deadline_s
                if used and (used + n > self.bale_bytes or old):
                    bale, used, opened = bale + 1, 0, None
                late = opened is not None and ts < opened
                opened = ts if opened is None else opened
                out.append((key[0], rec, bale, used, n, late))
                used += n
            yield pd.DataFrame(out, columns=["channel", "rec_id", "bale_id", "start", "n_bytes", "late"])
        self._keep(bale, used, opened)

    def handleExpiredTimer(self, key, timerValues, expiredTimerInfo) -> Iterator[pd.DataFrame]:
        bale, used, _ = self._held()
        if used:
            self._keep(bale + 1, 0, None)
            closed = pd.DataFrame([(key[0], bale, used, 0, False)], columns=["channel", "bale_id", "start", "n_bytes", "late"])
            closed.insert(1, "rec_id", pd.array([None], dtype="Int64"))
            yield closed

    def close(self) -> None:
        pass


CUT = "channel long, rec_id long, bale_id long, start long, n_bytes long, late boolean"


def size_cut_bales(records: DataFrame, channel, bale_bytes: int, deadline_s: float = 86400.0, late: str | None = None) -> DataFrame:
    """Streaming size-or-deadline cut per channel; state is one small row per channel. Needs the RocksDB state store.

    With a watermark delay, event-time timers close bales of quiet channels: a row without rec_id whose start is the
    bale's bytes.
    """
    timers = late is not None
    keyed = (records.withWatermark("ts", late) if timers else records).select(channel.alias("channel"), "rec_id", "ts", "n_bytes")
    return keyed.groupBy("channel").transformWithStateInPandas(SizeCut(bale_bytes, deadline_s, timers), CUT, "append", "eventTime" if timers else "none")


def deadline_s(ingest_gib_day: float, publish_days: float, compress_gib_day: float) -> float:
    """Seconds after its opening at which a bale must close to be published in time: what drives the cut's timer."""
    return 86400 * fill_days(ingest_gib_day, publish_days, compress_gib_day)


def route_late(records: DataFrame, arrival: str, delay: str, stretch: int = 1 << 14) -> DataFrame:
    """records with the bale (day) each joins and whether it is late: the bale open at its arrival is that of the
    latest time seen so far, and a record is late if its own time lies more than `delay` before that.

    Running maxima in two levels: over stretches of the arrival order, and over the stretches' maxima.
    """
    part = records.withColumn("part", F.floor(F.col(arrival) / stretch))
    top = part.groupBy("part").agg(F.max("ts").alias("high")).withColumn("all", F.lit(0))
    before = top.select("part", F.max("high").over(Window.partitionBy("all").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)).alias("before"))
    w = Window.partitionBy("part").orderBy(arrival).rowsBetween(Window.unboundedPreceding, -1)
    seen = F.greatest(F.max("ts").over(w), F.col("before"))
    out = part.join(before, "part").withColumn("seen", seen)
    late = F.coalesce(F.col("ts") < F.col("seen") - F.expr(f"INTERVAL {delay}"), F.lit(False))
    return out.withColumns({"late": late, "bale_id": F.unix_date(F.to_date(F.greatest("ts", "seen"))).cast("long")}).drop("part", "before", "seen")


def fill_days(ingest_gib_day: float, publish_days: float, compress_gib_day: float) -> float:
    """Longest fill time that still leaves time to compress before the publication limit."""
    return publish_days / (1 + ingest_gib_day / compress_gib_day)


def publish_batches(records: DataFrame, root: str, checkpoint: str, codec: str = "zlib", block_bytes: int = 16 << 10, rd: RdConfig | None = None):
    """foreachBatch sink: each micro-batch becomes one published bale of one archive; a batch that is replayed is not published twice.

    With the relative-dictionary codec each bale's section is built in view of the k-1 published before it:
    the sliding pool lives in the archive, not in operator state.
    """

    def sink(batch: DataFrame, batch_id: int) -> None:
        a = ar.Archive(batch.sparkSession, root, codec, block_bytes, rd)
        if a.has("manifest") and not a.table("manifest").where(F.col("batch") == str(batch_id)).isEmpty():
            return
        rows = batch.withColumn("arrival_key", F.col("rec_id")).withColumn("sort_key", F.lit(""))
        placed = written(assign_bales(byte_offsets(rows), 1 << 40).withColumn("bale_id", F.lit(batch_id).cast("long")), "arrived")
        if a.uses_dictionary:
            size = placed.agg(F.sum("take")).first()[0] or 1
            a.sections = {n: d["bytes"] for n, d in build_chain(placed, size, rd, before=earlier_sections(a, batch_id)).items()}
        ar.publish(a, cut_blocks(placed, block_bytes), doc_index(placed, block_bytes), batch=str(batch_id))

    return records.writeStream.foreachBatch(sink).option("checkpointLocation", checkpoint).trigger(availableNow=True)


def earlier_sections(archive: ar.Archive, bale: int) -> dict[int, bytes]:
    """Dictionary sections of the k-1 bales before a bale, as far as they are published."""
    before = pool_ids(bale, archive.rd.k)[:-1]
    own = {r["bale_id"]: [(x["dict_id"], x["attempt"]) for x in r["pool"] if x["dict_id"] == r["bale_id"]] for r in archive.published().where(F.col("bale_id").isin(before)).collect()} if before else {}
    found = Lookup(archive.root, own)
    return {n: found.get(n) for n in own}


def run_to_table(stream: DataFrame, name: str, checkpoint: str, mode: str = "append"):
    """Run a stream over what is there now into a parquet folder (append) or memory table (complete)."""
    w = stream.writeStream.outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True)
    q = w.format("memory").queryName(name).start() if mode != "append" else w.format("parquet").option("path", name).start()
    q.awaitTermination()
    return q
