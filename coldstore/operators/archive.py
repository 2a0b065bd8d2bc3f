"""Archives on shared storage: publishing led by a manifest, range and record access, restore, verification.

root/dictionaries, root/blocks (by bale_id), root/index and root/doc_index have a folder per publishing
attempt; root/manifest has a row per bale and event, and the rows of one publishing are one file, written
last. A bale is what its latest manifest row says: serving from the attempt named there, or expired. So a
crash leaves only files that nothing refers to, a replay of a batch changes nothing, a bale published again
by another batch replaces the old one, bales published later stand beside the earlier ones, and every read
goes through the manifest. One publisher works at a time.

A manifest row also names the dictionary sections that the bale was encoded with, so that a section
published again leaves bales that used the old one as they are.
"""

from __future__ import annotations

import hashlib
import uuid
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from coldstore.operators.bales import block_index
from coldstore.operators.codecs import DICTIONARY_BYTES, Lookup, codec_of, decode_blocks, encode_blocks
from coldstore.operators.dictionary import pool_ids
from coldstore.params import Hardware, Profile, RdConfig

STATES = ("open", "compressing", "serving", "expired")
MANIFEST = "bale_id long, batch string, attempt string, state string, version long, n_blocks long, raw_bytes long, stored_bytes long, pool array<struct<dict_id:long,attempt:string,digest:string>>"
LENGTHS = "block_no long, raw_len int, stored_len int, bale_id long"
#: Raw bytes of a bale that one file of blocks holds.
FILE_BYTES = 512 << 20


@dataclass
class Archive:
    spark: SparkSession
    root: str
    codec: str
    block_bytes: int
    rd: RdConfig | None = None
    #: Sections to publish with their bales; those published before are found in the archive.
    sections: dict[int, bytes] = field(default_factory=dict)

    def table(self, name: str) -> DataFrame:
        return self.spark.read.parquet(f"{self.root}/{name}")

    def has(self, name: str) -> bool:
        path = self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(f"{self.root}/{name}")
        return path.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).exists(path)

    def manifest(self) -> DataFrame:
        """The latest row of every bale."""
        rows = self.spark.read.schema(MANIFEST).parquet(f"{self.root}/manifest") if self.has("manifest") else self.spark.createDataFrame([], MANIFEST)
        names = rows.columns
        return rows.groupBy("bale_id").agg(F.max_by(F.struct(*names), F.struct("version", "attempt")).alias("last")).select("last.*")

    def published(self) -> DataFrame:
        """Bales that are served, one row each: as many as fill times, so few enough to broadcast."""
        return self.manifest().where("state = 'serving'")

    def served(self, name: str) -> DataFrame:
        """Rows of a table that belong to the serving attempt of their bale."""
        rows = self.table(name)
        return rows.withColumn("bale_id", F.col("bale_id").cast("long")).join(F.broadcast(self.published().select("bale_id", "attempt")), ["bale_id", "attempt"], "left_semi")

    def blocks(self) -> DataFrame:
        return self.served("blocks")

    @property
    def uses_dictionary(self) -> bool:
        return self.codec.startswith(("rd", "hybrid"))

    def lookup(self, bales: list[int] | None = None, residency: str = "memory"):
        """Dictionaries of served bales: on the workers if they are small together, else fetched there from storage."""
        if not self.uses_dictionary:
            return None
        rows = self.published() if bales is None else self.published().where(F.col("bale_id").isin(bales))
        places = {r["bale_id"]: [(x["dict_id"], x["attempt"]) for x in r["pool"]] for r in rows.select("bale_id", "pool").collect()}
        found = Lookup(self.root, places, keep=residency == "memory")
        size = (self.rd or RdConfig()).dict_bytes * sum(map(len, places.values()))
        return {n: found.get(n) for n in places} if residency == "memory" and size <= DICTIONARY_BYTES >> 3 else found


def publish(archive: Archive, blocks: DataFrame, docs: DataFrame, version: int = 0, batch: str = "0") -> Archive:
    """Encode and write blocks and indexes of the bales in `blocks`, the manifest last. Idempotent by (bale_id, batch)."""
    spark, root, k = archive.spark, archive.root, (archive.rd or RdConfig()).k
    before = archive.manifest().collect()  # one row per bale
    history = archive.table("manifest").where(F.col("batch") == batch).select("bale_id").distinct().collect() if before else []
    done = sorted(r["bale_id"] for r in history)
    fresh = lambda df: df.where(~F.col("bale_id").isin(done)) if done else df
    attempt, lookup, places = "p" + uuid.uuid4().hex, None, {}
    if archive.uses_dictionary:
        places = {x["dict_id"]: (x["attempt"], x["digest"]) for r in sorted(before, key=lambda r: r["bale_id"]) for x in r["pool"] or () if x["dict_id"] == r["bale_id"]}
        digests = {n: hashlib.md5(d).hexdigest() for n, d in archive.sections.items()}
        new = {n: d for n, d in sorted(archive.sections.items()) if places.get(n, ("", ""))[1] != digests[n]}
        if new:
            spark.createDataFrame([(n, bytearray(d)) for n, d in new.items()], "dict_id long, bytes binary").write.option("compression", "zstd").partitionBy("dict_id").parquet(f"{root}/dictionaries/attempt={attempt}")
        places |= {n: (attempt, digests[n]) for n in new}
        lookup = Lookup(root, {n: [(b, places[b][0]) for b in pool_ids(n, k) if b in places] for n in {m for d in places for m in range(d, d + k)}})
    stored = encode_blocks(fresh(blocks), codec_of(archive.codec, archive.rd), lookup)
    # a bale is many files; payloads are compressed already; small row groups keep a range access small
    part = F.floor(F.col("block_no") / max(1, FILE_BYTES // archive.block_bytes))
    stored.repartition("bale_id", part).sortWithinPartitions("bale_id", "block_no").write.option("compression", "uncompressed").option("parquet.block.size", 8 << 20).partitionBy("bale_id").parquet(f"{root}/blocks/attempt={attempt}")
    lengths = spark.read.schema(LENGTHS).parquet(f"{root}/blocks/attempt={attempt}")
    block_index(lengths).write.partitionBy("bale_id").parquet(f"{root}/index/attempt={attempt}")
    fresh(docs).write.parquet(f"{root}/doc_index/attempt={attempt}")
    last = {r["bale_id"]: r["version"] for r in before}
    rows = []
    for r in lengths.groupBy("bale_id").agg(F.count(F.lit(1)).alias("n"), F.sum("raw_len").alias("raw"), F.sum("stored_len").alias("stored")).collect():
        n = r["bale_id"]
        pool = [(b, *places[b]) for b in pool_ids(n, k) if b in places] if archive.uses_dictionary else []
        rows.append((n, batch, attempt, "serving", max(version, last.get(n, -1) + 1), r["n"], r["raw"], r["stored"], pool))
    if rows:
        spark.createDataFrame(rows, MANIFEST).coalesce(1).write.mode("append").parquet(f"{root}/manifest")
    return archive


def expire_bales(archive: Archive, bales: list[int], version: int = 0) -> None:
    """Mark bales expired: one manifest row each; their partitions can be removed at leisure."""
    rows = [(r["bale_id"], "expire", r["attempt"], "expired", max(version, r["version"] + 1), 0, 0, 0, r["pool"]) for r in archive.published().where(F.col("bale_id").isin(bales)).collect()]
    if rows:
        archive.spark.createDataFrame(rows, MANIFEST).coalesce(1).write.mode("append").parquet(f"{archive.root}/manifest")


def expired_at(archive: Archive, life: DataFrame, now) -> list[int]:
    """The expiry tick: serving bales whose service has ended (life: bale_id, t3) are marked, and returned."""
    due = sorted(r["bale_id"] for r in archive.published().join(life.where(F.col("t3") <= now), "bale_id", "left_semi").select("bale_id").collect())
    expire_bales(archive, due)
    return due


def locate(requests: DataFrame, block_bytes: int) -> DataFrame:
    """Blocks that each request (req_id, bale_id, start, n) touches: arithmetic, no index read."""
    last = F.floor((F.col("start") + F.greatest(F.col("n"), F.lit(1)) - 1) / block_bytes).cast("long")
    return requests.withColumns({"first_block": F.floor(F.col("start") / block_bytes).cast("long"), "last_block": last})


def read_range(archive: Archive, requests: DataFrame, residency: str = "memory") -> DataFrame:
    """req_id and bytes of each request; null where the range leaves its bale, empty where n is 0.

    Only served bales answer; a request to any other is null. Each block is decoded once however many
    requests touch it. residency='disk' keeps no dictionary in memory: the decoder fetches it from storage
    for the blocks that need it.
    """
    b = archive.block_bytes
    need = locate(requests, b).withColumn("block_no", F.explode(F.sequence("first_block", "last_block")))
    wanted = need.select("bale_id", "block_no").distinct()
    blocks = archive.blocks().join(wanted, ["bale_id", "block_no"], "left_semi")
    raw = decode_blocks(blocks, codec_of(archive.codec, archive.rd), archive.lookup(residency=residency))
    lo = F.greatest(F.col("start"), F.col("block_no") * b)
    hi = F.least(F.col("start") + F.col("n"), F.col("block_no") * b + F.octet_length("payload"))
    piece = F.substring("payload", (lo - F.col("block_no") * b + 1).cast("int"), F.greatest(hi - lo, F.lit(0)).cast("int"))
    parts = need.join(raw, ["bale_id", "block_no"]).select("req_id", "block_no", piece.alias("piece"))
    whole = parts.groupBy("req_id").agg(F.expr("listagg(piece) WITHIN GROUP (ORDER BY block_no)").alias("bytes"))
    ends = archive.published().select(F.col("bale_id").alias("e_bale"), F.col("raw_bytes").alias("bale_len"))
    out = requests.join(F.broadcast(ends), F.col("bale_id") == F.col("e_bale"), "left").join(whole, "req_id", "left")
    inside = (F.col("start") >= 0) & (F.col("n") >= 0) & (F.col("start") + F.col("n") <= F.col("bale_len"))
    return out.select("req_id", F.when(inside & (F.col("n") == 0), F.lit(b"")).when(inside, F.col("bytes")).alias("bytes"))


def access_cost(archive: Archive, requests: DataFrame, hw: Hardware, profile: Profile, residency: str = "memory") -> DataFrame:
    """What answering each request takes: seeks, stored bytes moved, raw bytes decoded, and seconds by the hardware's numbers.

    The block index is probed on disk; a dictionary on disk is one more seek and its stored bytes.
    """
    b = archive.block_bytes
    need = locate(requests, b).withColumn("block_no", F.explode(F.sequence("first_block", "last_block")))
    blocks = need.join(archive.served("index"), ["bale_id", "block_no"]).groupBy("req_id", "bale_id").agg(F.count(F.lit(1)).alias("blocks"), F.sum("stored_len").alias("stored"), F.sum("raw_len").alias("decoded"))
    held = (archive.rd or RdConfig()).dict_bytes * (archive.rd or RdConfig()).k if residency == "disk" and archive.uses_dictionary else 0
    seeks = F.lit(2 if not held else 3).cast("long")
    moved = F.col("stored") + held
    seconds = seeks * hw.seek_s + moved / (hw.disk_mib_s * 2**20) + (F.col("blocks") * profile.dec_ini_micyc * 2**20 + F.col("decoded") * profile.dec_cyc_b) / hw.clock_hz
    return blocks.select("req_id", seeks.alias("seeks"), moved.alias("moved"), "decoded", seconds.alias("seconds"))


def read_records(archive: Archive, ids: DataFrame) -> DataFrame:
    """rec_id and payload of records by id; a record that straddles bales is put together again."""
    where = archive.served("doc_index").join(ids.select("rec_id").distinct(), "rec_id")
    requests = where.select(F.xxhash64("rec_id", "bale_id").alias("req_id"), "bale_id", F.col("raw_start").alias("start"), F.col("n_bytes").alias("n"), "rec_id", "skip")
    got = read_range(archive, requests.select("req_id", "bale_id", "start", "n"))
    return requests.select("req_id", "rec_id", "skip").join(got, "req_id").groupBy("rec_id").agg(F.expr("listagg(bytes) WITHIN GROUP (ORDER BY skip)").alias("payload"))


def restore(archive: Archive, bales: list[int] | None = None) -> DataFrame:
    """Raw blocks of whole bales."""
    blocks = archive.blocks()
    if bales is not None:
        blocks = blocks.where(F.col("bale_id").isin(bales))
    return decode_blocks(blocks, codec_of(archive.codec, archive.rd), archive.lookup(bales))


def verify(archive: Archive) -> DataFrame:
    """Per bale: blocks, and how many decode to bytes of another digest than when they were stored."""
    raw = restore(archive).select("bale_id", "block_no", F.md5("payload").alias("now"))
    then = archive.blocks().select("bale_id", "block_no", "digest")
    return then.join(raw, ["bale_id", "block_no"], "left").groupBy("bale_id").agg(F.count(F.lit(1)).alias("blocks"), F.count_if(~F.col("digest").eqNullSafe(F.col("now"))).alias("corrupt"))
