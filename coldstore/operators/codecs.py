"""Block codecs: adaptive baselines, the relative-dictionary codec, and hybrids; each runs in Arrow batches.

A codec turns one block into a stored payload. The relative-dictionary codec keeps three streams
(offsets; lengths with literal runs; literals), each packed by a back end.
"""

from __future__ import annotations

import bz2
import lzma
import struct
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from coldstore.operators.factor import SuffixIndex, expand, expand_both, parse, parse_both, unvbyte, vbyte
from coldstore.params import RdConfig
from coldstore.runtime import process_cache


def xz_fitted(data: bytes, level: int = 9) -> bytes:
    """xz at a level with a window no larger than the data: the same matches without setting up 64 MiB for each block."""
    return lzma.compress(data, filters=[{"id": lzma.FILTER_LZMA2, "preset": level, "dict_size": max(4096, len(data))}])


PACK = {
    "u": (lambda b: b, lambda b: b),
    "z": (lambda b: zlib.compress(b, 9), zlib.decompress),
    "x": (xz_fitted, lzma.decompress),
    "b": (lambda b: bz2.compress(b, 9), bz2.decompress),
}
STREAM_SCHEMA = "bale_id long, block_no long, raw_len int, codec string, payload binary, off_s binary, len_s binary, lit_s binary, stored_len int, digest string"
STREAM_ARROW = pa.schema([("bale_id", pa.int64()), ("block_no", pa.int64()), ("raw_len", pa.int32()), ("codec", pa.string()), ("payload", pa.binary()), ("off_s", pa.binary()), ("len_s", pa.binary()), ("lit_s", pa.binary()), ("stored_len", pa.int32()), ("digest", pa.string())])
#: Rows of a batch are worked on one by one, so a batch's size bounds memory only through its raw bytes.
FLUSH_BYTES = 8 << 20


class AdaptiveCodec:
    """none, zlib, xz, bz2 or zstd; each block stands alone."""

    def __init__(self, name: str, level: int | None = None) -> None:
        self.name, self.level = name, level

    def encode(self, block: bytes, dictionary=None) -> tuple:
        level = self.level
        if self.name == "none":
            return (block,)
        if self.name == "zlib":
            return (zlib.compress(block, 9 if level is None else level),)
        if self.name == "xz":  # with a level: exactly that preset, window and all
            return (xz_fitted(block) if level is None else lzma.compress(block, preset=level),)
        if self.name == "bz2":
            return (bz2.compress(block, 9 if level is None else level),)
        if self.name == "zstd":
            import zstandard

            return (zstandard.ZstdCompressor(level=19 if level is None else level).compress(block),)
        raise ValueError(f"unknown codec {self.name}")

    def decode(self, streams: tuple, raw_len: int, dictionary=None) -> bytes:
        (data,) = streams
        if self.name == "none":
            return data
        if self.name == "zstd":
            import zstandard

            return zstandard.ZstdDecompressor().decompress(data, max_output_size=raw_len or 1)
        return {"zlib": zlib, "xz": lzma, "bz2": bz2}[self.name].decompress(data)


class HybridCodec:
    """An adaptive model that starts with the dictionary: zdict (its last 32 KiB) or zstd (all of it)."""

    def __init__(self, mode: str = "zdict", level: int | None = None) -> None:
        self.mode, self.level, self.name = mode, level, f"hybrid-{mode}"

    def encode(self, block: bytes, dictionary: SuffixIndex) -> tuple:
        if self.mode == "zdict":
            c = zlib.compressobj(9 if self.level is None else self.level, zdict=dictionary.data[-32768:])
            return (c.compress(block) + c.flush(),)
        import zstandard

        d = zstandard.ZstdCompressionDict(dictionary.data, dict_type=zstandard.DICT_TYPE_RAWCONTENT)
        return (zstandard.ZstdCompressor(level=19 if self.level is None else self.level, dict_data=d).compress(block),)

    def decode(self, streams: tuple, raw_len: int, dictionary: SuffixIndex) -> bytes:
        if self.mode == "zdict":
            d = zlib.decompressobj(zdict=dictionary.data[-32768:])
            return d.decompress(streams[0]) + d.flush()
        import zstandard

        d = zstandard.ZstdCompressionDict(dictionary.data, dict_type=zstandard.DICT_TYPE_RAWCONTENT)
        return zstandard.ZstdDecompressor(dict_data=d).decompress(streams[0], max_output_size=raw_len or 1)


class RelativeCodec:
    """Greedy factors of an external dictionary. layout: fixed (32-bit offsets), vbyte, or planes (byte planes of offsets)."""

    def __init__(self, config: RdConfig | None = None) -> None:
        self.config = config or RdConfig()
        self.name = f"rd-{self.config.backend * 3}"

    def pack(self, offs, sizes, runs, literals: bytes) -> tuple:
        o = np.asarray(offs, "<u4")
        raw = {"fixed": lambda: o.tobytes(), "vbyte": lambda: vbyte(o), "planes": lambda: np.ascontiguousarray(o.view(np.uint8).reshape(-1, 4).T).tobytes()}[self.config.layout]()
        lens = struct.pack("<I", len(o)) + vbyte(np.concatenate([sizes, runs]))
        put = PACK[self.config.backend][0]
        return put(raw), put(lens), put(literals)

    def unpack(self, streams: tuple):
        get = PACK[self.config.backend][1]
        raw, lens, literals = (get(s) for s in streams)
        (n,) = struct.unpack("<I", lens[:4])
        both = unvbyte(lens[4:])
        if self.config.layout == "fixed":
            offs = np.frombuffer(raw, "<u4")
        elif self.config.layout == "vbyte":
            offs = unvbyte(raw)
        else:
            offs = np.ascontiguousarray(np.frombuffer(raw, np.uint8).reshape(4, -1).T).view("<u4").ravel()
        return offs, both[:n], both[n:], literals

    def encode(self, block: bytes, dictionary: SuffixIndex) -> tuple:
        return self.pack(*parse(block, dictionary, self.config.min_len))

    def decode(self, streams: tuple, raw_len: int, dictionary: SuffixIndex) -> bytes:
        return expand(*self.unpack(streams), dictionary.data)


class RelativeSelfCodec(RelativeCodec):
    """Factors of the dictionary and of the block's own past, in one parse and the same three streams."""

    def __init__(self, config: RdConfig | None = None) -> None:
        super().__init__(config)
        self.name = f"rdself-{self.config.backend * 3}"

    def encode(self, block: bytes, dictionary: SuffixIndex) -> tuple:
        return self.pack(*parse_both(block, dictionary, self.config.min_len))

    def decode(self, streams: tuple, raw_len: int, dictionary: SuffixIndex) -> bytes:
        return expand_both(*self.unpack(streams), dictionary.data)


def codec_of(name: str, config: RdConfig | None = None):
    """A codec by name: none, zlib, xz, bz2, zstd (with -level), rd-zzz, rd-xxx, rd-bbb, rd-uuu, rdself-zzz and so on, hybrid-zdict, hybrid-zstd."""
    from dataclasses import replace

    head, _, tail = name.partition("-")
    if head in ("rd", "rdself"):
        return (RelativeCodec if head == "rd" else RelativeSelfCodec)(replace(config or RdConfig(), backend=(tail or "zzz")[0]))
    if head == "hybrid":
        return HybridCodec(tail or "zdict")
    return AdaptiveCodec(head, int(tail) if tail else None)


def index_of(key, data: bytes) -> SuffixIndex:
    """The process's searchable form of a dictionary; the few last used are kept."""
    cache = process_cache().setdefault("suffix", {})
    if key not in cache:
        while len(cache) >= 8:
            cache.pop(next(iter(cache)))
        cache[key] = SuffixIndex(data)
    return cache[key]


def _runner(codec, encode: bool, dictionaries):
    """Arrow batches of blocks through a codec. dictionaries: bale_id -> bytes (a broadcast), or None."""
    import hashlib

    last: dict = {}  # blocks tend to come bale by bale

    def get(bale):
        if dictionaries is None:
            return None
        if bale not in last:
            data = dictionaries.value.get(bale, b"")
            last.clear()
            last[bale] = index_of(hashlib.md5(data).digest(), data) if encode and isinstance(codec, RelativeCodec) else _Plain(data)
        return last[bale]

    def enc(batches):
        for batch in batches:
            rows, held = [], 0
            for bale, no, raw in zip(*(batch.column(i).to_pylist() for i in range(3)), strict=True):
                out = codec.encode(raw, get(bale))
                streams = dict(zip(("off_s", "len_s", "lit_s"), out, strict=True)) if len(out) == 3 else {"payload": out[0]}
                rows.append({"bale_id": bale, "block_no": no, "raw_len": len(raw), "codec": codec.name, "payload": None, "off_s": None, "len_s": None, "lit_s": None, **streams, "stored_len": sum(map(len, out)), "digest": hashlib.md5(raw).hexdigest()})
                held += len(raw)
                if held > FLUSH_BYTES:
                    yield pa.RecordBatch.from_pylist(rows, STREAM_ARROW)
                    rows, held = [], 0
            if rows:
                yield pa.RecordBatch.from_pylist(rows, STREAM_ARROW)

    def dec(batches):
        arrow = pa.schema([("bale_id", pa.int64()), ("block_no", pa.int64()), ("payload", pa.binary())])
        for batch in batches:
            rows, held = [], 0
            for bale, no, n, p, o, l, t in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                raw = codec.decode((p,) if p is not None else (o, l, t), n, get(bale))
                rows.append({"bale_id": bale, "block_no": no, "payload": raw})
                held += n
                if held > FLUSH_BYTES:
                    yield pa.RecordBatch.from_pylist(rows, arrow)
                    rows, held = [], 0
            if rows:
                yield pa.RecordBatch.from_pylist(rows, arrow)

    return enc if encode else dec


class _Plain:
    """A dictionary that is only read, for decoding."""

    def __init__(self, data: bytes) -> None:
        self.data = data


class Lookup:
    """Composite dictionaries by bale, read by whoever decodes: root/dictionaries/attempt=./dict_id=. for each section.

    places: bale -> [(dict_id, attempt)], in order. With keep, a process keeps the few last used; without, only
    the one at work.
    """

    def __init__(self, root: str, places: dict[int, list[tuple[int, str]]], keep: bool = True) -> None:
        self.root, self.places, self.keep = root, places, keep

    @property
    def value(self):
        return self

    def get(self, bale: int, default: bytes = b"") -> bytes:
        cache = process_cache().setdefault("composites", {})
        key = (self.root, tuple(self.places.get(bale, ())))
        if not key[1]:
            return default
        if key not in cache:
            while len(cache) >= (4 if self.keep else 1):
                cache.pop(next(iter(cache)))
            cache[key] = self._read(key[1])
        return cache[key]

    def _read(self, sections) -> bytes:
        import pyarrow.fs
        import pyarrow.parquet as pq

        fs, root = pyarrow.fs.FileSystem.from_uri(self.root)
        out = []
        for n, attempt in sections:
            out += pq.read_table(f"{root}/dictionaries/attempt={attempt}/dict_id={n}", filesystem=fs, columns=["bytes"], partitioning=None).column(0).to_pylist()
        return b"".join(out)


#: Dictionaries of the bales at work travel as one broadcast of at most so many bytes.
DICTIONARY_BYTES = 256 << 20


def shared_dictionaries(spark, dictionaries: dict[int, bytes] | Lookup | None):
    if dictionaries is None or isinstance(dictionaries, Lookup):
        return dictionaries
    size = sum(map(len, dictionaries.values()))
    if size > DICTIONARY_BYTES:
        raise ValueError(f"{size} bytes of dictionaries at once; publish them and pass a Lookup")
    return spark.sparkContext.broadcast(dictionaries)


def encode_blocks(blocks: DataFrame, codec, dictionaries: dict[int, bytes] | Lookup | None = None) -> DataFrame:
    """Stored blocks: streams, lengths and a digest of the raw bytes. Narrow: no shuffle."""
    held = shared_dictionaries(blocks.sparkSession, dictionaries)
    return blocks.select("bale_id", "block_no", "payload").mapInArrow(_runner(codec, True, held), STREAM_SCHEMA)


def decode_blocks(stored: DataFrame, codec, dictionaries: dict[int, bytes] | Lookup | None = None) -> DataFrame:
    held = shared_dictionaries(stored.sparkSession, dictionaries)
    return stored.select("bale_id", "block_no", "raw_len", "payload", "off_s", "len_s", "lit_s").mapInArrow(_runner(codec, False, held), "bale_id long, block_no long, payload binary")


def stored_lengths(blocks: DataFrame, codecs: dict[str, object], dictionaries: dict[int, bytes] | Lookup | None = None, tiles: dict[str, int] | None = None) -> DataFrame:
    """name, bale_id, raw_len, stored_len: what each codec's encode_blocks() would store for each block.

    tiles: names whose codec is given each block in tiles of so many bytes, a row for each: smaller blocks of the same bale.
    Codecs that differ in back end or layout only share one parse, and those of other minimal lengths or tiles its matches.
    """
    import hashlib

    held, sizes = shared_dictionaries(blocks.sparkSession, dictionaries), sizes_of(codecs, tiles or {})
    indexed = any(isinstance(c, RelativeCodec) for c in codecs.values())

    def run(batches):
        now, index = None, None
        for batch in batches:
            rows = []
            for bale, raw in zip(*(x.to_pylist() for x in batch.columns), strict=True):
                if held is not None and bale != now:
                    now, data = bale, held.value.get(bale, b"")
                    index = index_of(hashlib.md5(data).digest(), data) if indexed else _Plain(data)
                rows += [(n, bale, x, y) for n, x, y in sizes(raw, index)]
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*rows, strict=True), LENGTHS_ARROW.types, strict=True)], schema=LENGTHS_ARROW)

    return blocks.select("bale_id", "payload").mapInArrow(run, LENGTHS)


LENGTHS = "name string, bale_id long, raw_len int, stored_len int"
LENGTHS_ARROW = pa.schema([("name", pa.string()), ("bale_id", pa.int64()), ("raw_len", pa.int32()), ("stored_len", pa.int32())])


def sizes_of(codecs: dict[str, object], tiles: dict[str, int]):
    """A function of a block and its dictionary's index: name, raw and stored bytes under each codec, a row for each of its tiles."""
    plain = {n: c for n, c in codecs.items() if type(c) is not RelativeCodec}
    relative = {n: c for n, c in codecs.items() if type(c) is RelativeCodec}
    least = min((c.config.min_len for c in relative.values()), default=0)

    def cut(raw: bytes, size: int | None) -> list[bytes]:
        return [raw] if size is None else [raw[i : i + size] for i in range(0, len(raw), size)]

    def sizes(raw: bytes, index) -> list[tuple[str, int, int]]:
        size = {n: [sum(map(len, c.encode(x, index))) for x in cut(raw, tiles.get(n))] for n, c in plain.items()}
        if relative:
            found = index.matches(raw, least)
            for t in {tiles.get(n) for n in relative}:
                own = {n: c for n, c in relative.items() if tiles.get(n) == t}
                size |= {n: [] for n in own}
                for x, f in zip(cut(raw, t), [found] if t is None else index.tile_matches(raw, t, least, found), strict=True):
                    parsed = {m: parse(x, index, m, f) for m in {c.config.min_len for c in own.values()}}
                    for n, c in own.items():
                        size[n].append(sum(map(len, c.pack(*parsed[c.config.min_len]))))
        return [(n, len(x), y) for n in codecs for x, y in zip(cut(raw, tiles.get(n)), size[n], strict=True)]

    return sizes


def bale_lengths(whole: DataFrame, cells: dict[str, tuple[dict[str, object], dict[str, int]]], build, block: int) -> DataFrame:
    """stored_lengths() of whole bales (bale_id, payload, known, freq) whose dictionaries are made where they are used.

    cells: label -> codecs and tiles. build(bale, data, known, freq) gives label, dictionary and the section to charge for
    each; a row named "held " and the label has the bytes that the section takes in storage. Narrow: nothing is broadcast.
    """
    import numpy as np

    sizes = {label: sizes_of(codecs, tiles) for label, (codecs, tiles) in cells.items()}
    indexed = {label: any(isinstance(c, RelativeCodec) for c in codecs.values()) for label, (codecs, _) in cells.items()}

    def run(batches):
        for batch in batches:
            for bale, data, known, freq in zip(*(batch.column(i) for i in range(4)), strict=True):
                bale, data, rows = bale.as_py(), data.as_py(), []
                known, freq = np.frombuffer(known.as_py() or b"", np.uint64), np.frombuffer(freq.as_py() or b"")
                for label, dictionary, section in build(bale, data, known, freq):
                    index = None if dictionary is None else SuffixIndex(dictionary) if indexed[label] else _Plain(dictionary)
                    for i in range(0, len(data), block):
                        rows += [(n, bale, x, y) for n, x, y in sizes[label](data[i : i + block], index)]
                    if section is not None:
                        rows.append((f"held {label}", bale, 0, len(zlib.compress(section, 9))))
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*rows, strict=True), LENGTHS_ARROW.types, strict=True)], schema=LENGTHS_ARROW)

    return whole.select("bale_id", "payload", "known", "freq").mapInArrow(run, LENGTHS)


def factors(stored: DataFrame, codec: RelativeCodec) -> DataFrame:
    """bale_id, block_no and the factors as arrays (src, len) with literal runs and literals, for inspection."""
    arrow = pa.schema([("bale_id", pa.int64()), ("block_no", pa.int64()), ("factors", pa.list_(pa.struct([("src", pa.int32()), ("len", pa.int32())]))), ("runs", pa.list_(pa.int32())), ("literals", pa.binary())])

    def run(batches):
        for batch in batches:
            rows = []
            for bale, no, o, l, t in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                offs, sizes, runs, lits = codec.unpack((o, l, t))
                rows.append({"bale_id": bale, "block_no": no, "factors": [{"src": int(a), "len": int(b)} for a, b in zip(offs, sizes, strict=True)], "runs": [int(x) for x in runs], "literals": lits})
            yield pa.RecordBatch.from_pylist(rows, arrow)

    return stored.select("bale_id", "block_no", "off_s", "len_s", "lit_s").mapInArrow(run, "bale_id long, block_no long, factors array<struct<src:int,len:int>>, runs array<int>, literals binary")
