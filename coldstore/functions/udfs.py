"""SQL surface: Arrow UDFs for codecs and digests, and a table function for byte ranges."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql.functions import arrow_udf, udtf

from coldstore.operators.codecs import RelativeCodec, codec_of, index_of
from coldstore.params import RdConfig
from coldstore.sources.datasource import ArchiveReader


def zip_encoder(name: str = "zlib"):
    """Arrow UDF: binary to binary by an adaptive codec."""
    codec = codec_of(name)

    @arrow_udf("binary")
    def zip_encode(col: pa.Array) -> pa.Array:
        return pa.array([None if x is None else codec.encode(x)[0] for x in col.to_pylist()], pa.binary())

    return zip_encode


def zip_decoder(name: str = "zlib"):
    codec = codec_of(name)

    @arrow_udf("binary")
    def zip_decode(col: pa.Array) -> pa.Array:
        return pa.array([None if x is None else codec.decode((x,), 1 << 30) for x in col.to_pylist()], pa.binary())

    return zip_decode


def rd_pair(dictionary: bytes, backend: str = "z", min_len: int = 12):
    """(rd_encode, rd_decode) against one dictionary; a block's three streams in one binary."""
    import hashlib
    import struct

    codec, key = RelativeCodec(RdConfig(backend=backend, min_len=min_len)), hashlib.md5(dictionary).digest()

    @arrow_udf("binary")
    def rd_encode(col: pa.Array) -> pa.Array:
        out = []
        for x in col.to_pylist():
            if x is None:
                out.append(None)
                continue
            s = codec.encode(x, index_of(key, dictionary))
            out.append(struct.pack("<III", len(x), len(s[0]), len(s[1])) + b"".join(s))
        return pa.array(out, pa.binary())

    @arrow_udf("binary")
    def rd_decode(col: pa.Array) -> pa.Array:
        out = []
        for x in col.to_pylist():
            if x is None:
                out.append(None)
                continue
            n, a, b = struct.unpack("<III", x[:12])
            out.append(codec.decode((x[12 : 12 + a], x[12 + a : 12 + a + b], x[12 + a + b :]), n, index_of(key, dictionary)))
        return pa.array(out, pa.binary())

    return rd_encode, rd_decode


@arrow_udf("string")
def block_digest(col: pa.Array) -> pa.Array:
    """md5 of the bytes."""
    import hashlib

    return pa.array([None if x is None else hashlib.md5(x).hexdigest() for x in col.to_pylist()], pa.string())


@udtf(returnType="block_no long, at long, bytes binary")
class ReadBytes:
    """read_bytes(root, codec, block_bytes, bale, start, n): the pieces of a byte range, one row per block."""

    def eval(self, root: str, codec: str, block_bytes: int, bale: int, start: int, n: int):
        reader = ArchiveReader({"path": root, "codec": codec})
        reader.bales = {bale}
        reader.low, reader.high = start // block_bytes, (start + max(n, 1) - 1) // block_bytes
        for part in reader.partitions():
            for _, no, _, _, raw in reader.read(part):
                lo, hi = max(start, no * block_bytes), min(start + n, no * block_bytes + len(raw))
                if hi > lo:
                    yield no, lo, bytes(raw[lo - no * block_bytes : hi - no * block_bytes])


def register(spark: SparkSession) -> None:
    for name in ("zlib", "xz", "bz2"):
        spark.udf.register(f"{name}_encode", zip_encoder(name))
        spark.udf.register(f"{name}_decode", zip_decoder(name))
    spark.udf.register("block_digest", block_digest)
    spark.udtf.register("read_bytes", ReadBytes)
