"""Token ids in bit- or byte-plane files: blocks of ids are transposed into planes, each plane is
compressed with zstandard, and the file ends with a chunk index.

File: magic; planes of all blocks one after another; the index (zstandard over packed integers); a
trailer with index place and size and the magic again. A plane of zeros takes no bytes. The index has
for each block its ids, mode and plane sizes, and for each document its doc_id, first id and id count,
so a reader fetches any range of ids by reading the blocks it touches.

Texts are encoded in segments that are kept by the process, which gives the library's ids where the
tokenizer's normaliser and splitter are those that the cutting rule was made for; under any other, and for
texts that hold the content of an added token, a text is encoded whole.

Defined results: a null text counts as empty, so its document has the end id alone; null doc_ids come
first; documents of equal doc_id are ordered by text; added tokens in a text become their ids, as the
library has it; texts of any length are encoded whole; an empty table gives no files and an empty result;
other columns are ignored, whatever their names; files are named by task attempt, and only those that the
manifest of finished tasks lists are read.
"""

from __future__ import annotations

import json
import re
import struct
from array import array

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from coldstore.llm.text import pieces, token_lists
from coldstore.runtime import process_cache, scratch_path, shuffle_width

MAGIC = b"IDPLANE1"
BLOCK = 1 << 16
MODES = {"byte": 0, "bit": 1}
NULL_ID = -(2**63)
#: Text bytes that a file is made for; there are more files if the session shuffles wider.
FILE_BYTES = 256 << 20
#: The normalisers and the splitter's pattern for which segments give the ids of the whole text.
NORMALISERS = {"NFC": {}, "Lowercase": {}, "Replace": {"pattern": {"Regex": "\\s+"}, "content": " "}}
SPLITTER = "'s|'t|'re|'ve|'m|'ll|'d|[\\p{L}]+|[\\p{N}]|[^\\s\\p{L}\\p{N}]+"


def to_planes(ids: np.ndarray, mode: int) -> list[bytes]:
    """Planes of a block of little-endian 32-bit ids: 4 of bytes or 32 of bits, lowest first."""
    raw = np.ascontiguousarray(ids, "<u4").view(np.uint8).reshape(-1, 4)
    if mode == 0:
        return [p.tobytes() if p.any() else b"" for p in np.ascontiguousarray(raw.T)]
    bits = np.unpackbits(np.ascontiguousarray(raw.T), axis=1, bitorder="little").reshape(4, -1, 8)
    planes = np.ascontiguousarray(bits.transpose(0, 2, 1)).reshape(32, -1)
    return [np.packbits(p, bitorder="little").tobytes() if p.any() else b"" for p in planes]


def from_planes(planes: list[bytes], n: int, mode: int) -> np.ndarray:
    if mode == 0:
        out = np.zeros((4, n), np.uint8)
        for row, p in zip(out, planes, strict=True):
            if p:
                row[:] = np.frombuffer(p, np.uint8)
        return np.ascontiguousarray(out.T).view("<u4").ravel()
    bits = np.zeros((32, n), np.uint8)
    for row, p in zip(bits, planes, strict=True):
        if p:
            row[:] = np.unpackbits(np.frombuffer(p, np.uint8), count=n, bitorder="little")
    raw = np.packbits(np.ascontiguousarray(bits.reshape(4, 8, n).transpose(2, 0, 1)), axis=2, bitorder="little")
    return np.ascontiguousarray(raw.reshape(n, 4)).view("<u4").ravel()


class Writer:
    """Takes documents in order; holds one block of ids."""

    def __init__(self, stream, mode: str = "byte", block: int = BLOCK, level: int = 3) -> None:
        import zstandard

        self.stream, self.mode, self.block = stream, MODES[mode], block
        self.press = zstandard.ZstdCompressor(level=level).compress
        self.held, self.n_held, self.total = [], 0, 0
        self.blocks, self.docs = [], array("q")
        stream.write(MAGIC)

    def add(self, doc_id: int | None, ids: np.ndarray) -> None:
        self.docs.extend((NULL_ID if doc_id is None else doc_id, self.total, len(ids)))
        self.total += len(ids)
        self.held.append(ids)
        self.n_held += len(ids)
        if self.n_held >= self.block:
            ids = np.concatenate(self.held)
            for i in range(0, len(ids) - self.block + 1, self.block):
                self._flush(ids[i : i + self.block])
            rest = ids[len(ids) // self.block * self.block :]
            self.held, self.n_held = [rest], len(rest)

    def _flush(self, ids: np.ndarray) -> None:
        planes = [self.press(p) if p else b"" for p in to_planes(ids, self.mode)]
        self.blocks.append([len(ids), self.mode, *map(len, planes), *[0] * (32 - len(planes))])
        self.stream.write(b"".join(planes))

    @property
    def n_docs(self) -> int:
        return len(self.docs) // 3

    def close(self) -> None:
        if self.n_held:
            self._flush(np.concatenate(self.held))
        index = self.press(struct.pack("<QQ", len(self.blocks), self.n_docs) + np.array(self.blocks, "<i8").tobytes() + np.array(self.docs, "<i8").tobytes())
        self.stream.write(index)
        self.stream.write(struct.pack("<Q", len(index)) + MAGIC)


class Reader:
    """Random access to a file by its index."""

    def __init__(self, file) -> None:
        import zstandard

        self.file, self.size = file, file.size()
        self.expand = zstandard.ZstdDecompressor().decompress
        tail = self._at(self.size - 16, 16)
        if tail[8:] != MAGIC or self._at(0, 8) != MAGIC:
            raise ValueError("not a token-plane file")
        (n,) = struct.unpack("<Q", tail[:8])
        index = self.expand(self._at(self.size - 16 - n, n))
        n_blocks, n_docs = struct.unpack("<QQ", index[:16])
        self.blocks = np.frombuffer(index, "<i8", n_blocks * 34, 16).reshape(-1, 34)
        self.docs = np.frombuffer(index, "<i8", n_docs * 3, 16 + n_blocks * 272).reshape(-1, 3)
        self.first = np.concatenate(([0], np.cumsum(self.blocks[:, 0])))
        self.place = np.concatenate(([8], 8 + np.cumsum(self.blocks[:, 2:].sum(1))))
        self.held = (-1, None)

    def _at(self, start: int, n: int) -> bytes:
        self.file.seek(int(start))
        return self.file.read(int(n))

    def block(self, k: int) -> np.ndarray:
        if self.held[0] != k:
            n, mode, *sizes = (int(x) for x in self.blocks[k])
            sizes = sizes[: 4 if mode == 0 else 32]
            raw, at, planes = self._at(self.place[k], sum(sizes)), 0, []
            for s in sizes:
                planes.append(self.expand(raw[at : at + s]) if s else b"")
                at += s
            self.held = (k, from_planes(planes, n, mode))
        return self.held[1]

    def ids(self, start: int, n: int) -> np.ndarray:
        """Ids start .. start + n of the file."""
        out, k = [], int(np.searchsorted(self.first, start, side="right")) - 1
        while n > 0 and k < len(self.blocks):
            part = self.block(k)[start - int(self.first[k]) :][:n]
            out.append(part)
            start, n, k = start + len(part), n - len(part), k + 1
        return np.concatenate(out) if out else np.zeros(0, "<u4")


def cutting_fits(tok) -> bool:
    """Whether segments, shared regardless of case and leading spaces, have the ids that they have in the whole text."""
    try:
        norm = json.loads(tok.normalizer.__getstate__())
        split = json.loads(tok.pre_tokenizer.__getstate__())["pretokenizers"]
    except (AttributeError, KeyError, TypeError):
        return False
    steps = norm.get("normalizers", [norm])
    known = [s["type"] in NORMALISERS and NORMALISERS[s["type"]].items() <= s.items() for s in steps]
    first = split[0]
    word = first.get("type") == "Split" and first.get("pattern") == {"Regex": SPLITTER} and first.get("behavior") == "Removed" and first.get("invert") is True
    rest = [s for s in split[1:] if not (s["type"] == "ByteLevel" and not s["add_prefix_space"] and not s["use_regex"])]
    return all(known) and {s["type"] for s in steps} == set(NORMALISERS) and word and not rest


class WordTokenizer:
    """Encoder of texts by a tokenizers file, by segments where that gives the same ids; keeps what it has encoded."""

    def __init__(self, path: str) -> None:
        from tokenizers import Tokenizer

        self.tok, self.seen = Tokenizer.from_file(path), {}
        self.many = getattr(self.tok, "encode_batch_fast", self.tok.encode_batch)
        self.fits = cutting_fits(self.tok)
        added = list(self.tok.get_added_tokens_decoder().values())
        self.raw = [t.content for t in added if not t.normalized]
        self.normal = [t.content for t in added if t.normalized]
        self.special = re.compile("|".join(map(re.escape, [t.content for t in added])) or r"(?!)")

    def whole(self, col: pa.Array) -> np.ndarray:
        """Which texts must not be cut: all if the cutting rule does not fit, else those that hold an added token."""
        if not self.fits:
            return np.ones(len(col), bool)
        hit = np.zeros(len(col), bool)
        for content in self.raw:
            hit |= pc.fill_null(pc.match_substring(col, content), False).to_numpy(zero_copy_only=False)
        if self.normal:  # these are looked for in the normalised text
            norm = [self.tok.normalizer.normalize_str(t or "") for t in col.to_pylist()]
            hit |= np.array([any(c in t for c in self.normal) for t in norm], bool)
        return hit

    def key(self, text: str) -> str:
        """What texts that encode alike share: white space is dropped and case does not count, but for added tokens."""
        if not self.fits or len(text) > 64 or not text.isascii():
            return text
        low = text.lstrip(" ").lower()
        return text if self.special.search(low) else low

    def encode(self, texts: list[str]) -> list[bytes]:
        keys = [self.key(t) for t in texts]
        new = list({k for k in keys if k not in self.seen})
        fresh = {}
        for i in range(0, len(new), 20_000):
            part = new[i : i + 20_000]
            fresh.update(zip(part, (array("I", e.ids).tobytes() for e in self.many(part, add_special_tokens=False)), strict=True))
        out = [fresh[k] if k in fresh else self.seen[k] for k in keys]
        if len(self.seen) < 800_000:
            self.seen.update((t, x) for t, x in fresh.items() if len(t) <= 64)
        return out


def word_tokenizer(path: str) -> WordTokenizer:
    """The process's encoder for a tokenizers file."""
    import os

    os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
    cache = process_cache()
    if ("tokenizer", path) not in cache:
        cache["tokenizer", path] = WordTokenizer(path)
    return cache["tokenizer", path]


def write_token_files(docs: DataFrame, tokenizer_path: str, end_id: int, folder: str, mode: str = "byte", block: int = BLOCK, files: int | None = None) -> list[tuple[str, int, int]]:
    """Encode texts in ascending doc_id order into files under `folder`; (name, documents, ids) per file, in order.

    Documents are range-partitioned by doc_id (and the beginning of the text, as one doc_id may have many
    rows) into files of about FILE_BYTES of text; each partition streams into one file. The driver gets one
    row per file.
    """
    if files is None:
        size = docs.agg(F.coalesce(F.sum(F.octet_length("text").cast("long")), F.lit(0))).first()[0]
        files = max(shuffle_width(docs.sparkSession), -(-size // FILE_BYTES))
    # a text's beginning orders as the text does, so ranges of it are ranges of the file order
    by_id, by_text = F.col("doc_id").asc_nulls_first(), F.substring("text", 1, 32)
    ranged = docs.select("doc_id", "text").repartitionByRange(files, by_id, by_text).sortWithinPartitions(by_id, "text")

    def run(batches):
        import pyarrow.fs
        from pyspark import TaskContext

        ctx, writer, stream = TaskContext.get(), None, None
        name = f"part-{ctx.partitionId():06d}-{ctx.taskAttemptId()}.planes"
        for batch in batches:
            for part in pieces(batch, "text", 32 << 20):
                if writer is None:
                    fs, root = pyarrow.fs.FileSystem.from_uri(folder)
                    fs.create_dir(root, recursive=True)
                    stream = fs.open_output_stream(f"{root}/{name}", compression=None)
                    writer = Writer(stream, mode, block)
                tok = word_tokenizer(tokenizer_path)
                ids, count = token_lists(part.column(1), tok.encode, tok.whole(part.column(1)))
                for d, x in zip(part.column(0).to_pylist(), np.split(ids, np.cumsum(count)[:-1]), strict=True):
                    writer.add(d, np.append(x, np.uint32(end_id)))
        if writer is not None:
            writer.close()
            stream.close()
            yield pa.RecordBatch.from_pylist([{"part": ctx.partitionId(), "name": name, "docs": writer.n_docs, "ids": writer.total}])

    rows = ranged.mapInArrow(run, "part long, name string, docs long, ids long").collect()
    return [(r["name"], r["docs"], r["ids"]) for r in sorted(rows, key=lambda r: r["part"])]


def read_token_files(spark, folder: str, manifest: list[tuple[str, int, int]]) -> DataFrame:
    """doc_id, start (ids of all documents before), ids (binary, little-endian 32-bit) of every document in the files."""
    base, rows = 0, []
    for name, _, ids in manifest:
        rows.append((name, base))
        base += ids
    listed = spark.createDataFrame(rows, "name string, base long").repartition(max(1, len(rows)), "name")

    def run(batches):
        import pyarrow.fs

        schema = pa.schema([("doc_id", pa.int64()), ("start", pa.int64()), ("ids", pa.binary())])
        for batch in batches:
            for name, begin in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                fs, root = pyarrow.fs.FileSystem.from_uri(folder)
                with fs.open_input_file(f"{root}/{name}") as f:
                    reader, out, held = Reader(f), [], 0
                    for d, s, n in reader.docs.tolist():
                        ids = reader.ids(s, n).tobytes()
                        out.append({"doc_id": None if d == NULL_ID else d, "start": begin + s, "ids": ids})
                        held += len(ids)
                        if held > 8 << 20:
                            yield pa.RecordBatch.from_pylist(out, schema)
                            out, held = [], 0
                    yield pa.RecordBatch.from_pylist(out, schema)

    return listed.mapInArrow(run, "doc_id long, start long, ids binary")


def op5_token_planes(spark, sf_dir: str) -> DataFrame:
    """Every document's ids, written as byte planes and read back; see the module for nulls, ties and empty tables."""
    from coldstore import _tokenizer_assets as P

    folder = scratch_path(spark, "token-planes")
    manifest = write_token_files(spark.read.parquet(f"{sf_dir}/documents.parquet"), P.path("word_bpe_49k.json"), 1, folder)
    back = read_token_files(spark, folder, manifest)
    return back.select("doc_id", "start", (F.octet_length("ids") / 4).cast("long").alias("n_tokens"), F.crc32("ids").alias("ids_crc32"))
