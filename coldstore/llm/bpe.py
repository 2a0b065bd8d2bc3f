"""Byte-level BPE encoding and decoding with a hierarchical-bitmap rank queue.

Merges of one pre-token wait in buckets by merge rank; a two-level bitmap over the ranks gives the
lowest non-empty bucket by find-first-set. A bucket holds positions of a linked list of symbols, leftmost
first; an entry whose pair has changed meanwhile is stale and skipped. Each merge costs O(log n), so a
pre-token of a million bytes is no problem. Equal segments of a batch are encoded once.

Defined results: a null text counts as empty and has no ids; repeated rows each give a row; texts of any
length are encoded whole; an empty table gives an empty result; other columns are carried through by
name only if asked for.
"""

from __future__ import annotations

import base64
import heapq
from array import array

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from coldstore.llm.text import packed, pieces, token_lists
from coldstore.runtime import process_cache, small_batches, tidy

#: Encoded segments that a process keeps, and bytes of text that it works on at a time: memory against speed.
CACHE, PIECE = 150_000, 2 << 20


#: A bitmap word has 2**WORD bits; its words' own bitmap is one Python integer.
WORD = 8


class RankQueue:
    """Positions by rank, lowest rank first, leftmost first within a rank: a bitmap of words over a bitmap of ranks."""

    def __init__(self, ranks: int) -> None:
        self.words = [0] * ((ranks >> WORD) + 1)
        self.top = 0
        self.buckets: dict[int, list[int]] = {}

    def push(self, rank: int, position: int) -> None:
        bucket = self.buckets.get(rank)
        if bucket is None:
            self.buckets[rank] = [position]
            self.words[rank >> WORD] |= 1 << (rank & (1 << WORD) - 1)
            self.top |= 1 << (rank >> WORD)
        else:
            heapq.heappush(bucket, position)

    def pop(self) -> tuple[int, int] | None:
        """Find-first-set in the top bitmap, then in that word."""
        top = self.top
        if not top:
            return None
        w = (top & -top).bit_length() - 1
        word = self.words[w]
        rank = w << WORD | (word & -word).bit_length() - 1
        bucket = self.buckets[rank]
        if len(bucket) > 1:
            return rank, heapq.heappop(bucket)
        del self.buckets[rank]
        word &= word - 1
        self.words[w] = word
        if not word:
            self.top = top & (top - 1)
        return rank, bucket[0]


class Codec:
    """Ranks of a tiktoken file and the pattern that cuts texts into pre-tokens."""

    def __init__(self, path: str, pattern: str) -> None:
        import regex

        with open(path, "rb") as f:
            self.ranks = {base64.b64decode(a): int(b) for a, b in (x.split() for x in f if x.strip())}
        self.tokens = {r: t for t, r in self.ranks.items()}
        self.find = regex.compile(pattern).findall
        self.queue = RankQueue(max(self.ranks.values()) + 1)
        self.seg: dict[str, bytes] = {}

    def merge(self, piece: bytes) -> list[int]:
        ranks, n = self.ranks, len(piece)
        whole = ranks.get(piece)
        if whole is not None:
            return [whole]
        if n == 0:
            return []
        end = list(range(1, n + 1))  # symbol at i is piece[i:end[i]]
        prev = list(range(-1, n))
        pair = [-1] * n  # rank of the pair that begins at a position now
        queue, get = self.queue, ranks.get
        # pushes and pops of the queue stand here too, as calls would double the cost of short pre-tokens
        words, buckets, mask, top = queue.words, queue.buckets, (1 << WORD) - 1, 0
        for i in range(n - 1):
            r = get(piece[i : i + 2])
            if r is not None:
                pair[i] = r
                if r in buckets:
                    buckets[r].append(i)  # positions come in order, so the list is a heap
                else:
                    buckets[r] = [i]
                    w = r >> WORD
                    words[w] |= 1 << (r & mask)
                    top |= 1 << w
        while top:
            w = (top & -top).bit_length() - 1
            word = words[w]
            rank = w << WORD | (word & -word).bit_length() - 1
            bucket = buckets[rank]
            if len(bucket) > 1:
                i = heapq.heappop(bucket)
            else:
                i = bucket[0]
                del buckets[rank]
                word &= word - 1
                words[w] = word
                if not word:
                    top &= top - 1
            if pair[i] != rank:
                continue  # stale
            j = end[i]
            k = end[i] = end[j]
            pair[j] = -1
            if k < n:
                prev[k] = i
                r = get(piece[i : end[k]])
                if r is None:
                    pair[i] = -1
                else:
                    pair[i] = r
                    if r in buckets:
                        heapq.heappush(buckets[r], i)
                    else:
                        buckets[r] = [i]
                        w = r >> WORD
                        words[w] |= 1 << (r & mask)
                        top |= 1 << w
            else:
                pair[i] = -1
            if i:
                h = prev[i]
                r = get(piece[h:k])
                if r is None:
                    pair[h] = -1
                else:
                    pair[h] = r
                    if r in buckets:
                        heapq.heappush(buckets[r], h)
                    else:
                        buckets[r] = [h]
                        w = r >> WORD
                        words[w] |= 1 << (r & mask)
                        top |= 1 << w
        out, i = [], 0
        while i < n:
            out.append(ranks[piece[i : end[i]]])
            i = end[i]
        return out

    def segments(self, texts: list[str], most: int = CACHE) -> list[bytes]:
        seg, find, merge, out = self.seg, self.find, self.merge, []
        for text in texts:
            ids = seg.get(text)
            if ids is None:
                parts = [merge(p.encode()) for p in find(text)]
                ids = array("I", parts[0] if len(parts) == 1 else [t for x in parts for t in x]).tobytes()
                if len(text) <= 64 and len(seg) < most:
                    seg[text] = ids
            out.append(ids)
        return out

    def decode(self, ids: list[int]) -> bytes:
        return b"".join(map(self.tokens.__getitem__, ids))


def codec(path: str, pattern: str) -> Codec:
    """The process's codec for a rank file."""
    cache = process_cache()
    got = cache.get(("bpe", path, pattern))
    if got is None:
        got = cache["bpe", path, pattern] = Codec(path, pattern)
    return got


def _ids_and_bytes(docs: DataFrame, path: str, pattern: str, keep: tuple[str, ...], text: str, decoded: bool, cache: int, piece: int) -> DataFrame:
    small_batches(docs.sparkSession, max(1000, piece >> 12))
    frame = docs.select(*keep, F.col(text).alias("__text"))
    more = ["ids", "decoded"] if decoded else ["ids"]
    schema = T.StructType([*docs.select(*keep).schema.fields, *(T.StructField(c, T.BinaryType()) for c in more)])
    n = len(keep)

    def run(batches):
        for batch in batches:
            for part in pieces(batch, "__text", piece):
                c = codec(path, pattern)
                ids, count = token_lists(part.column(n), lambda x: c.segments(x, cache))
                ids = ids.astype("<u4", copy=False)
                cols = [*part.columns[:n], packed(ids, count)]
                if decoded:
                    end = np.cumsum(count)
                    cols.append(pa.array([c.decode(ids[b - k : b].tolist()) for b, k in zip(end.tolist(), count.tolist(), strict=True)], pa.binary()))
                yield pa.RecordBatch.from_arrays(cols, names=[*keep, *more])

    return frame.mapInArrow(tidy(run, ("bpe",)), schema)


def encode(docs: DataFrame, path: str, pattern: str, keep: tuple[str, ...] = ("doc_id",), text: str = "text", cache: int = CACHE, piece: int = PIECE) -> DataFrame:
    """The columns `keep`, and ids: little-endian unsigned 32-bit integers as one binary."""
    return _ids_and_bytes(docs, path, pattern, keep, text, False, cache, piece)


def round_trip(docs: DataFrame, path: str, pattern: str, keep: tuple[str, ...] = ("doc_id",), text: str = "text", cache: int = CACHE, piece: int = PIECE) -> DataFrame:
    """encode, with `decoded`: the bytes that the ids stand for, decoded from the ids in the same pass."""
    return _ids_and_bytes(docs, path, pattern, keep, text, True, cache, piece)


def decode(encoded: DataFrame, path: str, pattern: str, ids: str = "ids") -> DataFrame:
    """encoded with a column `decoded`: the bytes of the ids."""
    schema = T.StructType([*encoded.schema.fields, T.StructField("decoded", T.BinaryType())])
    names = encoded.columns
    at = names.index(ids)

    def run(batches):
        for batch in batches:
            c = codec(path, pattern)
            size = max(1, int(batch.num_rows * (8 << 20) / max(1, batch.column(at).nbytes)))
            for i in range(0, batch.num_rows, size):
                part = batch.slice(i, size)
                out = [None if x is None else c.decode(np.frombuffer(x, "<u4").tolist()) for x in part.column(at).to_pylist()]
                yield pa.RecordBatch.from_arrays([*part.columns, pa.array(out, pa.binary())], names=[*names, "decoded"])

    return encoded.mapInArrow(tidy(run, ("bpe",)), schema)


def op6_bpe_round_trip(spark, sf_dir: str) -> DataFrame:
    from coldstore import _tokenizer_assets as P

    path, pattern = P.path("byte_bpe_50k.tiktoken"), P.PATTERN
    return round_trip(spark.read.parquet(f"{sf_dir}/documents.parquet"), path, pattern, cache=800_000, piece=8 << 20).select(
        "doc_id", (F.octet_length("ids") / 4).cast("long").alias("n_tokens"), F.sha2("ids", 256).alias("ids_sha256"), F.sha2("decoded", 256).alias("decoded_sha256"))
