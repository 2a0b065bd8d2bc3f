"""Vectorised word and hash kernels over Arrow string columns (numpy, whole texts)."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

from coldstore.runtime import process_cache

U64 = np.uint64
#: The bytes that separate words (space and 0x09-0x0D).
SEPARATORS = (0x09, 0x0A, 0x0B, 0x0C, 0x0D, 0x20)
WORD = r"[^\x20\x09-\x0D]+"


def tables() -> tuple[np.ndarray, np.ndarray]:
    """Byte tables: is a separator; A-Z to a-z."""
    sep = np.zeros(256, bool)
    sep[list(SEPARATORS)] = True
    lower = np.arange(256, dtype=np.uint8)
    lower[65:91] += 32
    return sep, lower


def mix(x: np.ndarray) -> np.ndarray:
    """Invertible finaliser on uint64 (two multiply-xorshift rounds)."""
    x = x ^ (x >> U64(32))
    x = x * U64(0xD6E8FEB86659FD93)
    x ^= x >> U64(32)
    x *= U64(0xD6E8FEB86659FD93)
    x ^= x >> U64(32)
    return x


def odd_constants(n: int, seed: int) -> np.ndarray:
    return np.random.default_rng(seed).integers(0, 2**63, n, dtype=np.uint64) * U64(2) + U64(1)


def powers(n: int, inverse: bool = False) -> np.ndarray:
    """1, P, P^2, ... modulo 2^64 (or of P's inverse); kept for the process, grown on demand."""
    key, cache = ("powers", inverse), process_cache()
    got = cache.get(key)
    if got is None or len(got) < n:
        p = 0x9E3779B97F4A7C15 | 1
        base = pow(p, -1, 2**64) if inverse else p
        got = np.full(max(n, 1 << 20), base, np.uint64)
        got[0] = 1
        np.multiply.accumulate(got, out=got)
        if len(got) <= 1 << 24:
            cache[key] = got
    return got[:n]


def buffers(col: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes of a string column and n+1 offsets into them; nulls count as empty."""
    if isinstance(col, pa.ChunkedArray):
        col = col.combine_chunks()
    if col.null_count:
        col = col.fill_null("")
    kind = np.int64 if pa.types.is_large_string(col.type) or pa.types.is_large_binary(col.type) else np.int32
    _, offs, data = col.buffers()
    if offs is None or len(col) == 0:
        return np.zeros(0, np.uint8), np.zeros(len(col) + 1, np.int64)
    offs = np.frombuffer(offs, kind)[col.offset : col.offset + len(col) + 1].astype(np.int64)
    data = np.frombuffer(data, np.uint8)[offs[0] : offs[-1]] if data is not None and offs[-1] > offs[0] else np.zeros(0, np.uint8)
    return data, offs - offs[0]


def pieces(batch: pa.RecordBatch, column: str, limit: int = 2 << 20) -> Iterator[pa.RecordBatch]:
    """Slices of a batch with about `limit` bytes of text each; one longer text makes a slice of its own."""
    _, offs = buffers(batch.column(column))
    start, n = 0, batch.num_rows
    while start < n:
        end = int(np.searchsorted(offs, offs[start] + limit, side="right")) - 1
        end = min(max(end, start + 1), n, start + 8192)
        yield batch.slice(start, end - start)
        start = end


def word_spans(data: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Start, end and text number of each word; words end with their text."""
    sep, _ = tables()
    word = ~sep[data]
    first, last = word.copy(), word.copy()
    first[1:] &= ~word[:-1]
    last[:-1] &= ~word[1:]
    starts, ends = offs[:-1], offs[1:]
    full = ends > starts
    first[starts[full]] = word[starts[full]]
    last[ends[full] - 1] = word[ends[full] - 1]
    s, e = np.flatnonzero(first), np.flatnonzero(last) + 1
    return s, e, np.searchsorted(offs, s, side="right") - 1


def word_hashes(data: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """A 64-bit hash of each span's bytes."""
    n = len(data)
    codes = odd_constants(256, 20240)
    acc = np.zeros(n + 1, np.uint64)
    np.cumsum(codes[data] * powers(n), out=acc[1:])
    return mix((acc[end] - acc[start]) * powers(n, True)[start])


def word_checks(data: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """Another 64-bit hash of each span, unlike word_hashes: mixed 8-byte chunks, added up."""
    if not len(start):
        return np.zeros(0, np.uint64)
    size = end - start
    n = np.maximum(1, -(-size // 8))
    part = spread(n)
    at = np.repeat(start, n) + part * 8
    left = np.clip(np.repeat(end, n) - at, 0, 8)
    room = np.zeros(len(data) + 8, np.uint8)
    room[: len(data)] = data
    chunk = np.lib.stride_tricks.sliding_window_view(room, 8)[at].view(np.uint64).ravel()
    chunk &= np.array([(1 << 8 * i) - 1 for i in range(9)], np.uint64)[left]
    mixed = mix(chunk ^ mix(part.astype(np.uint64) + U64(0x5851F42D4C957F2D)))
    return mix(np.add.reduceat(mixed, np.cumsum(n) - n) + size.astype(np.uint64))


def runs(doc: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """First index and length of each text's stretch in a sorted text-number column."""
    count = np.bincount(doc, minlength=n)
    return np.concatenate(([0], np.cumsum(count)[:-1])).astype(np.int64), count


def spread(counts: np.ndarray) -> np.ndarray:
    """0..c-1 for each c, one after another."""
    total = int(counts.sum())
    begin = np.cumsum(counts) - counts
    return np.arange(total) - np.repeat(begin, counts)


def packed(lists_flat: np.ndarray, counts: np.ndarray) -> pa.Array:
    """A binary column: row i holds the next counts[i] items of the flat array."""
    size = lists_flat.dtype.itemsize
    offs = np.zeros(len(counts) + 1, np.int64)
    np.cumsum(np.asarray(counts, np.int64) * size, out=offs[1:])
    flat = np.ascontiguousarray(lists_flat)
    if offs[-1] < 2**31:
        return pa.Array.from_buffers(pa.binary(), len(counts), [None, pa.py_buffer(offs.astype(np.int32)), pa.py_buffer(flat)])
    return pa.Array.from_buffers(pa.large_binary(), len(counts), [None, pa.py_buffer(offs), pa.py_buffer(flat)])


def segments(data: np.ndarray, offs: np.ndarray, whole: np.ndarray | None = None) -> tuple[pa.Array, np.ndarray]:
    """Texts cut where a pre-token surely begins: (segment strings as an Arrow dictionary array, segments per text).

    `whole` marks texts that stay in one segment.

    Cuts are made before a space that follows or precedes an ASCII non-space, between an ASCII letter or
    digit and other ASCII punctuation than the apostrophe, and around a single line feed between ASCII
    non-spaces. No match of a splitter whose matches are a run of letters, of digits or of other signs,
    with at most one space before it, or of white space, straddles such a place, and what such a
    splitter sees beyond it does not change its matches.
    """
    n = len(data)
    if n == 0:
        return pa.array([], pa.string()).dictionary_encode(), np.zeros(len(offs) - 1, np.int64)
    kind = np.zeros(256, np.uint8)
    kind[33:127] = 2
    kind[[*range(48, 58), *range(65, 91), *range(97, 123)]] = 1
    kind[39], kind[32], kind[10] = 3, 4, 5  # graph: 1 to 3
    k = kind[data]
    rule = np.zeros((6, 6), bool)
    rule[1, 2] = rule[2, 1] = True
    rule[1:4, 4:6] = True
    cut = np.zeros(n, bool)
    cut[1:] = rule.ravel()[k[:-1] * np.uint8(6) + k[1:]]
    graph = (k >= 1) & (k <= 3)
    cut[:-1] |= (k[:-1] == 4) & graph[1:]
    cut[2:] |= graph[:-2] & (k[1:-1] == 5) & graph[2:]
    if whole is not None and whole.any():
        cut &= ~np.repeat(whole, np.diff(offs))
    cut[offs[offs < n]] = True
    cuts = np.flatnonzero(cut)
    bounds = np.append(cuts, n).astype(np.int32)
    col = pa.Array.from_buffers(pa.string(), len(cuts), [None, pa.py_buffer(bounds), pa.py_buffer(np.ascontiguousarray(data))])
    doc = np.searchsorted(offs, cuts, side="right") - 1
    return col.dictionary_encode(), np.bincount(doc, minlength=len(offs) - 1)


def token_lists(col: pa.Array, encode_unique, whole: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """All ids of a string column and the count per text. encode_unique: list of segments to a list of packed 32-bit ids."""
    data, offs = buffers(col)
    coded, per_text = segments(data, offs, whole)
    if len(coded) == 0:
        return np.zeros(0, np.uint32), np.zeros(len(offs) - 1, np.int64)
    lists = encode_unique(coded.dictionary.to_pylist())
    lens = np.fromiter(map(len, lists), np.int64, len(lists)) // 4
    flat = np.frombuffer(b"".join(lists), "<u4")
    which = coded.indices.to_numpy()
    count = lens[which]
    shift = (np.cumsum(lens) - lens)[which] - (np.cumsum(count) - count)
    ids = flat[np.repeat(shift, count) + np.arange(int(count.sum()))]
    ends = np.concatenate(([0], np.cumsum(count)))[np.concatenate(([0], np.cumsum(per_text)))]
    return ids, np.diff(ends)
