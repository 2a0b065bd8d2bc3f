"""Searchable dictionaries and greedy longest-match parsing, vectorised with numpy.

All positions of a block are looked up together through keys of seven bytes: a binary search finds the
range of dictionary suffixes that share the next seven, round by round, and the bytes in common with
the neighbours decide where no suffix shares them all. Only matches beyond DEEP bytes are finished one at
a time, on the greedy chain.
"""

from __future__ import annotations

from bisect import bisect_left

import numpy as np

#: Symbols in a key: nine bits each, a byte's value plus one, and zero beyond the end.
SYMBOLS = 7
DEEP = 4 * SYMBOLS


def keys_of(symbols: np.ndarray) -> np.ndarray:
    """Integer of the symbols at each position that has so many, the first in the highest bits."""
    two = symbols[:-1] << np.uint64(9) | symbols[1:]
    four = two[:-2] << np.uint64(18) | two[2:]
    return four[:-3] << np.uint64(27) | two[4:-1] << np.uint64(9) | symbols[6:]


def keys_at(data: bytes) -> np.ndarray:
    """Key at each position; the end sorts before any byte."""
    n = len(data)
    raw = np.zeros(n + SYMBOLS - 1, np.uint64)
    raw[:n] = np.frombuffer(data, np.uint8)
    raw[:n] += np.uint64(1)
    return keys_of(raw)


def suffix_array(data: bytes) -> np.ndarray:
    """Positions of all suffixes in order, by prefix doubling from keys; a suffix is sorted again only while others share its rank."""
    n = len(data)
    if n == 0:
        return np.zeros(0, np.int64)
    rank, sa = np.zeros(n, np.int64), np.empty(n, np.int64)
    places, suffixes, values, h = np.arange(n), np.arange(n), keys_at(data), SYMBOLS
    while True:
        order = np.argsort(values)
        suffixes, values = suffixes[order], values[order]
        sa[places] = suffixes
        first = np.append(True, values[1:] != values[:-1])
        rank[suffixes] = places[np.maximum.accumulate(np.where(first, np.arange(len(first)), 0))]
        shared = ~(first & np.append(first[1:], True))
        places, suffixes = places[shared], suffixes[shared]
        if not len(places):
            return sa
        after = suffixes + h
        values = rank[suffixes] * (n + 1) + np.where(after < n, rank[np.minimum(after, n - 1)] + 1, 0)
        h *= 2


def leading_equal(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Symbols that two keys share from the left."""
    x = a ^ b
    out = np.zeros(len(x), np.int64)
    for i in range(1, SYMBOLS + 1):
        out += (x >> np.uint64(9 * (SYMBOLS - i))) == 0
    return out


def eights_at(data: bytes) -> np.ndarray:
    """The eight bytes at each position that has eight, as one number."""
    n = max(0, len(data) - 7)
    return np.ndarray((n,), "<u8", data, strides=(1,)).astype(np.uint64) if n else np.zeros(0, np.uint64)


class SuffixIndex:
    """A dictionary with its suffix array and keys."""

    def __init__(self, data: bytes, sa: np.ndarray | None = None) -> None:
        self.data = data
        self.sa = suffix_array(data) if sa is None else sa
        self.keys = np.append(keys_at(data), np.zeros(DEEP, np.uint64))
        self.sorted = self.keys[self.sa]
        self.seen: dict[int, np.ndarray] = {}

    def may_match(self, block: bytes, min_len: int) -> np.ndarray:
        """Positions of the block where a match of min_len (8 or more) can begin: the first and the last eight of its
        bytes, hashed together, are those of a place in the dictionary. Few others pass, and none is missed."""
        bits = max(16, (16 * len(self.data)).bit_length())
        first, last = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F)

        def hashed(data: bytes) -> np.ndarray:
            e = eights_at(data)
            n = max(0, len(data) - min_len + 1)
            return ((e[:n] * first ^ e[min_len - 8 :][:n] * last) * first) >> np.uint64(64 - bits)

        if min_len not in self.seen:
            self.seen[min_len] = np.zeros(1 << bits, bool)
            self.seen[min_len][hashed(self.data)] = True
        return np.flatnonzero(self.seen[min_len][hashed(block)])

    def _bound(self, lo: np.ndarray, hi: np.ndarray, key: np.ndarray, depth: int, right: bool) -> np.ndarray:
        """First place in [lo, hi) whose key at `depth` is not below (right: is above) the wanted one."""
        lo, hi = lo.copy(), hi.copy()
        n = len(self.keys)
        while True:
            act = np.flatnonzero(lo < hi)
            if not len(act):
                return lo
            mid = (lo[act] + hi[act]) // 2
            k = self.keys[np.minimum(self.sa[mid] + depth, n - 1)]
            below = k <= key[act] if right else k < key[act]
            lo[act] = np.where(below, mid + 1, lo[act])
            hi[act] = np.where(below, hi[act], mid)

    def matches(self, block: bytes, min_len: int = 1) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """For each position: match length (up to DEEP, and 0 for some shorter than min_len), source, and the suffix range that shares DEEP bytes."""
        return self.matches_of([block], min_len)[0]

    def tile_matches(self, block: bytes, size: int, min_len: int, found: tuple) -> list[tuple]:
        """What matches() gives for each tile of `size` bytes, from what it gave for the block: nothing beyond DEEP bytes is
        looked at, so only the last positions of a tile are looked up again, those of all tiles together."""
        ends = list(range(size, len(block), size))
        if not ends:
            return [found]
        own = tuple(x.copy() for x in found)
        begins = [max(e - size, e - DEEP + 1) for e in ends]
        for lo, hi, tail in zip(begins, ends, self.matches_of([block[lo:hi] for lo, hi in zip(begins, ends, strict=True)], min_len), strict=True):
            for x, y in zip(own, tail, strict=True):
                x[lo:hi] = y
        return [tuple(x[i : i + size] for x in own) for i in range(0, len(block), size)]

    def matches_of(self, blocks: list[bytes], min_len: int = 1) -> list[tuple]:
        """matches() of each block, looked up together: an end between two blocks sorts before any byte, as the end of each does."""
        d, sizes = len(self.data), np.array([len(x) for x in blocks], np.int64)
        ends = np.cumsum(sizes + DEEP) - DEEP
        joined = b"".join(x + bytes(DEEP) for x in blocks)
        n = len(joined)
        length, source = np.zeros(n, np.int64), np.zeros(n, np.int64)
        deep_lo, deep_hi = np.zeros(n, np.int64), np.zeros(n, np.int64)
        found = [tuple(x[e - m : e] for x in (length, source, deep_lo, deep_hi)) for e, m in zip(ends.tolist(), sizes.tolist(), strict=True)]
        if not d or not sizes.any():
            return found
        symbols = np.zeros(n + SYMBOLS - 1, np.uint64)
        symbols[:n] = np.frombuffer(joined, np.uint8)
        symbols[:n] += np.uint64(1)
        symbols[(ends[:, None] + np.arange(DEEP)).ravel()] = 0
        want = keys_of(symbols)
        stop = np.repeat(ends, sizes + DEEP)
        at = self.may_match(joined, min_len) if min_len >= 8 else np.arange(n)
        at = at[at + (min_len if min_len >= 8 else 1) <= stop[at]]
        lo, hi = np.zeros(len(at), np.int64), np.full(len(at), d, np.int64)
        for depth in range(0, DEEP, SYMBOLS):
            key = want[at + depth]
            if depth == 0:
                a = np.searchsorted(self.sorted, key, "left")
                b = a.copy()
                hit = np.flatnonzero(self.sorted[np.minimum(a, d - 1)] == key)
                b[hit] = np.searchsorted(self.sorted, key[hit], "right")
            else:
                a, b = self._bound(lo, hi, key, depth, False), self._bound(lo, hi, key, depth, True)
            exact = a < b
            miss = np.flatnonzero(~exact)
            if len(miss) and depth + SYMBOLS > min_len:  # else what they share is too short to count
                best, src = np.full(len(miss), -1, np.int64), np.zeros(len(miss), np.int64)
                for side, ok in ((a[miss] - 1, a[miss] > lo[miss]), (a[miss], a[miss] < hi[miss])):
                    s = self.sa[np.clip(side, 0, d - 1)]
                    same = np.where(ok, leading_equal(self.keys[np.minimum(s + depth, len(self.keys) - 1)], key[miss]), -1)
                    same = np.where(ok, np.minimum(same, np.minimum(d - s, stop[at[miss]] - at[miss]) - depth), -1)
                    better = same > best
                    best[better], src[better] = same[better], s[better]
                length[at[miss]] = np.maximum(depth + best, 0)
                source[at[miss]] = src
            at, lo, hi = at[exact], a[exact], b[exact]
            if not len(at):
                break
        # of suffixes equal so far the last is the longest
        s = self.sa[hi - 1] if len(at) else np.zeros(0, np.int64)
        length[at] = np.minimum(DEEP, np.minimum(d - s, stop[at] - at))
        source[at] = s
        deep_lo[at], deep_hi[at] = lo, hi
        return found

    def longest(self, block: bytes, pos: int, lo: int, hi: int) -> tuple[int, int]:
        """Longest match of block[pos:] among the suffixes of a range: it is next to where block[pos:] would sort."""
        data, rest = self.data, memoryview(block)[pos:]
        n, a, b = len(rest), lo, hi
        view = memoryview(data)

        def common(s: int, start: int) -> int:
            k, most = start, min(n, len(data) - s)
            step = 64
            while k < most:
                e = min(k + step, most)
                if view[s + k : s + e] == rest[k:e]:
                    k, step = e, step * 2
                elif step == 1 or e - k == 1:
                    break
                else:
                    step = max(1, (e - k) // 2)
            return k

        while a < b:
            mid = (a + b) // 2
            s = int(self.sa[mid])
            k = common(s, 0)
            # the dictionary's end sorts first
            if k < n and (s + k == len(data) or data[s + k] < rest[k]):
                a = mid + 1
            else:
                b = mid
        best, src = 0, 0
        for i in (a - 1, a):
            if lo <= i < hi:
                k = common(int(self.sa[i]), 0)
                if k > best:
                    best, src = k, int(self.sa[i])
        return best, src


def parse(block: bytes, index: SuffixIndex, min_len: int = 12, found: tuple | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray, bytes]:
    """Greedy parse: offsets and lengths of factors, literal runs (one before each factor and one at the end), literals.

    found: what index.matches() gave for a min_len no greater than this one.
    """
    n = len(block)
    length, source, lo, hi = index.matches(block, min_len) if found is None else found
    usable = np.flatnonzero(length >= min_len)
    lens, srcs, usable = length[usable].tolist(), source[usable].tolist(), usable.tolist()
    offs, sizes, lits, runs, pos, i = [], [], [], [], 0, 0
    while pos < n:
        i = bisect_left(usable, pos, i)
        if i == len(usable):
            break
        p = usable[i]
        size, src = lens[i], srcs[i]
        if size >= DEEP:
            size, src = index.longest(block, p, int(lo[p]), int(hi[p]))
        runs.append(p - pos)
        lits.append(block[pos:p])
        offs.append(src)
        sizes.append(size)
        pos = p + size
    runs.append(n - pos)
    lits.append(block[pos:])
    return np.array(offs, np.int64), np.array(sizes, np.int64), np.array(runs, np.int64), b"".join(lits)


def own_matches(block: bytes, min_len: int) -> tuple[np.ndarray, np.ndarray]:
    """For each position the longest match that begins earlier in the block (length, start), through the latest place with the same min_len bytes."""
    n = len(block)
    length, source = np.zeros(n, np.int64), np.zeros(n, np.int64)
    if n <= min_len:
        return length, source
    raw = np.frombuffer(block, np.uint8)
    code = np.zeros(n - min_len + 1, np.uint64)
    for j in range(min_len):
        code = code * np.uint64(0x9E3779B97F4A7C15) + raw[j : j + len(code)] + np.uint64(1)
    o = np.argsort(code, kind="stable")
    same = code[o][1:] == code[o][:-1]
    here, before = o[1:][same], o[:-1][same]
    # matches are compared with all pairs at once, a byte further in each round, and may overlap themselves
    at, size = np.arange(len(here)), np.zeros(len(here), np.int64)
    while len(at):
        inside = here[at] + size[at] < n
        at = at[inside]
        at = at[raw[here[at] + size[at]] == raw[before[at] + size[at]]]
        size[at] += 1
    ok = size >= min_len  # equal codes of other bytes fall out here
    length[here[ok]], source[here[ok]] = size[ok], before[ok]
    return length, source


def parse_both(block: bytes, index: SuffixIndex, min_len: int = 12) -> tuple[np.ndarray, np.ndarray, np.ndarray, bytes]:
    """The greedy parse with factors from the dictionary and from the part of the block already represented.

    Offsets below the dictionary's length mean the dictionary; beyond, they count back from the position. Ties go to the dictionary.
    """
    n, d = len(block), len(index.data)
    length, source, lo, hi = index.matches(block, min_len)
    own, start = own_matches(block, min_len)
    offs, sizes, lits, runs, pos = [], [], [], [], 0
    usable = np.flatnonzero((length >= min_len) | (own >= min_len)).tolist()
    nxt = np.searchsorted(usable, np.arange(n + 1)).tolist()
    while pos < n and nxt[pos] < len(usable):
        p = usable[nxt[pos]]
        size, src = int(length[p]), int(source[p])
        if size >= DEEP:
            size, src = index.longest(block, p, int(lo[p]), int(hi[p]))
        if own[p] > size:
            size, src = int(own[p]), d + p - int(start[p]) - 1
        runs.append(p - pos)
        lits.append(block[pos:p])
        offs.append(src)
        sizes.append(size)
        pos = p + size
    runs.append(n - pos)
    lits.append(block[pos:])
    return np.array(offs, np.int64), np.array(sizes, np.int64), np.array(runs, np.int64), b"".join(lits)


def expand_both(offs, sizes, runs, literals: bytes, dictionary: bytes) -> bytes:
    out, at, d = bytearray(), 0, len(dictionary)
    for o, s, r in zip(np.asarray(offs).tolist(), np.asarray(sizes).tolist(), np.asarray(runs)[:-1].tolist(), strict=True):
        out += literals[at : at + r]
        at += r
        if o < d:
            out += dictionary[o : o + s]
        else:  # a match may run into what it writes
            back = o - d + 1
            piece = bytes(out[-back:]) if back else b""
            out += (piece * (s // back + 1))[:s] if s > back else piece[:s]
    out += literals[at:]
    return bytes(out)


def expand(offs, sizes, runs, literals: bytes, dictionary: bytes) -> bytes:
    out, at = [], 0
    for o, s, r in zip(np.asarray(offs).tolist(), np.asarray(sizes).tolist(), np.asarray(runs)[:-1].tolist(), strict=True):
        out.append(literals[at : at + r])
        out.append(dictionary[o : o + s])
        at += r
    out.append(literals[at:])
    return b"".join(out)


def vbyte(values: np.ndarray) -> bytes:
    """Seven bits a byte, lowest first; the last byte of a number has its high bit set."""
    v = np.asarray(values, np.uint64)
    if not len(v):
        return b""
    n = np.ones(len(v), np.int64)
    for i in range(1, 10):
        n += v >= np.uint64(1) << np.uint64(7 * i) if i < 9 else v >> np.uint64(63) > 0
    begin = np.cumsum(n) - n
    out = np.zeros(int(n.sum()), np.uint8)
    for i in range(int(n.max())):
        has = n > i
        part = (v[has] >> np.uint64(7 * i)) & np.uint64(127)
        out[begin[has] + i] = part.astype(np.uint8) | np.where(n[has] == i + 1, 128, 0).astype(np.uint8)
    return out.tobytes()


def unvbyte(data: bytes) -> np.ndarray:
    raw = np.frombuffer(data, np.uint8)
    if not len(raw):
        return np.zeros(0, np.int64)
    end = np.flatnonzero(raw & 128)
    begin = np.append(0, end[:-1] + 1)
    owner = np.repeat(np.arange(len(end)), end - begin + 1)
    shift = (np.arange(len(raw)) - begin[owner]) * 7
    return np.add.reduceat((raw & 127).astype(np.int64) << shift, begin)
