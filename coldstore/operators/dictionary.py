"""Dictionary construction: uniform, random, independent, and adaptive over a pool of the last k bales.

The adaptive scheme takes one segment from each of D/s epochs of a bale, the one whose distinct grams have
the greatest estimated frequency in the bale; grams of segments already taken, and of the k-1
dictionaries before, count nothing. Scoring is parallel over epochs with frequencies as they stand at the start; as
counts only fall, a static score bounds the live one from above, so the merge task visits few candidates
per epoch, and rescores an epoch in full where the bound does not settle it. Its picks equal those of an
eager run. The driver loops over bales (the chain is serial by nature) with one job each.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from coldstore.operators.bales import cut_units
from coldstore.params import RdConfig
from coldstore.runtime import shuffle_width, small_batches, written

#: Grams of a bale that scoring uses: twice as many as its section can cover, within these bounds, as a bale's job
#: broadcasts them (16 bytes each). Beyond the upper bound later picks may have a score of 0: `unscored` counts them.
LEAST_GRAMS, MOST_GRAMS = 1 << 17, 1 << 23
CANDIDATES = 16
#: Bytes of a stretch of a bale, of which a reservoir samples t positions; slices of a bale's grams that are ranked first.
STRETCH, SLICES = 64 << 10, 64


def grams_kept(dict_bytes: int) -> int:
    return min(MOST_GRAMS, max(LEAST_GRAMS, 2 * dict_bytes))


def shrink_factor(dict_bytes: int, bale_bytes: int, shrink: str | int = "auto") -> int:
    """Epoch shrink by the dictionary's share of the bale: 16 up to 0.01 %, 8 up to 0.1 %, else 1."""
    if shrink != "auto":
        return int(shrink)
    part = dict_bytes / bale_bytes
    return 16 if part <= 1e-4 else 8 if part <= 1e-3 else 1


def epoch_bytes(bale_bytes: int, dict_bytes: int, segment: int, shrink: int = 1) -> int:
    return max(segment, bale_bytes * segment // dict_bytes // shrink)


def epochs(bales: DataFrame, unit: int, seed: int = 42) -> DataFrame:
    """All epochs of bales (bale_id, raw_bytes): number, start, length, and place in the seeded order."""
    n = F.ceil(F.col("raw_bytes") / unit).cast("long")
    rows = bales.withColumn("epoch", F.explode(F.sequence(F.lit(0).cast("long"), n - 1)))
    key = F.md5(F.concat_ws(":", F.lit(str(seed)), F.col("bale_id").cast("string"), F.col("epoch").cast("string")).cast("binary"))
    w = Window.partitionBy("bale_id").orderBy("ekey", "epoch")
    return rows.withColumn("ekey", key).select("bale_id", "epoch", (F.col("epoch") * unit).alias("start"), F.least(F.lit(unit), F.col("raw_bytes") - F.col("epoch") * unit).alias("length"), F.row_number().over(w).alias("place"))


def epoch_order(bales: DataFrame, unit: int, seed: int, picks: int | None = None) -> DataFrame:
    """Epochs in the seeded order; with picks, only those that are ever looked at (front-loading)."""
    out = epochs(bales, unit, seed)
    return out if picks is None else out.where(F.col("place") <= picks)


def uniform_dictionary(placed: DataFrame, bale_bytes: int, dict_bytes: int, segment: int) -> DataFrame:
    """Evenly spaced segments, one per epoch: dict_id, bytes. Only the sampled bytes travel."""
    unit = epoch_bytes(bale_bytes, dict_bytes, segment)
    cut = cut_units(placed, unit, segment, "epoch").where(F.col("epoch") < dict_bytes // segment)
    return cut.groupBy(F.col("bale_id").alias("dict_id")).agg(F.expr("listagg(payload) WITHIN GROUP (ORDER BY epoch)").alias("bytes"))


def random_dictionary(placed: DataFrame, bale_bytes: int, dict_bytes: int, segment: int, seed: int = 42) -> DataFrame:
    """Control: a segment at a seeded random place of each epoch."""
    unit = epoch_bytes(bale_bytes, dict_bytes, segment)
    cut = cut_units(placed, unit, None, "epoch").where(F.col("epoch") < dict_bytes // segment)
    at = F.pmod(F.xxhash64(F.lit(seed), "bale_id", "epoch"), F.greatest(F.lit(1).cast("long"), F.col("raw_len") - segment + 1)) + 1
    return cut.select("bale_id", "epoch", F.substring("payload", at.cast("int"), F.lit(segment)).alias("seg")).groupBy(F.col("bale_id").alias("dict_id")).agg(F.expr("listagg(seg) WITHIN GROUP (ORDER BY epoch)").alias("bytes"))


# --- grams ---------------------------------------------------------------------------------------------


def grams(units: DataFrame, m: int, payload: str = "payload", keep: tuple[str, ...] = ("bale_id",)) -> DataFrame:
    """Every m-gram of every unit with its position, as binary (for inspection and small inputs)."""
    n = F.octet_length(payload) - m + 1
    at = F.explode(F.when(n > 0, F.sequence(F.lit(1), n)))
    return units.select(*keep, payload, at.alias("pos")).select(*keep, F.col("pos").cast("long").alias("pos"), F.substring(F.col(payload), F.col("pos"), F.lit(m)).alias("g"))


def gram_freq_exact(grams_: DataFrame, keys: tuple[str, ...] = ("bale_id",)) -> DataFrame:
    return grams_.groupBy(*keys, "g").agg(F.count(F.lit(1)).alias("freq"))


def gram_freq_thinned(grams_: DataFrame, t: int, keys: tuple[str, ...] = ("bale_id",)) -> DataFrame:
    """One position in t, counts scaled by t."""
    return grams_.where(F.col("pos") % t == 0).groupBy(*keys, "g").agg((F.count(F.lit(1)) * t).alias("freq"))


def top_grams(freq: DataFrame, h: int) -> DataFrame:
    """The h most frequent grams: a top-k per partition, merged; no full sort."""
    return freq.orderBy(F.desc("freq"), "g").limit(h)


def zero_covered(freq: DataFrame, covered: DataFrame) -> DataFrame:
    """Frequencies with the grams of the pool's dictionaries gone."""
    return freq.join(covered.select("g").distinct(), "g", "left_anti")


def gram_overlap(a: DataFrame, b: DataFrame) -> DataFrame:
    """Distinct grams of two sections, those they share, and the Jaccard coefficient."""
    both = a.select("g").distinct().withColumn("in_a", F.lit(1)).join(b.select("g").distinct().withColumn("in_b", F.lit(1)), "g", "full")
    return both.agg(F.count("in_a").alias("grams_a"), F.count("in_b").alias("grams_b"), F.count_if(F.col("in_a").isNotNull() & F.col("in_b").isNotNull()).alias("shared"), F.count(F.lit(1)).alias("either")).withColumn("jaccard", F.col("shared") / F.col("either"))


def gram_codes(data: bytes, m: int) -> np.ndarray:
    """A 64-bit code of the m bytes at each position (exact up to 8 bytes, a hash beyond)."""
    n = len(data) - m + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    if m == 8:
        return np.ndarray((n,), ">u8", data, strides=(1,)).astype(np.uint64)
    raw = np.frombuffer(data, np.uint8).astype(np.uint64)
    code = np.zeros(n, np.uint64)
    for j in range(m):
        code = (code << np.uint64(8) | raw[j : j + n]) if m <= 8 else code * np.uint64(0x9E3779B97F4A7C15) + raw[j : j + n] + np.uint64(1)
    return code


def stretch_sample(seed: int, bale: int, stretch: int, t: int) -> np.ndarray:
    """t positions of a stretch of a bale, one in each of t equal parts: the same whoever asks."""
    part = STRETCH / t
    return (np.arange(t) * part + np.random.default_rng([seed, abs(bale), stretch]).random(t) * part).astype(np.int64)


def sampled_frequencies(pieces: DataFrame, config: RdConfig, top: int | None = None) -> DataFrame:
    """bale_id, code, freq: each bale's most frequent grams, estimated over all its bytes without moving them.

    exact: every position. one_in: a seeded 1/t of the positions. reservoir: t positions of each stretch of
    64 KiB of the bale, wherever records begin and end, so the sample does not depend on how bytes are dealt to
    records or tasks. Estimates are scaled by the sampling rate.
    """
    m, t, seed, kind = config.m, config.t, config.seed, config.sampler
    top = grams_kept(config.dict_bytes) if top is None else top

    def run(batches):
        arrow = pa.schema([("bale_id", pa.int64()), ("code", pa.int64()), ("freq", pa.float64())])
        held: dict[int, list] = {}
        drawn: dict[tuple[int, int], np.ndarray] = {}
        size = 0

        def sample(bale: int, stretch: int) -> np.ndarray:
            if (bale, stretch) not in drawn:
                if len(drawn) > 64:
                    drawn.clear()
                drawn[bale, stretch] = stretch_sample(seed, bale, stretch, t)
            return drawn[bale, stretch]

        def flush():
            for bale, parts in held.items():
                codes = np.concatenate([c for c, _ in parts])
                w = np.concatenate([np.full(len(c), x) for c, x in parts])
                u, back = np.unique(codes, return_inverse=True)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(u), bale, np.int64)), pa.array(u.view(np.int64)), pa.array(np.bincount(back, weights=w))], schema=arrow)
            held.clear()

        for batch in batches:
            for bale, rec, start, data in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                codes, weight = gram_codes(data, m), 1.0
                if kind == "reservoir" and t < STRETCH:
                    weight = STRETCH / t
                    for k in range(start // STRETCH, (start + len(codes) - 1) // STRETCH + 1):
                        at = sample(bale, k) + k * STRETCH - start
                        held.setdefault(bale, []).append((codes[at[(at >= 0) & (at < len(codes))]], weight))
                        size += len(held[bale][-1][0])
                else:
                    if kind == "one_in":
                        codes, weight = codes[np.random.default_rng([seed, abs(bale), abs(rec), start]).random(len(codes)) * t < 1], float(t)
                    held.setdefault(bale, []).append((codes, weight))
                    size += len(codes)
                if size > 1 << 20:
                    yield from flush()
                    size = 0
        yield from flush()

    summed = pieces.select("bale_id", "rec_id", "start", "piece").mapInArrow(run, "bale_id long, code long, freq double").groupBy("bale_id", "code").agg(F.sum("freq").alias("freq"))
    # a gram among a bale's first is among the first of its slice: slices are ranked apart, what is left together
    best = (F.desc("freq"), "code")
    part = F.pmod(F.xxhash64("code"), F.lit(SLICES))
    left = summed.withColumn("r", F.row_number().over(Window.partitionBy("bale_id", part).orderBy(*best))).where(F.col("r") <= top)
    return left.withColumn("r", F.row_number().over(Window.partitionBy("bale_id").orderBy(*best))).where(F.col("r") <= top).drop("r")


def pieces_of(placed: DataFrame) -> DataFrame:
    """The part of each record that lies in a bale, and where it starts there."""
    return placed.where("take > 0").select("bale_id", "rec_id", "start", F.substring("payload", (F.col("skip") + 1).cast("int"), F.col("take").cast("int")).alias("piece"))


# --- scoring and selection -------------------------------------------------------------------------------


def lookup(codes: np.ndarray, known: np.ndarray, freq: np.ndarray) -> np.ndarray:
    """Frequency of each code, 0 if unknown. `known` is sorted."""
    if not len(known):
        return np.zeros(len(codes))
    at = np.minimum(np.searchsorted(known, codes), len(known) - 1)
    return np.where(known[at] == codes, freq[at], 0.0)


def start_scores(codes: np.ndarray, f: np.ndarray, segment: int, m: int, multiplicity: bool = False) -> np.ndarray:
    """Score of the segment at each start: frequencies of its grams, each distinct gram once (or each time)."""
    width = segment - m + 1
    n = len(codes) - width + 1
    if n <= 0:
        return np.zeros(0)
    if multiplicity:
        acc = np.concatenate(([0.0], np.cumsum(f)))
        return acc[width:] - acc[:-width]
    order = np.argsort(codes, kind="stable")
    prev = np.full(len(codes), -1)
    same = codes[order][1:] == codes[order][:-1]
    prev[order[1:][same]] = order[:-1][same]
    pos = np.arange(len(codes))
    lo = np.maximum(np.maximum(prev + 1, pos - width + 1), 0)
    hi = np.minimum(pos, n - 1)
    ok = (lo <= hi) & (f != 0)
    step = np.zeros(n + 1)
    np.add.at(step, lo[ok], f[ok])
    np.add.at(step, hi[ok] + 1, -f[ok])
    return np.cumsum(step)[:-1]


def best_starts(scores: np.ndarray, step: int, keep: int) -> tuple[np.ndarray, float]:
    """The `keep` best starts in (score descending, start) order and the best score left out."""
    at = np.arange(0, len(scores), step)
    order = at[np.lexsort((at, -scores[at]))]
    return order[:keep], float(scores[order[keep]]) if len(order) > keep else -1.0


class Cover:
    """Live frequencies: a gram counts until a segment with it is taken."""

    def __init__(self, known: np.ndarray, freq: np.ndarray, covered: np.ndarray | None = None) -> None:
        self.known, self.freq = known, freq.copy()
        if covered is not None and len(covered):
            self.take(covered)

    def take(self, codes: np.ndarray) -> None:
        if len(self.known):
            at = np.minimum(np.searchsorted(self.known, codes), len(self.known) - 1)
            self.freq[at[self.known[at] == codes]] = 0.0

    def score(self, codes: np.ndarray, multiplicity: bool = False) -> float:
        return float(lookup(codes if multiplicity else np.unique(codes), self.known, self.freq).sum())


def pick(data: bytes, starts: np.ndarray, static: np.ndarray, tail: float, cover: Cover, c: RdConfig) -> tuple[int, float, bool]:
    """Start and live score of an epoch's best segment, and whether the epoch had to be rescored in full."""
    segment = min(c.segment_bytes, len(data))
    best, at = -1.0, 0
    for s, bound in zip(starts.tolist(), static.tolist(), strict=True):
        if best > bound:  # equality goes on: a tie at a lower start would win
            break
        live = cover.score(gram_codes(data[s : s + segment], c.m), c.multiplicity)
        if live > best or (live == best and s < at):
            best, at = live, s
    if best > tail or tail < 0:
        return at, best, False
    codes = gram_codes(data, c.m)
    scores = start_scores(codes, lookup(codes, cover.known, cover.freq), segment, c.m, c.multiplicity)
    if not len(scores):
        return 0, 0.0, True
    order, _ = best_starts(np.round(scores, 6), c.step, 1)
    return int(order[0]), float(scores[order[0]]), True


DICTIONARY = "dict_id long, bytes binary, segs array<struct<start:long,len:int,epoch:long,score:double>>, full_rescores int, unscored int"


def build_bales(chosen: DataFrame, tables: dict[int, tuple[np.ndarray, np.ndarray, list[bytes]]], c: RdConfig) -> DataFrame:
    """A dictionary row for each bale in tables (known grams, frequencies, pool), from chosen epochs (bale_id, epoch, start, place, payload).

    Bales of one call do not see each other, so they are built side by side, a task each.
    """
    spark = chosen.sparkSession
    held = spark.sparkContext.broadcast(tables)

    def cover_of(bale: int) -> Cover:
        known, freq, pool = held.value.get(bale, (np.zeros(0, np.uint64), np.zeros(0), []))
        return Cover(known, freq, np.concatenate([gram_codes(d, c.m) for d in pool]) if pool else None)

    def score(batches):
        arrow = pa.schema([("bale_id", pa.int64()), ("place", pa.int32()), ("epoch", pa.int64()), ("start", pa.int64()), ("payload", pa.binary()), ("starts", pa.binary()), ("static", pa.binary()), ("tail", pa.float64())])
        covers: dict[int, Cover] = {}
        for batch in batches:
            rows = []
            for bale, place, epoch, start, data in zip(*(x.to_pylist() for x in batch.columns), strict=True):
                if bale not in covers:
                    covers.clear()
                    covers[bale] = cover_of(bale)
                codes = gram_codes(data, c.m)
                live = lookup(codes, covers[bale].known, covers[bale].freq)
                scores = np.round(start_scores(codes, live, min(c.segment_bytes, len(data)), c.m, c.multiplicity), 6)
                starts, tail = best_starts(scores, c.step, CANDIDATES) if len(scores) else (np.zeros(1, np.int64), -1.0)
                rows.append({"bale_id": bale, "place": place, "epoch": epoch, "start": start, "payload": data, "starts": starts.astype(np.int64).tobytes(), "static": (scores[starts] if len(scores) else np.zeros(1)).tobytes(), "tail": tail})
            if rows:
                yield pa.RecordBatch.from_pylist(rows, arrow)

    kind = pa.list_(pa.struct([("start", pa.int64()), ("len", pa.int32()), ("epoch", pa.int64()), ("score", pa.float64())]))

    def merge(batches):
        now, cover, out, segs, full = None, None, [], [], 0

        def row():
            return pa.RecordBatch.from_arrays([pa.array([now], pa.int64()), pa.array([b"".join(out)], pa.binary()), pa.array([segs], kind), pa.array([full], pa.int32()), pa.array([sum(x["score"] <= 0 for x in segs)], pa.int32())], names=["dict_id", "bytes", "segs", "full_rescores", "unscored"])

        for batch in batches:
            for bale, _, epoch, start, data, starts, static, tail in zip(*(x.to_pylist() for x in batch.columns), strict=True):
                if bale != now:
                    if now is not None:
                        yield row()
                    now, cover, out, segs, full = bale, cover_of(bale), [], [], 0
                at, live, again = pick(data, np.frombuffer(starts, np.int64), np.frombuffer(static), tail, cover, c)
                seg = data[at : at + c.segment_bytes]
                out.append(seg)
                segs.append({"start": start + at, "len": len(seg), "epoch": epoch, "score": live})
                cover.take(gram_codes(seg, c.m))
                full += again
        if now is not None:
            yield row()

    scored = chosen.select("bale_id", "place", "epoch", "start", "payload").mapInArrow(score, "bale_id long, place int, epoch long, start long, payload binary, starts binary, static binary, tail double")
    # the merge is serial within a bale: its epochs stream through one task in order
    return scored.repartition(max(1, len(tables)), "bale_id").sortWithinPartitions("bale_id", "place").mapInArrow(merge, DICTIONARY)


def eager(epochs_in_order: list[bytes], known: np.ndarray, freq: np.ndarray, pool: list[bytes], c: RdConfig) -> list[bytes]:
    """Reference: every epoch scored in full with live frequencies."""
    cover = Cover(known, freq, np.concatenate([gram_codes(d, c.m) for d in pool]) if pool else None)
    out = []
    for data in epochs_in_order:
        segment = min(c.segment_bytes, len(data))
        codes = gram_codes(data, c.m)
        scores = np.round(start_scores(codes, lookup(codes, cover.known, cover.freq), segment, c.m, c.multiplicity), 6)
        at = int(best_starts(scores, c.step, 1)[0][0]) if len(scores) else 0
        out.append(data[at : at + segment])
        cover.take(gram_codes(out[-1], c.m))
    return out


#: Epochs are broadcast up to so many (16 bytes each), and joined by a shuffle beyond.
BROADCAST_EPOCHS = 1 << 21


def chosen_epochs(placed: DataFrame, only: DataFrame, unit: int) -> DataFrame:
    """Bytes of the epochs in `only` (bale_id, epoch, start, place): front-loading drops those of the others before the shuffle."""
    few = only.count() <= BROADCAST_EPOCHS
    hint = F.broadcast if few else (lambda df: df)
    return cut_units(placed, unit, None, "epoch", hint(only.select("bale_id", "epoch"))).join(hint(only), ["bale_id", "epoch"])


#: Bales that do not depend on each other and are built in one job, where a bale's epochs are scored by many tasks.
SIDE_BY_SIDE = 32
#: Chosen bytes of a bale up to which one task scores them; those of the bales that one job of a chain goes through.
TOGETHER, CHAIN_BYTES = 64 << 20, 256 << 20


def hashed(codes: np.ndarray, bits: int) -> np.ndarray:
    return (codes * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - bits)


def screen(known: np.ndarray) -> tuple[np.ndarray, int]:
    """Which hashes known grams have, and their bits: few other codes have one of them, so few are searched for."""
    bits = max(16, (16 * len(known)).bit_length())
    seen = np.zeros(1 << bits, bool)
    seen[hashed(known, bits)] = True
    return seen, bits


def prepared(data: bytes, known: np.ndarray, c: RdConfig, screened: tuple[np.ndarray, int] | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """What scoring an epoch needs besides live frequencies: for each position with a known gram its place in
    `known`, and the first and the last start whose segment counts it. screened: what screen(known) gave, if at hand."""
    codes = gram_codes(data, c.m)
    width = min(c.segment_bytes, len(data)) - c.m + 1
    n = len(codes) - width + 1
    if not len(codes) or not len(known):
        return (np.zeros(0, np.int32),) * 3
    seen, bits = screen(known) if screened is None else screened
    pos = np.flatnonzero(seen[hashed(codes, bits)])
    at = np.minimum(np.searchsorted(known, codes[pos]), len(known) - 1)
    same = known[at] == codes[pos]
    pos, at = pos[same], at[same]
    lo = np.maximum(pos - width + 1, 0)
    if not c.multiplicity:  # a gram counts at its first place in a segment
        order = np.sort(at << 32 | np.arange(len(at))) & 0xFFFFFFFF
        same = at[order][1:] == at[order][:-1]
        lo[order[1:][same]] = np.maximum(lo[order[1:][same]], pos[order[:-1][same]] + 1)
    hi = np.minimum(pos, n - 1)
    ok = lo <= hi
    return at[ok].astype(np.int32), lo[ok].astype(np.int32), hi[ok].astype(np.int32)


def best_segment(size: int, ready: tuple[np.ndarray, np.ndarray, np.ndarray], live: np.ndarray, c: RdConfig) -> tuple[int, float]:
    """Start and score of the best segment of an epoch of so many bytes, the least start of equals."""
    n = max(1, size - min(c.segment_bytes, size) + 1)
    at, lo, hi = ready
    f = live[at] if len(at) else np.zeros(0)
    step = np.bincount(lo, f, n + 1) - np.bincount(hi + 1, f, n + 1)
    scores = np.round(np.cumsum(step)[:-1], 6)[:: c.step]
    best = int(np.argmax(scores))
    return best * c.step, float(scores[best])


def packed_grams(freq: DataFrame) -> DataFrame:
    """bale_id, known, freq: a bale's grams, ascending, and their frequencies, in one row."""

    def pack(batches):
        arrow = pa.schema([("bale_id", pa.int64()), ("known", pa.binary()), ("freq", pa.binary())])
        for batch in batches:
            for i, bale in enumerate(batch.column(0).to_pylist()):
                known = np.array(batch.column(1)[i].values.to_numpy(), np.int64).view(np.uint64)
                f = np.array(batch.column(2)[i].values.to_numpy(), float)
                o = np.argsort(known)
                yield pa.RecordBatch.from_arrays([pa.array([bale], pa.int64()), pa.array([known[o].tobytes()]), pa.array([f[o].tobytes()])], schema=arrow)

    return freq.groupBy("bale_id").agg(F.collect_list(F.struct("code", "freq")).alias("g")).select("bale_id", "g.code", "g.freq").mapInArrow(pack, "bale_id long, known binary, freq binary")


def build_in_tasks(chosen: DataFrame, freq: DataFrame, c: RdConfig, pool: dict[int, bytes] | None = None) -> DataFrame:
    """A dictionary row for each bale with chosen epochs; its grams travel with its epochs, nothing through the driver.

    Without a pool bales stand alone, and a task scores and picks for all of its own. With one (sections by bale), tasks
    prepare the epochs of their bales and one task picks in bale order, in view of the k-1 sections before.
    """
    kind = pa.list_(pa.struct([("start", pa.int64()), ("len", pa.int32()), ("epoch", pa.int64()), ("score", pa.float64())]))
    fields = "bale_id long, place int, epoch long, start long, payload binary, known binary, freq binary"
    ready_fields = fields + ", at binary, lo binary, hi binary"
    binary = lambda *names: [(n, pa.binary()) for n in names]
    ready_arrow = pa.schema([("bale_id", pa.int64()), ("place", pa.int32()), ("epoch", pa.int64()), ("start", pa.int64()), *binary("payload", "known", "freq", "at", "lo", "hi")])

    def prepare(batches):
        now, known, seen = None, np.zeros(0, np.uint64), None
        for batch in batches:
            rows, held = [], 0
            for row in batch.to_pylist():
                if row["bale_id"] != now:
                    now, known, seen = row["bale_id"], np.zeros(0, np.uint64), None
                if row["place"] == 0:
                    known = np.frombuffer(row["known"], np.uint64)
                    seen = screen(known)
                else:
                    row |= dict(zip(("at", "lo", "hi"), (x.tobytes() for x in prepared(row["payload"], known, c, seen)), strict=True))
                rows.append(row)
                held += sum(len(x) for x in row.values() if isinstance(x, bytes))
                if held > 8 << 20:
                    yield pa.RecordBatch.from_pylist(rows, ready_arrow)
                    rows, held = [], 0
            if rows:
                yield pa.RecordBatch.from_pylist(rows, ready_arrow)

    def merge(batches):
        before = {n: np.unique(gram_codes(d, c.m)) for n, d in (pool or {}).items()}
        now, known, live, seen, out, segs = None, np.zeros(0, np.uint64), np.zeros(0), None, [], []

        def row():
            section = b"".join(out)
            if pool is not None:
                before[now] = np.unique(gram_codes(section, c.m))
                for n in [n for n in before if n <= now - c.k]:
                    del before[n]
            return pa.RecordBatch.from_arrays([pa.array([now], pa.int64()), pa.array([section], pa.binary()), pa.array([segs], kind), pa.array([len(segs)], pa.int32()), pa.array([sum(x["score"] <= 0 for x in segs)], pa.int32())], names=["dict_id", "bytes", "segs", "full_rescores", "unscored"])

        for batch in batches:
            for x in batch.to_pylist():
                if x["bale_id"] != now:
                    if out:
                        yield row()
                    now, known, live, seen, out, segs = x["bale_id"], np.zeros(0, np.uint64), np.zeros(0), None, [], []
                if x["place"] == 0:
                    cover = Cover(np.frombuffer(x["known"], np.uint64), np.frombuffer(x["freq"]))
                    for n in pool_ids(now, c.k)[:-1] if pool is not None else ():
                        if n in before:
                            cover.take(before[n])
                    known, live, seen = cover.known, cover.freq, screen(cover.known) if "at" not in x else None
                    continue
                data = x["payload"]
                ready = tuple(np.frombuffer(x[n], np.int32) for n in ("at", "lo", "hi")) if "at" in x else prepared(data, known, c, seen)
                at, score = best_segment(len(data), ready, live, c)
                seg = data[at : at + c.segment_bytes]
                out.append(seg)
                segs.append({"start": x["start"] + at, "len": len(seg), "epoch": x["epoch"], "score": score})
                if len(known):
                    cover.take(gram_codes(seg, c.m))
        if out:
            yield row()

    spark = chosen.sparkSession
    small_batches(spark, 256)
    grams_of = packed_grams(freq)
    none = F.lit(None).cast("binary")
    rows = chosen.select("bale_id", F.col("place").cast("int").alias("place"), "epoch", "start", "payload", none.alias("known"), none.alias("freq")).unionByName(
        grams_of.select("bale_id", F.lit(0).alias("place"), F.lit(None).cast("long").alias("epoch"), F.lit(None).cast("long").alias("start"), none.alias("payload"), "known", "freq"))
    # many small tasks: a bale's weight is known only by its bytes
    tasks = max(4 * spark.sparkContext.defaultParallelism, shuffle_width(spark))
    by_bale = rows.repartition(tasks, "bale_id").sortWithinPartitions("bale_id", "place")
    if pool is None:
        return by_bale.mapInArrow(merge, DICTIONARY)
    return by_bale.mapInArrow(prepare, ready_fields).repartition(1).sortWithinPartitions("bale_id", "place").mapInArrow(merge, DICTIONARY)


def build_chain(placed: DataFrame, bale_bytes: int, c: RdConfig, bales: list[int] | None = None, independent: bool = False, before: dict[int, bytes] | None = None, freq: DataFrame | None = None) -> dict[int, dict]:
    """Dictionaries of all bales in order, each built in view of the k-1 before it: bale -> bytes, segs, full_rescores, unscored.

    freq: frequencies from sampled_frequencies(), where several dictionaries are built of the same bales.

    independent=True builds each section without regard to the others (the naive pool); those, and single-bale
    dictionaries, are built side by side. `before` has sections of bales that came earlier (a continued chain).
    Bales of which more than TOGETHER bytes are looked at are scored by many tasks each, one job per bale of a chain.
    """
    shrink = shrink_factor(c.dict_bytes, bale_bytes, c.shrink)
    unit = epoch_bytes(bale_bytes, c.dict_bytes, c.segment_bytes, shrink)
    picks = max(1, c.dict_bytes // c.segment_bytes)
    sizes = placed.groupBy("bale_id").agg(F.sum("take").alias("raw_bytes"))
    order = epoch_order(sizes, unit, c.seed, picks)
    chosen = written(chosen_epochs(placed, written(order.select("bale_id", "epoch", "start", "place"), "epochs"), unit), "chosen")
    freq = written(sampled_frequencies(pieces_of(placed), c), "grams") if freq is None else freq
    ids = sorted(r[0] for r in sizes.select("bale_id").collect())
    ids = ids if bales is None else [b for b in ids if b <= max(bales)]
    sections = dict(before or {})
    alone = independent or c.k == 1
    small = unit * picks <= TOGETHER
    step = (max(1, len(ids)) if alone else max(1, CHAIN_BYTES // (unit * picks))) if small else SIDE_BY_SIDE if alone else 1
    out: dict[int, dict] = {}
    for i in range(0, len(ids), step):
        now = ids[i : i + step]
        within = F.col("bale_id").between(now[0], now[-1])
        if small:
            pool = None if alone else {n: sections[n] for n in range(now[0] - c.k + 1, now[0]) if n in sections}
            rows = build_in_tasks(chosen.where(within), freq.where(within), c, pool)
        else:
            grams_ = freq.where(within).toPandas()
            tables = {}
            for n in now:
                part = grams_[grams_["bale_id"] == n]
                known, f = part["code"].to_numpy().view(np.uint64), part["freq"].to_numpy()
                o = np.argsort(known)
                tables[n] = (known[o], f[o], [] if independent else [sections[b] for b in pool_ids(n, c.k)[:-1] if b in sections])
            rows = build_bales(chosen.where(within), tables, c)
        for r in rows.collect():
            out[r["dict_id"]] = {"bytes": bytes(r["bytes"]), "segs": r["segs"], "full_rescores": r["full_rescores"], "unscored": r["unscored"]}
            sections[r["dict_id"]] = out[r["dict_id"]]["bytes"]
        for n in now:
            out.setdefault(n, {"bytes": b"", "segs": [], "full_rescores": 0, "unscored": 0})
    return out


def whole_bales(placed: DataFrame, freq: DataFrame, bale_bytes: int) -> DataFrame:
    """bale_id, payload, known, freq: each bale of up to TOGETHER bytes in one row with its grams, for who works with all of it."""
    spark = placed.sparkSession
    if bale_bytes > TOGETHER:
        raise ValueError(f"bales of {bale_bytes} bytes do not travel in a row")
    small_batches(spark, max(1, min(256, (32 << 20) // bale_bytes)))
    tasks = max(4 * spark.sparkContext.defaultParallelism, shuffle_width(spark))
    return cut_units(placed, bale_bytes, tasks=tasks).select("bale_id", "payload").join(packed_grams(freq), "bale_id", "left")


def looked_at(bale: int, data: bytes, bale_bytes: int, c: RdConfig) -> list[bytes]:
    """The epochs of a whole bale that are ever looked at, in the seeded order: those of chosen_epochs()."""
    import hashlib

    unit = epoch_bytes(bale_bytes, c.dict_bytes, c.segment_bytes, shrink_factor(c.dict_bytes, bale_bytes, c.shrink))
    key = lambda e: (hashlib.md5(f"{c.seed}:{bale}:{e}".encode()).hexdigest(), e)
    order = sorted(range(-(-len(data) // unit)), key=key)[: max(1, c.dict_bytes // c.segment_bytes)]
    return [data[e * unit : (e + 1) * unit] for e in order]


def section_of(epochs_: list[bytes], ready: list[tuple], cover: Cover, c: RdConfig) -> bytes:
    """The best segments of epochs that prepared() made ready, each in view of what `cover` has and of those before."""
    out = []
    for data, r in zip(epochs_, ready, strict=True):
        at, _ = best_segment(len(data), r, cover.freq, c)
        out.append(data[at : at + c.segment_bytes])
        if len(cover.known):
            cover.take(gram_codes(out[-1], c.m))
    return b"".join(out)


def targeted_section(bale: int, data: bytes, known: np.ndarray, freq: np.ndarray, bale_bytes: int, c: RdConfig, screened=None) -> bytes:
    """What build_chain() gives for a bale that stands alone, from the whole bale and its grams."""
    own = looked_at(bale, data, bale_bytes, c)
    screened = screen(known) if screened is None else screened
    return section_of(own, [prepared(x, known, c, screened) for x in own], Cover(known, freq), c)


def uniform_section(data: bytes, bale_bytes: int, c: RdConfig) -> bytes:
    """What uniform_dictionary() gives for a bale, from the whole bale."""
    unit = epoch_bytes(bale_bytes, c.dict_bytes, c.segment_bytes)
    return b"".join(data[e * unit : e * unit + c.segment_bytes] for e in range(c.dict_bytes // c.segment_bytes))


def chain_step(whole: DataFrame, bale_bytes: int, c: RdConfig, pools: dict[int, dict[int, bytes]]) -> dict[int, dict[int, bytes]]:
    """Sections of the bales of `whole` in chains of several k: pools has the sections before them by k and bale.

    One task goes through the bales in order, as each waits for those before; the k share an epoch's preparation.
    """
    sections = whole.sparkSession.sparkContext.broadcast(pools)

    def run(batches):
        arrow = pa.schema([("k", pa.int64()), ("dict_id", pa.int64()), ("bytes", pa.binary())])
        before = {k: {n: gram_codes(d, c.m) for n, d in pool.items()} for k, pool in sections.value.items()}
        for batch in batches:
            for bale, data, known, freq in zip(*(batch.column(i) for i in range(4)), strict=True):
                bale, data = bale.as_py(), data.as_py()
                known, freq = np.frombuffer(known.as_py() or b"", np.uint64), np.frombuffer(freq.as_py() or b"")
                own, seen, rows = looked_at(bale, data, bale_bytes, c), screen(known), []
                ready = [prepared(x, known, c, seen) for x in own]
                for k, codes in before.items():
                    cover = Cover(known, freq)
                    for n in pool_ids(bale, k)[:-1]:
                        if n in codes:
                            cover.take(codes[n])
                    rows.append((k, bale, section_of(own, ready, cover, c)))
                    codes[bale] = gram_codes(rows[-1][2], c.m)
                    for n in [n for n in codes if n <= bale - k + 1]:
                        del codes[n]
                yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*rows, strict=True), arrow.types, strict=True)], schema=arrow)

    out: dict[int, dict[int, bytes]] = {k: {} for k in pools}
    for r in whole.select("bale_id", "payload", "known", "freq").coalesce(1).sortWithinPartitions("bale_id").mapInArrow(run, "k long, dict_id long, bytes binary").collect():
        out[r["k"]][r["dict_id"]] = bytes(r["bytes"])
    return out


def pool_ids(n: int, k: int) -> list[int]:
    """Bales whose sections make up bale n's dictionary; fewer at the start of a chain."""
    return list(range(max(0, n - k + 1), n + 1))


def compose(sections: dict[int, bytes], k: int) -> dict[int, bytes]:
    """Composite dictionary of each bale: its pool's sections in bale order."""
    return {n: b"".join(sections[b] for b in pool_ids(n, k) if b in sections) for n in sections}


def compose_frame(dictionaries: DataFrame, k: int) -> DataFrame:
    """The same on a table of dictionaries (dict_id dense), by an equi-join on the bales that use a section."""
    uses = dictionaries.withColumn("bale_id", F.explode(F.sequence(F.col("dict_id"), F.col("dict_id") + k - 1))).join(dictionaries.select(F.col("dict_id").alias("bale_id")), "bale_id", "left_semi")
    return uses.groupBy("bale_id").agg(F.expr("listagg(bytes) WITHIN GROUP (ORDER BY dict_id)").alias("bytes"), F.expr("array_sort(collect_list(dict_id))").alias("dict_ids"))
