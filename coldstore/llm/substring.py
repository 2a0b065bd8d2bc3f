"""Substring dedup: words covered by a window of consecutive words that also starts in an earlier document go.

Count-min prefilter. A window stands for its anchor, the least hash among its grams of GRAM words, so
equal windows have equal anchors, and the number of documents with an anchor bounds the number with
the window from above. Each task sketches the anchors of its documents (two rows of counters), and the
partition sketches are merged by ranges of cells, a range in a task: nothing is broadcast, and the sketch
grows with the input. Anchors are looked up in the task of their range; one that two documents of a batch
share is known to repeat, so a frequent one sends a row per batch. The anchors that may repeat are
broadcast, as half hashes, while they are few (a checked size); beyond that each document is sent its own,
by a join. The second pass reads the texts again and groups exactly, by 128 bits of two unrelated hashes of
whole windows, only windows of anchors that may repeat; the estimate never falls below the truth, so no
window is lost. Within a batch all but the least doc_id of a window are settled before the shuffle, and
the windows of anchors that the sketch finds frequent are dealt to several buckets by their hash.

Defined results: null and word-less texts have no words, nothing removed and an empty kept text; a null
doc_id neither removes nor loses anything; rows with equal doc_id do not remove each other's words;
windows are judged on the input; texts of any length are processed whole; an empty table gives an empty
result; extra columns are ignored, whatever their names.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from coldstore.llm.text import buffers, mix, packed, pieces, powers, word_checks, word_hashes, word_spans
from coldstore.runtime import shuffle_width, small_batches, tidy, written

WINDOW, GRAM = 50, 16
U64 = np.uint64
PIECE = 2 << 20
#: Cells of a range of the sketch at most, where the number of ranges may still grow; and text bytes for a cell.
RANGE, CELL_BYTES = 1 << 24, 14
#: Anchors that a task gathers before it sends their sketch on.
GATHER = 400_000
#: An anchor in more documents than this (or than its share of a million) has its windows dealt to several buckets.
FREQUENT = 64
#: Removal runs and anchors are broadcast up to so many bytes, and joined by a shuffle beyond.
BROADCAST_BYTES = 32 << 20


def rolling(wh: np.ndarray, width: int, seed: int) -> np.ndarray:
    """Hash of each run of `width` word hashes."""
    n = len(wh)
    if n < width:
        return np.zeros(0, np.uint64)
    acc = np.zeros(n + 1, np.uint64)
    np.cumsum(mix(wh ^ U64(seed)) * powers(n), out=acc[1:])
    return mix((acc[width:] - acc[:-width]) * powers(n - width + 1, True))


def least(g: np.ndarray, width: int) -> np.ndarray:
    """Minimum of each run of `width` values, by doubling."""
    span = 1
    while span * 2 <= width:
        g = np.minimum(g[:-span], g[span:])
        span *= 2
    rest = width - span
    return np.minimum(g[:-rest], g[rest:]) if rest else g


def anchors(col: pa.Array, window: int, gram: int):
    """Of a string column: document and anchor of every window, in order."""
    data, offs = buffers(col)
    s, e, doc = word_spans(data, offs)
    if len(s) < window:
        return np.zeros(0, np.int64), np.zeros(0, np.uint64)
    at = np.flatnonzero(doc[window - 1 :] == doc[: len(doc) - window + 1])
    return doc[at], least(rolling(word_hashes(data, s, e), gram, 0xA7), window - gram + 1)[at]


def windows(col: pa.Array, window: int, gram: int):
    """Of a string column: document, position in it, two hashes and the anchor of every window."""
    data, offs = buffers(col)
    s, e, doc = word_spans(data, offs)
    if len(s) < window:
        z = np.zeros(0, np.int64)
        return z, z, z.astype(np.uint64), z.astype(np.uint64), z.astype(np.uint64)
    n_words = np.bincount(doc, minlength=len(offs) - 1)
    wh = word_hashes(data, s, e)
    at = np.flatnonzero(doc[window - 1 :] == doc[: len(doc) - window + 1])
    first = np.cumsum(n_words) - n_words
    anchor = least(rolling(wh, gram, 0xA7), window - gram + 1)[at]
    return doc[at], at - first[doc[at]], rolling(wh, window, 0x51)[at], rolling(word_checks(data, s, e), window, 0x93)[at], anchor


class Shape:
    """Ranges of the sketch, and cells of each: about eight cells an anchor, whatever the input."""

    def __init__(self, n_bytes: int, width: int) -> None:
        cells = n_bytes // CELL_BYTES
        self.ranges = int(min(max(width, cells // RANGE), max(width, 1 << 16)))
        self.cells = 1 << 10
        while self.cells * self.ranges < cells:
            self.cells *= 2
        self.frequent = max(FREQUENT, n_bytes // (8 * CELL_BYTES) >> 20)

    def range_of(self, anchor: np.ndarray) -> np.ndarray:
        return (mix(anchor ^ U64(0x6A)) % U64(self.ranges)).astype(np.int64)

    def cells_of(self, anchor: np.ndarray) -> list[np.ndarray]:
        return [(mix(anchor ^ U64(salt)) & U64(self.cells - 1)).astype(np.int32) for salt in (0x1B, 0x2D)]


#: Kinds of rows that go to a range: counters of a partition sketch, questions, answers known beforehand, frequent anchors.
SKETCH, ASK, KNOWN, COMMON = 0, 1, 2, 3
ENTRY = "part long, kind int, a binary, b binary, c binary, d binary"
ENTRY_ARROW = pa.schema([("part", pa.int64()), ("kind", pa.int32()), *((x, pa.binary()) for x in "abcd")])
ANSWER = "doc_id long, row_key long, anchors binary, counts binary"
ANSWER_ARROW = pa.schema([("doc_id", pa.int64()), ("row_key", pa.int64()), ("anchors", pa.binary()), ("counts", pa.binary())])


def cut_at(sorted_values: np.ndarray):
    """Value, begin and end of each stretch of equal values."""
    at = np.append(np.flatnonzero(np.append(True, sorted_values[1:] != sorted_values[:-1])), len(sorted_values)) if len(sorted_values) else np.zeros(1, np.int64)
    return zip(sorted_values[at[:-1]].tolist(), at[:-1].tolist(), at[1:].tolist(), strict=True)


def distinct_pairs(doc: np.ndarray, anchor: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Each document's anchors once, by document and anchor."""
    new = np.ones(len(doc), bool)
    new[1:] = (doc[1:] != doc[:-1]) | (anchor[1:] != anchor[:-1])  # neighbours mostly share theirs
    doc, anchor = doc[new], anchor[new]
    o = np.lexsort((anchor, doc))
    doc, anchor = doc[o], anchor[o]
    new = np.ones(len(doc), bool)
    new[1:] = (doc[1:] != doc[:-1]) | (anchor[1:] != anchor[:-1])
    return doc[new], anchor[new]


def first_of_equal(ids: np.ndarray, keys: np.ndarray) -> np.ndarray:
    """Of rows that are wholly equal, the first speaks for all."""
    first = np.zeros(len(ids), bool)
    first[np.unique(np.stack((ids, keys)), axis=1, return_index=True)[1]] = True
    return first


def sketcher(shape: Shape, window: int, gram: int, by_document: bool):
    """Batches of (text, doc_id, row_key) to partition sketches and questions, which name their documents if answers go by document."""

    def refer(kind, part, anchor, doc, ids, keys):
        o = np.lexsort((doc, part))
        part, anchor, doc = part[o], anchor[o], doc[o]
        for p, lo, hi in cut_at(part):
            who, back = np.unique(doc[lo:hi], return_inverse=True)
            yield {"part": p, "kind": kind, "a": anchor[lo:hi].tobytes(), "b": back.astype(np.uint32).tobytes(), "c": ids[who].tobytes(), "d": keys[who].tobytes()}

    def send(held):
        doc, anchor, ids, keys = (np.concatenate(x) for x in held)
        o = np.argsort(anchor, kind="stable")
        doc, anchor = doc[o], anchor[o]
        head = np.append(True, anchor[1:] != anchor[:-1])
        start = np.flatnonzero(head)
        count = np.diff(np.append(start, len(anchor)))
        name = anchor[start]
        part = shape.range_of(name)
        rows = []
        o = np.argsort(part, kind="stable")
        cells = [c[o] for c in shape.cells_of(name)]
        for p, lo, hi in cut_at(part[o]):
            row = {"part": p, "kind": SKETCH}
            for (once, many), c in zip((("a", "b"), ("c", "d")), cells, strict=True):
                cell, back = np.unique(c[lo:hi], return_inverse=True)
                n = np.minimum(np.bincount(back, weights=count[o[lo:hi]]), 65535).astype(np.int32)
                row[once] = cell[n == 1].astype(np.int32).tobytes()
                row[many] = np.stack((cell[n > 1].astype(np.int32), n[n > 1]), 1).tobytes()
            rows.append(row)
        many = count > 1
        shared = np.repeat(many, count)
        own = np.repeat(part, count)
        if by_document:
            rows += refer(ASK, own[~shared], anchor[~shared], doc[~shared], ids, keys)
            # what two documents here share is known to repeat; its rows go by document, not by anchor
            rows += refer(KNOWN, (mix(keys[doc[shared]].astype(np.uint64)) % U64(shape.ranges)).astype(np.int64), anchor[shared], doc[shared], ids, keys)
        else:
            o = np.argsort(part[~many], kind="stable")
            single = name[~many][o]
            rows += [{"part": p, "kind": ASK, "a": single[lo:hi].tobytes()} for p, lo, hi in cut_at(part[~many][o])]
        o = np.argsort(part[many], kind="stable")
        common = name[many][o]
        rows += [{"part": p, "kind": COMMON, "a": common[lo:hi].tobytes()} for p, lo, hi in cut_at(part[many][o])]
        for i in range(0, len(rows), 4096):
            yield pa.RecordBatch.from_pylist(rows[i : i + 4096], ENTRY_ARROW)

    def run(batches):
        held, n, docs = ([], [], [], []), 0, 0
        for batch in batches:
            for part in pieces(batch, "text", PIECE):
                ids, keys = part.column(1), part.column(2).to_numpy(zero_copy_only=False)
                has = np.asarray(ids.is_valid())
                ids = ids.fill_null(0).to_numpy(zero_copy_only=False)
                has &= first_of_equal(ids, keys)
                doc, anchor = distinct_pairs(*anchors(part.column(0), window, gram))
                doc, anchor = doc[has[doc]], anchor[has[doc]]
                if not len(doc):
                    continue
                for x, y in zip(held, (doc + docs, anchor, ids, keys), strict=True):
                    x.append(y)
                n, docs = n + len(doc), docs + len(ids)
                if n > GATHER:
                    yield from send(held)
                    held, n, docs = ([], [], [], []), 0, 0
        if n:
            yield from send(held)

    return run


def range_keeper(shape: Shape, by_document: bool):
    """Rows sorted by (part, kind): merged counters of each range, and what they answer.

    Anchors without a document come with their estimated counts: the frequent ones if answers go by document,
    else all that may repeat.
    """

    def add(counter, once, many):
        cell = np.frombuffer(once, np.int32)
        counter[cell] = np.minimum(counter[cell], 65534) + 1
        cell, n = np.frombuffer(many, np.int32).reshape(-1, 2).T
        counter[cell] = np.minimum(counter[cell].astype(np.int64) + n, 65535)

    def told(anchor, back, ids, keys):
        o = np.argsort(back, kind="stable")
        anchor, back = anchor[o], back[o]
        count = np.bincount(back, minlength=len(ids))
        some = np.flatnonzero(count)
        return [pa.array(ids[some]), pa.array(keys[some]), packed(anchor, count[some]), pa.nulls(len(some), pa.binary())]

    def run(batches):
        now, counters, common = None, None, []

        def frequent():
            name = np.unique(np.concatenate(common)) if common else np.zeros(0, np.uint64)
            if not len(name):
                return
            n = np.minimum(*(c[i] for c, i in zip(counters, shape.cells_of(name), strict=True)))
            hot = n >= (shape.frequent if by_document else 2)
            if hot.any():
                yield pa.RecordBatch.from_arrays([pa.array([None], pa.int64()), pa.array([None], pa.int64()), pa.array([name[hot].tobytes()], pa.binary()), pa.array([n[hot].tobytes()], pa.binary())], schema=ANSWER_ARROW)

        for batch in batches:
            for part, kind, a, b, c, d in zip(*(x.to_pylist() for x in batch.columns), strict=True):
                if part != now:
                    yield from frequent()
                    now, common = part, []
                    counters = [np.zeros(shape.cells, np.uint16) for _ in (0, 1)]
                if kind == SKETCH:
                    add(counters[0], a, b)
                    add(counters[1], c, d)
                    continue
                anchor = np.frombuffer(a, np.uint64)
                if kind == COMMON or not by_document:
                    if kind == ASK:
                        anchor = anchor[np.minimum(*(c[i] for c, i in zip(counters, shape.cells_of(anchor), strict=True))) > 1]
                    common.append(anchor)
                    continue
                back, ids, keys = np.frombuffer(b, np.uint32).astype(np.int64), np.frombuffer(c, np.int64), np.frombuffer(d, np.int64)
                if kind == ASK:
                    may = np.minimum(*(c[i] for c, i in zip(counters, shape.cells_of(anchor), strict=True))) > 1
                    anchor, back = anchor[may], back[may]
                if len(anchor):
                    yield pa.RecordBatch.from_arrays(told(anchor, back, ids, keys), schema=ANSWER_ARROW)
        yield from frequent()

    return run


def answers(docs: DataFrame, shape: Shape, window: int, gram: int, by_document: bool) -> DataFrame:
    width = shuffle_width(docs.sparkSession)
    entries = docs.mapInArrow(tidy(sketcher(shape, window, gram, by_document), ("powers",)), ENTRY)
    dealt = entries.repartition(width, "part").sortWithinPartitions("part", "kind")
    return written(dealt.mapInArrow(tidy(range_keeper(shape, by_document)), ANSWER), "anchors")


def repeating_anchors(docs: DataFrame, shape: Shape, window: int, gram: int) -> tuple[DataFrame | np.ndarray, tuple[np.ndarray, np.ndarray]]:
    """Anchors that may repeat, and the frequent ones with the buckets each is dealt to.

    The first is the sorted lower halves of the anchors if they are at most BROADCAST_BYTES, else a table of
    doc_id, row_key, anchors. Frequent anchors are at most the anchors of all documents over the least count
    that makes one, about a million, so the driver may hold them.
    """
    told = answers(docs, shape, window, gram, False)
    few = 4 * (told.agg(F.sum(F.octet_length("anchors").cast("long"))).first()[0] or 0) // 8 <= BROADCAST_BYTES
    rows = told if few else answers(docs, shape, window, gram, True)
    halves, name, count = [np.zeros(0, np.uint32)], [np.zeros(0, np.uint64)], [np.zeros(0, np.int64)]
    for r in rows.where("counts IS NOT NULL").select("anchors", "counts").toLocalIterator():
        anchor, n = np.frombuffer(r["anchors"], np.uint64), np.frombuffer(r["counts"], np.uint16).astype(np.int64)
        hot = n >= shape.frequent
        name.append(anchor[hot]), count.append(n[hot])
        if few:
            halves.append(anchor.astype(np.uint32))
    name, count = np.concatenate(name), np.concatenate(count)
    o = np.argsort(name)
    spans = np.minimum(1024, -(-count[o] * 4 // shape.frequent)).astype(np.uint64)
    if few:
        return np.unique(np.concatenate(halves)), (name[o], spans)
    return rows.where("counts IS NULL").groupBy("doc_id", "row_key").agg(F.collect_set("anchors").alias("anchors")), (name[o], spans)


def with_side(rows: DataFrame, side: DataFrame, column: str, how: str) -> DataFrame:
    """rows joined to a written table of (doc_id, row_key, lists of bytes), which is broadcast if it is small."""
    size = side.agg(F.count("*").alias("n"), F.coalesce(F.sum(F.aggregate(column, F.lit(0).cast("long"), lambda a, x: a + F.octet_length(x) + 24)), F.lit(0)).alias("b")).first()
    return rows.join(F.broadcast(side) if size["b"] + 64 * size["n"] <= BROADCAST_BYTES else side, ["doc_id", "row_key"], how)


def removals(docs: DataFrame, window: int = WINDOW, gram: int = GRAM) -> DataFrame:
    """doc_id, row_key, runs: first positions of removed windows, as (first, count) pairs of 32-bit integers."""
    spark = docs.sparkSession
    small_batches(spark)
    n_bytes = docs.agg(F.coalesce(F.sum(F.octet_length("text").cast("long")), F.lit(0))).first()[0]
    shape = Shape(n_bytes, shuffle_width(spark))
    keyed = docs.select("text", "doc_id", F.xxhash64("text").alias("row_key"))
    found, frequent = repeating_anchors(keyed, shape, window, gram)
    few = isinstance(found, np.ndarray)
    held = spark.sparkContext.broadcast((*frequent, found if few else None))
    buckets = max(shuffle_width(spark), n_bytes // (16 << 20))
    fields = [("bucket", pa.int64()), ("doc_id", pa.int64()), ("row_key", pa.int64()), ("pos", pa.binary()), ("hash", pa.binary())]
    arrow, schema = pa.schema(fields), "bucket long, doc_id long, row_key long, pos binary, hash binary"

    def bucket_of(anchor, check):
        """By anchor, so that neighbouring windows mostly go together; frequent anchors by the window as well."""
        name, spans, _ = held.value
        if len(name):
            at = np.minimum(np.searchsorted(name, anchor), len(name) - 1)
            hot = name[at] == anchor
            anchor = anchor.copy()
            anchor[hot] += (check[hot] % spans[at[hot]]) * U64(0x9E3779B97F4A7C15)
        return (mix(anchor) % U64(buckets)).astype(np.int64)

    def candidates(batches):
        for batch in batches:
            for part in pieces(batch, "text", PIECE):
                ids, keys = part.column(1).to_numpy(zero_copy_only=False), part.column(2).to_numpy(zero_copy_only=False)
                doc, pos, full, check, anchor = windows(part.column(0), window, gram)
                if few:
                    known, asked = held.value[2], anchor.astype(np.uint32)
                else:  # an anchor that may repeat for one document here may do so for all
                    known, asked = np.unique(np.frombuffer(b"".join(x for row in part.column(3).to_pylist() for x in row), np.uint64)), anchor
                if not len(known) or not len(doc):
                    continue
                may = known[np.minimum(np.searchsorted(known, asked), len(known) - 1)] == asked
                may &= first_of_equal(ids, keys)[doc]
                doc, pos, full, check, anchor = doc[may], pos[may], full[may], check[may], anchor[may]
                if not len(doc):
                    continue
                settled = ids[doc] > least_owner(ids[doc], full, check)
                bucket = np.where(settled, (keys[doc].astype(np.uint64) % U64(buckets)).astype(np.int64), bucket_of(anchor, check))
                o = np.lexsort((pos, doc, settled, bucket))
                doc, pos, full, check, settled, bucket = doc[o], pos[o], full[o], check[o], settled[o], bucket[o]
                head = np.ones(len(o), bool)
                head[1:] = (bucket[1:] != bucket[:-1]) | (settled[1:] != settled[:-1]) | (doc[1:] != doc[:-1])
                at = np.append(np.flatnonzero(head), len(o))
                both = np.stack((full, check), 1)
                rows = [[], [], [], [], []]
                for a, b in zip(at[:-1].tolist(), at[1:].tolist(), strict=True):
                    d = doc[a]
                    for row, x in zip(rows, (int(bucket[a]), int(ids[d]), int(keys[d]), to_runs(pos[a:b]) if settled[a] else pos[a:b].astype(np.int32).tobytes(), None if settled[a] else both[a:b].tobytes()), strict=True):
                        row.append(x)
                yield pa.RecordBatch.from_arrays([pa.array(x, f[1]) for x, f in zip(rows, fields, strict=True)], schema=arrow)

    read = keyed.where("doc_id IS NOT NULL")
    if not few:
        read = with_side(read, written(found, "may-repeat"), "anchors", "inner").select("text", "doc_id", "row_key", "anchors")
    dealt = read.mapInArrow(tidy(candidates, ("powers",)), schema).repartition(shuffle_width(spark), "bucket").sortWithinPartitions("bucket")
    out_schema = pa.schema([("doc_id", pa.int64()), ("row_key", pa.int64()), ("runs", pa.binary())])

    def settle(rows):
        ids, keys, pos, both = (list(x) for x in zip(*rows, strict=True))
        count = np.array([len(p) // 4 for p in pos])
        pos, both = np.frombuffer(b"".join(pos), np.int32), np.frombuffer(b"".join(both), np.uint64).reshape(-1, 2)
        row = np.repeat(np.arange(len(ids)), count)
        who = np.array(ids, np.int64)[row]
        gone = who > least_owner(who, both[:, 0], both[:, 1])
        at = np.append(0, np.cumsum(count))
        for i in np.unique(row[gone]).tolist():
            cut = slice(at[i], at[i + 1])
            yield {"doc_id": ids[i], "row_key": keys[i], "runs": to_runs(pos[cut][gone[cut]])}

    def reduce(batches):
        held_rows, now = [], None
        for batch in batches:
            out = []
            for b, d, k, p, h in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if b != now:
                    if held_rows:
                        out += settle(held_rows)
                    held_rows, now = [], b
                if h is None:
                    out.append({"doc_id": d, "row_key": k, "runs": p})
                else:
                    held_rows.append((d, k, p, h))
            if out:
                yield pa.RecordBatch.from_pylist(out, out_schema)
        if held_rows and (out := list(settle(held_rows))):
            yield pa.RecordBatch.from_pylist(out, out_schema)

    settled = dealt.mapInArrow(tidy(reduce, ("powers",)), "doc_id long, row_key long, runs binary")
    return settled.groupBy("doc_id", "row_key").agg(F.collect_set("runs").alias("runs"))


def least_owner(who: np.ndarray, full: np.ndarray, check: np.ndarray) -> np.ndarray:
    """For each window the least document that has it."""
    o = np.lexsort((who, check, full))
    head = np.ones(len(o), bool)
    head[1:] = (full[o][1:] != full[o][:-1]) | (check[o][1:] != check[o][:-1])
    low = np.empty(len(o), np.int64)
    low[o] = who[o][np.flatnonzero(head)][np.cumsum(head) - 1]
    return low


def to_runs(pos: np.ndarray) -> bytes:
    """Sorted positions as (first, count) pairs."""
    pos = np.sort(pos)
    cut = np.flatnonzero(np.diff(pos) != 1) + 1
    first = pos[np.concatenate(([0], cut))]
    count = np.diff(np.concatenate(([0], cut, [len(pos)])))
    return np.stack((first, count), 1).astype(np.int32).tobytes()


def substring_dedup(docs: DataFrame, window: int = WINDOW, gram: int = GRAM) -> DataFrame:
    """doc_id, n_words, n_removed, removed (word ranges, end excluded), kept (words joined by one space)."""
    found = written(removals(docs, window, gram), "removals")
    rows = docs.select("doc_id", "text", F.xxhash64("text").alias("row_key"))
    joined = with_side(rows, found, "runs", "left").select("doc_id", "text", "runs")
    arrow = pa.schema([("doc_id", pa.int64()), ("n_words", pa.int64()), ("n_removed", pa.int64()), ("removed", pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32())]))), ("kept", pa.string())])

    def cut(batches):
        for batch in batches:
            for part in pieces(batch, "text", 8 << 20):
                out = []
                for d, text, runs in zip(*(c.to_pylist() for c in part.columns), strict=True):
                    words = (text or "").encode().split()
                    if not runs:
                        out.append((d, len(words), 0, [], b" ".join(words).decode()))
                        continue
                    runs = np.frombuffer(b"".join(runs), np.int32).reshape(-1, 2)
                    step = np.zeros(len(words) + 1, np.int64)
                    np.add.at(step, runs[:, 0], 1)
                    np.add.at(step, runs[:, 0] + runs[:, 1] + window - 1, -1)
                    gone = np.cumsum(step)[:-1] > 0
                    edge = np.flatnonzero(np.diff(np.concatenate(([0], gone.view(np.int8), [0]))))
                    kept = b" ".join([w for w, g in zip(words, gone.tolist(), strict=True) if not g]).decode()
                    out.append((d, len(words), int(gone.sum()), [{"start": int(a), "end": int(b)} for a, b in edge.reshape(-1, 2)], kept))
                yield pa.RecordBatch.from_arrays([pa.array(list(x), f.type) for x, f in zip(zip(*out, strict=True), arrow, strict=True)], schema=arrow)

    return joined.mapInArrow(tidy(cut, ("powers",)), "doc_id long, n_words long, n_removed long, removed array<struct<start:int,end:int>>, kept string")


def op8_substring_dedup(spark, sf_dir: str) -> DataFrame:
    """Every document without the windows that an earlier one has; see the module for nulls, ties and empty tables."""
    out = substring_dedup(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    return out.select("doc_id", "n_words", "n_removed", F.sha2(F.col("kept").cast("binary"), 256).alias("kept_sha256"))


OP8_SQL = """
WITH w AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+') AS w FROM documents),
win AS (SELECT doc_id, i, md5(array_to_string(w[i:i+49], ' ')) AS h FROM (SELECT doc_id, w, unnest(range(1, len(w) - 48)) AS i FROM w WHERE len(w) >= 50)),
low AS (SELECT h, min(doc_id) AS low FROM win GROUP BY 1),
gone AS (SELECT DISTINCT doc_id, unnest(range(i, i + 50)) AS k FROM win JOIN low USING (h) WHERE low < doc_id),
words AS (SELECT doc_id, unnest(w) AS x, generate_subscripts(w, 1) AS k FROM w),
kept AS (SELECT doc_id, string_agg(x, ' ' ORDER BY k) AS t FROM words ANTI JOIN gone USING (doc_id, k) GROUP BY 1),
g AS (SELECT doc_id, count(*) AS n FROM gone GROUP BY 1)
SELECT w.doc_id, CAST(len(w.w) AS BIGINT) AS n_words, CAST(coalesce(g.n, 0) AS BIGINT) AS n_removed, sha256(coalesce(kept.t, '')) AS kept_sha256
FROM w LEFT JOIN g ON g.doc_id = w.doc_id LEFT JOIN kept ON kept.doc_id = w.doc_id
"""
