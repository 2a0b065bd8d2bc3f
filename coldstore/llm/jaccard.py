"""N-gram Jaccard join by signature trees.

A document is the set of its shingles (five lower-cased words), as 64-bit hashes. Documents with equal
sets are one class. Classes that cannot have a partner are dropped first, by exact bounds that count and
never pair:

* two classes that reach the threshold share at least EXTRA * size shingles among the least
  (1 - threshold + EXTRA) * size hashes of each, so a class needs that many there that another class has too;
* of the rest, threshold * size of all its shingles must occur in another class that is left.

Classes that share one of the least (1 - threshold) * size hashes are chained by size; linked classes
always share one, so every link lies inside a connected component of the chains. Each component becomes
signature trees: leaves and nodes hold the OR of their members' shingle bitmaps and the range of their
sizes. Two trees are traversed together, level by level, and a pair of nodes is pruned when no pair
below it can overlap enough, by the bits they share or by size. Surviving leaf pairs are checked exactly.
Large components are cut by size class and hash into blocks, and a class's blocks into a few strips that meet
pairwise, each pair of strips in a task of its own; a task hands on link counts and a spanning forest, never its pairs.

Defined results: null texts and texts without words have empty sets and link with nothing; shorter texts
than a shingle are one shingle of all their words; rows with equal doc_id are documents of their own;
a null doc_id takes part in links and gets the component of its class (null if no member has a doc_id); texts are read whole; an empty table gives
an empty result; extra columns are ignored, whatever their names.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from coldstore.llm.components import components, forest, rooted
from coldstore.llm.embeddings import whole_tiles
from coldstore.llm.text import buffers, mix, odd_constants, packed, pieces, spread, tables, word_hashes, word_spans
from coldstore.runtime import discard, shuffle_width, small_batches, tidy, written

U64 = np.uint64
N, PERCENT = 5, 75
EXTRA = 0.10
PIECE = 2 << 20
#: Classes of a component that are one tree in one task, and classes of a block beyond.
BLOCK = 1024
LEAF, FAN = 16, 8
BROADCAST_BYTES = 32 << 20


def shingle_sets(col: pa.Array, n: int = N) -> tuple[np.ndarray, np.ndarray]:
    """Distinct shingle hashes of each text, ascending within the text, and how many each has."""
    data, offs = buffers(col)
    _, lower = tables()
    data = lower[data]
    s, e, doc = word_spans(data, offs)
    rows = len(offs) - 1
    n_words = np.bincount(doc, minlength=rows)
    if not len(s):
        return np.zeros(0, np.uint64), np.zeros(rows, np.int64)
    wh, mult = word_hashes(data, s, e), odd_constants(n, 77)
    first = np.cumsum(n_words) - n_words
    count = np.where(n_words >= n, n_words - n + 1, np.minimum(n_words, 1))
    at = np.repeat(first, count) + spread(count)
    length = np.repeat(np.minimum(n_words, n), count)
    h = length.astype(np.uint64) * U64(0x632BE59BD9B4E019)
    for j in range(n):
        more = length > j
        if more.all():
            h += wh[at + j] * mult[j]
        else:
            h[more] += wh[at[more] + j] * mult[j]
    h = mix(h)
    begin = np.cumsum(count) - count
    for a, b in zip(begin.tolist(), (begin + count).tolist(), strict=True):
        if b - a > 1:
            h[a:b].sort()
    owner = np.repeat(np.arange(rows), count)
    keep = np.ones(len(h), bool)
    keep[1:] = (h[1:] != h[:-1]) | (owner[1:] != owner[:-1])
    return h[keep], np.bincount(owner[keep], minlength=rows)


def set_names(h: np.ndarray, count: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Two 64-bit names of each set."""
    out = []
    for salt in (0x3C6EF372, 0x1F83D9AB):
        acc = np.concatenate((np.zeros(1, np.uint64), np.cumsum(mix(h ^ U64(salt)))))
        end = np.cumsum(count)
        out.append(mix(acc[end] - acc[end - count]).view(np.int64))
    return out[0], out[1]


def need(size: np.ndarray, percent: int = PERCENT) -> np.ndarray:
    """Least overlap with any partner: ceil(percent% of size)."""
    return -(-size * percent // 100)


def scatter(keys: np.ndarray, doc: np.ndarray, buckets: int):
    """Order by (bucket, doc) of the keys, the buckets in use, and where each begins."""
    b = ((keys >> U64(40)) % U64(buckets)).astype(np.int64)
    o = np.lexsort((doc, b)) if buckets > 65536 else np.argsort(b.astype(np.uint16), kind="stable")
    b = b[o]
    at = np.flatnonzero(np.append(True, b[1:] != b[:-1])) if len(b) else np.zeros(0, np.int64)
    return o, b[at], np.append(at, len(b))


#: Shingles that a task gathers before it sends them on: what repeats among them is counted where it is.
GATHER = 500_000
#: keys and who: shingles and the class (a place in names) that has each; shared: shingles that classes elsewhere have.
#: Rows without keys hand results on: who then has a number per name.
ENTRY = "bucket long, keys binary, who binary, names binary, sizes binary, shared binary"
ENTRY_ARROW = pa.schema([("bucket", pa.int64()), *((c, pa.binary()) for c in ("keys", "who", "names", "sizes", "shared"))])


def entries(keys, who, names, sizes, buckets, shared=None, kind=np.uint64):
    """Rows of packed (shingle, class) entries, one per bucket; names and sizes are those the row refers to.

    Counts travel with the low half of each hash: two shingles that agree in it only let more pass.
    """
    rows = {}
    o, used, at = scatter(keys, who, buckets)
    for b, lo, hi in zip(used.tolist(), at[:-1].tolist(), at[1:].tolist(), strict=True):
        own, back = np.unique(who[o[lo:hi]], return_inverse=True)
        rows[b] = {"bucket": b, "keys": keys[o[lo:hi]].astype(kind).tobytes(), "who": back.astype(np.uint16 if len(own) < 65536 else np.uint32).tobytes(), "names": names[own].tobytes(), "sizes": sizes[own].astype(np.int32).tobytes(), "shared": b""}
    if shared is not None and len(shared):
        o, used, at = scatter(shared, np.zeros(len(shared), np.int64), buckets)
        for b, lo, hi in zip(used.tolist(), at[:-1].tolist(), at[1:].tolist(), strict=True):
            rows.setdefault(b, {"bucket": b, "keys": b"", "who": b"", "names": b"", "sizes": b"", "shared": b""})["shared"] = shared[o[lo:hi]].astype(kind).tobytes()
    return pa.RecordBatch.from_pylist(list(rows.values()), ENTRY_ARROW)


def handed_on(bucket: int, names, sizes, numbers):
    """A row that goes through a bucket as it is."""
    return pa.RecordBatch.from_pylist([{"bucket": bucket, "keys": None, "who": numbers.astype(np.int64).tobytes(), "names": names.tobytes(), "sizes": sizes.astype(np.int32).tobytes(), "shared": None}], ENTRY_ARROW)


def bucket_rows(batches, kind=np.uint64):
    """Per bucket: shingle and class of its entries, names and sizes of classes, shingles shared elsewhere; and rows handed on.

    Rows come sorted by bucket. A shingle has at most one entry (two, for chains) per gathering of a task,
    however many documents hold it, so a bucket is bounded by the work of others, not by one frequent key.
    """
    held, now = [], None

    def out():
        keys, who, base, names, sizes, shared = [], [], 0, [], [], []
        for k, w, n, s, e in held:
            n = np.frombuffer(n, np.int64)
            keys.append(np.frombuffer(k, kind))
            who.append(np.frombuffer(w, np.uint16 if len(n) < 65536 else np.uint32).astype(np.int64) + base)
            names.append(n), sizes.append(np.frombuffer(s, np.int32)), shared.append(np.frombuffer(e, kind))
            base += len(n)
        names, sizes = np.concatenate(names), np.concatenate(sizes)
        uniq, first, back = np.unique(names, return_index=True, return_inverse=True)
        return np.concatenate(keys), back[np.concatenate(who)], uniq, sizes[first].astype(np.int64), np.unique(np.concatenate(shared))

    for batch in batches:
        for b, k, w, n, s, e in zip(*(c.to_pylist() for c in batch.columns), strict=True):
            if b != now and held:
                yield out()
                held = []
            now = b
            if k is None:
                yield None, np.frombuffer(w, np.int64), np.frombuffer(n, np.int64), np.frombuffer(s, np.int32), None
            else:
                held.append((k, w, n, s, e))
    if held:
        yield out()


COUNTS = "bucket long, names binary, sizes binary, shared binary"
COUNTS_ARROW = pa.schema([("bucket", pa.int64()), *((c, pa.binary()) for c in ("names", "sizes", "shared"))])


def summed(names, sizes, shared):
    """One entry per name, counts added."""
    names, first, back = np.unique(np.concatenate(names), return_index=True, return_inverse=True)
    return names, np.concatenate(sizes)[first], np.bincount(back, weights=np.concatenate(shared)).astype(np.int64)


def shared_counts(width: int):
    """Per class how many of a task's entries another class has too, packed in one row per bucket of classes."""

    def out(held):
        names, sizes, shared = summed(*held)
        b = (names.view(np.uint64) % U64(width)).astype(np.int64)
        o = np.argsort(b, kind="stable")
        at = np.append(np.flatnonzero(np.append(True, b[o][1:] != b[o][:-1])), len(o))
        rows = [{"bucket": int(b[o[i]]), "names": names[o[i:j]].tobytes(), "sizes": sizes[o[i:j]].astype(np.int32).tobytes(), "shared": shared[o[i:j]].astype(np.int32).tobytes()} for i, j in zip(at[:-1].tolist(), at[1:].tolist(), strict=True)]
        return pa.RecordBatch.from_pylist(rows, COUNTS_ARROW)

    def run(batches):
        held, size = ([], [], []), 0
        for keys, who, names, sizes, shared in bucket_rows(batches, np.uint32):
            if keys is None:
                n = who
            else:
                o = np.lexsort((who, keys))  # a class that several tasks sent counts once
                keys, who = keys[o], who[o]
                once = np.append(True, (keys[1:] != keys[:-1]) | (who[1:] != who[:-1])) if len(keys) else np.zeros(0, bool)
                keys, who = keys[once], who[once]
                many = np.zeros(len(keys), bool)
                many[1:] = keys[1:] == keys[:-1]
                many[:-1] |= many[1:]
                if len(shared):
                    many |= shared[np.minimum(np.searchsorted(shared, keys), len(shared) - 1)] == keys
                n = np.bincount(who[many], minlength=len(names))
            at = np.flatnonzero(n)
            for x, y in zip(held, (names[at], sizes[at], n[at]), strict=True):
                x.append(y)
            size += len(at)
            if size > 2_000_000:
                yield out(held)
                held, size = ([], [], []), 0
        if size:
            yield out(held)

    return run


def passing(enough):
    """Classes whose counts, added over all tasks, reach enough(size). Rows come sorted by bucket."""
    arrow = pa.schema([("name", pa.int64())])

    def out(held):
        names, sizes, shared = summed(*([np.frombuffer(x, kind) for x in col] for col, kind in zip(zip(*held, strict=True), (np.int64, np.int32, np.int32), strict=True)))
        return pa.RecordBatch.from_arrays([pa.array(names[shared >= enough(sizes.astype(np.int64))])], schema=arrow)

    def run(batches):
        held, now = [], None
        for batch in batches:
            for b, *rest in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if b != now and held:
                    yield out(held)
                    held = []
                now = b
                held.append(rest)
        if held:
            yield out(held)

    return run


def size_level(size: np.ndarray, percent: int) -> np.ndarray:
    """Sizes of one level may all link as far as sizes go."""
    return np.floor(np.log(size) / np.log(100.0 / percent) + 1e-9).astype(np.int64)


def chains(percent: int):
    """Edges between classes that share an entry, neighbours by size whose sizes allow a link."""

    def run(batches):
        arrow = pa.schema([("a", pa.int64()), ("b", pa.int64())])
        for keys, who, names, sizes, _ in bucket_rows(batches):
            if keys is None:  # edges found before
                yield pa.RecordBatch.from_arrays([pa.array(names), pa.array(who)], schema=arrow)
                continue
            o = np.lexsort((who, sizes[who], keys))
            keys, who = keys[o], who[o]
            a, b = who[:-1], who[1:]
            ok = (keys[1:] == keys[:-1]) & (a != b) & (100 * sizes[a] >= percent * sizes[b])
            node, root = rooted(a[ok], b[ok])
            yield pa.RecordBatch.from_arrays([pa.array(names[node]), pa.array(names[root])], schema=arrow)

    return run


class Gather:
    """Entries of a task's sets, sent on when there are many: what repeats among them is settled first.

    For counts, a shingle of two classes or more counts for each of them here and goes on as one shared
    shingle; for chains, classes of one shingle and size level are joined here and only the least and the
    greatest go on. A class that turns up in several gatherings may count a shingle more than once, which
    only lets more pass.
    """

    def __init__(self, buckets: int, percent: int | None = None) -> None:
        self.buckets, self.percent = buckets, percent
        self.keys, self.who, self.names, self.sizes, self.n, self.rows = [], [], [], [], 0, 0

    def add(self, keys: np.ndarray, row: np.ndarray, names: np.ndarray, sizes: np.ndarray):
        """Entries as (shingle, row number), and each row's class and size."""
        self.keys.append(keys), self.who.append(row + self.rows), self.names.append(names), self.sizes.append(sizes)
        self.n, self.rows = self.n + len(keys), self.rows + len(names)
        if self.n >= GATHER:
            yield from self.flush()

    def flush(self):
        if self.n:
            keys, who, names, sizes = (np.concatenate(x) for x in (self.keys, self.who, self.names, self.sizes))
            uniq, first, back = np.unique(names, return_index=True, return_inverse=True)
            speaks = first[back] == np.arange(len(names))  # equal sets speak once
            keep = speaks[who]
            yield from (self._count if self.percent is None else self._chain)(keys[keep], back[who[keep]], uniq, sizes[first])
        self.__init__(self.buckets, self.percent)

    def _count(self, keys, who, names, sizes):
        o = np.argsort(keys)
        keys, who = keys[o], who[o]
        many = np.zeros(len(keys), bool)
        many[1:] = keys[1:] == keys[:-1]
        many[:-1] |= many[1:]
        n = np.bincount(who[many], minlength=len(names))
        hit = np.flatnonzero(n)
        yield entries(keys[~many], who[~many], names, sizes, self.buckets, np.unique(keys[many]), np.uint32)
        if len(hit):
            yield handed_on(int(names[hit[0]]) % self.buckets, names[hit], sizes[hit], n[hit])

    def _chain(self, keys, who, names, sizes):
        level = size_level(sizes, self.percent)
        o = np.lexsort((who, sizes[who], keys))
        keys, who = keys[o], who[o]
        head = np.append(True, (keys[1:] != keys[:-1]) | (level[who][1:] != level[who][:-1]))
        start = np.flatnonzero(head)
        end = np.append(start[1:], len(keys)) - 1
        group = np.cumsum(head) - 1
        inner = ~head
        node, root = rooted(who[inner], who[start][group[inner]])
        ends = np.unique(np.concatenate((start, end)))
        yield entries(keys[ends], who[ends], names, sizes, self.buckets)
        if len(node):
            yield handed_on(int(names[node[0]]) % self.buckets, names[node], sizes[node], names[root])


def emitter(part_of, buckets: int, n: int):
    """Entries of the texts in batches of (text, ...): part_of gives how many of the least hashes each set shows."""

    def run(batches):
        gather = Gather(buckets)
        for batch in batches:
            for part in pieces(batch, "text", PIECE):
                h, count = shingle_sets(part.column(0), n)
                name, _ = set_names(h, count)
                show = np.minimum(part_of(count), count)
                at = np.repeat(np.cumsum(count) - count, show) + spread(show)
                if len(at):
                    yield from gather.add(h[at], np.repeat(np.arange(len(count)), show), name, count)
        yield from gather.flush()

    return run


def chosen(docs: DataFrame, keys: DataFrame) -> DataFrame:
    """Rows of docs whose text_key is in keys; broadcast only if the keys are few enough."""
    small = keys.count() * 16 <= BROADCAST_BYTES
    return docs.join(F.broadcast(keys) if small else keys, "text_key", "left_semi")


def jaccard_join(docs: DataFrame, n: int = N, percent: int = PERCENT, extra: float = EXTRA, block: int = BLOCK) -> DataFrame:
    """doc_id, text_key, n_shingles, n_links, component_id, family for every row of docs.

    text_key is the hash of the text; family names the component without regard to doc_ids (null for empty sets).
    """
    spark = docs.sparkSession
    small_batches(spark)
    width = shuffle_width(spark)
    src = docs.select("text", "doc_id", F.xxhash64("text").alias("text_key"))

    def describe(batches):
        arrow = pa.schema([("doc_id", pa.int64()), ("n_shingles", pa.int64()), ("name", pa.int64()), ("name2", pa.int64()), ("text_key", pa.int64())])
        for batch in batches:
            for part in pieces(batch, "text", PIECE):
                h, count = shingle_sets(part.column(0), n)
                a, b = set_names(h, count)
                yield pa.RecordBatch.from_arrays([part.column(1), pa.array(count), pa.array(a), pa.array(b), part.column(2)], schema=arrow)

    described = written(src.mapInArrow(tidy(describe, ("powers",)), "doc_id long, n_shingles long, name long, name2 long, text_key long"), "sets")
    classes = written(described.where("n_shingles > 0").groupBy("name", "name2").agg(F.min("doc_id").alias("rep"), F.count(F.lit(1)).alias("copies"), F.first("n_shingles").alias("size"), F.min("text_key").alias("text_key")), "classes")
    total = described.agg(F.coalesce(F.sum("n_shingles"), F.lit(0))).first()[0]

    def dealt(frame, part_of, entries_total):
        buckets = max(width, entries_total // 2_000_000)
        return frame.select("text").mapInArrow(tidy(emitter(part_of, buckets, n), ("powers",)), ENTRY).repartition(width, "bucket").sortWithinPartitions("bucket")

    slack = lambda s: np.maximum(1, np.floor(extra * s)).astype(np.int64)
    prefix = lambda s: s - need(s, percent) + 1
    # a pair shares need(s) of its shingles, so at least `slack` of them lie among the least prefix + slack - 1
    def filtered(entry_frame, enough):
        counts = entry_frame.mapInArrow(tidy(shared_counts(width)), COUNTS).repartition(width, "bucket").sortWithinPartitions("bucket")
        return counts.mapInArrow(tidy(passing(enough)), "name long")

    first = filtered(dealt(src, lambda s: prefix(s) + slack(s) - 1, int(total * (1 - percent / 100 + extra)) + 1), slack)
    left = written(classes.join(first, "name", "left_semi"), "left-1")
    texts = chosen(src, left.select("text_key"))
    rest = left.agg(F.coalesce(F.sum("size"), F.lit(0))).first()[0]
    second = filtered(dealt(texts, lambda s: s, rest), lambda s: need(s, percent))
    left = written(left.join(second, "name", "left_semi"), "left-2")
    texts = chosen(src, left.select("text_key"))

    def whole(batches):
        arrow = pa.schema([("name", pa.int64()), ("shingles", pa.binary())])
        for batch in batches:
            for part in pieces(batch, "text", PIECE):
                h, count = shingle_sets(part.column(0), n)
                yield pa.RecordBatch.from_arrays([pa.array(set_names(h, count)[0]), packed(h, count)], schema=arrow)

    sets = texts.select("text").mapInArrow(tidy(whole, ("powers",)), "name long, shingles binary").groupBy("name").agg(F.first("shingles").alias("shingles"))
    sets = written(left.join(sets, "name"), "left-sets")
    chained = written(sets.select("shingles", "name", F.col("size")).mapInArrow(tidy(prefix_entries(prefix, max(width, int(rest) // 500_000), percent)), ENTRY).repartition(width, "bucket").sortWithinPartitions("bucket").mapInArrow(tidy(chains(percent)), "a long, b long"), "chains")
    group = written(components(chained).select(F.col("node").alias("name"), F.col("component").alias("grp")), "groups")
    found = written(tiles_of(group, sets, percent, block, width), "links")
    for done in (sets, chained, group):
        discard(done)
    counts = found.groupBy("name").agg(F.sum("links").alias("links"))
    linked = components(found, "name", "root")
    reps = linked.join(left.select("name", "rep"), F.col("node") == F.col("name"))
    lowest = reps.groupBy("component").agg(F.min("rep").alias("component_id"))
    answer = reps.join(lowest, "component").select(F.col("node").alias("l_name"), "component_id", "component").join(counts, F.col("l_name") == counts["name"]).select("l_name", "component_id", "component", "links")
    per_class = written(classes.join(answer, F.col("name") == F.col("l_name"), "left").select(F.col("name").alias("c_name"), F.col("name2").alias("c_name2"), (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("n_links"), F.coalesce("component_id", "rep").alias("component_id"), F.coalesce("component", "name").alias("family")), "answer")
    out = described.where("n_shingles > 0").join(per_class, (F.col("name") == F.col("c_name")) & (F.col("name2") == F.col("c_name2"))).select("doc_id", "text_key", "n_shingles", "n_links", "component_id", "family")
    empty = described.where("n_shingles = 0").select("doc_id", "text_key", "n_shingles", F.lit(0).cast("long").alias("n_links"), F.col("doc_id").alias("component_id"), F.lit(None).cast("long").alias("family"))
    return out.unionByName(empty)


def one_of_each(docs: DataFrame, **options) -> DataFrame:
    """docs with one row of each group of near copies: the one of least doc_id (null last), then of least text hash.

    Rows that are linked with nothing stay, empty ones too. Of rows equal in doc_id and text one stays, the least by
    a hash of all its columns. Decisions are taken by row, so a row that shares the doc_id of a near copy is safe.
    """
    place = F.struct(F.col("doc_id").isNull().alias("z"), "doc_id", "text_key")
    rows = written(jaccard_join(docs, **options).where("n_links > 0").groupBy("family", "doc_id", "text_key").agg(F.count(F.lit(1)).alias("n")), "near-copies")
    first = rows.groupBy("family").agg(F.min(place).alias("first"))
    rows = written(rows.join(first, "family").select("doc_id", "text_key", "n", (place == F.col("first")).alias("stays")), "near-copies")
    size = rows.agg(F.count_if(~F.col("stays")).alias("gone"), F.count_if(F.col("stays") & (F.col("n") > 1)).alias("again")).first()
    # rows travel in one struct, so no column can clash
    packed_rows = docs.select(F.struct(*docs.columns).alias("row"), "doc_id", F.xxhash64("text").alias("text_key"))

    def within(frame, keys, how, count):
        k = keys.select(F.col("doc_id").alias("d"), F.col("text_key").alias("t"))
        return frame.join(F.broadcast(k) if count * 24 <= BROADCAST_BYTES else k, F.col("doc_id").eqNullSafe(F.col("d")) & (F.col("text_key") == F.col("t")), how)

    left = within(packed_rows, rows.where("NOT stays"), "left_anti", size["gone"])
    if not size["again"]:
        return left.select("row.*")
    again = rows.where("stays AND n > 1")
    many = within(left, again, "left_semi", size["again"]).groupBy("doc_id", "text_key").agg(F.min_by("row", F.xxhash64(F.to_json("row"))).alias("row"))
    return within(left, again, "left_anti", size["again"]).select("row.*").unionByName(many.select("row.*"))


def prefix_entries(prefix, buckets: int, percent: int):
    """Entries of the least hashes of sets in batches of (shingles, name)."""

    def run(batches):
        gather = Gather(buckets, percent)
        for batch in batches:
            sets = batch.column(0).to_pylist()
            count = np.array([len(x) // 8 for x in sets], np.int64)
            h = np.frombuffer(b"".join(sets), np.uint64)
            show = np.minimum(prefix(count), count)
            at = np.repeat(np.cumsum(count) - count, show) + spread(show)
            if len(at):
                yield from gather.add(h[at], np.repeat(np.arange(len(count)), show), batch.column(1).to_numpy(), count)
        yield from gather.flush()

    return run


#: Bytes of a block's packed sets in one row.
SHARD = 64 << 10
#: Strips of a size class: a block is sent once for each strip that its own meets, three times as many at most, however many
#: blocks there are. A strip has more bytes of sets than this only if one block has.
STRIPS, STRIP_BYTES = 4, 128 << 20


def packed_block(name: np.ndarray, copies: np.ndarray, sets: list[bytes]) -> bytes:
    """A block's classes and sets: each shingle once, and for each set the steps between places among them.

    Near copies share most of theirs, so a block takes far fewer bytes than its sets.
    """
    n = np.array([len(x) // 8 for x in sets], np.int64)
    uniq, at = np.unique(np.frombuffer(b"".join(sets), np.uint64), return_inverse=True)
    step = np.diff(at, prepend=0)
    first = np.cumsum(n) - n
    step[first] = at[first]
    planes = np.ascontiguousarray(step.astype("<u4").view(np.uint8).reshape(-1, 4).T)
    head = np.array([len(name), len(uniq), len(at)], np.int64)
    return b"".join(x.tobytes() for x in (head, name.astype(np.int64), copies.astype(np.int64), n, uniq)) + zlib.compress(planes.tobytes(), 1)


def unpacked_block(data: bytes) -> tuple[np.ndarray, np.ndarray, list[np.ndarray]]:
    """Names, copies and sets of a packed block."""
    rows, shingles, total = np.frombuffer(data, np.int64, 3).tolist()
    name, copies, n = np.frombuffer(data, np.int64, 3 * rows, 24).reshape(3, rows)
    uniq = np.frombuffer(data, np.uint64, shingles, 24 * (rows + 1))
    planes = np.frombuffer(zlib.decompress(data[24 * (rows + 1) + 8 * shingles :]), np.uint8).reshape(4, total)
    step = np.ascontiguousarray(planes.T).view("<u4").ravel().astype(np.int64)
    end = np.cumsum(n)
    at = np.cumsum(step)
    base = np.append(0, at[end[:-1] - 1]) if rows else np.zeros(0, np.int64)
    keys = uniq[at - np.repeat(base, n)]
    return name, copies, np.split(keys, end[:-1])


def block_packer(batches):
    """Packed blocks in pieces of SHARD bytes, from batches of (blk, name, copies, shingles) sorted by blk."""
    arrow = pa.schema([("blk", pa.int64()), ("piece", pa.int32()), ("data", pa.binary())])
    held, now = ([], [], []), None

    def out():
        data = packed_block(np.array(held[0]), np.array(held[1]), held[2])
        parts = [data[i : i + SHARD] for i in range(0, len(data), SHARD)]
        return pa.RecordBatch.from_arrays([pa.array([now] * len(parts), pa.int64()), pa.array(range(len(parts)), pa.int32()), pa.array(parts, pa.binary())], schema=arrow)

    for batch in batches:
        for blk, *row in zip(*(c.to_pylist() for c in batch.columns), strict=True):
            if blk != now and held[0]:
                yield out()
                held = ([], [], [])
            now = blk
            for x, y in zip(held, row, strict=True):
                x.append(y)
    if held[0]:
        yield out()


def tile_plan(plan: DataFrame, percent: int, block: int) -> DataFrame:
    """b, tile, two, left, alone: the tiles that each block of plan (grp, level, parts) goes to, and on which side of them."""
    strip_bytes = F.pow(F.lit(100.0 / percent), F.col("level") + 1) * F.lit(8.0 * block)
    wide = F.greatest(F.lit(1), F.least(F.ceil(F.col("parts") / STRIPS), F.floor(F.lit(float(STRIP_BYTES)) / strip_bytes))).cast("int")
    plan = plan.withColumn("wide", wide).withColumn("strips", F.ceil(F.col("parts") / F.col("wide")).cast("int"))
    above = plan.select(F.col("grp").alias("g2"), (F.col("level") - 1).alias("l2"), F.col("strips").alias("above"))
    below = plan.select(F.col("grp").alias("g3"), (F.col("level") + 1).alias("l3"), F.col("strips").alias("below"))
    near = plan.join(above, (F.col("grp") == F.col("g2")) & (F.col("level") == F.col("l2")) & (F.col("level") >= 0), "left").join(below, (F.col("grp") == F.col("g3")) & (F.col("level") == F.col("l3")) & (F.col("level") > 0), "left")
    blocks = near.select("grp", "level", "strips", "wide", "above", "below", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("part"))
    blocks = blocks.withColumns({"b": F.xxhash64("grp", "level", "part"), "strip": F.floor(F.col("part") / F.col("wide")).cast("int")})
    # a tile is a pair of strips (level, strip) <= (level, strip); sizes that may link differ by one level at most
    # where a level and the one above are a strip each, their tile compares the lower strip with itself too (alone)
    pair = lambda la, sa, lb, sb, alone: F.struct(la.alias("la"), sa.cast("int").alias("sa"), lb.alias("lb"), sb.cast("int").alias("sb"), alone.alias("alone"))
    lv, no = F.col("level"), F.lit(False)
    joined_up, joined_down = (F.col("strips") == 1) & (F.col("above") == 1), (F.col("strips") == 1) & (F.col("below") == 1)
    strips_of = lambda c: F.sequence(F.lit(0), F.col(c) - 1)
    same = F.when(~F.coalesce(joined_up, no), F.transform(strips_of("strips"), lambda o: pair(lv, F.least(F.col("strip"), o), lv, F.greatest(F.col("strip"), o), no)))
    up = F.when(F.col("above") > 0, F.transform(strips_of("above"), lambda o: pair(lv, F.col("strip"), lv + 1, o, joined_up)))
    down = F.when(F.col("below") > 0, F.transform(strips_of("below"), lambda o: pair(lv - 1, o, lv, F.col("strip"), joined_down)))
    kind = "array<struct<la:int,sa:int,lb:int,sb:int,alone:boolean>>"
    meets = F.concat(*(F.coalesce(x.cast(kind), F.array().cast(kind)) for x in (same, up, down)))
    return blocks.withColumn("m", F.explode(meets)).select("b", F.xxhash64("grp", "m").alias("tile"), ((F.col("m.la") != F.col("m.lb")) | (F.col("m.sa") != F.col("m.sb"))).alias("two"), ((F.col("level") == F.col("m.la")) & (F.col("strip") == F.col("m.sa"))).alias("left"), F.col("m.alone").alias("alone"))


def tiles_of(group: DataFrame, sets: DataFrame, percent: int, block: int, width: int) -> DataFrame:
    """Link counts and roots of every tile: small components whole, large ones as pairs of strips of blocks.

    Sets are shuffled to their block once; what goes to each of a block's tiles is the packed block.
    """
    level = F.floor(F.log(F.col("size").cast("double")) / F.log(F.lit(100.0 / percent)) + F.lit(1e-9)).cast("int")
    sized = sets.select("name", level.alias("level")).join(group, "name")
    per_level = sized.groupBy("grp", "level").count()
    per_group = per_level.groupBy("grp").agg(F.sum("count").alias("n"))
    plan = per_level.join(per_group, "grp").select("grp", F.when(F.col("n") <= block, F.lit(-1)).otherwise(F.col("level")).alias("level"), F.when(F.col("n") <= block, F.lit(1)).otherwise(F.ceil(F.col("count") / block)).cast("int").alias("parts")).distinct()
    # where a class goes is settled by names alone, before any set moves
    to = plan.select(F.col("grp").alias("g"), F.col("level").alias("lv"), "parts")
    whole, cut = to.where("lv = -1"), to.where("lv >= 0")
    joined = sized.join(whole, F.col("grp") == F.col("g")).unionByName(sized.join(cut, (F.col("grp") == F.col("g")) & (F.col("level") == F.col("lv"))))
    part = F.pmod(F.xxhash64("name"), F.col("parts")).cast("int")
    placed = joined.select("name", F.xxhash64("g", "lv", part).alias("blk"))
    packed_rows = sets.select("name", "copies", "shingles").join(placed, "name").select("blk", "name", "copies", "shingles").repartition(width, "blk").sortWithinPartitions("blk").mapInArrow(tidy(block_packer), "blk long, piece int, data binary")
    tiles = tile_plan(plan, percent, block)
    sent = packed_rows.join(tiles, F.col("blk") == F.col("b")).select("tile", "two", "left", "alone", "blk", "piece", "data")
    return sent.repartition(width, "tile").sortWithinPartitions("tile", "left", "blk", "piece").mapInArrow(tidy(tile_links(percent)), "name long, links long, root long")


#: Rows of link counts that a task sends on at once.
LINKS = 1 << 18


def tile_links(percent: int):
    arrow = pa.schema([("name", pa.int64()), ("links", pa.int64()), ("root", pa.int64())])

    def linked(low, high=None):
        """Names, link counts and roots of a pair of unpacked blocks, or of a block with itself."""
        name, copies, sets = low
        if high is None:
            x, y = tree_join(sets, None, percent)
        else:
            x, y = tree_join(sets, high[2], percent)
            y, name, copies = y + len(name), np.concatenate((name, high[0])), np.concatenate((copies, high[1]))
        n = np.bincount(x, weights=copies[y], minlength=len(name)) + np.bincount(y, weights=copies[x], minlength=len(name))
        hit = np.flatnonzero(n)
        return name[hit], n[hit].astype(np.int64), name[forest(x, y, len(name))[hit]]

    def pairs(left: list[bytes], right: list[bytes], two: bool, alone: bool):
        """Packed blocks of a tile's strips, pair by pair: few are unpacked at a time."""
        for i, data in enumerate(left):
            low = unpacked_block(data)
            if not two or alone:
                yield linked(low)
                for other in left[i + 1 :]:
                    yield linked(low, unpacked_block(other))
            for other in right if two else ():
                yield linked(low, unpacked_block(other))

    def run(batches):
        for table in whole_tiles(batches):
            tile = table.column(0).to_numpy()
            at = np.append(np.flatnonzero(np.append(True, tile[1:] != tile[:-1])), len(tile))
            out, held = [[], [], []], 0
            for a, b in zip(at[:-1].tolist(), at[1:].tolist(), strict=True):
                two, left, alone, blk = (table.column(i)[a:b].to_numpy() for i in range(1, 5))
                data = table.column(6)[a:b].to_pylist()
                sides = {True: {}, False: {}}
                for side, key, x in zip(left.tolist(), blk.tolist(), data, strict=True):
                    sides[side].setdefault(key, []).append(x)
                low, high = ([b"".join(x) for x in sides[side].values()] for side in (True, False))
                del data, sides
                for found in pairs(low, high, bool(two[0]), bool(alone[0])):
                    for x, y in zip(out, found, strict=True):
                        x.append(y)
                    held += len(found[0])
                    if held > LINKS:
                        yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)) for c in out], schema=arrow)
                        out, held = [[], [], []], 0
            if held:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)) for c in out], schema=arrow)

    return run


class SignatureTree:
    """Levels of nodes from leaves up; a node has its bitmap, its size range and the most shingles a member loses to bit clashes."""

    def __init__(self, sets: list[np.ndarray], bits: int, leaf: int = LEAF, fan: int = FAN) -> None:
        size = np.array([len(s) for s in sets], np.int64)
        low = np.array([s[0] for s in sets], np.uint64)
        self.order = np.lexsort((size, low))  # near copies tend to share the least hash, so leaves are alike
        self.sets = [sets[i] for i in self.order]
        size = size[self.order]
        maps = np.zeros((len(sets), bits // 8), np.uint8)
        row = np.repeat(np.arange(len(sets)), size)
        bit = (np.concatenate(self.sets) >> U64(20)) % U64(bits)
        np.bitwise_or.at(maps, (row, (bit >> U64(3)).astype(np.int64)), np.left_shift(np.uint8(1), (bit & U64(7)).astype(np.uint8)))
        maps = maps.view(np.uint64)
        clash = size - np.bitwise_count(maps).sum(1).astype(np.int64)
        self.levels = [(maps, size, size, clash)]
        step = leaf
        while len(self.levels[-1][1]) > 1:
            m, lo, hi, c = self.levels[-1]
            at = np.arange(0, len(lo), step)
            self.levels.append((np.bitwise_or.reduceat(m, at), np.minimum.reduceat(lo, at), np.maximum.reduceat(hi, at), np.maximum.reduceat(c, at)))
            step = fan
        self.leaf, self.fan = leaf, fan

    def children(self, level: int, node: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """For nodes of a level: the child of each, one after another, and how many each has."""
        step, n = (self.leaf if level == 1 else self.fan), len(self.levels[level - 1][1])
        count = np.minimum(step, n - node * step)
        return np.repeat(node * step, count) + spread(count), count


def may_link(a, x: np.ndarray, b, y: np.ndarray, percent: int) -> np.ndarray:
    """Which node pairs can hold a link: sizes near enough, and bits in common for the least overlap any link needs."""
    (ma, la, ha, ca), (mb, lb, hb, cb) = a, b
    ok = (100 * ha[x] >= percent * lb[y]) & (100 * hb[y] >= percent * la[x])
    keep = np.flatnonzero(ok)
    step = max(1, (8 << 20) // (ma.shape[1] * 8))
    for i in range(0, len(keep), step):
        k = keep[i : i + step]
        u, v = x[k], y[k]
        most = np.minimum(np.bitwise_count(ma[u] & mb[v]).sum(1).astype(np.int64) + np.minimum(ca[u], cb[v]), np.minimum(ha[u], hb[v]))
        # overlap o of sizes s, t links when (100 + percent) * o >= percent * (s + t)
        ok[k] = (100 + percent) * most >= percent * (la[u] + lb[v])
    return ok


def tree_join(left: list[np.ndarray], right: list[np.ndarray] | None, percent: int = PERCENT) -> tuple[np.ndarray, np.ndarray]:
    """Index pairs of linked sets: of left with right, or of left with itself (each pair once)."""
    if len(left) < 2 and right is None:
        z = np.zeros(0, np.int64)
        return z, z
    most = max(len(s) for s in (left + (right or [])))
    bits = 256
    while bits < min(4 * most, 1 << 15):
        bits *= 2
    a = SignatureTree(left, bits)
    b = a if right is None else SignatureTree(right, bits)
    i, j = len(a.levels) - 1, len(b.levels) - 1
    x = y = np.zeros(1, np.int64)
    while i or j:
        # go down the taller tree, or both if they are level
        go_a, go_b = i >= j and i > 0, j >= i and j > 0
        if go_a:
            child, n = a.children(i, x)
            x, y, i = child, np.repeat(y, n), i - 1
        if go_b:
            child, n = b.children(j, y)
            x, y, j = np.repeat(x, n), child, j - 1
        if right is None:
            half = x <= y
            x, y = x[half], y[half]
        ok = may_link(a.levels[i], x, b.levels[j], y, percent)
        x, y = x[ok], y[ok]
    if right is None:
        x, y = x[x < y], y[x < y]
    ok = overlaps(a.sets, b.sets, x, y, percent)
    return a.order[x[ok]], b.order[y[ok]]


def overlaps(left: list[np.ndarray], right: list[np.ndarray], x: np.ndarray, y: np.ndarray, percent: int) -> np.ndarray:
    """The exact test for index pairs."""
    ok = np.zeros(len(x), bool)
    if not len(x):
        return ok
    o = np.lexsort((y // 64, x // 64))
    key = (x // 64) * (1 << 32) + y // 64
    at = np.append(np.flatnonzero(np.append(True, key[o][1:] != key[o][:-1])), len(o))
    for s, e in zip(at[:-1].tolist(), at[1:].tolist(), strict=True):
        k = o[s:e]
        us, ui = np.unique(x[k], return_inverse=True)
        vs, vi = np.unique(y[k], return_inverse=True)
        if len(k) <= 4:
            for p in k.tolist():
                u, v = left[x[p]], right[y[p]]
                pos = np.searchsorted(u, v)
                pos[pos == len(u)] = 0
                n = int((u[pos] == v).sum())
                ok[p] = 100 * n >= percent * (len(u) + len(v) - n)
            continue
        su, sv = [left[i] for i in us], [right[i] for i in vs]
        lu, lv = np.array([len(t) for t in su]), np.array([len(t) for t in sv])
        names, back = np.unique(np.concatenate(su + sv), return_inverse=True)
        cu, cv = back[: lu.sum()], back[lu.sum() :]
        both = np.flatnonzero((np.bincount(cu, minlength=len(names)) > 0) & (np.bincount(cv, minlength=len(names)) > 0))
        slot = np.full(len(names), -1)
        slot[both] = np.arange(len(both))
        inter = np.zeros((len(us), len(vs)), np.float32)
        ru, rv = np.repeat(np.arange(len(us)), lu), np.repeat(np.arange(len(vs)), lv)
        for c in range(0, len(both), 8192):  # incidence matrices of the shared shingles, a stripe at a time
            w = min(8192, len(both) - c)
            mu, mv = np.zeros((len(us), w), np.float32), np.zeros((len(vs), w), np.float32)
            for m, r, code in ((mu, ru, cu), (mv, rv, cv)):
                q = slot[code] - c
                in_ = (q >= 0) & (q < w) & (slot[code] >= 0)
                m[r[in_], q[in_]] = 1
            inter += mu @ mv.T
        n = inter[ui, vi].astype(np.int64)
        ok[k] = 100 * n >= percent * (lu[ui] + lv[vi] - n)
    return ok


def op1_ngram_jaccard_join(spark, sf_dir: str) -> DataFrame:
    """Links and components of all documents; see the module for nulls, empty texts, repeated rows and empty tables."""
    return jaccard_join(spark.read.parquet(f"{sf_dir}/documents.parquet")).select("doc_id", "n_shingles", "n_links", "component_id")


OP1_SQL = """
WITH RECURSIVE w AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x20\\x09-\\x0D]+') AS w FROM documents),
s AS (SELECT DISTINCT doc_id, CASE WHEN len(w) < 5 THEN array_to_string(w, ' ') ELSE array_to_string(w[i:i+4], ' ') END AS g
  FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w) - 3, 2))) AS i FROM w WHERE len(w) > 0)),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY 1),
shared AS (SELECT g FROM s GROUP BY 1 HAVING count(*) > 1),
t AS (SELECT doc_id, hash(g) AS h, g FROM s SEMI JOIN shared USING (g)),
p AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS o FROM t a JOIN t b ON a.h = b.h AND a.g = b.g AND a.doc_id < b.doc_id GROUP BY 1, 2),
l AS (SELECT a, b FROM p JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * o >= 75 * (x.n + y.n - o)),
e AS (SELECT a, b FROM l UNION ALL SELECT b, a FROM l),
r(v, c) AS (SELECT DISTINCT a, a FROM e UNION SELECT e.b, r.c FROM r JOIN e ON e.a = r.v WHERE r.c < e.b),
k AS (SELECT v, min(c) AS c FROM r GROUP BY 1),
d AS (SELECT a, count(*) AS links FROM e GROUP BY 1)
SELECT w.doc_id, CAST(coalesce(n.n, 0) AS BIGINT) AS n_shingles, CAST(coalesce(d.links, 0) AS BIGINT) AS n_links, least(w.doc_id, coalesce(k.c, w.doc_id)) AS component_id
FROM w LEFT JOIN n ON n.doc_id = w.doc_id LEFT JOIN d ON d.a = w.doc_id LEFT JOIN k ON k.v = w.doc_id
"""
