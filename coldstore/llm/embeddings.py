"""Embedding near-dedup by Euclidean p-stable hashing, with exact cosine checks.

Vectors are brought to length one; in each of several tables, quantised random projections name a bucket.
Equal vectors (per label) are one class, so thousands of copies cost one row. Into its buckets a class
sends 64 bytes, the signs of random projections, not its vector: two classes of a bucket whose signs
differ too often to be near (beyond six standard deviations of what the threshold gives) have nothing to
do with each other, and the rest of a bucket hands on a forest. What the forests of all tables connect is
a group, and each vector is sent to its group once (large groups are cut into blocks that meet in pairs).
There cosines are computed exactly, so nothing below the threshold is linked, and a tile hands on only
link counts and a spanning forest, never its pairs.

The number of tables follows from the hash family: at the threshold distance one projection agrees with
probability p, `projections` of them with p**projections, and tables are added until a pair at the
threshold is missed by all with probability 1 - recall at most. Projections are so many that about CROWD
unrelated vectors share a bucket, as comparing signs is cheap. Buckets have no cap: a large one is worked
through in stretches against the members that stand for it, and members of a batch that all but agree are
joined before the shuffle.

Defined results: vectors that are null, empty, zero, or hold null or non-finite components link with
nothing, like those with a null label or null vec_id; vectors of different lengths are not compared;
long vectors are compared whole; rows of equal vec_id are rows of their own in counts; an empty table
gives an empty result; extra columns are ignored, whatever their names.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from coldstore.llm.components import components, forest, rooted
from coldstore.llm.text import mix, packed, spread
from coldstore.runtime import shuffle_width, tidy, written

THRESHOLD, WIDTH, RECALL, SEED = 0.93, 1.2, 0.985, 10
#: Unrelated vectors that a bucket is made for; sign bits of a sketch; members of a stretch.
CROWD, SIGNS, STRETCH = 64, 512, 1024
#: Classes of a block at most; groups of more than LONE are cut into blocks of so many, but into PARTS at most while blocks stay below SUB.
SUB, LONE, PARTS = 2048, 40, 24


def agreement(width: float, distance: float) -> float:
    """Chance that two points at a distance fall in one cell of a random projection quantised by width."""
    t = width / distance
    cdf = 0.5 * (1 + math.erf(-t / math.sqrt(2)))
    return 1 - 2 * cdf - 2 / (math.sqrt(2 * math.pi) * t) * (1 - math.exp(-t * t / 2))


def design(n: int, threshold: float = THRESHOLD, width: float = WIDTH, recall: float = RECALL) -> tuple[int, int]:
    """Projections per table and tables for about n vectors compared with each other."""
    near = agreement(width, math.sqrt(2 - 2 * threshold))
    far = agreement(width, math.sqrt(2))
    k = max(2, min(24, round(math.log(max(n / CROWD, 2)) / -math.log(far))))
    return k, max(1, math.ceil(math.log(1 - recall) / math.log(1 - near**k)))


def unit_rows(lists: pa.Array) -> np.ndarray:
    """Rows of a list column of one length, brought to length one."""
    m = lists.flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(len(lists), -1)
    return m / np.sqrt((m / np.abs(m).max(1, keepdims=True)) ** 2 @ np.ones((m.shape[1], 1))) / np.abs(m).max(1, keepdims=True)


def bucket_keys(m: np.ndarray, k: int, tables: int, width: float, seed: int) -> np.ndarray:
    """One 64-bit bucket name per row and table."""
    rng = np.random.default_rng([seed, m.shape[1], k, tables])
    a, b = rng.standard_normal((m.shape[1], k * tables)), rng.uniform(0, width, k * tables)
    cell = np.floor((m @ a + b) / width).astype(np.int64).view(np.uint64).reshape(len(m), tables, k)
    out = np.full((len(m), tables), np.uint64(m.shape[1]))
    for i in range(k):
        out = mix(out * np.uint64(0x9E3779B97F4A7C15) + cell[:, :, i])
    return out.view(np.int64)


def sign_bound(threshold: float) -> int:
    """Sign bits that near vectors differ in at most: six standard deviations above the mean at the threshold."""
    p = math.acos(threshold) / math.pi
    return min(SIGNS, math.ceil(SIGNS * p + 6 * math.sqrt(SIGNS * p * (1 - p))))


def sign_bits(unit: np.ndarray, seed: int) -> np.ndarray:
    """Signs of SIGNS random projections of each row, as 64-bit words."""
    rng = np.random.default_rng([seed, unit.shape[1], SIGNS])
    return np.packbits(unit @ rng.standard_normal((unit.shape[1], SIGNS)) > 0, axis=1).view(np.uint64)


def differing(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Bits in which each row of a differs from each row of b."""
    out = np.zeros((len(a), len(b)), np.int64)
    for i in range(a.shape[1]):
        out += np.bitwise_count(a[:, None, i] ^ b[None, :, i])
    return out


def alike(bits: np.ndarray, bound: int, slack: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """A forest (node and root) that joins rows whose bits differ in `bound` places at most.

    A row that stands for others is `slack` away from them, and is compared that much more loosely: more may be
    joined, never less. Up to STRETCH rows all pairs count; beyond, a row that differs little from one that
    already stands lets it stand for it.
    """
    if len(bits) <= STRETCH:
        x, y = np.nonzero(np.triu(differing(bits, bits) <= bound + slack[:, None] + slack[None, :], 1))
        return rooted(x, y)
    near, slack = bound // 4, slack.copy()
    stand, a, b = np.zeros(0, np.int64), [], []
    for lo in range(0, len(bits), STRETCH):
        own = np.arange(lo, min(lo + STRETCH, len(bits)))
        d = differing(bits[own], bits[own])
        x, y = np.nonzero(np.triu(d <= bound + slack[own][:, None] + slack[own][None, :], 1))
        edges, back = [(own[x], own[y])], np.zeros(len(own), bool)
        for at in range(0, len(stand), STRETCH):
            with_ = stand[at : at + STRETCH]
            d = differing(bits[own], bits[with_])
            x, y = np.nonzero(d <= bound + slack[own][:, None] + slack[with_][None, :])
            edges.append((own[x], with_[y]))
            best = d.argmin(1)
            new = ~back & (d[np.arange(len(own)), best] <= near)
            np.maximum.at(slack, with_[best[new]], d[np.arange(len(own)), best][new] + slack[own[new]])
            back |= new
        a_, b_ = rooted(*(np.concatenate(e) for e in zip(*edges, strict=True)))
        a.append(a_), b.append(b_)
        left = own[~back]
        first, to, far = leaders(bits[left], near)
        np.maximum.at(slack, left[to], far + slack[left])
        stand = np.concatenate((stand, left[first]))
    return rooted(np.concatenate(a), np.concatenate(b))


def leaders(bits: np.ndarray, near: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Rows that stand for those within `near` bits of them, the row that stands for each, and how far it is."""
    d = differing(bits, bits)
    first, to, far = [], np.arange(len(bits)), np.zeros(len(bits), np.int64)
    free = np.ones(len(bits), bool)
    while free.any():
        i = int(free.argmax())
        own = free & (d[i] <= near)
        to[own], far[own] = i, d[i][own]
        free &= ~own
        first.append(i)
    return np.array(first, np.int64), to, far


#: Rows with bits are members of a bucket (slack: bits to those they stand for); rows with `other` are edges.
SENT = "key long, rep long, other long, slack int, bits binary"
SENT_ARROW = pa.schema([("key", pa.int64()), ("rep", pa.int64()), ("other", pa.int64()), ("slack", pa.int32()), ("bits", pa.binary())])
EDGE_ARROW = pa.schema([("a", pa.int64()), ("b", pa.int64())])
#: Members of a bucket in one batch from which on those that all but agree are joined before the shuffle.
CROWDED = 64


def into_buckets(k: int, tables: int, width: float, seed: int, bound: int):
    """Classes (label, embedding, rep) to rows for their buckets, and edges found on the way."""

    def run(batches):
        for batch in batches:
            for i in range(0, batch.num_rows, 4096):
                part = batch.slice(i, 4096)
                lens = part.column(1).value_lengths().to_numpy()
                for d in np.unique(lens):
                    p = part.filter(pa.array(lens == d))
                    unit = unit_rows(p.column(1))
                    keys = bucket_keys(unit, k, tables, width, seed).view(np.uint64)
                    keys = mix(keys ^ mix(p.column(0).cast(pa.int64()).to_numpy().view(np.uint64))[:, None] ^ mix(np.arange(1, tables + 1, dtype=np.uint64))[None, :])
                    bits, rep = sign_bits(unit, seed), p.column(2).to_numpy()
                    stays, slack, a, b = np.ones(keys.shape, bool), np.zeros(keys.shape, np.int32), [], []
                    for t in range(tables):
                        o = np.argsort(keys[:, t])
                        at = np.append(np.flatnonzero(np.append(True, keys[o, t][1:] != keys[o, t][:-1])), len(o))
                        for g in np.flatnonzero(np.diff(at) >= CROWDED):
                            own = o[at[g] : at[g + 1]]
                            _, to, far = leaders(bits[own], bound // 4)
                            gone = to != np.arange(len(own))
                            stays[own[gone], t] = False
                            np.maximum.at(slack[:, t], own[to], far)
                            a.append(rep[own[gone]]), b.append(rep[own[to[gone]]])
                    row, t = np.nonzero(stays)
                    yield pa.RecordBatch.from_arrays([pa.array(keys[row, t].view(np.int64)), pa.array(rep[row]), pa.nulls(len(row), pa.int64()), pa.array(slack[row, t]), packed(bits[row].ravel(), np.full(len(row), bits.shape[1]))], schema=SENT_ARROW)
                    if a:
                        a, b = rooted(np.concatenate(a), np.concatenate(b))
                        yield pa.RecordBatch.from_arrays([pa.array(mix(a.view(np.uint64)).view(np.int64)), pa.array(a), pa.array(b), pa.nulls(len(a), pa.int32()), pa.nulls(len(a), pa.binary())], schema=SENT_ARROW)

    return run


def within_buckets(bound: int):
    """Rows sorted by key: a forest of the members of each bucket that may be near."""

    def run(batches):
        held, now = [], None

        def out():
            rep, slack, bits = (np.concatenate(x) for x in zip(*held, strict=True))
            if len(rep) < 2:
                return
            node, root = alike(bits, bound, slack)
            if len(node):
                yield pa.RecordBatch.from_arrays([pa.array(rep[node]), pa.array(rep[root])], schema=EDGE_ARROW)

        for batch in batches:
            key, rep, other = (batch.column(i).to_numpy(zero_copy_only=False) for i in range(3))
            edge = np.asarray(batch.column(2).is_valid())
            if edge.any():
                yield pa.RecordBatch.from_arrays([pa.array(rep[edge]), pa.array(other[edge].astype(np.int64))], schema=EDGE_ARROW)
            own = np.flatnonzero(~edge)
            if not len(own):
                continue
            bits = np.frombuffer(b"".join(batch.column(4).filter(pa.array(~edge)).to_pylist()), np.uint64).reshape(-1, SIGNS // 64)
            key, rep, slack = key[own], rep[own], batch.column(3).filter(pa.array(~edge)).to_numpy().astype(np.int64)
            at = np.append(np.flatnonzero(np.append(True, key[1:] != key[:-1])), len(key))
            for lo, hi in zip(at[:-1].tolist(), at[1:].tolist(), strict=True):
                if key[lo] != now and held:
                    yield from out()
                    held = []
                now = key[lo]
                held.append((rep[lo:hi], slack[lo:hi], bits[lo:hi]))
        if held:
            yield from out()

    return run


def near_duplicates(vectors: DataFrame, threshold: float = THRESHOLD, width: float = WIDTH, recall: float = RECALL, seed: int = SEED) -> DataFrame:
    """vec_id, n_links, component_id, kept for every row of vectors."""
    spark = vectors.sparkSession
    rows = vectors.select("vec_id", "embedding", "label")
    clean = F.col("vec_id").isNotNull() & F.col("label").isNotNull() & (F.size("embedding") > 0) & ~F.exists("embedding", lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf"))) & F.exists("embedding", lambda x: x != 0)
    good = rows.where(clean)
    classes = written(good.groupBy("label", "embedding").agg(F.min("vec_id").alias("rep"), F.count(F.lit(1)).alias("copies")), "classes")
    most = classes.groupBy("label").count().agg(F.max("count")).first()[0] or 0
    k, tables = design(most, threshold, width, recall)
    bound, wide = sign_bound(threshold), shuffle_width(spark)
    sent = classes.select("label", "embedding", "rep").mapInArrow(tidy(into_buckets(k, tables, width, seed, bound)), SENT)
    edges = sent.repartition(wide, "key").sortWithinPartitions("key").mapInArrow(tidy(within_buckets(bound)), "a long, b long")
    group = written(components(edges).select(F.col("node").alias("rep"), F.col("component").alias("grp")), "groups")
    # blocks of large groups meet pairwise; a tile is (group, i, j) with i <= j
    size = F.count(F.lit(1))
    blocks = group.groupBy("grp").agg(F.greatest(F.ceil(size / SUB), F.least(F.ceil(size / LONE), F.lit(PARTS))).cast("int").alias("blocks"))
    member = classes.select("rep", "copies", "embedding").join(group.join(blocks, "grp"), "rep").withColumn("own", F.pmod(F.xxhash64("rep"), F.col("blocks")).cast("int"))
    tiles = member.select("grp", "rep", "copies", "embedding", "own", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("other"))
    tiles = tiles.select(F.xxhash64("grp", F.least("own", "other"), F.greatest("own", "other")).alias("tile"), (F.col("own") == F.col("other")).alias("at_home"), "own", "rep", "copies", "embedding")
    tiles = tiles.repartition(wide, "tile").sortWithinPartitions("tile")
    found = pa.schema([("rep", pa.int64()), ("links", pa.int64()), ("root", pa.int64())])

    def compare(batches):
        for ids, links, root in map(lambda x: link_tiles(x, threshold), whole_tiles(batches)):
            if len(ids):
                yield pa.RecordBatch.from_arrays([pa.array(ids), pa.array(links), pa.array(root)], schema=found)

    pairs = written(tiles.mapInArrow(tidy(compare), "rep long, links long, root long"), "links")
    counts = pairs.groupBy(F.col("rep").alias("node")).agg(F.sum("links").alias("links"))
    comp = components(pairs, "rep", "root")
    per_class = written(classes.select("label", "embedding", "rep", "copies").join(counts, F.col("rep") == F.col("node"), "left").drop("node").join(comp, F.col("rep") == F.col("node"), "left").select(
        F.col("label").alias("l"), F.col("embedding").alias("e"), (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("n_links"), F.coalesce("component", "rep").alias("component_id")), "classes-linked")
    linked = good.join(per_class, (F.col("label") == F.col("l")) & (F.col("embedding") == F.col("e"))).select("vec_id", "n_links", "component_id")
    alone = rows.where(~F.coalesce(clean, F.lit(False))).select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"))
    return linked.unionByName(alone).withColumn("kept", F.coalesce(F.col("vec_id") == F.col("component_id"), F.lit(True)))


def whole_tiles(batches, rows: int = 8192):
    """Tables of complete tiles, from batches sorted by tile."""
    held = []
    for batch in batches:
        tile = batch.column(0).to_numpy()
        if not len(tile):
            continue
        last = int(np.searchsorted(tile, tile[-1]))
        if last == 0 and held and held[-1].column(0)[-1].as_py() == tile[0]:
            held.append(batch)
            continue
        held.append(batch.slice(0, last))
        if sum(b.num_rows for b in held):
            yield pa.Table.from_batches(held).combine_chunks()
        held = [batch.slice(last)]
    if held:
        yield pa.Table.from_batches(held).combine_chunks()


def link_tiles(table: pa.Table, threshold: float):
    """Class, links in its tile and a root to join, for classes that have links in these tiles.

    A tile of one block holds rows at home; one of two blocks holds the pairs between them, and only those.
    """
    tile, home, own, rep, copies = (table.column(i).to_numpy() for i in range(5))
    vec = table.column(5).combine_chunks()
    if isinstance(vec, pa.ChunkedArray):
        vec = vec.chunk(0)
    lens = vec.value_lengths().to_numpy()
    ids, links, roots = [], [], []
    for d in np.unique(lens):
        of = np.flatnonzero(lens == d)
        part = vec.take(pa.array(of))
        unit = unit_rows(part)
        raw = part.flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(len(of), -1)
        begin = np.flatnonzero(np.append(True, tile[of][1:] != tile[of][:-1]))
        count = np.diff(np.append(begin, len(of)))
        a, b = [], []
        small = count <= 64
        size = count[small]
        # pairs of small tiles, all at once in pieces; large tiles by matrix product
        left = np.repeat(begin[small], size) + spread(size)
        per = np.repeat(size, size) - 1 - spread(size)
        for lo in range(0, len(left), 4096):
            x = np.repeat(left[lo : lo + 4096], per[lo : lo + 4096])
            y = x + 1 + spread(per[lo : lo + 4096])
            hit = np.einsum("ij,ij->i", unit[x], unit[y]) >= threshold - 1e-9
            a.append(x[hit]), b.append(y[hit])
        for s, n in zip(begin[~small].tolist(), count[~small].tolist(), strict=True):
            for lo in range(0, n, 512):
                x, y = np.nonzero(unit[s + lo : s + min(lo + 512, n)] @ unit[s : s + n].T >= threshold - 1e-9)
                x += lo
                a.append(s + x[x < y]), b.append(s + y[x < y])
        a, b = np.concatenate(a), np.concatenate(b)
        for lo in range(0, len(a), 65536):
            x, y = a[lo : lo + 65536], b[lo : lo + 65536]
            u, v = raw[x], raw[y]
            close = np.einsum("ij,ij->i", u, v) / np.sqrt(np.einsum("ij,ij->i", u, u) * np.einsum("ij,ij->i", v, v))
            odd = ~np.isfinite(close)  # squares out of range: the scaled rows decide
            close[odd] = np.einsum("ij,ij->i", unit[x[odd]], unit[y[odd]])
            ok = (close >= threshold) & (home[of[x]] | (own[of[x]] != own[of[y]]))
            x, y = x[ok], y[ok]
            if not len(x):
                continue
            n = np.bincount(x, weights=copies[of[y]], minlength=len(of)) + np.bincount(y, weights=copies[of[x]], minlength=len(of))
            root = forest(x, y, len(of))
            at = np.flatnonzero(n)
            ids.append(rep[of[at]]), links.append(n[at].astype(np.int64)), roots.append(rep[of[root[at]]])
    if not ids:
        return np.zeros(0, np.int64), None, None
    return np.concatenate(ids), np.concatenate(links), np.concatenate(roots)


def op10_embedding_near_dedup(spark, sf_dir: str) -> DataFrame:
    """Links and components of all vectors; see the module for nulls, zeros, ties, repeated rows and empty tables."""
    return near_duplicates(spark.read.parquet(f"{sf_dir}/embeddings.parquet"))


#: All pairs of a label. The hashing finds every link of the given tables; its recall in general is a matter of chance.
OP10_SQL = """
WITH RECURSIVE v AS (
  SELECT vec_id, label, list_transform(embedding, lambda x: x::DOUBLE) AS e FROM embeddings
  WHERE vec_id IS NOT NULL AND label IS NOT NULL AND len(embedding) > 0
    AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0 AND len(list_filter(embedding, lambda x: x <> 0)) > 0),
e AS (SELECT a.vec_id AS a, b.vec_id AS b FROM v a JOIN v b ON a.label = b.label AND len(a.e) = len(b.e) AND a.vec_id <> b.vec_id WHERE list_cosine_similarity(a.e, b.e) >= 0.93),
r(x, c) AS (SELECT DISTINCT a, a FROM e UNION SELECT e.b, r.c FROM r JOIN e ON e.a = r.x WHERE r.c < e.b),
k AS (SELECT x, min(c) AS c FROM r GROUP BY 1),
d AS (SELECT a, count(*) AS n FROM e GROUP BY 1)
SELECT m.vec_id, CAST(coalesce(d.n, 0) AS BIGINT) AS n_links, least(m.vec_id, coalesce(k.c, m.vec_id)) AS component_id, m.vec_id = least(m.vec_id, coalesce(k.c, m.vec_id)) AS kept
FROM embeddings m LEFT JOIN d ON d.a = m.vec_id LEFT JOIN k ON k.x = m.vec_id
"""
