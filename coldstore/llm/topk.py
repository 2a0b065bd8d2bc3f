"""Exact top-k search: tiled integer products of query blocks and shards, partial selection, tree merging.

Vectors become floor(1024 * x). Rows are packed into shards of up to TILE vectors without a shuffle; query
rows are packed into blocks of up to BLOCK. Each shard meets each block in one matrix product, keeps
the best k per query, and lists are merged in a tree of fan-in FAN until one list per query is left.

Defined results: vectors that are null, empty, or hold null or non-finite components take no part, as
query or candidate; a candidate with the query's vec_id is the query's own row, repeated or not; vectors
of different lengths are not compared; a null vec_id takes no part; scores beyond a long stop at its
ends; ties go to the smaller vec_id; an empty table gives an empty result; extra columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from coldstore.runtime import shuffle_width

TILE, BLOCK, FAN = 8192, 4096, 16
#: Query blocks are broadcast up to so many bytes, and dealt out by a join beyond.
BROADCAST_BYTES = 32 << 20
PACKED = "dim int, ids binary, vectors binary"
LISTS = "block long, dim int, queries binary, ids binary, scores binary, counts binary"


def packer(rows: int):
    """Batches of (vec_id, embedding) to packed rows of up to `rows` vectors of one length each."""

    def run(batches):
        held: dict[int, list] = {}

        def row(dim):
            ids, mats = zip(*held.pop(dim), strict=True)
            return {"dim": dim, "ids": np.concatenate(ids).tobytes(), "vectors": np.concatenate(mats).tobytes()}

        schema = pa.schema([("dim", pa.int32()), ("ids", pa.binary()), ("vectors", pa.binary())])
        for b in batches:
            ids, lists = b.column(0), b.column(1)
            ok = np.asarray(lists.is_valid()) & np.asarray(ids.is_valid())
            lists, ids = lists.filter(pa.array(ok)), ids.filter(pa.array(ok)).to_numpy(zero_copy_only=False)
            lens = lists.value_lengths().to_numpy(zero_copy_only=False).astype(np.int64)
            flat = lists.flatten().cast(pa.float64()).to_numpy(zero_copy_only=False)  # a null component becomes NaN
            begin = np.cumsum(lens) - lens
            for dim in np.unique(lens[lens > 0]):
                at = np.flatnonzero(lens == dim)
                m = flat[begin[at][:, None] + np.arange(dim)]
                good = np.isfinite(m).all(1)
                m, who = np.floor(1024.0 * m[good]), ids[at][good]
                for i in range(0, len(who), rows):
                    held.setdefault(int(dim), []).append((who[i : i + rows], m[i : i + rows]))
                    if sum(len(x) for x, _ in held[int(dim)]) >= rows:
                        yield pa.RecordBatch.from_pylist([row(int(dim))], schema)
        for dim in list(held):
            yield pa.RecordBatch.from_pylist([row(dim)], schema)

    return run


def products(q: np.ndarray, v: np.ndarray) -> np.ndarray:
    """Exact integer inner products of rows of whole doubles, as int64."""
    bound = float(np.abs(q).max(initial=0)) * float(np.abs(v).max(initial=0)) * q.shape[1]
    if bound < 2**53:
        return (q @ v.T).astype(np.int64)
    whole = lambda m: np.array([[int(x) for x in r] for r in m], object)
    return np.clip(whole(q) @ whole(v).T, -(2**63), 2**63 - 1).astype(np.int64)


def best_of(scores: np.ndarray, ids: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """The k best of one query's candidates: score descending, id ascending."""
    if len(scores) > 4 * k:
        bar = np.partition(scores, len(scores) - k)[len(scores) - k]
        keep = scores >= bar
        scores, ids = scores[keep], ids[keep]
    o = np.lexsort((ids, -scores.astype(np.float64) if np.abs(scores).max(initial=0) < 2**53 else np.array([-int(s) for s in scores], object)))[:k]
    return scores[o], ids[o]


def as_lists(block: int, dim: int, queries: np.ndarray, found: list) -> dict:
    scores, ids = [x[0] for x in found], [x[1] for x in found]
    return {"block": block, "dim": dim, "queries": queries.tobytes(), "ids": np.concatenate([np.zeros(0, np.int64), *ids]).astype(np.int64).tobytes(), "scores": np.concatenate([np.zeros(0, np.int64), *scores]).astype(np.int64).tobytes(), "counts": np.array([len(x) for x in ids], np.int32).tobytes()}


def meet(block: int, dim: int, queries, q, ids, v, k: int) -> dict:
    s = products(q, v)
    own = ids[None, :] == queries[:, None]
    return as_lists(block, dim, queries, [best_of(s[i][~own[i]], ids[~own[i]], k) for i in range(len(queries))])


def top_k(vectors: DataFrame, is_query, k: int = 10, tile: int = TILE, block: int = BLOCK, broadcast_bytes: int = BROADCAST_BYTES) -> DataFrame:
    """query_id, rank, vec_id, score: the k best candidates of each row for which is_query holds."""
    spark = vectors.sparkSession
    rows = vectors.select("vec_id", "embedding")
    shards = rows.mapInArrow(packer(tile), PACKED)
    asked = rows.where(is_query & F.col("vec_id").isNotNull())
    n = asked.agg(F.count("*").alias("n"), F.max(F.size("embedding")).alias("d")).first()
    n_q, dim = n["n"], max(1, n["d"] or 1)
    parts = max(1, -(-n_q // block))
    blocks = asked.repartition(parts, F.col("vec_id")).mapInArrow(packer(block), PACKED)
    schema = pa.schema([("block", pa.int64()), ("dim", pa.int32()), *((c, pa.binary()) for c in ("queries", "ids", "scores", "counts"))])
    if n_q * (dim * 8 + 8) <= broadcast_bytes:
        held = spark.sparkContext.broadcast([(i, r["dim"], bytes(r["ids"]), bytes(r["vectors"])) for i, r in enumerate(blocks.collect())])

        def scan(batches):
            for b in batches:
                for d, ids, mat in zip(*(c.to_pylist() for c in b.columns), strict=True):
                    ids, mat = np.frombuffer(ids, np.int64), np.frombuffer(mat).reshape(-1, d)
                    for i, dq, qi, qm in held.value:
                        if dq == d:
                            yield pa.RecordBatch.from_pylist([meet(i, d, np.frombuffer(qi, np.int64), np.frombuffer(qm).reshape(-1, d), ids, mat, k)], schema)

        lists = shards.mapInArrow(scan, LISTS)
    else:
        salts = shuffle_width(spark)
        b = blocks.select(F.xxhash64("ids").alias("block"), "dim", F.col("ids").alias("q_ids"), F.col("vectors").alias("q"))
        pairs = shards.withColumn("salt", F.pmod(F.xxhash64("ids"), F.lit(salts))).join(b.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1)))), ["salt", "dim"])

        def cross(batches):
            for x in batches:
                for r in x.to_pylist():
                    d = r["dim"]
                    yield pa.RecordBatch.from_pylist([meet(r["block"], d, np.frombuffer(r["q_ids"], np.int64), np.frombuffer(r["q"]).reshape(-1, d), np.frombuffer(r["ids"], np.int64), np.frombuffer(r["vectors"]).reshape(-1, d), k)], schema)

        lists = pairs.select("block", "dim", "q_ids", "q", "ids", "vectors").mapInArrow(cross, LISTS)

    def merge(pdf: pd.DataFrame) -> pd.DataFrame:
        queries = np.frombuffer(pdf["queries"].iloc[0], np.int64)
        kept = [[] for _ in queries]
        for ids, scores, counts in zip(pdf["ids"], pdf["scores"], pdf["counts"], strict=True):
            counts = np.frombuffer(counts, np.int32)
            cut = np.cumsum(counts)[:-1]
            for slot, i, s in zip(kept, np.split(np.frombuffer(ids, np.int64), cut), np.split(np.frombuffer(scores, np.int64), cut), strict=True):
                slot.append((s, i))
        best = [best_of(np.concatenate([s for s, _ in x]), np.concatenate([i for _, i in x]), k) for x in kept]
        return pd.DataFrame([as_lists(int(pdf["block"].iloc[0]), int(pdf["dim"].iloc[0]), queries, best)])

    left = max(1, -(-rows.count() // tile) + rows.rdd.getNumPartitions() * 2)
    while left > 1:
        left = -(-left // FAN)
        lists = lists.withColumn("__group", F.pmod(F.xxhash64("ids", "scores"), F.lit(left))).groupBy("block", "dim", "__group").applyInPandas(lambda pdf: merge(pdf), LISTS)

    def unpack(batches):
        out = pa.schema([("query_id", pa.int64()), ("rank", pa.int32()), ("vec_id", pa.int64()), ("score", pa.int64())])
        for b in batches:
            for q, i, s, c in zip(*(b.column(x).to_pylist() for x in ("queries", "ids", "scores", "counts")), strict=True):
                c = np.frombuffer(c, np.int32)
                rank = np.arange(c.sum()) - np.repeat(np.cumsum(c) - c, c) + 1
                yield pa.RecordBatch.from_arrays([pa.array(np.repeat(np.frombuffer(q, np.int64), c)), pa.array(rank.astype(np.int32)), pa.array(np.frombuffer(i, np.int64)), pa.array(np.frombuffer(s, np.int64))], schema=out)

    return lists.mapInArrow(unpack, "query_id long, rank int, vec_id long, score long")


def op3_exact_top_k(spark, sf_dir: str) -> DataFrame:
    return top_k(spark.read.parquet(f"{sf_dir}/embeddings.parquet"), F.pmod("vec_id", F.lit(100)) == 0)


OP3_SQL = """
WITH v AS (
  SELECT vec_id, list_transform(embedding, lambda x: floor(1024 * x::DOUBLE)) AS e FROM embeddings
  WHERE embedding IS NOT NULL AND len(embedding) > 0 AND vec_id IS NOT NULL
    AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (
  SELECT q.vec_id AS query_id, c.vec_id, CAST(list_inner_product(q.e, c.e) AS BIGINT) AS score
  FROM v q JOIN v c ON q.vec_id % 100 = 0 AND q.vec_id <> c.vec_id AND len(q.e) = len(c.e)),
r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM s)
SELECT query_id, CAST(rank AS INTEGER) AS rank, vec_id, score FROM r WHERE rank <= 10
"""
