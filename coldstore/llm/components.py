"""Connected components of an edge table.

Each partition first reduces its edges to a forest. If what is left is at most SINGLE edges, one task
finishes it; beyond, alternating large- and small-star steps do, wholly distributed: each step is two
aggregations and joins over the edges, and the driver sees one count and one checksum per round. A node
with many edges is aggregated map-side first and its join side can be split by AQE.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from coldstore.runtime import discard, tidy, written

#: Edges of forests that one task may finish (16 bytes each), and edges that a partition reduces at a time.
SINGLE, CHUNK = 1 << 22, 1 << 20


def forest(x: np.ndarray, y: np.ndarray, n: int) -> np.ndarray:
    """A root for every node: least node of its component, by hooking and pointer jumping."""
    root = np.arange(n)
    while True:
        low = np.minimum(root[x], root[y])
        new = root.copy()
        np.minimum.at(new, root[x], low)
        np.minimum.at(new, root[y], low)
        new = new[new]
        while not np.array_equal(new, new[new]):
            new = new[new]
        if np.array_equal(new, root):
            return root
        root = new


def rooted(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The nodes of edges and the least node that each reaches."""
    names, back = np.unique(np.concatenate((a, b)), return_inverse=True)
    return names, names[forest(back[: len(a)], back[len(a) :], len(names))]


def _contract(final: bool):
    """Edges to a forest; at the end, to every node with its component."""
    arrow = pa.schema([("a", pa.int64()), ("b", pa.int64())])

    def run(batches):
        held, n = [], 0

        def out():
            node, root = rooted(*(np.concatenate(x) for x in zip(*held, strict=True)))
            keep = slice(None) if final else node != root
            return pa.RecordBatch.from_arrays([pa.array(node[keep]), pa.array(root[keep])], schema=arrow)

        for batch in batches:
            held.append([c.to_numpy() for c in batch.columns])
            n += batch.num_rows
            if n > CHUNK and not final:
                yield out()
                held, n = [], 0
        if n:
            yield out()

    return run


def _large_star(e: DataFrame) -> DataFrame:
    both = e.unionByName(e.select(F.col("b").alias("a"), F.col("a").alias("b")))
    low = both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m"))
    return both.where("b > a").join(low, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b").distinct()


def _small_star(e: DataFrame) -> DataFrame:
    down = e.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
    low = down.groupBy("a").agg(F.min("b").alias("m"))
    return down.join(low, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).unionByName(low.select("a", F.col("m").alias("b"))).where("a <> b").distinct()


def components(edges: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """node, component (the least node reachable) for every node that has an edge to another. Nodes are longs."""
    schema = "a long, b long"
    e = edges.select(F.col(a).alias("a"), F.col(b).alias("b")).where("a <> b")
    e = written(e.mapInArrow(tidy(_contract(False)), schema), "edges")
    if e.count() <= SINGLE:
        out = written(e.repartition(1).mapInArrow(tidy(_contract(True)), schema), "components")
        discard(e)
        return out.select(F.col("a").alias("node"), F.col("b").alias("component"))
    seen = None
    while True:
        out = written(_small_star(_large_star(e)), "stars")
        now = tuple(out.agg(F.count("*"), F.coalesce(F.sum(F.xxhash64("a", "b").cast("decimal(38,0)")), F.lit(0))).first())
        discard(e)
        e = out
        if now == seen or now[0] == 0:
            break
        seen = now
    return e.select(F.col("a").alias("node"), F.col("b").alias("component")).unionByName(e.select(F.col("b").alias("node"), F.col("b").alias("component")).distinct())
