"""Shared parts of the small numpy models: the learning split, bounded samples, fixed-length windows, Adam."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from coldstore.llm.text import buffers, pieces, spread
from coldstore.runtime import small_batches, tidy, written


def held_out() -> Column:
    """Rows that no model learns from: crc32 of doc_id as text, modulo 4, is 2. False for a null doc_id."""
    return F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 4 == 2, F.lit(False))


def sampled_ids(keys: DataFrame, limit: int, seed: int) -> DataFrame:
    """At most `limit` distinct rows of keys (doc_id and labels), the first in a seeded order."""
    spark = keys.sparkSession
    rows = keys.where(F.col("doc_id").isNotNull() & ~held_out()).distinct().orderBy(F.xxhash64(F.lit(seed), F.col("doc_id")), *keys.columns).limit(limit).collect()
    return spark.createDataFrame(rows, keys.schema)


def windows_of(col: pa.Array, width: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Whole texts in windows of `width` bytes (zero-padded; an empty text has one): matrix, windows per text, bytes per window."""
    data, offs = buffers(col)
    size = np.diff(offs)
    count = np.maximum(1, -(-size // width))
    owner = np.repeat(np.arange(len(size)), count)
    begin = offs[owner] + spread(count) * width
    used = np.clip(offs[owner + 1] - begin, 0, width)
    out = np.zeros((len(owner), width), np.uint8)
    flat = np.repeat(np.arange(len(owner)) * width, used) + spread(used)
    out.ravel()[flat] = data[np.repeat(begin, used) + spread(used)]
    return out, count, used


#: Bytes of sampled windows that the driver holds; beyond, each pass over the sample is read from the shared folder.
HELD_BYTES = 48 << 20


class Sample:
    """All windows of the sampled texts, in labelled bags, for passes in seeded orders.

    The sample is bounded in texts, not in their length: `table` has every window of every sampled text.
    The driver holds one row of numbers per text, and the windows too if they are few; what a pass yields
    is the same either way.
    """

    def __init__(self, docs: DataFrame, chosen: DataFrame, label: str, width: int, limit: int, seed: int) -> None:
        small_batches(docs.sparkSession)
        self.width = width
        rows = docs.select("doc_id", "text").join(F.broadcast(chosen.select("doc_id", F.col(label).cast("string").alias("label"))), "doc_id").select("text", "doc_id", "label", F.xxhash64("text").alias("text_key"))

        def run(batches):
            arrow = pa.schema([("doc_id", pa.int64()), ("label", pa.string()), ("text_key", pa.int64()), ("n", pa.int64()), ("windows", pa.binary())])
            for batch in batches:
                for part in pieces(batch, "text"):
                    m, count, _ = windows_of(part.column(0), width)
                    end = np.cumsum(count)
                    out = [m[e - c : e].tobytes() for e, c in zip(end.tolist(), count.tolist(), strict=True)]
                    yield pa.RecordBatch.from_arrays([part.column(1), part.column(2), part.column(3), pa.array(count), pa.array(out, pa.binary())], schema=arrow)

        self.table = written(rows.mapInArrow(tidy(run), "doc_id long, label string, text_key long, n long, windows binary"), "sample")
        order = (F.xxhash64(F.lit(seed), F.col("doc_id")), "doc_id", "text_key", "label")
        # rows that share a doc_id may exceed the bound again; equal rows count once
        meta = self.table.select("doc_id", "label", "text_key", "n").distinct().orderBy(*order).limit(limit).collect()
        self.keys = [(r["doc_id"], r["text_key"], r["label"]) for r in sorted(meta, key=lambda r: (r["doc_id"], r["text_key"], r["label"]))]
        self.labels = [k[2] for k in self.keys]
        self.held = None
        if sum(r["n"] for r in meta) * width <= HELD_BYTES:
            self.held = dict(self._rows(np.arange(len(self.keys))))

    def __len__(self) -> int:
        return len(self.keys)

    def _rows(self, order: np.ndarray):
        """(bag number, windows) of all bags, in the order given."""
        if not len(order):
            return
        spark = self.table.sparkSession
        place = spark.createDataFrame([(*self.keys[i], int(i), at) for at, i in enumerate(order.tolist())], "doc_id long, text_key long, label string, bag long, place long")
        found = self.table.join(F.broadcast(place), ["doc_id", "text_key", "label"]).select("place", "bag", "windows").orderBy("place")
        last = -1
        for r in found.toLocalIterator():
            if r["place"] != last:  # equal rows of the table stand for one bag
                last = r["place"]
                yield r["bag"], np.frombuffer(r["windows"], np.uint8).reshape(-1, self.width)

    def passes(self, batch: int, steps: int, seed: int):
        """`steps` lists of (bag number, windows): as many passes over shuffled bags as it takes, so small samples are seen more often."""
        rng, done = np.random.default_rng(seed), 0
        while len(self) and done < steps:
            order, now = rng.permutation(len(self)), []
            bags = self._rows(order) if self.held is None else ((int(i), self.held[int(i)]) for i in order)
            for at, bag in enumerate(bags):
                now.append(bag)
                if len(now) == batch or at + 1 == len(self):
                    yield now
                    now, done = [], done + 1
                    if done == steps:
                        return


class Adam:
    def __init__(self, params: dict[str, np.ndarray], rate: float = 3e-3) -> None:
        self.p, self.rate, self.t = params, rate, 0
        self.m = {k: np.zeros_like(v) for k, v in params.items()}
        self.v = {k: np.zeros_like(v) for k, v in params.items()}

    def step(self, grads: dict[str, np.ndarray]) -> None:
        self.t += 1
        for k, g in grads.items():
            self.m[k] += 0.1 * (g - self.m[k])
            self.v[k] += 0.001 * (g * g - self.v[k])
            self.p[k] -= (self.rate * (self.m[k] / (1 - 0.9**self.t)) / (np.sqrt(self.v[k] / (1 - 0.999**self.t)) + 1e-8)).astype(self.p[k].dtype)
