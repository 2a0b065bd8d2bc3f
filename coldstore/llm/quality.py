"""Quality classifier: attention-based multiple-instance learning over the passages of a text.

A text is a bag of passages of WIDTH bytes. Each passage is described by its byte frequencies, byte-kind
transitions and repetition, and encoded by a tanh layer; gated attention (tanh times sigmoid, softmax over the bag) weighs
the passages, and the weighted representation gives the text's score. Only texts carry labels; the
weights of passages are learned from them.

Learning uses at most SAMPLE labelled texts (a documented bound) that are not held out; it reads every
passage of each, as scoring does of every text.

Defined results: a null text counts as empty, an empty text is one empty passage and gets a score too;
texts of any length are read whole; without labels to learn from every score is 1; a document that the
labels mark both ways learns from each mark; a null doc_id is not held out and never learned from;
repeated rows score alike; an empty table gives an empty result; other columns are ignored, or carried by
accepted(), whatever their names.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from coldstore.llm.learning import Adam, Sample, held_out, sampled_ids, windows_of
from coldstore.llm.text import pieces
from coldstore.runtime import small_batches, tidy

WIDTH, SAMPLE, STEPS = 512, 4000, 800
THRESHOLD = 0.7
CODE, GATE = 32, 16
KINDS = 9


def kinds() -> np.ndarray:
    """Byte kinds: other, space, line feed, lower, upper, digit, full stop or comma, other ASCII sign, beyond ASCII."""
    k = np.zeros(256, np.uint8)
    k[33:127] = 7
    k[32], k[10] = 1, 2
    k[97:123], k[65:91], k[48:58] = 3, 4, 5
    k[[44, 46]] = 6
    k[128:] = 8
    return k


def describe(m: np.ndarray, used: np.ndarray) -> np.ndarray:
    """Features of passages: square roots of byte and kind-pair frequencies, share of repeated 8-byte grams, length."""
    n, w = m.shape
    size = np.maximum(used, 1)[:, None]
    base = np.arange(n)[:, None]
    freq = np.bincount((m + base * 256).ravel(), minlength=n * 256).reshape(n, 256).astype(np.float32)
    freq[:, 0] = np.maximum(freq[:, 0] - (w - used), 0)
    k = kinds()[m].astype(np.int64)
    pair = np.bincount((k[:, :-1] * KINDS + k[:, 1:] + base * KINDS**2).ravel(), minlength=n * KINDS**2).reshape(n, -1).astype(np.float32)
    pair[:, 0] = 0
    grams = np.lib.stride_tricks.sliding_window_view(m, 8, axis=1)[:, ::1]
    code = np.ascontiguousarray(grams).view(np.uint64)[:, :, 0]
    code = np.sort(code, axis=1)
    same = ((code[:, 1:] == code[:, :-1]) & (code[:, 1:] != 0)).sum(1, keepdims=True) / size
    return np.concatenate([np.sqrt(freq / size), np.sqrt(pair / size), same, used[:, None] / w], axis=1).astype(np.float32)


class AttentionBag:
    def __init__(self, features: int, seed: int = 7) -> None:
        rng = np.random.default_rng(seed)
        f32 = lambda *s: (rng.standard_normal(s) / np.sqrt(s[0])).astype(np.float32)
        self.p = {"enc": f32(features, CODE), "eb": np.zeros(CODE, np.float32), "v": f32(CODE, GATE), "u": f32(CODE, GATE), "w": f32(GATE), "c": f32(CODE), "d": np.zeros(1, np.float32)}

    def forward(self, x: np.ndarray, first: np.ndarray, count: np.ndarray):
        p = self.p
        h = np.tanh(x @ p["enc"] + p["eb"])
        tv, su = np.tanh(h @ p["v"]), 1 / (1 + np.exp(-(h @ p["u"])))
        s = (tv * su) @ p["w"]
        bag = np.repeat(np.arange(len(count)), count)
        e = np.exp(s - np.maximum.reduceat(s, first)[bag])
        a = e / np.add.reduceat(e, first)[bag]
        z = np.add.reduceat(a[:, None] * h, first, axis=0)
        return 1 / (1 + np.exp(-np.clip(z @ p["c"] + p["d"], -30, 30))), (h, tv, su, a, z, bag)

    def gradients(self, x, first, count, y, weight):
        p = self.p
        score, (h, tv, su, a, z, bag) = self.forward(x, first, count)
        d = ((score - y) * weight / weight.sum()).astype(np.float32)
        dz = d[:, None] * p["c"]
        da = (dz[bag] * h).sum(1)
        ds = a * (da - np.add.reduceat(a * da, first)[bag])
        gate = ds[:, None] * p["w"]
        dtv, dsu = gate * su * (1 - tv**2), gate * tv * su * (1 - su)
        dh = a[:, None] * dz[bag] + dtv @ p["v"].T + dsu @ p["u"].T
        dpre = dh * (1 - h**2)
        decay = 1e-4
        return {"c": z.T @ d, "d": d.sum(keepdims=True), "w": (tv * su).T @ ds, "v": h.T @ dtv, "u": h.T @ dsu, "enc": x.T @ dpre + decay * p["enc"], "eb": dpre.sum(0)}

    def fit(self, sample: Sample, steps: int = STEPS, batch: int = 64, seed: int = 7) -> None:
        adam, known = Adam(self.p, 4e-3), {}
        for bags in sample.passes(batch, steps, seed):
            x = []
            for i, m in bags:
                f = known.get(i)
                if f is None:
                    f = features(m)
                    if sample.held is not None:  # few enough to keep what they give as well
                        known[i] = f
                x.append(f)
            count = np.array([len(f) for f in x])
            y = np.array([float(sample.labels[i]) for i, _ in bags], np.float32)
            adam.step(self.gradients(np.concatenate(x), np.cumsum(count) - count, count, y, np.ones(len(bags), np.float32)))


def features(m: np.ndarray, used: np.ndarray | None = None) -> np.ndarray:
    """describe() of all passages of a matrix; bytes used are found where they are not given."""
    if used is None:
        used = WIDTH - (m[:, ::-1] != 0).argmax(1)
        used[~m.any(1)] = 0
    return np.concatenate([describe(m[i : i + 2048], used[i : i + 2048]) for i in range(0, len(m), 2048)])


def train(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> AttentionBag | None:
    known = labels.where(F.col("quality").isin(0, 1)).select("doc_id", F.col("quality").cast("int").alias("quality"))
    bags = Sample(docs, sampled_ids(known, sample, 7), "quality", WIDTH, sample, 7)
    if not len(bags):
        return None
    model = AttentionBag(describe(np.zeros((1, WIDTH), np.uint8), np.zeros(1, np.int64)).shape[1])
    model.fit(bags)
    return model


def score(docs: DataFrame, model: AttentionBag | None, threshold: float = THRESHOLD) -> DataFrame:
    """doc_id, held_out, score, predicted, attention (weight of the strongest passage)."""
    small_batches(docs.sparkSession)
    rows = docs.select("text", "doc_id", held_out().alias("held_out"))
    if model is None:
        return rows.select("doc_id", "held_out", F.lit(1.0).alias("score"), F.lit(1).alias("predicted"), F.lit(1.0).alias("attention"))
    arrow = pa.schema([("doc_id", pa.int64()), ("held_out", pa.bool_()), ("score", pa.float64()), ("predicted", pa.int32()), ("attention", pa.float64())])

    def run(batches):
        for batch in batches:
            for part in pieces(batch, "text", 1 << 20):
                s, a = bag_scores(model, part.column(0))
                yield pa.RecordBatch.from_arrays([part.column(1), part.column(2), pa.array(s), pa.array((s >= threshold).astype(np.int32)), pa.array(a)], schema=arrow)

    return rows.mapInArrow(tidy(run), "doc_id long, held_out boolean, score double, predicted int, attention double")


def bag_scores(model: AttentionBag, col: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    m, count, used = windows_of(col, WIDTH)
    x, first = features(m, used), np.cumsum(count) - count
    s, (_, _, _, a, _, _) = model.forward(x, first, count)
    return s.astype(np.float64), np.maximum.reduceat(a, first).astype(np.float64)


def accepted(docs: DataFrame, model: AttentionBag | None, threshold: float = THRESHOLD) -> DataFrame:
    """The rows of docs that the classifier does not reject, with their columns."""
    small_batches(docs.sparkSession)
    if model is None:
        return docs

    def run(batches):
        for batch in batches:
            for part in pieces(batch, "text", 1 << 20):
                s, _ = bag_scores(model, part.column(part.schema.get_field_index("text")))
                yield part.filter(pa.array(s >= threshold))

    return docs.mapInArrow(tidy(run), docs.schema)


def op7_quality_classifier(spark, sf_dir: str) -> DataFrame:
    """A quality score of every document; see the module for nulls, empty texts, repeated rows and empty tables."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return score(docs, train(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))).drop("attention")
