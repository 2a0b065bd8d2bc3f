"""Language ID by a byte convolutional network, trained in numpy.

Whole texts are cut into windows of WIDTH bytes. Bytes are embedded, filters of three widths run over
byte pairs, each filter keeps its maximum over the window, and a softmax layer gives the window's
distribution. A text's distribution is the mean over its windows, weighted by their bytes.

Learning uses at most SAMPLE texts (a documented bound) of rows with a language that are not held out.
Each visit of a text learns from one of its windows, drawn from all of them; the seeded orders and
starting weights make it repeatable.

Defined results: null texts and texts without a letter are `und` with score 0; so are all if there is
nothing to learn from; texts of any length are read whole; a null doc_id is not held out and never
learned from; repeated rows are predicted alike; an empty table gives an empty result; other columns are
ignored, whatever their names.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from coldstore.llm.learning import Adam, Sample, held_out, sampled_ids, windows_of
from coldstore.llm.text import pieces
from coldstore.runtime import small_batches, tidy

WIDTH, SAMPLE, STEPS = 256, 1600, 500
EMBED, FILTERS, SPANS = 8, 16, (1, 2, 3)


class ByteConv:
    """Embedding (256 x EMBED), filters of 1, 2 and 3 byte pairs, max pooling, softmax."""

    def __init__(self, classes: int, seed: int = 4) -> None:
        rng = np.random.default_rng(seed)
        f32 = lambda *s: (rng.standard_normal(s) / np.sqrt(s[0])).astype(np.float32)
        self.p = {"emb": f32(256, EMBED) * 4, "out": f32(FILTERS * len(SPANS), classes), "bias": np.zeros(classes, np.float32), "fb": np.zeros(FILTERS * len(SPANS), np.float32)}
        self.p["conv"] = np.concatenate([f32(2 * EMBED, FILTERS) for s in SPANS for _ in range(s)], axis=1)

    def pooled(self, windows: np.ndarray, keep: bool = False):
        """Maximum of each filter over each window (and where, and the embedded pairs)."""
        n, w = windows.shape
        x = self.p["emb"][windows].reshape(n * (w // 2), 2 * EMBED)
        y = (x @ self.p["conv"]).reshape(n, w // 2, -1)
        tops, where, at = [], [], 0
        for s in SPANS:
            z = y[:, : w // 2 - s + 1, at : at + FILTERS]
            for j in range(1, s):
                z = z + y[:, j : w // 2 - s + 1 + j, at + j * FILTERS : at + (j + 1) * FILTERS]
            at += s * FILTERS
            tops.append(z.max(1))
            if keep:
                where.append(z.argmax(1))
        top = np.concatenate(tops, axis=1) + self.p["fb"]
        return (top, where, x) if keep else top

    def probabilities(self, windows: np.ndarray, step: int = 256) -> np.ndarray:
        out = []
        for i in range(0, len(windows), step):
            z = np.maximum(self.pooled(windows[i : i + step]), 0) @ self.p["out"] + self.p["bias"]
            z = np.exp(z - z.max(1, keepdims=True))
            out.append(z / z.sum(1, keepdims=True))
        return np.concatenate(out) if out else np.zeros((0, len(self.p["bias"])), np.float32)

    def gradients(self, windows: np.ndarray, y: np.ndarray) -> dict[str, np.ndarray]:
        n, w = windows.shape
        top, where, x = self.pooled(windows, True)
        act = np.maximum(top, 0)
        z = act @ self.p["out"] + self.p["bias"]
        z = np.exp(z - z.max(1, keepdims=True))
        d = z / z.sum(1, keepdims=True)
        d[np.arange(n), y] -= 1
        d /= n
        g = {"out": act.T @ d, "bias": d.sum(0), "conv": np.zeros_like(self.p["conv"])}
        dt = (d @ self.p["out"].T) * (top > 0)
        g["fb"] = dt.sum(0)
        dx = np.zeros_like(x)
        rows, at = np.arange(n)[:, None] * (w // 2), 0
        for k, s in enumerate(SPANS):
            dk = dt[:, k * FILTERS : (k + 1) * FILTERS]
            for j in range(s):
                r = (rows + where[k] + j).ravel()
                col = np.tile(np.arange(at, at + FILTERS), n)
                v = dk.ravel()[:, None]
                np.add.at(g["conv"].T, col, x[r] * v)
                np.add.at(dx, r, self.p["conv"].T[col] * v)
                at += FILTERS
        touched = np.flatnonzero(dx.any(1))
        g["emb"] = np.zeros_like(self.p["emb"])
        np.add.at(g["emb"], windows.reshape(-1, 2)[touched].ravel(), dx[touched].reshape(-1, EMBED))
        return g

    def fit(self, sample: Sample, langs: list[str], steps: int = STEPS, batch: int = 64, seed: int = 4) -> None:
        adam, rng = Adam(self.p, 4e-3), np.random.default_rng(seed)
        number = {x: i for i, x in enumerate(langs)}
        for bags in sample.passes(batch, steps, seed):
            windows = np.stack([w[rng.integers(len(w))] for _, w in bags])
            adam.step(self.gradients(windows, np.array([number[sample.labels[i]] for i, _ in bags])))


def train(docs: DataFrame, sample: int = SAMPLE) -> tuple[list[str], ByteConv | None]:
    known = docs.where(F.col("lang").isNotNull()).select("doc_id", "lang")
    bags = Sample(docs.where(F.col("text").isNotNull()), sampled_ids(known, sample, 4), "lang", WIDTH, sample, 4)
    langs = sorted(set(bags.labels))
    if not langs:
        return [], None
    model = ByteConv(len(langs))
    model.fit(bags, langs)
    return langs, model


def identify(docs: DataFrame, langs: list[str], model: ByteConv | None) -> DataFrame:
    """doc_id, held_out, lang_pred, score for every row."""
    small_batches(docs.sparkSession)
    letter = F.coalesce(F.col("text").rlike(r"\p{L}"), F.lit(False)).alias("letter")
    schema = "doc_id long, held_out boolean, lang_pred string, score double"
    rows = docs.select("text", "doc_id", held_out().alias("held_out"), letter)
    if model is None:
        return rows.select("doc_id", "held_out", F.lit("und").alias("lang_pred"), F.lit(0.0).alias("score"))
    arrow = pa.schema([("doc_id", pa.int64()), ("held_out", pa.bool_()), ("lang_pred", pa.string()), ("score", pa.float64())])
    names = np.array(langs, object)

    def run(batches):
        for batch in batches:
            for part in pieces(batch, "text", 1 << 20):
                m, count, used = windows_of(part.column(0), WIDTH)
                p = model.probabilities(m) * np.maximum(used, 1)[:, None]
                first = np.cumsum(count) - count
                total = np.add.reduceat(p, first, axis=0) / np.add.reduceat(np.maximum(used, 1), first)[:, None]
                best, ok = total.argmax(1), np.asarray(part.column(3))
                lang = np.where(ok, names[best], "und")
                score = np.where(ok, total[np.arange(len(best)), best], 0.0)
                yield pa.RecordBatch.from_arrays([part.column(1), part.column(2), pa.array(lang, pa.string()), pa.array(np.clip(score, 0, 1).astype(float))], schema=arrow)

    return rows.mapInArrow(tidy(run), schema)


def op4_language_id(spark, sf_dir: str) -> DataFrame:
    """The language of every document; see the module for nulls, empty texts, repeated rows and empty tables."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return identify(docs, *train(docs))
