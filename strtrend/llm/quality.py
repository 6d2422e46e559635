"""Quality by attention-based multiple-instance learning.

A text is a bag of passages and only the bag has a label. Each passage is encoded, a gated attention (a tanh branch times a
sigmoid branch) gives it a weight within its bag, and a logistic unit scores the weighted mean of the encodings; all is learned
together from the labels of the texts."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import prepare, raw_bytes, text_column
from .passages import N_FEATURES, PASSAGE, batches_of_texts, features

#: Bounds of the training sample: texts, and passages of a text (of longer ones every n-th passage is learned from; all are scored whole).
SAMPLE, SAMPLE_PASSAGES = 6000, 256
HIDDEN, GATE = 24, 12


@dataclass
class Model:
    mean: np.ndarray
    scale: np.ndarray
    w: dict[str, np.ndarray]

    def encode(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Encodings and attention logits of passages."""
        h = np.tanh(((x - self.mean) / self.scale).clip(-6, 6) @ self.w["enc"] + self.w["enc_b"])
        t, s = np.tanh(h @ self.w["v"]), 1 / (1 + np.exp(-(h @ self.w["u"])))
        return h, (t * s) @ self.w["a"]

    def score(self, z: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-(z @ self.w["out"] + self.w["out_b"]).clip(-40, 40)))


def train(bags: list[np.ndarray], y: np.ndarray, epochs: int = 30, seed: int = 5) -> Model:
    """bags: passage features of each text; y: labels 0 or 1. Adam on the cross-entropy; the same input gives the same model."""
    rng = np.random.default_rng(seed)
    x = np.concatenate(bags) if bags else np.zeros((1, N_FEATURES), np.float32)
    model = Model(x.mean(0), x.std(0) + 1e-3, {
        "enc": rng.normal(0, 1 / np.sqrt(N_FEATURES), (N_FEATURES, HIDDEN)), "enc_b": np.zeros(HIDDEN), "v": rng.normal(0, 0.3, (HIDDEN, GATE)),
        "u": rng.normal(0, 0.3, (HIDDEN, GATE)), "a": rng.normal(0, 0.3, GATE), "out": rng.normal(0, 0.3, HIDDEN), "out_b": np.zeros(1),
    })
    if not bags:
        return model
    w = model.w
    first, second = ({k: np.zeros_like(v) for k, v in w.items()} for _ in range(2))
    xs = [((b - model.mean) / model.scale).clip(-6, 6) for b in bags]
    step = 0
    for epoch in range(epochs):
        order = rng.permutation(len(bags))
        for i in range(0, len(order), 64):
            pick = order[i : i + 64]
            x = np.concatenate([xs[j] for j in pick])
            n = np.array([len(xs[j]) for j in pick])
            start, of = np.cumsum(n) - n, np.repeat(np.arange(len(pick)), n)
            h = np.tanh(x @ w["enc"] + w["enc_b"])
            t, s = np.tanh(h @ w["v"]), 1 / (1 + np.exp(-(h @ w["u"])))
            e = (t * s) @ w["a"]
            e = np.exp(e - np.maximum.reduceat(e, start)[of])
            a = e / np.add.reduceat(e, start)[of]
            z = np.add.reduceat(h * a[:, None], start)
            p = 1 / (1 + np.exp(-(z @ w["out"] + w["out_b"]).clip(-40, 40)))
            dp = (p - y[pick]) / len(pick)
            dz = np.outer(dp, w["out"])[of]
            da = (dz * h).sum(1)
            de = a * (da - np.add.reduceat(a * da, start)[of])
            dt, ds = np.outer(de, w["a"]) * s * (1 - t * t), np.outer(de, w["a"]) * t * s * (1 - s)
            dh = (dz * a[:, None] + dt @ w["v"].T + ds @ w["u"].T) * (1 - h * h)
            grads = {"enc": x.T @ dh, "enc_b": dh.sum(0), "v": h.T @ dt, "u": h.T @ ds, "a": (t * s).T @ de, "out": z.T @ dp, "out_b": dp.sum(keepdims=True)}
            step += 1
            rate = 0.01 * (1 - epoch / epochs) + 1e-4
            for k, g in grads.items():
                g = g + 1e-5 * w[k]
                first[k] += 0.1 * (g - first[k])
                second[k] += 0.001 * (g * g - second[k])
                w[k] -= rate * (first[k] / (1 - 0.9**step)) / (np.sqrt(second[k] / (1 - 0.999**step)) + 1e-8)
    return model


def bag_scores(data: np.ndarray, at: np.ndarray, model: Model) -> np.ndarray:
    """Score of each text, over all of its passages, whatever its length: sums are carried from piece to piece."""
    n = len(at) - 1
    top, weight, total = np.full(n, -np.inf), np.zeros(n), np.zeros((n, HIDDEN))
    for first, piece, offsets in batches_of_texts(data, at):
        x, row = features(piece, offsets)
        h, e = model.encode(x)
        row = row + first
        here = slice(first, first + len(offsets) - 1)
        new = top.copy()
        np.maximum.at(new, row, e)
        shrink = np.exp(np.where(np.isfinite(top[here]), top[here] - new[here], -np.inf))
        weight[here] *= shrink
        total[here] *= shrink[:, None]
        a = np.exp(e - new[row])
        lo = first
        weight[here] += np.bincount(row - lo, weights=a, minlength=len(offsets) - 1)
        starts = np.flatnonzero(np.r_[True, row[1:] != row[:-1]])
        total[row[starts]] += np.add.reduceat(h * a[:, None], starts)
        top = new
    return model.score(total / np.maximum(weight, 1e-300)[:, None])


def sample_bags(docs: DataFrame, labels: DataFrame, limit: int = SAMPLE, most_passages: int = SAMPLE_PASSAGES) -> tuple[list[np.ndarray], np.ndarray]:
    """Passage features and labels of at most limit texts, the first by a hash of doc_id, and of at most most_passages of each, evenly
    spaced over the whole text. Features, not texts, reach the driver."""
    y = labels.where("quality in (0, 1) and doc_id is not null").groupBy("doc_id").agg(F.max("quality").alias("y"))
    picked = y.orderBy(F.xxhash64("doc_id"), "doc_id").limit(limit)
    d = docs.select("doc_id", F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            data, at = raw_bytes(text_column(batch))
            step = np.maximum(1, -(-np.diff(at) // (PASSAGE * most_passages)))
            bags, done = [b""] * batch.num_rows, np.zeros(batch.num_rows, np.int64)
            for first, piece, offsets in batches_of_texts(data, at):
                x, row = features(piece, offsets)
                for b in np.split(np.arange(len(row)), np.flatnonzero(np.diff(row)) + 1):
                    i = first + int(row[b[0]])
                    bags[i] += x[b[(done[i] + np.arange(len(b))) % step[i] == 0]].astype(np.float32).tobytes()
                    done[i] += len(b)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), pa.array(bags, pa.binary())], names=["doc_id", "y", "bag"])

    rows = d.join(F.broadcast(picked), "doc_id").select("doc_id", "text", "y").mapInArrow(work, "doc_id long, y int, bag binary").collect()
    rows.sort(key=lambda r: (r.doc_id, bytes(r.bag)))
    return [np.frombuffer(r.bag, np.float32).reshape(-1, N_FEATURES) for r in rows], np.array([r.y for r in rows], float)


def score_quality(docs: DataFrame, labels: DataFrame, threshold: float = 0.3, limit: int = SAMPLE, most_passages: int = SAMPLE_PASSAGES) -> DataFrame:
    """(doc_id, score, predicted) of each row of docs (doc_id, text), whole texts.

    labels (doc_id, quality): what to learn from, at most limit texts and most_passages passages of each; repeated labels of a doc_id count as their largest. Null and empty texts
    are one passage of zeros and get a score too; without any label the score is an untrained one. Repeated rows score alike."""
    prepare(docs.sparkSession)
    model = train(*sample_bags(docs, labels, limit, most_passages))

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            s = bag_scores(*raw_bytes(text_column(batch)), model)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(s), pa.array((s >= threshold).astype(np.int32))], names=["doc_id", "score", "predicted"])

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(work, "doc_id long, score double, predicted int")
