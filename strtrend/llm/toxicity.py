"""Toxicity by a classifier chain.

The chain's links are linear models over the presence of hashed words and word beginnings. Each link predicts one category and
also reads the probabilities of the links before it. In training those come from out-of-fold predictions, so that a later link
does not trust an earlier one more than it deserves.

A table with a column for each category is used as it is. Where labels hold only one flag, the categories before it are kinds
of flagged texts, found by grouping the flagged texts of the sample by the words that mark them; the flag itself is the last
link and gives the verdict."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import prepare, raw_bytes, text_column
from .passages import SpanHashes, batches_of_texts, lower, word_starts

#: Bounds of the training sample: texts, and distinct features of a text (of those with more, a seeded part; all are scored whole).
SAMPLE, SAMPLE_FEATURES = 6000, 1 << 14
#: Hashed features, how many of them are kept, and the lengths in bytes of word beginnings.
BUCKETS, KEPT, BEGINNINGS = 1 << 20, 1000, (4, 5, 6)
KINDS, FOLDS = 3, 5


def buckets(data: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(text row, bucket) of each word and word beginning; repeats stay."""
    low = lower(data)
    a, b = word_starts(low, at)
    if not len(a):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    row = np.searchsorted(at, a, "right") - 1
    hashes = SpanHashes(low)
    mask = np.uint64(BUCKETS - 1)
    out = [hashes.of(a, b) & mask]
    rows = [row]
    for n in BEGINNINGS:
        long = b - a > n
        out.append((hashes.of(a[long], a[long] + n) + np.uint64(n)) & mask)
        rows.append(row[long])
    return np.concatenate(rows), np.concatenate(out).astype(np.int64)


def logistic(x: np.ndarray, before: np.ndarray, y: np.ndarray, steps: int = 120, l2: float = 3e-4) -> np.ndarray:
    """Weights of x, of before and, last, the bias; Adam over the whole sample, from the naive Bayes weights of x, so that few
    labels do too. Rare classes are weighted up by the square root."""
    k = x.shape[1]
    w, m, v = (np.zeros(k + before.shape[1] + 1) for _ in range(3))
    if not len(x):
        return w
    rare = np.sqrt(max((y == 0).sum(), 1) / max((y == 1).sum(), 1))
    weight = np.where(y == 1, rare, 1 / rare)
    weight /= weight.sum()
    on, off = (np.asarray((y == c).astype(np.float32) @ x, float) for c in (1, 0))
    w[:k] = np.log((on + 0.5) / ((y == 1).sum() + 1)) - np.log((off + 0.5) / ((y == 0).sum() + 1))
    w[:k] *= 3 / max(1.0, np.abs(x @ w[:k].astype(np.float32)).mean())
    w[-1] = -np.median(x @ w[:k].astype(np.float32))
    for t in range(1, steps + 1):
        p = 1 / (1 + np.exp(-(x @ w[:k].astype(np.float32) + before @ w[k:-1] + w[-1]).clip(-40, 40)))
        d = (p - y) * weight
        g = np.concatenate([d.astype(np.float32) @ x, d @ before, [d.sum()]])
        g[:-1] += l2 * w[:-1]
        m += 0.1 * (g - m)
        v += 0.001 * (g * g - v)
        w -= 0.1 * (1 - 0.8 * t / steps) * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-9)
    return w


def predicted(x: np.ndarray, before: np.ndarray, w: np.ndarray) -> np.ndarray:
    k = x.shape[1]
    return 1 / (1 + np.exp(-(x @ w[:k].astype(np.float32) + before @ w[k:-1] + w[-1]).clip(-40, 40)))


def best_cut(p: np.ndarray, y: np.ndarray) -> float:
    """The threshold of greatest F1 on out-of-fold probabilities; where several do, the middle of the widest gap."""
    if not y.any():
        return 2.0  # nothing to learn from: nothing is toxic
    order = np.argsort(-p, kind="stable")
    hits = np.cumsum(y[order])
    f1 = 2 * hits / (np.arange(1, len(p) + 1) + y.sum())
    i = int(f1.argmax())
    low = p[order[i + 1]] if i + 1 < len(p) else 0.0
    return float(np.clip((p[order[i]] + low) / 2, 0.1, 0.9))


def kinds_of(x: np.ndarray, k: int, seed: int = 3) -> np.ndarray:
    """Groups of rows by direction, a few rounds of spherical k-means from seeded rows."""
    if not len(x):
        return np.zeros(0, np.int64)
    u = x / np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-9)
    centre = u[np.random.default_rng(seed).permutation(len(u))[:k]]
    for _ in range(15):
        which = (u @ centre.T).argmax(1)
        centre = np.stack([u[which == i].sum(0) if (which == i).any() else centre[i] for i in range(len(centre))])
        centre /= np.maximum(np.linalg.norm(centre, axis=1, keepdims=True), 1e-9)
    return which


@dataclass
class Chain:
    names: list[str]
    column: np.ndarray  # of each bucket: its feature, or -1
    links: list[np.ndarray]
    width: int
    cut: float  # of the last link

    def scores(self, data: np.ndarray, at: np.ndarray) -> np.ndarray:
        """Probabilities of whole texts of any length."""
        n = len(at) - 1
        seen = [np.zeros(0, np.int64)]
        for first, piece, offsets in batches_of_texts(data, at, whole_words=True):
            row, bucket = buckets(piece, offsets)
            f = self.column[bucket].astype(np.int64)
            keep = f >= 0
            seen.append(np.unique((row[keep] + first) * self.width + f[keep]))
        cell = np.unique(np.concatenate(seen))
        row, f = cell // max(self.width, 1), cell % max(self.width, 1)
        out = np.zeros((n, 0))
        for w in self.links:
            z = np.bincount(row, weights=w[f], minlength=n) + out @ w[self.width : -1] + w[-1]
            out = np.column_stack([out, 1 / (1 + np.exp(-z.clip(-40, 40)))])
        return out


def train(texts: list[np.ndarray], labels: dict[str, np.ndarray], flag: str) -> Chain:
    """texts: distinct buckets of each; labels: 0/1 for each category, in the chain's order, flag last or alone."""
    n = len(texts)
    y = labels[flag]
    row = np.repeat(np.arange(n), [len(t) for t in texts])
    cell = np.concatenate([*texts, np.zeros(0, np.int64)]).astype(np.int64)
    pos = np.bincount(cell[y[row] == 1], minlength=BUCKETS) if n else np.zeros(BUCKETS)
    neg = np.bincount(cell[y[row] == 0], minlength=BUCKETS) if n else np.zeros(BUCKETS)
    n1, n0 = max(int(y.sum()), 1), max(int(n - y.sum()), 1)
    p, q = (pos + 0.5) / (n1 + 1), (neg + 0.5) / (n0 + 1)
    gain = np.abs(p * np.log(p / q)) + np.abs(q * np.log(q / p))
    gain[(pos + neg) < 4] = 0
    best = np.argsort(-gain, kind="stable")[:KEPT]
    best = best[gain[best] > 0]
    column = np.full(BUCKETS, -1, np.int16)
    column[best] = np.arange(len(best))
    x = np.zeros((n, len(best)), np.float32)
    f = column[cell]
    x[row[f >= 0], f[f >= 0]] = 1
    if list(labels) == [flag]:
        marks = (p > 3 * q)[best]
        hit = np.flatnonzero(y == 1)
        which = kinds_of(x[hit][:, marks] if len(hit) else x[:0], KINDS)
        order = np.argsort(-np.bincount(which, minlength=KINDS), kind="stable")
        named = {}
        for i, g in enumerate(order):
            named[f"kind_{i + 1}"] = np.zeros(n)
            named[f"kind_{i + 1}"][hit[which == g]] = 1
        labels = named | labels
    fold = np.arange(n) % FOLDS
    links, before, ahead = [], np.zeros((n, 0)), np.zeros(n)
    for target in labels.values():
        links.append(logistic(x, before, target))
        ahead = np.zeros(n)
        for k in range(FOLDS):
            out = fold == k
            if out.any() and not out.all():
                ahead[out] = predicted(x[out], before[out], logistic(x[~out], before[~out], target[~out], steps=60))
        before = np.column_stack([before, ahead])
    return Chain(list(labels), column, links, len(best), best_cut(ahead, y))


def fit(docs: DataFrame, labels: DataFrame, categories: list[str] | None = None, flag: str = "toxic", limit: int = SAMPLE, most_features: int = SAMPLE_FEATURES) -> Chain:
    """A chain learned from at most limit labelled texts, the first by a hash of doc_id, and at most most_features of the distinct
    features of each; buckets, not texts, reach the driver."""
    prepare(docs.sparkSession)
    names = [*(categories or []), flag]
    y = labels.where("doc_id is not null and " + " and ".join(f"`{c}` in (0, 1)" for c in names)).groupBy("doc_id").agg(*(F.max(c).cast("int").alias(f"y{i}") for i, c in enumerate(names)))
    picked = y.orderBy(F.xxhash64("doc_id"), "doc_id").limit(limit).select("doc_id", F.array(*(f"y{i}" for i in range(len(names)))).alias("y"))
    d = docs.select("doc_id", F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            data, at = raw_bytes(text_column(batch))
            out = [np.zeros(0, np.int64)] * batch.num_rows
            for first, piece, offsets in batches_of_texts(data, at, whole_words=True):
                row, bucket = buckets(piece, offsets)
                both = np.unique(row * BUCKETS + bucket)
                ends = np.searchsorted(both, np.arange(len(offsets)) * BUCKETS)
                for i in range(len(offsets) - 1):
                    own = both[ends[i] : ends[i + 1]] % BUCKETS
                    out[first + i] = np.union1d(out[first + i], own) if len(out[first + i]) else own  # a long text comes in pieces
            for i, own in enumerate(out):
                if len(own) > most_features:
                    out[i] = np.sort(own[np.argsort(own * 0x9E3779B1 % BUCKETS, kind="stable")[:most_features]])
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), pa.array([own.astype(np.int32).tobytes() for own in out], pa.binary())], names=["doc_id", "y", "cells"])

    rows = d.join(F.broadcast(picked), "doc_id").select("doc_id", "text", "y").mapInArrow(work, "doc_id long, y array<int>, cells binary").collect()
    rows.sort(key=lambda r: (hash(r.doc_id * 2654435761 % 4294967296), r.doc_id, bytes(r.cells)))
    return train([np.frombuffer(r.cells, np.int32) for r in rows], {c: np.array([r.y[i] for r in rows], float) for i, c in enumerate(names)}, flag)


def score_toxicity(docs: DataFrame, labels: DataFrame, threshold: float | None = None, **how) -> DataFrame:
    """(doc_id, toxicity, toxic, chain ARRAY<DOUBLE>) of each row of docs (doc_id, text), whole texts; chain holds the
    probabilities of all links in order, toxicity is the last. threshold: by default the one of best F1 out of fold.

    Null and empty texts have no features and get the score of none. Repeated labels of a doc_id count as their largest; without
    any label nothing is toxic. Repeated rows score alike; other columns are not read."""
    chain = fit(docs, labels, **how)
    least = chain.cut if threshold is None else threshold

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            p = chain.scores(*raw_bytes(text_column(batch)))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(p[:, -1]), pa.array(p[:, -1] >= least), pa.array(list(p), pa.list_(pa.float64()))], names=["doc_id", "toxicity", "toxic", "chain"])

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(work, "doc_id long, toxicity double, toxic boolean, chain array<double>")


def without_toxic(docs: DataFrame, labelled: DataFrame, labels: DataFrame, threshold: float | None = None, **how) -> DataFrame:
    """The rows of docs, all columns, that a chain learned from labelled and labels does not reject; texts don't move."""
    chain = fit(labelled, labels, **how)
    least = chain.cut if threshold is None else threshold

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            p = chain.scores(*raw_bytes(text_column(batch)))
            yield batch.filter(pa.array(p[:, -1] < least))

    return docs.mapInArrow(work, docs.schema)
