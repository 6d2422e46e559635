"""Benchmark decontamination by greedy string tiling.

Documents and benchmark items are sequences of lower-cased words. Pairs that share a seed of a few words are tiled: the longest
common runs of words that don't overlap what is marked already are found by running Karp-Rabin hashes and marked, longest first,
until none of the shortest length is left. The share of an item that its tiles cover doesn't depend on their order, so a
passage that was cut up and reordered is caught as well."""

from __future__ import annotations

import hashlib
import heapq
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import prepare, raw_bytes, text_column, written
from .passages import SpanHashes, batches_of_texts, lower, word_starts

SEED_WORDS = 5
#: Bytes of a benchmark that is broadcast whole; larger ones meet the documents in a join behind a filter of so many bits at most.
SLICE, FILTER_BITS = 8 << 20, 1 << 29
BASE = 0x9E3779B97F4A7C15


def word_hashes(data: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all words, and len(at) offsets into them."""
    parts, count = [np.zeros(0, np.uint64)], np.zeros(len(at) - 1, np.int64)
    for first, piece, offsets in batches_of_texts(data, at, whole_words=True):
        low = lower(piece)
        a, b = word_starts(low, offsets)
        parts.append(SpanHashes(low).of(a, b))
        np.add.at(count, first + np.searchsorted(offsets, a, "right") - 1, 1)
    return np.concatenate(parts), np.concatenate([[0], np.cumsum(count)])


def run_hashes(words: np.ndarray, length: int) -> np.ndarray:
    """Karp-Rabin hash of each run of length words, by doubling: as many additions as bits in length."""
    n = len(words) - length + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    out, done = np.zeros(n, np.uint64), 0
    block, size = words, 1
    rest = length
    while rest:
        if rest & 1:
            out = out * np.uint64(pow(BASE, size, 1 << 64)) + block[done : done + n]
            done += size
        rest >>= 1
        if rest:
            block = block[: len(block) - size] * np.uint64(pow(BASE, size, 1 << 64)) + block[size:]
            size *= 2
    return out


def free_runs(marked: np.ndarray, length: int) -> np.ndarray:
    """Where a run of length unmarked words begins."""
    sums = np.concatenate([[0], np.cumsum(marked)])
    return sums[length:] == sums[:-length]


def tiles(item: np.ndarray, doc: np.ndarray, shortest: int) -> list[tuple[int, int, int]]:
    """(place in item, place in doc, length) of the tiles. Ties go to the first place in the item, then in the document."""
    in_item, in_doc = np.zeros(len(item), bool), np.zeros(len(doc), bool)
    out: list[tuple[int, int, int]] = []
    search = max(shortest, min(len(item), len(doc)))
    while search >= shortest and len(item) >= search and len(doc) >= search:
        a, b = run_hashes(item, search), run_hashes(doc, search)
        ia, ib = np.flatnonzero(free_runs(in_item, search)), np.flatnonzero(free_runs(in_doc, search))
        ib = ib[np.isin(b[ib], a[ia])]
        by = np.argsort(a[ia], kind="stable")
        keys = a[ia][by]
        lo, hi = np.searchsorted(keys, b[ib], "left"), np.searchsorted(keys, b[ib], "right")
        heap = []
        seen: set[tuple[int, int]] = set()
        for j, x, y in zip(ib.tolist(), lo.tolist(), hi.tolist(), strict=True):
            for i in ia[by[x:y]].tolist():
                if (i - 1, j - 1) not in seen:  # else it is inside a longer match
                    n = 0
                    while i + n < len(item) and j + n < len(doc) and item[i + n] == doc[j + n] and not in_item[i + n] and not in_doc[j + n]:
                        n += 1
                    if n >= search:
                        heapq.heappush(heap, (-n, i, j))
                seen.add((i, j))
        while heap:
            n, i, j = heapq.heappop(heap)
            used = in_item[i : i - n] | in_doc[j : j - n]
            if not used.any():
                in_item[i : i - n] = in_doc[j : j - n] = True
                out.append((i, j, -n))
                continue
            edge = np.flatnonzero(np.diff(np.concatenate([[1], used.view(np.int8), [1]])))
            for x, y in zip(edge[::2].tolist(), edge[1::2].tolist(), strict=True):  # what is left of it between the marks
                if y - x >= search:
                    heapq.heappush(heap, (x - y, i + x, j + x))
        search = search // 2 if search // 2 > shortest else (shortest if search > shortest else 0)
    return out


class Items:
    """A small benchmark, as seeds."""

    def __init__(self, rows: list[tuple[int, str]], seed: int):
        self.ids = [r[0] for r in rows]
        data, at = raw_bytes(pa.array([r[1] or "" for r in rows], pa.large_string()))
        words, ends = word_hashes(data, at)
        self.words = [words[a:b] for a, b in zip(ends[:-1], ends[1:], strict=True)]
        by: dict[int, list[tuple[np.ndarray, np.ndarray]]] = {}
        for k, w in enumerate(self.words):
            if len(w):
                n = min(seed, len(w))
                h = np.unique(run_hashes(w, n))
                by.setdefault(n, []).append((h, np.full(len(h), k)))
        self.seeds = {}
        for n, parts in by.items():
            h, k = (np.concatenate(x) for x in zip(*parts, strict=True))
            order = np.argsort(h, kind="stable")
            self.seeds[n] = h[order], k[order]

    def near(self, words: np.ndarray, doc: np.ndarray) -> np.ndarray:
        """(document, item, seed length) triples that share a seed; words of all documents, and the document of each."""
        found = [np.zeros((0, 3), np.int64)]
        for n, (h, k) in self.seeds.items():
            runs = run_hashes(words, n)
            place = np.minimum(np.searchsorted(h, runs), len(h) - 1)
            hit = np.flatnonzero((h[place] == runs) & (doc[: len(runs)] == doc[n - 1 :])) if len(runs) else np.zeros(0, np.int64)
            lo, hi = np.searchsorted(h, runs[hit], "left"), np.searchsorted(h, runs[hit], "right")
            which = np.repeat(lo, hi - lo) + np.arange((hi - lo).sum()) - np.repeat(np.cumsum(hi - lo) - (hi - lo), hi - lo)
            found.append(np.unique(np.stack([np.repeat(doc[hit], hi - lo), k[which], np.full(len(which), n)], 1), axis=0))
        return np.concatenate(found)


def benchmark_bytes(benchmark: DataFrame) -> int:
    return benchmark.agg(F.sum(F.octet_length(F.coalesce(F.col("text").cast("string"), F.lit(""))) + 64)).first()[0] or 0


def whole_items(benchmark: DataFrame) -> list[tuple[int, str]]:
    """The items of a benchmark that is known to be small."""
    items = benchmark.select(F.col("item_id").cast("long"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    return sorted(((r[0], r[1]) for r in items.collect()), key=lambda r: (r[0] is None, r[0] or 0, r[1]))


def _distinct_seeds(words: np.ndarray, seed: int) -> np.ndarray:
    return np.unique(run_hashes(words, min(seed, len(words)))) if len(words) else words


def seed_bits(seeds: DataFrame, n: int) -> np.ndarray:
    """A bit for each seed's hash: 8 bits a seed up to FILTER_BITS in all, made in parts on the executors. What has no bit is no seed."""
    bits = min(FILTER_BITS, max(1 << 15, 1 << (8 * n - 1).bit_length()))
    at = F.col("h").bitwiseAND(F.lit(bits - 1))

    def parts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            marks = np.zeros((batch.num_rows, 1 << 15), np.uint8)
            for i, x in enumerate(batch.column(1)):
                marks[i, x.values.to_numpy()] = 1
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([m.tobytes() for m in np.packbits(marks, axis=1, bitorder="little")], pa.binary())], names=["part", "bits"])

    grouped = seeds.groupBy(F.shiftrightunsigned(at, 15).alias("part")).agg(F.collect_set(at.bitwiseAND(F.lit((1 << 15) - 1)).cast("int")).alias("b"))
    out = np.zeros((bits >> 15, 1 << 12), np.uint8)
    for r in grouped.mapInArrow(parts, "part long, bits binary").toLocalIterator():
        out[r.part] = np.frombuffer(r.bits, np.uint8)
    return out.ravel()


def joined_pairs(docs: DataFrame, benchmark: DataFrame, threshold: float, seed: int) -> DataFrame:
    """(doc_id, raw, item_id, item_words, covered, n_tiles, share) for benchmarks that no worker can hold: documents and items meet in an
    equi-join of their seeds' hashes. raw is the digest of the text.

    A filter of one bit or more a seed, of bounded size, is all that is broadcast; of the documents only seeds that pass it, and
    the words of documents that have any, leave their place. Frequent seeds and items are split by the joins."""
    spark = docs.sparkSession

    def item_words(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            words, ends = word_hashes(*raw_bytes(text_column(batch)))
            own = [words[a:b] for a, b in zip(ends[:-1], ends[1:], strict=True)]
            seeds = [_distinct_seeds(w, seed).view(np.int64) for w in own]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([w.tobytes() for w in own], pa.binary()), pa.array([min(seed, len(w)) for w in own], pa.int32()), pa.array(seeds, pa.list_(pa.int64()))], names=["item_id", "item", "n", "seeds"])

    items = benchmark.select(F.col("item_id").cast("long"), F.col("text").cast("string")).mapInArrow(item_words, "item_id long, item binary, n int, seeds array<long>")
    items = written(items.where("n > 0").withColumn("k", F.monotonically_increasing_id()))
    seeds = written(items.select("k", "n", F.explode("seeds").alias("h")))
    lengths = sorted(r[0] for r in items.select("n").distinct().collect())  # at most seed numbers
    shared = spark.sparkContext.broadcast(seed_bits(seeds, max(1, seeds.count())))

    def doc_words(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        marks = shared.value
        mask = np.uint64(8 * len(marks) - 1)
        for batch in batches:
            text = text_column(batch)
            data, at = raw_bytes(text)
            words, ends = word_hashes(data, at)
            ids, raws, own, hits = [], [], [], []
            for i in range(batch.num_rows):
                w = words[ends[i] : ends[i + 1]]
                found = [np.zeros(0, np.uint64)]
                for n in lengths:
                    h = run_hashes(w, n)
                    b = (h & mask).astype(np.int64)
                    found.append(h[(marks[b >> 3] >> (b & 7).astype(np.uint8)) & 1 == 1])
                hit = np.unique(np.concatenate(found))
                if len(hit):
                    ids.append(batch.column(0)[i].as_py())
                    raws.append(hashlib.md5(data[at[i] : at[i + 1]].tobytes()).hexdigest())
                    own.append(w.tobytes())
                    hits.append(hit.view(np.int64))
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(raws, pa.string()), pa.array(own, pa.binary()), pa.array(hits, pa.list_(pa.int64()))], names=["doc_id", "raw", "doc", "hits"])

    held = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(doc_words, "doc_id long, raw string, doc binary, hits array<long>")
    held = written(held.withColumn("ref", F.monotonically_increasing_id()))
    near = written(held.select("ref", F.explode("hits").alias("h")).join(seeds, "h").select("ref", "k", "n").distinct())
    both = near.join(items.select("k", "item_id", "item"), "k").join(held.select("ref", "doc_id", "raw", "doc"), "ref").select("doc_id", "raw", "item_id", "item", "doc", "n")

    def tiled(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keep, cells = [], []
            for i, (item, doc, n) in enumerate(zip(batch.column(3), batch.column(4), batch.column(5).to_pylist(), strict=True)):
                w = np.frombuffer(item.as_buffer(), np.uint64)
                found = tiles(w, np.frombuffer(doc.as_buffer(), np.uint64), n)
                covered = sum(t[2] for t in found)
                if covered >= threshold * len(w):
                    keep.append(i)
                    cells.append((len(w), covered, len(found), covered / len(w)))
            columns = zip(*cells, strict=True) if cells else ([], [], [], [])
            kept = [batch.column(j).take(pa.array(keep, pa.int64())) for j in range(3)]
            yield pa.RecordBatch.from_arrays([*kept, *(pa.array(c, t) for c, t in zip(columns, (pa.int32(), pa.int32(), pa.int32(), pa.float64()), strict=True))], names=["doc_id", "raw", "item_id", "item_words", "covered", "n_tiles", "share"])

    return both.mapInArrow(tiled, "doc_id long, raw string, item_id long, item_words int, covered int, n_tiles int, share double")


def coverage(docs: DataFrame, benchmark: DataFrame, threshold: float = 0.5, seed: int = SEED_WORDS, most: int = SLICE) -> DataFrame:
    """(doc_id, item_id, item_words, covered, n_tiles, share): the pairs whose tiles cover at least threshold of the item.

    Words are runs of letters, digits and bytes above 127, A-Z lower-cased. Items of fewer words than a seed must appear whole;
    items and texts that are null, empty or without words match nothing. Repeated documents and items give rows each. A benchmark
    of up to most bytes is broadcast, a larger one meets the documents in an equi-join; the rows are the same."""
    spark = docs.sparkSession
    prepare(spark)
    kind = "doc_id long, item_id long, item_words int, covered int, n_tiles int, share double"
    if benchmark_bytes(benchmark) > most:
        return joined_pairs(docs, benchmark, threshold, seed).drop("raw")
    shared = spark.sparkContext.broadcast(Items(whole_items(benchmark), seed))

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        items = shared.value
        for batch in batches:
            words, ends = word_hashes(*raw_bytes(text_column(batch)))
            doc = np.repeat(np.arange(batch.num_rows), np.diff(ends))
            rows = []
            for i, k, n in items.near(words, doc).tolist():
                found = tiles(items.words[k], words[ends[i] : ends[i + 1]], n)
                covered, size = sum(t[2] for t in found), len(items.words[k])
                if covered >= threshold * size:
                    rows.append((i, items.ids[k], size, covered, len(found), covered / size))
            if rows:
                i, *rest = zip(*rows, strict=True)
                yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(i)), *map(pa.array, rest, (pa.int64(), pa.int32(), pa.int32(), pa.int32(), pa.float64()))], names=[c.split()[0] for c in kind.split(", ")])

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(work, kind)


def without_contaminated(docs: DataFrame, benchmark: DataFrame, threshold: float = 0.5, seed: int = SEED_WORDS, most: int = SLICE) -> DataFrame:
    """The rows of docs, all columns, that no item is covered in by at least threshold; a broadcast benchmark filters where the text is, with a
    larger one rows go by doc_id and text. Repeated rows share their fate; null and empty texts stay."""
    spark = docs.sparkSession
    prepare(spark)
    if benchmark_bytes(benchmark) > most:
        bad = written(joined_pairs(docs, benchmark, threshold, seed).select(F.col("doc_id").alias("doc_id_"), F.col("raw").alias("raw_")).distinct())
        raw = F.md5(F.coalesce(F.col("text").cast("string"), F.lit("")).cast("binary"))
        return docs.join(bad, F.col("doc_id").cast("long").eqNullSafe(F.col("doc_id_")) & (raw == F.col("raw_")), "left_anti")
    shared = spark.sparkContext.broadcast(Items(whole_items(benchmark), seed))

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        items = shared.value
        for batch in batches:
            words, ends = word_hashes(*raw_bytes(text_column(batch)))
            doc = np.repeat(np.arange(batch.num_rows), np.diff(ends))
            keep = np.ones(batch.num_rows, bool)
            for i, k, n in items.near(words, doc).tolist():
                if keep[i]:
                    covered = sum(t[2] for t in tiles(items.words[k], words[ends[i] : ends[i + 1]], n))
                    keep[i] = covered < threshold * len(items.words[k])
            yield batch.filter(pa.array(keep))

    return docs.mapInArrow(work, docs.schema)
