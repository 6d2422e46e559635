"""Exact repeated substrings, removed byte by byte.

Every string of `length` bytes that starts at two places or more is removed at all of them. No suffix array of the whole corpus
is built; it is narrowed down, without loss, to short strings over names:

1. Anchors. In each window of `length` bytes the least of its gram hashes is the anchor, so equal windows have equal anchors at
   the same offset. Anchors whose gram occurs once in the corpus are dropped, and with them all their windows.
2. Cores. Windows of an anchor whose offsets lie in one segment share all but a few bytes: the core. It gets a name (its hash),
   and what is left of the windows is the context: up to segment - 1 bytes to the left, the name, as many to the right.
3. Contexts that occur twice are repeats as a whole. Among the distinct contexts of a core, a suffix array over bytes and names
   (linear grouping, see suffixes) shows which windows repeat: segment symbols that two neighbours in the array share.

Whole copies are counted by digest and stand in once. Groups are only ever held if their number of distinct contexts is
bounded; the windows of larger ones are counted by key instead."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, prepare, raw_bytes, runs_of_rows, text_column, written
from .passages import SpanHashes
from .suffixes import suffix_array

LENGTH, SEGMENT = 400, 16
#: Distinct contexts of a core that one task may hold.
MOST_CONTEXTS = 2048
#: Symbols of one suffix array.
SYMBOLS = 1 << 16
PIECE_BITS = 18
NO_ID = -(1 << 63)


def anchors(data: np.ndarray, at: np.ndarray, length: int, gram: int, piece: int = 1 << PIECE_BITS) -> tuple[np.ndarray, ...]:
    """(text row, anchor, first window, last window, gram hash) of all runs of windows with one anchor; places are in data."""
    out = [(np.zeros(0, np.int64),) * 4 + (np.zeros(0, np.uint64),)]
    low_bits = np.uint64((1 << PIECE_BITS) - 1)
    for s in range(0, max(1, len(data) - length + 1), piece - length + 1):
        d = data[s : s + piece]
        n = len(d) - length + 1
        if n <= 0:
            break
        g = SpanHashes(d).of(np.arange(len(d) - gram + 1), np.arange(gram, len(d) + 1))
        least, size, width = g & ~low_bits | np.arange(len(g), dtype=np.uint64), 1, length - gram + 1
        while 2 * size <= width:
            least = np.minimum(least[:-size], least[size:])
            size *= 2
        if width > size:
            least = np.minimum(least[: size - width], least[width - size :])
        anchor = (least & low_bits).astype(np.int64)
        row = np.searchsorted(at, s + np.arange(n), "right") - 1
        whole = s + np.arange(n) + length <= at[row + 1]
        p = np.flatnonzero(whole)
        if len(p):
            new = np.flatnonzero(np.r_[True, (anchor[p[1:]] != anchor[p[:-1]]) | (row[p[1:]] != row[p[:-1]])])
            first, last = p[new], p[np.r_[new[1:], len(p)] - 1]
            out.append((row[first], s + anchor[first], s + first, s + last, g[anchor[first]]))
    return tuple(np.concatenate(x) for x in zip(*out, strict=True))


def contexts(left: list[bytes], right: list[bytes], names: list[int], segment: int) -> list[int]:
    """For each distinct context of each core, the windows in it that occur in another, as bits: bit x has x bytes to the left."""
    n = len(left)
    number = {c: i for i, c in enumerate(dict.fromkeys(names))}
    symbols: list[int] = []
    begin = []
    for k in range(n):
        begin.append(len(symbols))
        symbols += [n + b for b in left[k]]
        symbols.append(n + 256 + number[names[k]])
        symbols += [n + b for b in right[k]]
        symbols.append(k)  # ends are all different, so no match runs over one
    owner = [k for k in range(n) for _ in range(len(left[k]) + len(right[k]) + 2)]
    found = [0] * n
    before: list[int] = []
    at = -1
    for i in suffix_array(symbols):
        now = symbols[i : i + segment]
        if now == before and len(now) == segment:
            for j in (at, i):
                k = owner[j]
                found[k] |= 1 << (len(left[k]) - (j - begin[k]))
        before, at = now, i
    return found


def remove_repeats(docs: DataFrame, length: int = LENGTH, segment: int = SEGMENT, gram: int | None = None, most_contexts: int = MOST_CONTEXTS) -> DataFrame:
    """(doc_id, n_bytes, n_removed, n_spans, kept_sha256, has_repeats, spans ARRAY<STRUCT<begin, end>>): one row per input row.

    Texts are UTF-8 bytes, null and empty ones have none. Matches don't cross texts; overlapping ones within a text count.
    spans is null for a text that is gone as a whole copy. Repeated rows and rows of one doc_id are copies like any other;
    null doc_ids stay null. Other columns are not read. Texts of any length are read in pieces of 256 KB."""
    prepare(docs.sparkSession)
    gram = gram or max(1, length // 4)
    d = docs.select(F.coalesce(F.col("doc_id").cast("long"), F.lit(NO_ID)).alias("did"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            text = text_column(batch)
            data, at = raw_bytes(text)
            keys, shas, grams = [], [], []
            for a, b in runs_of_rows(at, 1 << PIECE_BITS):
                row, *_, h = anchors(data[at[a] : at[b]], at[a : b + 1] - at[a], length, gram)
                h = h.view(np.int64)
                ends = np.searchsorted(row, np.arange(b - a + 1))
                for i in range(b - a):
                    x, n = np.unique(h[ends[i] : ends[i + 1]], return_counts=True)
                    grams.append(np.concatenate([x, x[n > 1]]))  # twice in a text is as good as any more
                    t = data[at[a + i] : at[a + i + 1]]
                    keys.append(hashlib.md5(t).digest())
                    shas.append(hashlib.sha256(t).digest())
            sizes = pa.array(np.concatenate([[0], np.cumsum([len(x) for x in grams])]).astype(np.int32))
            arrays = pa.ListArray.from_arrays(sizes, pa.array(np.concatenate([*grams, np.zeros(0, np.int64)]).astype(np.int64)))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(keys, pa.binary()), pa.array(np.diff(at)), pa.array(shas, pa.binary()), arrays], names=["did", "key", "n_bytes", "sha", "grams"])

    base = written(d.mapInArrow(scan, "did long, key binary, n_bytes long, sha binary, grams array<long>"))
    copies = cut(base.groupBy("key").agg(F.count("*").alias("copies"), F.min("did").alias("did")))
    seen = copies.join(base.select("did", "key", "grams"), ["key", "did"]).select("did", "key", F.explode("grams").alias("gram"))
    again = seen.groupBy("gram").count().where("count > 1").select("gram")
    near = seen.join(again, "gram").groupBy("did", "key").agg(F.collect_set("gram").alias("grams"))
    text_key = F.unhex(F.md5("text"))
    held = written(d.withColumn("key", text_key).join(near, ["did", "key"]).select(F.monotonically_increasing_id().alias("ref"), "did", "key", "text", "grams"))

    def segments(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        core_size = length - segment + 1
        for batch in batches:
            text = text_column(batch)
            data, at = raw_bytes(text)
            refs = batch.column(0).to_numpy()
            wanted = batch.column(2)
            for a, b in runs_of_rows(at, 1 << PIECE_BITS):
                part, offsets = data[at[a] : at[b]], at[a : b + 1] - at[a]
                row, anchor, first, last, h = anchors(part, offsets, length, gram)
                h = h.view(np.int64)
                ends = np.searchsorted(row, np.arange(b - a + 1))
                keep = np.zeros(len(row), bool)
                for i in range(b - a):
                    keep[ends[i] : ends[i + 1]] = np.isin(h[ends[i] : ends[i + 1]], wanted[a + i].values.to_numpy())
                row, anchor, first, last = (x[keep] for x in (row, anchor, first, last))
                raw = part.tobytes()
                names, lefts, rights, who, where = [], [], [], [], []
                for r, x, p1, p2 in zip(row.tolist(), anchor.tolist(), first.tolist(), last.tolist(), strict=True):
                    base_at, ref = int(offsets[r]), int(refs[a + r])
                    for s in range((x - p2) // segment, (x - p1) // segment + 1):
                        most, least = min(segment * s + segment - 1, x - p1), max(segment * s, x - p2)
                        c = x - segment * s
                        names.append(xxhash.xxh3_64_intdigest(raw[c : c + core_size]) - (1 << 63))
                        lefts.append(raw[x - most : c])
                        rights.append(raw[c + core_size : x - least + length])
                        who.append(ref)
                        where.append(c - base_at)
                    if len(names) >= 1 << 16:
                        yield pa.RecordBatch.from_arrays([pa.array(names, pa.int64()), pa.array(lefts, pa.binary()), pa.array(rights, pa.binary()), pa.array(who, pa.int64()), pa.array(where, pa.int64())], names=["core", "l", "r", "ref", "at"])
                        names, lefts, rights, who, where = [], [], [], [], []
                if names:
                    yield pa.RecordBatch.from_arrays([pa.array(names, pa.int64()), pa.array(lefts, pa.binary()), pa.array(rights, pa.binary()), pa.array(who, pa.int64()), pa.array(where, pa.int64())], names=["core", "l", "r", "ref", "at"])

    members = written(held.select("ref", "text", "grams").mapInArrow(segments, "core long, l binary, r binary, ref long, at long"))
    distinct = cut(members.groupBy("core", "l", "r").agg(F.count("*").alias("n")))
    shared = distinct.groupBy("core").agg(F.count("*").alias("kinds"))
    kinds = distinct.join(shared.where("kinds > 1"), "core")
    whole = distinct.where("n > 1").select("core", "l", "r", (F.lit(segment - 1) - F.octet_length("r")).alias("lo"), F.octet_length("l").alias("hi"))

    def sorted_suffixes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names, lefts, rights = [], [], []

        def out() -> pa.RecordBatch:
            bits = contexts(lefts, rights, names, segment)
            b = pa.RecordBatch.from_arrays([pa.array(names, pa.int64()), pa.array(lefts, pa.binary()), pa.array(rights, pa.binary()), pa.array(bits, pa.int64())], names=["core", "l", "r", "bits"])
            names.clear()
            lefts.clear()
            rights.clear()
            return b

        for batch in batches:
            for core, l, r in zip(*(batch.column(i).to_pylist() for i in range(3)), strict=True):
                if names and core != names[-1] and len(names) * 2 * segment >= SYMBOLS:
                    yield out()
                names.append(core)
                lefts.append(l)
                rights.append(r)
        if names:
            yield out()

    few = kinds.where(F.col("kinds") <= most_contexts).select("core", "l", "r").repartition("core").sortWithinPartitions("core")
    by_array = few.mapInArrow(sorted_suffixes, "core long, l binary, r binary, bits long").where("bits <> 0")
    # what one task could not hold: each window of each context is a key
    x = F.sequence(F.lit(segment - 1) - F.octet_length("r"), F.octet_length("l"))
    windows = kinds.where(F.col("kinds") > most_contexts).select("core", "l", "r", F.explode(x).alias("x"))
    windows = windows.withColumn("w", F.concat(F.expr("substring(l, length(l) - x + 1, x)"), F.expr(f"substring(r, 1, {segment - 1} - x)")))
    twice = windows.groupBy("core", "x", "w").count().where("count > 1").select("core", "x", "w")
    by_key = windows.join(twice, ["core", "x", "w"]).groupBy("core", "l", "r").agg(F.expr("bit_or(shiftleft(1L, x))").alias("bits"))
    low = F.bit_count(F.col("bits").bitwiseAND(-F.col("bits")) - 1).cast("int")
    high = F.floor(F.log2(F.col("bits").cast("double"))).cast("int")
    part = by_array.unionByName(by_key).select("core", "l", "r", low.alias("lo"), high.alias("hi"))
    # a table of its own: both sides of the join below are then dealt by exchanges that can be split where a context is frequent
    found = cut(whole.unionByName(part).groupBy("core", "l", "r").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi")))
    spans = members.join(found, ["core", "l", "r"]).select("ref", F.struct((F.col("at") - F.col("hi")).alias("begin"), (F.col("at") - F.col("lo") + length).alias("end")).alias("s"))
    per_text = spans.groupBy("ref").agg(F.collect_set("s").alias("s"))

    def strip(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            removed, runs, shas, all_spans = [], [], [], []
            for text, s in zip(text_column(batch), batch.column(3), strict=True):
                t = text.as_buffer().to_pybytes()
                begin, end = (s.values.field(i).to_numpy() for i in (0, 1))
                order = np.argsort(begin, kind="stable")
                begin, end = begin[order], np.maximum.accumulate(end[order])
                new = np.flatnonzero(np.r_[True, begin[1:] > end[:-1]])
                b, e = begin[new], end[np.r_[new[1:], len(end)] - 1]
                digest, at = hashlib.sha256(), 0
                for i, j in zip(b.tolist(), e.tolist(), strict=True):
                    digest.update(t[at:i])
                    at = j
                digest.update(t[at:])
                removed.append(int((e - b).sum()))
                runs.append(len(b))
                shas.append(digest.digest())
                all_spans.append([{"begin": i, "end": j} for i, j in zip(b.tolist(), e.tolist(), strict=True)])
            yield pa.RecordBatch.from_arrays(
                [batch.column(1), batch.column(0), pa.array(removed, pa.int64()), pa.array(runs, pa.int64()), pa.array(shas, pa.binary()), pa.array(all_spans, pa.list_(pa.struct([("begin", pa.int64()), ("end", pa.int64())])))],
                names=["did", "key", "n_removed", "n_spans", "rest", "spans"],
            )

    single = copies.where("copies = 1").select("key")
    stripped = held.join(per_text, "ref").join(single, "key", "left_semi").select("key", "did", "text", "s")
    stripped = stripped.mapInArrow(strip, "did long, key binary, n_removed long, n_spans long, rest binary, spans array<struct<begin:long,end:long>>")
    gone = (F.col("copies") > 1) & (F.col("n_bytes") >= length)
    nothing = F.lit(hashlib.sha256(b"").hexdigest())
    # one table of all texts, so that the join with their copies stands alone and a text with many of them can be split
    of_text = written(copies.select("key", "copies").join(stripped.drop("did"), "key", "left"))
    return (
        base.select("did", "key", "n_bytes", "sha")
        .join(of_text, "key")
        .select(
            F.nullif("did", F.lit(NO_ID)).alias("doc_id"),
            "n_bytes",
            F.when(gone, F.col("n_bytes")).otherwise(F.coalesce("n_removed", F.lit(0))).alias("n_removed"),
            F.when(gone, F.lit(1)).otherwise(F.coalesce("n_spans", F.lit(0))).cast("long").alias("n_spans"),
            F.when(gone, nothing).otherwise(F.lower(F.hex(F.coalesce("rest", "sha")))).alias("kept_sha256"),
            (gone | F.coalesce(F.col("n_removed") > 0, F.lit(False))).alias("has_repeats"),
            "spans",
        )
    )
