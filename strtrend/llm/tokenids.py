"""Token-ID output in training order.

Documents are cut into sequences of at most seq_len tokens. A keyed Feistel network permutes the sequence numbers (document
number times the most sequences of a document, plus the place in its document); cycle-walking repeats the network until the
result lies in the domain again, so any domain size works. Equal ranges of the permuted numbers are the shards, each written by
one task in order; a sequence's global slot is its place over all shards. Records have a fixed stride, so slot s of a shard
begins at s * stride and a reader resumes from a number alone.

A record: doc_id int64, place int32, n_tokens int32, seq_len token ids (little-endian, padded), one line feed. Spark's own
writer commits the files, so a lost executor leaves no half shard, on any file system that Spark can write."""

from __future__ import annotations

import base64
import hashlib
import math
import re
import sys
import unicodedata
from collections.abc import Iterator
from functools import cache, lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import prepare, text_column
from .tokencount import WHITE

SEQ_LEN = 512
SHARD_BYTES = 8 << 20
ROUNDS = 6
MOST_WORDS = 200_000
HEADER = 16
#: So many shards' first slots are broadcast; those of more are joined with a shuffle.
BROADCAST_SHARDS = 1_000_000


def _ranges(kind: str, most: int) -> str:
    points = [c for c in range(most + 1) if unicodedata.category(chr(c))[0] == kind]
    cuts = [i for i in range(1, len(points)) if points[i] != points[i - 1] + 1]
    return "".join(f"{re.escape(chr(points[a]))}-{re.escape(chr(points[b - 1]))}" for a, b in zip([0, *cuts], [*cuts, len(points)], strict=True))


@cache
def pattern(most: int = sys.maxunicode) -> re.Pattern:
    """The byte-level pre-tokens: contractions, then runs of letters, numbers, signs and white space. most: the largest code
    point of the text; small classes are bit tables and much faster than lists of ranges."""
    letter, number, white = _ranges("L", most), _ranges("N", most), "".join(re.escape(chr(c)) for c in WHITE if c <= most)
    return re.compile(f"'(?:[stmd]|re|ve|ll)| ?[{letter}]+| ?[{number}]+| ?[^{white}{letter}{number}]+|[{white}]+(?![^{white}])|[{white}]+")


def pre_tokens(text: str) -> list[str]:
    try:
        text.encode("latin-1")
        most = 0xFF
    except UnicodeEncodeError:
        most = 0xFFFF if len(text.encode("utf-16-le")) == 2 * len(text) else sys.maxunicode
    return pattern(most).findall(text)


class Encoder(dict):
    """Pre-token -> its ids as bytes; misses are encoded by the tokenizer library, and what is kept is bounded."""

    def __init__(self, path: str):
        import tiktoken

        with open(path, "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        self.eos = len(ranks)  # the first free id
        self.kind = np.dtype("<u2" if self.eos < 1 << 16 else "<u4")
        self.bpe = tiktoken.Encoding("ids", pat_str=r".+", mergeable_ranks=ranks, special_tokens={})

    def __missing__(self, word: str) -> bytes:
        ids = np.array(self.bpe._encode_single_piece(word), self.kind).tobytes()
        if len(word) <= 64:
            if len(self) > MOST_WORDS:
                self.clear()
            self[word] = ids
        return ids

    def encode(self, text: str) -> bytes:
        """Ids of a text, the end id last."""
        return b"".join(map(self.__getitem__, pre_tokens(text))) + np.array([self.eos], self.kind).tobytes()


@lru_cache(2)
def encoder(path: str) -> Encoder:
    return Encoder(path)


def default_path() -> str:
    from strtrend import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.tiktoken")


def half_bits(domain: int) -> int:
    """Bits of either half of a number below domain."""
    return max(1, -(-max(domain - 1, 1).bit_length() // 2))


def permute_halves(left: np.ndarray, right: np.ndarray, domain: int, key: int) -> tuple[np.ndarray, np.ndarray]:
    """A keyed permutation of [0, domain), at each of the numbers left * 2 ** half + right: a balanced Feistel network with
    cycle-walking. Numbers may have up to 126 bits."""
    half = half_bits(domain)
    mask = np.uint64((1 << half) - 1)
    end_left, end_right = np.uint64(domain >> half), np.uint64(domain & ((1 << half) - 1))
    keys = [np.uint64(int.from_bytes(hashlib.blake2b(f"{key}/{r}".encode(), digest_size=8).digest(), "little")) for r in range(ROUNDS)]

    def network(left: np.ndarray, right: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        for k in keys:
            f = (right + k) * np.uint64(0xBF58476D1CE4E5B9)
            f = (f ^ (f >> np.uint64(29))) * np.uint64(0x94D049BB133111EB)
            left, right = right, left ^ (((f >> np.uint64(32)) if half <= 32 else f ^ (f >> np.uint64(32))) & mask)
        return left, right

    left, right = network(left.astype(np.uint64), right.astype(np.uint64))
    while (far := (left > end_left) | ((left == end_left) & (right >= end_right))).any():
        left[far], right[far] = network(left[far], right[far])
    return left, right


def permute(numbers: np.ndarray, domain: int, key: int) -> np.ndarray:
    """The permutation at numbers of up to 63 bits."""
    half, x = half_bits(domain), numbers.astype(np.uint64)
    left, right = permute_halves(x >> np.uint64(half), x & np.uint64((1 << half) - 1), domain, key)
    return left << np.uint64(half) | right


def write_shards(docs: DataFrame, path: str, seq_len: int = SEQ_LEN, key: int = 7, shard_bytes: int = SHARD_BYTES, tokenizer: str | None = None) -> dict:
    """Writes all of docs (doc_id, text) under path as shards; returns what a reader needs: stride, seq_len, id type, shards.

    A document's number is its doc_id less the smallest, whatever the ids: numbers of up to 126 bits are permuted. Null and empty texts
    give a sequence of the end id alone; null doc_ids count as the number after the largest and are
    written as -1; repeated rows give equal permuted numbers and stay, one after another. Very long texts give many sequences."""
    prepare(docs.sparkSession)
    docs = docs.select(F.col("doc_id").cast("long"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    size = F.octet_length("text") + 1  # no tokenizer here makes more tokens than bytes
    low, high, most, total = docs.agg(F.min("doc_id"), F.max("doc_id"), F.max(size), F.sum(size)).first()
    low, high, most, total = low or 0, high or 0, most or 1, total or 0
    per_doc = -(-most // seq_len)
    domain = (high - low + 2) * per_doc
    kind = encoder(tokenizer or default_path()).kind
    stride = HEADER + kind.itemsize * seq_len + 1
    shards = max(1, math.ceil(total * kind.itemsize / 2 / shard_bytes))
    half = half_bits(domain)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoder(tokenizer or default_path())
        step = enc.kind.itemsize * seq_len
        mask = (1 << half) - 1
        for batch in batches:
            rows: list[bytes] = []
            lefts: list[int] = []
            rights: list[int] = []

            def out() -> pa.RecordBatch:
                left, right = permute_halves(np.array(lefts, np.uint64), np.array(rights, np.uint64), domain, key)
                at = left.astype(np.float64) * 2.0**half + right.astype(np.float64)
                shard = (at * (shards / domain)).astype(np.int64).clip(0, shards - 1)
                b = pa.RecordBatch.from_arrays([pa.array(shard.astype(np.int32)), pa.array(left.astype(np.int64)), pa.array(right.astype(np.int64)), pa.array(rows, pa.binary())], names=["shard", "left", "right", "record"])
                rows.clear()
                lefts.clear()
                rights.clear()
                return b

            for doc_id, text in zip(batch.column(0).to_pylist(), text_column(batch), strict=True):
                ids = enc.encode(text.as_py())
                base = (high - low + 1 if doc_id is None else doc_id - low) * per_doc
                head = (-1 if doc_id is None else doc_id).to_bytes(8, "little", signed=True)
                for place in range(0, -(-len(ids) // step)):
                    part = ids[place * step : (place + 1) * step]
                    rows.append(head + place.to_bytes(4, "little") + (len(part) // enc.kind.itemsize).to_bytes(4, "little") + part)
                    lefts.append((base + place) >> half)
                    rights.append((base + place) & mask)
                    if len(rows) >= 8192:
                        yield out()
            if rows:
                yield out()

    made = docs.mapInArrow(work, "shard int, left long, right long, record binary")
    # exactly one task per shard: the shard number is the partition; text columns may hold any bytes, and a line feed ends a record
    full = F.rpad("record", stride - 1, F.lit(b"\0"))
    (
        made.repartitionById(shards, F.col("shard"))
        .sortWithinPartitions("shard", "left", "right", "record")
        .select("shard", full.cast("string").alias("value"))
        .write.mode("overwrite")
        .partitionBy("shard")
        .text(path)
    )
    return {"path": path, "stride": stride, "seq_len": seq_len, "type": kind.str, "shards": shards, "domain": domain}


def read_shards(spark: SparkSession, meta: dict, start_slot: int = 0, end_slot: int | None = None) -> DataFrame:
    """(slot, shard, byte_offset, doc_id, place, n_tokens, tokens BINARY) of the records, slot being the global training order: all
    of them, or those with start_slot <= slot < end_slot, from which a reader that stopped resumes.

    Slots come from file lengths alone. Shards outside the wanted slots are not opened; in the first and last one the reader
    goes to slot times stride. A shard is read at once, one a row, so its size bounds memory."""
    prepare(spark)
    stride = meta["stride"]
    files = spark.read.format("binaryFile").option("pathGlobFilter", "part-*").load(meta["path"])
    if "shard" not in files.columns:  # nothing was written
        files = files.withColumn("shard", F.lit(0))
    before = F.sum("length").over(Window.orderBy("shard").rowsBetween(Window.unboundedPreceding, -1))
    first = files.select(F.col("shard").cast("int").alias("shard"), (F.coalesce(before, F.lit(0)) / stride).cast("long").alias("first"), (F.col("length") / stride).cast("long").alias("n"))
    if start_slot > 0 or end_slot is not None:
        first = first.where((F.col("first") + F.col("n") > start_slot) & (F.lit(True) if end_slot is None else F.col("first") < end_slot))
        low, high = first.agg(F.min("shard"), F.max("shard")).first()
        files = files.where(F.col("shard").between(low, high)) if low is not None else files.limit(0)  # prunes folders

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(batch.num_rows):
                shard, first = batch.column(0)[i].as_py(), batch.column(1)[i].as_py()
                data = np.frombuffer(batch.column(2)[i].as_buffer(), np.uint8).reshape(-1, stride)
                begin, end = max(0, start_slot - first), len(data) if end_slot is None else min(len(data), end_slot - first)
                for a in range(begin, end, 4096):
                    d = data[a : min(a + 4096, end)]
                    heads = np.ascontiguousarray(d[:, :HEADER])
                    n = heads.view("<i4")[:, 3]
                    width = np.dtype(meta["type"]).itemsize
                    place = np.arange(a, a + len(d))
                    tokens = [x[HEADER : HEADER + k * width].tobytes() for x, k in zip(d, n.tolist(), strict=True)]
                    yield pa.RecordBatch.from_arrays(
                        [pa.array(first + place), pa.array(np.full(len(d), shard, np.int32)), pa.array(place * stride), pa.array(heads.view("<i8")[:, 0]), pa.array(heads.view("<i4")[:, 2]), pa.array(n), pa.array(tokens, pa.binary())],
                        names=["slot", "shard", "byte_offset", "doc_id", "place", "n_tokens", "tokens"],
                    )

    # contents stay where they are read: the table of first slots has a few bytes a shard
    few = meta["shards"] <= BROADCAST_SHARDS
    whole = files.select(F.col("shard").cast("int").alias("shard"), "content").join(F.broadcast(first) if few else first, "shard").select("shard", "first", "content")
    return whole.mapInArrow(work, "slot long, shard int, byte_offset long, doc_id long, place int, n_tokens int, tokens binary")
