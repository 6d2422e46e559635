"""Byte-level features of passages and hashed words of texts, computed for whole batches at once.

Long texts are read in pieces, so that memory is bounded by the piece and not by the text."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np

from .common import runs_of_rows

PASSAGE = 512
PIECE = PASSAGE * 512
#: Buckets of hashed byte trigrams.
TRIGRAMS = 32
#: Bytes whose share of a passage is a feature of its own.
SINGLES = b" \n.,!?|&*$%#@:;-_/<>{}()[]\"'"
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_IN_WORD = np.zeros(256, bool)
_IN_WORD[[*range(48, 58), *range(65, 91), *range(97, 123), *range(128, 256)]] = True


def _kinds() -> np.ndarray:
    kind = np.full(256, len(SINGLES) + 5, np.uint8)
    kind[97:123] = len(SINGLES)
    kind[65:91] = len(SINGLES) + 1
    kind[48:58] = len(SINGLES) + 2
    kind[128:192] = len(SINGLES) + 3
    kind[192:] = len(SINGLES) + 4
    for i, b in enumerate(SINGLES):
        kind[b] = i
    return kind


_KIND = _kinds()
N_KINDS = len(SINGLES) + 6
N_FEATURES = N_KINDS + TRIGRAMS + 5


def word_starts(data: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and ends of the words of texts that lie one after another; words don't cross texts."""
    inside = np.zeros(len(data) + 1, bool)
    inside[:-1] = _IN_WORD[data]
    first = inside[:-1].copy()
    first[1:] &= ~inside[:-2]
    edge = at[(at > 0) & (at < len(data))]
    first[edge] = inside[edge]
    last = inside[:-1] & ~inside[1:]
    last[edge - 1] = inside[edge - 1]
    return np.flatnonzero(first), np.flatnonzero(last) + 1


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(31))) * np.uint64(0xBF58476D1CE4E5B9)
    return x ^ (x >> np.uint64(29))


def _powers(n: int) -> np.ndarray:
    out = np.full(n, 0x100000001B3, np.uint64)
    out[:1] = 1
    return np.cumprod(out)


_INVERSE = np.uint64(pow(0x100000001B3, -1, 1 << 64))


class SpanHashes:
    """64-bit hashes of byte spans, alike wherever they stand."""

    def __init__(self, data: np.ndarray):
        self.sums = np.zeros(len(data) + 1, np.uint64)
        np.cumsum((data.astype(np.uint64) + np.uint64(1)) * _powers(len(data)), out=self.sums[1:])
        self.inverse = np.full(len(data) + 1, _INVERSE, np.uint64)
        self.inverse[0] = 1
        np.cumprod(self.inverse, out=self.inverse)

    def of(self, starts: np.ndarray, stops: np.ndarray) -> np.ndarray:
        return _mix((self.sums[stops] - self.sums[starts]) * self.inverse[starts] + (stops - starts).astype(np.uint64))


def features(data: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(passages, N_FEATURES) float32 and the text row of each passage. A passage is the next PASSAGE bytes; an empty text has
    one passage of zeros. Shares of byte kinds and hashed trigrams; word length, repeated and distinct words, length."""
    sizes = np.diff(at)
    per = np.maximum(1, -(-sizes // PASSAGE))
    row = np.repeat(np.arange(len(sizes)), per)
    begin = at[:-1][row] + (np.arange(len(row)) - np.repeat(np.cumsum(per) - per, per)) * PASSAGE
    size = np.minimum(begin + PASSAGE, at[1:][row]) - begin
    out = np.zeros((len(row), N_FEATURES), np.float32)
    if len(data):
        of = np.repeat(np.arange(len(row)), size)
        out[:, :N_KINDS] = np.bincount(of * N_KINDS + _KIND[data], minlength=len(row) * N_KINDS).reshape(-1, N_KINDS)
        low = _LOWER[data].astype(np.uint32)
        tri = np.zeros(len(data), np.uint32)
        tri[2:] = (low[2:] * np.uint32(0x9E3779B1) ^ low[1:-1] * np.uint32(0x85EBCA77) ^ low[:-2] * np.uint32(0xC2B2AE3D)) >> np.uint32(27)
        out[:, N_KINDS : N_KINDS + TRIGRAMS] = np.bincount(of * TRIGRAMS + tri, minlength=len(row) * TRIGRAMS).reshape(-1, TRIGRAMS)
        a, b = word_starts(data, at)
        if len(a):
            h = SpanHashes(data).of(a, b)
            p = of[a]
            words = np.bincount(p, minlength=len(row))
            same = np.zeros(len(a), bool)
            same[1:] = (h[1:] == h[:-1]) & (p[1:] == p[:-1])
            pair = np.unique(p.astype(np.uint64) << np.uint64(40) | h >> np.uint64(24)) >> np.uint64(40)
            some = np.maximum(words, 1)
            out[:, -5] = np.bincount(p, weights=b - a, minlength=len(row)) / some / 16
            out[:, -4] = np.bincount(p, weights=same, minlength=len(row)) / some
            out[:, -3] = np.bincount(pair.astype(np.int64), minlength=len(row)) / some
            out[:, -2] = words / 128
    out[:, : N_KINDS + TRIGRAMS] /= np.maximum(size, 1)[:, None]
    out[:, -1] = size / PASSAGE
    return out, row


def batches_of_texts(data: np.ndarray, at: np.ndarray, whole_words: bool = False) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """(first row, bytes, offsets) with at most PIECE bytes each: several short texts, or a piece of a long one. With
    whole_words a piece ends between words, unless a word alone is longer than a piece."""
    for a, b in runs_of_rows(at, PIECE):
        if b - a == 1 and at[b] - at[a] > PIECE:
            p, end = int(at[a]), int(at[b])
            while p < end:
                q = min(p + PIECE, end)
                if whole_words and q < end:
                    between = np.flatnonzero(~_IN_WORD[data[p:q]])
                    q = p + int(between[-1]) + 1 if len(between) else q
                yield a, data[p:q], np.array([0, q - p])
                p = q
        else:
            yield a, data[at[a] : at[b]], at[a : b + 1] - at[a]


def lower(data: np.ndarray) -> np.ndarray:
    """A-Z lower-cased."""
    return _LOWER[data]
