"""Token counts by deterministic transducers.

Two transducers are compiled from a byte-level BPE file. The first reads character classes and marks where pre-tokens begin: a
small dense automaton. A batch of texts is one string of classes, cut into chunks that are all read in lock step from every
state at once; each chunk then is a map from states to states, a parallel prefix scan composes the maps, and a second pass
reads every chunk from the one state it really starts in. The second transducer reads the bytes of a pre-token; each transition
carries the change of the token count, so the count of a pre-token is a sum over transitions. Its states are made when first
reached (the subset of token boundaries that can still matter) and kept, up to a bound."""

from __future__ import annotations

import json
import sys
import unicodedata
from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import prepare, raw_bytes, runs_of_rows, text_column

# Character classes. CONTRACT holds the one-letter contractions; R, V, L, E are the letters of the two-letter ones.
LETTER, CONTRACT, R, V, L, E, NUMBER, BLANK, SPACE, QUOTE, OTHER, END = range(12)
# States: what has been read of the pre-token at hand.
IDLE, WORD, DIGITS, SIGNS, ONE_BLANK, ONE_SPACE, MORE_BLANK, MORE_SPACE, APOS, APOS_R, APOS_V, APOS_L, CLOSED = range(13)
#: States per class row; a power of two so that a cell's place is a shift.
WIDTH = 16
#: Marks of a transition: a pre-token begins at this character, at the one before, or at both.
HERE, BEFORE = 1, 2
CHUNK = 128
#: The characters of White_Space.
WHITE = (*range(0x09, 0x0E), 0x20, 0x85, 0xA0, 0x1680, *range(0x2000, 0x200B), 0x2028, 0x2029, 0x202F, 0x205F, 0x3000)
#: Bounds of what a worker keeps: transducer states, and pre-token counts in each of two generations.
MOST_STATES = 150_000
MOST_WORDS = 250_000
MULTIPLIER = np.uint64(0x9E3779B97F4A7C15 | 1)


@cache
def classes() -> np.ndarray:
    """Class of every code point."""
    kind = np.full(sys.maxunicode + 1, OTHER, np.uint8)
    for c in range(sys.maxunicode + 1):
        k = unicodedata.category(chr(c))[0]
        if k == "L":
            kind[c] = LETTER
        elif k == "N":
            kind[c] = NUMBER
    kind[list(WHITE)] = SPACE
    for c, k in ((" ", BLANK), ("'", QUOTE), ("r", R), ("v", V), ("l", L), ("e", E)):
        kind[ord(c)] = k
    for c in "stmd":
        kind[ord(c)] = CONTRACT
    return kind


@cache
def splitter() -> tuple[np.ndarray, np.ndarray]:
    """(next state, mark) by class * WIDTH + state."""
    letters = (LETTER, CONTRACT, R, V, L, E)
    begin = dict.fromkeys(letters, WORD) | {NUMBER: DIGITS, BLANK: ONE_BLANK, SPACE: ONE_SPACE, QUOTE: APOS, OTHER: SIGNS}
    joined = begin | {QUOTE: SIGNS}  # after a blank that belongs to what follows
    to, mark = np.zeros((12, WIDTH), np.uint8), np.zeros((12, WIDTH), np.uint8)
    goes_on = {WORD: letters, DIGITS: (NUMBER,), SIGNS: (OTHER, QUOTE), APOS: (OTHER, QUOTE)}
    second = {APOS_R: E, APOS_V: E, APOS_L: L}
    for state in range(13):
        for k in range(12):
            if k == END:
                go, m = IDLE, BEFORE if state in second else 0  # the letter after the apostrophe is a word of its own
            elif state in (IDLE, CLOSED):
                go, m = begin[k], HERE
            elif state in (ONE_BLANK, ONE_SPACE, MORE_BLANK, MORE_SPACE):
                if k in (BLANK, SPACE):
                    go, m = (MORE_BLANK if k == BLANK else MORE_SPACE), 0
                else:
                    blank = state in (ONE_BLANK, MORE_BLANK)
                    go = joined[k] if blank else begin[k]
                    m = (0 if blank else HERE) | (BEFORE if state in (MORE_BLANK, MORE_SPACE) else 0)
            elif state == APOS and k == CONTRACT:
                go, m = CLOSED, 0
            elif state == APOS and k in (R, V, L):
                go, m = {R: APOS_R, V: APOS_V, L: APOS_L}[k], 0
            elif state in second:
                if k == second[state]:
                    go, m = CLOSED, 0
                elif k in letters:
                    go, m = WORD, BEFORE
                else:
                    go, m = begin[k], BEFORE | HERE
            elif k in goes_on[state]:
                go, m = (SIGNS if state == APOS else state), 0
            else:
                go, m = begin[k], HERE
            to[k, state], mark[k, state] = go, m
    return to.ravel(), mark.ravel()


def scan_maps(maps: np.ndarray) -> np.ndarray:
    """State before each chunk, from the chunks' state maps (chunks, states): composed pairwise, doubling the reach."""
    reach, done = 1, maps.copy()
    while reach < len(done):
        done[reach:] = np.take_along_axis(done[reach:], done[:-reach], axis=1)
        reach *= 2
    return np.concatenate([[IDLE], done[:-1, IDLE]])


def pre_tokens(kinds: np.ndarray) -> np.ndarray:
    """Starts of all pre-tokens in a string of classes that ends with END; END characters belong to none."""
    to, mark = splitter()
    n = len(kinds)
    chunks = -(-n // CHUNK)
    grid = np.full(chunks * CHUNK, END, np.uint8)
    grid[:n] = kinds
    rows = np.ascontiguousarray(grid.reshape(chunks, CHUNK).T).astype(np.uint16) * WIDTH
    maps = np.tile(np.arange(13, dtype=np.uint8), (chunks, 1))
    for row in rows:
        maps = to[row[:, None] + maps]
    state = scan_maps(maps).astype(np.uint8)
    marks = np.empty((CHUNK, chunks), np.uint8)
    for j, row in enumerate(rows):
        cell = row + state
        marks[j] = mark[cell]
        state = to[cell]
    flat = marks.T.ravel()[:n]
    starts = (flat & HERE).astype(bool)
    starts[:-1] |= (flat[1:] & BEFORE).astype(bool)
    return np.flatnonzero(starts)


def _byte_letters() -> dict[str, int]:
    """The printable stand-ins for bytes in byte-level vocabularies: printable Latin-1 for themselves, the rest from 256 on."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(rest)}


class WordTransducer:
    """Counts the tokens of a pre-token, byte by byte.

    After a prefix p, the last token of its tokenisation is the one vocabulary item t ending p whose neighbour, the last token
    of p without t, may stand before it. A state keeps those earlier boundaries from which a longer item can still grow: the
    trie node of the bytes since, the last token there, and the count there less the count now."""

    def __init__(self, merges: list[tuple[bytes, bytes]], vocabulary: set[bytes]):
        # items by the order in which they are made: bytes first, then one for each merge
        made = {bytes([b]): b for b in range(256)}
        self.halves = [(-1, -1)] * 256
        self.joins: dict[int, int] = {}
        for a, b in merges:
            if a in made and b in made and a + b not in made:
                made[a + b] = len(self.halves)
                self.joins[made[a] << 20 | made[b]] = len(self.halves)
                self.halves.append((made[a], made[b]))
        self.child: dict[int, int] = {}
        self.item, self.leaf = [-1], [True]
        for word, i in made.items():
            if word in vocabulary or len(word) == 1:
                node = 0
                for byte in word:
                    self.leaf[node] = False
                    go = self.child.get(node << 8 | byte)
                    if go is None:
                        go = self.child[node << 8 | byte] = len(self.item)
                        self.item.append(-1)
                        self.leaf.append(True)
                    node = go
                self.item[node] = i
        self.pairs: dict[int, bool] = {}
        self.reset()

    def reset(self) -> None:
        start = ((0, -1, 0),)
        self.at, self.states = {start: 0}, [start]
        self.next: dict[int, int] = {}

    def adjacent(self, left: int, right: int) -> bool:
        """Whether two items stay apart when their bytes are merged together.

        Undone in reverse order of making, the two sides show every pair that met across the seam, and since when and until
        when it did; a merge known for such a pair that comes in that time would have joined them."""
        key = left << 20 | right
        if key not in self.pairs:
            if len(self.pairs) > 4 * MOST_WORDS:
                self.pairs.clear()
            self.pairs[key] = self._apart(left, right)
        return self.pairs[key]

    def _apart(self, left: int, right: int) -> bool:
        until = 1 << 60
        while True:
            if self.joins.get(left << 20 | right, 1 << 60) < until:
                return False
            if left < 256 and right < 256:
                return True
            # undo the later of the two; on a tie the left one was made first, since merging goes from left to right
            if left > right:
                until, left = left, self.halves[left][1]
            else:
                until, right = right + 1, self.halves[right][0]

    def step(self, state: int, byte: int) -> int:
        """Target state * 256 + 128 + change of the count, compiled when first asked for."""
        last, change, kept = -1, 0, []
        for node, token, count in self.states[state]:
            go = self.child.get(node << 8 | byte)
            if go is None:
                continue
            if last < 0 and self.item[go] >= 0 and (token < 0 or self.adjacent(token, self.item[go])):
                last, change = self.item[go], count + 1
            if not self.leaf[go]:
                kept.append((go, token, count))
        new = (*((g, t, c - change) for g, t, c in kept), (0, last, 0))
        code = self.at.setdefault(new, len(self.states))
        if code == len(self.states):
            self.states.append(new)
        code = self.next[state << 8 | byte] = code << 8 | (128 + change)
        return code

    def count(self, word: bytes) -> int:
        if len(self.states) > MOST_STATES:
            self.reset()
        state = total = 0
        for byte in word:
            code = self.next.get(state << 8 | byte)
            if code is None:
                code = self.step(state, byte)
            state = code >> 8
            total += (code & 255) - 128
        return total


@cache
def compiled(path: str) -> tuple[WordTransducer, tuple[str, ...], list[dict[str, int]]]:
    """Transducer and special strings of a byte-level BPE file, and the counts of pre-tokens met before: new, old."""
    with open(path, encoding="utf-8") as f:
        spec = json.load(f)
    letters = _byte_letters()
    special = {x["content"] for x in spec["added_tokens"]}

    def plain(s: str) -> bytes:
        return bytes(letters[c] for c in s)

    merges = [tuple(map(plain, m.split(" ") if isinstance(m, str) else m)) for m in spec["model"]["merges"]]
    return WordTransducer(merges, {plain(v) for v in spec["model"]["vocab"] if v not in special}), tuple(sorted(special)), [{}, {}]


def count_texts(texts: list[str], path: str) -> np.ndarray:
    """Tokens of each text."""
    word, special, known = compiled(path)
    parts, owner, n = [], [], np.zeros(len(texts), np.int64)
    for i, text in enumerate(texts):
        pieces = [text]
        for s in special:
            if s in text:
                cut = [p.split(s) for p in pieces]
                n[i] += sum(len(c) - 1 for c in cut)
                pieces = [x for c in cut for x in c]
        parts += pieces
        owner += [i] * len(pieces)
    whole = "\n".join(parts) + "\n"
    points = np.frombuffer(whole.encode("utf-32-le"), np.uint32)
    kinds = classes()[points]
    ends = np.cumsum([len(p) + 1 for p in parts])
    kinds[ends - 1] = END
    starts = pre_tokens(kinds)
    if not len(starts):
        return n
    part = np.searchsorted(ends, starts, "right")
    stops = np.minimum(np.append(starts[1:], len(points)), ends[part] - 1)
    # distinct pre-tokens by a polynomial over their code points, alike wherever they stand
    power = np.full(len(points) + 1, MULTIPLIER, np.uint64)
    power[0] = 1
    power = np.cumprod(power)
    sums = np.zeros(len(points) + 1, np.uint64)
    np.cumsum((points.astype(np.uint64) + np.uint64(0x9E37)) * power[:-1], out=sums[1:])
    back = np.full(1, pow(int(MULTIPLIER), -1, 1 << 64), np.uint64)
    inverse = np.ones(len(points) + 1, np.uint64)
    inverse[1:] = np.cumprod(np.broadcast_to(back, len(points)))
    key = (sums[stops] - sums[starts]) * inverse[starts]
    key ^= key >> np.uint64(29)
    key = key * np.uint64(0xBF58476D1CE4E5B9) + (stops - starts).astype(np.uint64)
    _, first, which = np.unique(key, return_index=True, return_inverse=True)
    counts = np.empty(len(first), np.int64)
    if len(known[0]) > MOST_WORDS:
        known[:] = {}, known[0]
    new, old = known
    for j, (a, b) in enumerate(zip(starts[first].tolist(), stops[first].tolist(), strict=True)):
        w = whole[a:b]
        c = new.get(w)
        if c is None:
            c = old.get(w)
            if c is None:
                c = word.count(w.encode())
            if b - a <= 64:
                new[w] = c
        counts[j] = c
    return n + np.bincount(np.asarray(owner)[part], weights=counts[which], minlength=len(texts)).astype(np.int64)


def token_counts(docs: DataFrame, path: str | None = None, limit: int = 1024) -> DataFrame:
    """(doc_id, n_bytes, n_tokens, over_limit) of each row, whole texts; null text counts as empty (0 bytes, 0 tokens).

    path: a byte-level BPE file of the tokenizers library, read on each executor. Special strings inside texts are one token
    each, as that library has it by default. Repeated rows stay; other columns are not read."""
    prepare(docs.sparkSession)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        where = path or default_path()
        for batch in batches:
            text = text_column(batch)
            _, at = raw_bytes(text)
            n = np.zeros(batch.num_rows, np.int64)
            for a, b in runs_of_rows(at, 3 << 20):
                n[a:b] = count_texts(text.slice(a, b - a).to_pylist(), where)
            size = np.diff(at)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(size), pa.array(n), pa.array(n > limit)], names=["doc_id", "n_bytes", "n_tokens", "over_limit"])

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(work, "doc_id long, n_bytes long, n_tokens long, over_limit boolean")


def default_path() -> str:
    from strtrend import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")
