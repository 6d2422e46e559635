"""All pairs of users in dense blocks: what is quadratic by definition is looked at pair by pair in matrices, and no list of pairs is made.

Users are dealt over blocks by a hash. Two blocks meet once, with the links between their users, in whatever order their numbers are;
a matrix of their pairs has 0 where the pair is linked or one user."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from strtrend import ship
from strtrend.scratch import written

#: Users of a block; few users are spread over FEW_BLOCKS blocks of FEW_USERS at least.
BLOCK_USERS, FEW_BLOCKS, FEW_USERS = 4096, 4, 256
#: Rows of a matrix that are worked on at once.
STRIPE = 512
#: Mentions of a topic that are looked at one by one; whole runs of so many before them go by matrix products, of at most MOST_RUNS columns.
RUN, MOST_RUNS = 256, 512
#: Tasks that pairs of blocks are dealt over.
MOST_TASKS = 512
PACKED = "k int, users binary, at binary, code binary, m binary, ts binary, ids array<string>, topics array<string>"


def _block(user: str, n: int) -> Column:
    return F.pmod(F.xxhash64(F.col(user).cast("long")), F.lit(n)).cast("int")


def thin(v: np.ndarray) -> bytes:
    """Whole numbers in as few bytes as they need, behind the name of their type; a block is sent to every other, so each byte counts."""
    kind = next(k for k in ("<u1", "<u2", "<i4", "<i8") if not len(v) or (np.iinfo(k).min <= v.min() and v.max() <= np.iinfo(k).max))
    return kind.encode() + v.astype(kind).tobytes()


def thick(data: bytes, kind=np.int64) -> np.ndarray:
    return np.frombuffer(data, data[:3].decode(), offset=3).astype(kind)


def packed(rows: DataFrame) -> tuple[DataFrame, int]:
    """(a row for each block of users, number of blocks) of rows (topic, user, m[, ts, mention_id]), kept in the shared folder. A block
    holds its users in order, and for each of its rows the user's place, the topic's place, m and the time in order of topic and time."""
    ship(rows.sparkSession)
    timed = "ts" in rows.columns
    rows = written(rows.where("topic is not null and user is not null"))
    users = rows.agg(F.count_distinct("user")).first()[0]
    n = max(-(-users // BLOCK_USERS), min(FEW_BLOCKS, -(-users // FEW_USERS)), 1)

    def pack(t: pa.Table) -> pa.Table:
        if timed:
            t = t.sort_by([("topic", "ascending"), ("ts", "ascending"), ("mention_id", "ascending")])
        users, at = np.unique(t["user"].to_numpy(), return_inverse=True)
        topics = t["topic"].combine_chunks().dictionary_encode()
        topics = topics.combine_chunks() if isinstance(topics, pa.ChunkedArray) else topics
        arrays = {"users": users.astype(np.int64), "at": at.astype(np.int32), "code": topics.indices.to_numpy().astype(np.int32), "m": t["m"].to_numpy().astype(np.int64), "ts": t["ts"].to_numpy() if timed else np.zeros(0, np.int64)}
        ids = t["mention_id"].to_pylist() if timed else []
        one = {"k": [t["k"][0].as_py()]} | {c: [thin(v)] for c, v in arrays.items()} | {"ids": [ids], "topics": [topics.dictionary.to_pylist()]}
        names = [c.split()[0] for c in PACKED.split(", ")]
        kinds = [pa.int32(), *[pa.binary()] * 5, pa.list_(pa.string()), pa.list_(pa.string())]
        return pa.table([pa.array(one[c], kind) for c, kind in zip(names, kinds, strict=True)], names=names)

    when = ("ts", "mention_id") if timed else ()
    dealt = rows.select(_block("user", n).alias("k"), F.col("user").cast("long").alias("user"), F.col("topic").cast("string").alias("topic"), F.col("m").cast("long").alias("m"), *when)
    return written(dealt.groupBy("k").applyInArrow(pack, PACKED)), n


class Block:
    """A packed block as arrays; of: for each topic the range of its rows once they are in order of it."""

    def __init__(self, row: dict):
        self.k, self.topics = row["k"], row["topics"]
        self.users = thick(row["users"])
        at, code, m, ts = (thick(row[c]) for c in ("at", "code", "m", "ts"))
        self.order = np.argsort(code, kind="stable")
        self.at, self.m = at[self.order], m[self.order]
        self.ts = ts[self.order] if len(ts) else ts
        self.ids = np.array([i.encode() for i in row["ids"]], "S")[self.order] if len(ts) else None
        ends = np.searchsorted(code[self.order], np.arange(len(self.topics) + 1))
        self.of = {t: slice(ends[i], ends[i + 1]) for i, t in enumerate(self.topics)}

    def matrix(self, topics: list[str], kind) -> np.ndarray:
        """Counts, a row a topic and a column a user."""
        x = np.zeros((len(topics), len(self.users)), kind)
        for i, t in enumerate(topics):
            np.add.at(x[i], self.at[self.of[t]], self.m[self.of[t]].astype(kind))
        return x


def links_between(a: Block, b: Block, src: np.ndarray, dst: np.ndarray) -> np.ndarray:
    """Places, in a matrix of the users of a and of b, of those that are linked, once each."""
    i, j = (np.minimum(np.searchsorted(x.users, ends), len(x.users) - 1) for x, ends in ((a, src), (b, dst)))
    real = (a.users[i] == src) & (b.users[j] == dst)
    return np.unique(i[real] * len(b.users) + j[real])


def met(blocks: DataFrame, n: int, edges: DataFrame, work: Callable[[Block, Block, np.ndarray, np.ndarray], Iterator[pa.Table]], schema: str) -> DataFrame:
    """What work gives for each two blocks, a pair in either order being one, with the links (src, dst) that run between their users."""
    j = F.explode(F.sequence(F.lit(0), F.lit(n - 1))).alias("j")
    each = blocks.select("*", j).select(F.least("k", "j").alias("a"), F.greatest("k", "j").alias("b"), *blocks.columns)
    ends = edges.select(_block("src", n).alias("s"), _block("dst", n).alias("d"), F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("dst"))
    links = ends.select(F.least("s", "d").alias("a"), F.greatest("s", "d").alias("b"), "src", "dst")
    tasks = min(MOST_TASKS, n * (n + 1))

    def both(left: pa.Table, right: pa.Table) -> pa.Table:
        found = {r["k"]: Block(r) for r in left.to_pylist()}
        out = [pa.table(t) for t in work(found[min(found)], found[max(found)], right["src"].to_numpy(), right["dst"].to_numpy())] if pair_is_whole(left, found) else []
        return pa.concat_tables(out) if out else empty

    def pair_is_whole(left: pa.Table, found: dict) -> bool:
        return len(left) > 0 and {left["a"][0].as_py(), left["b"][0].as_py()} == set(found)

    empty = pa.table({c.split()[0]: pa.array([], {"string": pa.string(), "int": pa.int32(), "binary": pa.binary()}[c.split()[1]]) for c in schema.split(", ")})
    return each.repartition(tasks, "a", "b").groupBy("a", "b").cogroup(links.repartition(tasks, "a", "b").groupBy("a", "b")).applyInArrow(both, schema)


def marked(a: Block, b: Block, src: np.ndarray, dst: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(linked, apart): how many of the ordered pairs u, v and v, u of different users u of a and v of b are links, and how many are not.
    Of a block with itself each cell is one ordered pair."""
    linked = np.zeros((len(a.users), len(b.users)), np.int8)
    linked.flat[links_between(a, b, src, dst)] = 1
    if a.k == b.k:
        np.fill_diagonal(linked, 0)
        apart = 1 - linked
        np.fill_diagonal(apart, 0)
    else:
        back = links_between(b, a, src, dst)
        linked[back % len(a.users), back // len(a.users)] += 1
        apart = 2 - linked
    return linked, apart


def products(x: np.ndarray, pairs: np.ndarray, y: np.ndarray) -> list[int]:
    """Of each topic the sum of x[u] y[v] pairs[u, v], exactly; pairs holds 0, 1 and 2."""
    most = 2 * int(x.sum(1).max(initial=0))
    kind = np.float32 if most < 2**24 else np.float64 if most < 2**53 else object
    met = np.zeros((len(x), pairs.shape[1]), kind)
    for i in range(0, pairs.shape[0], STRIPE):
        met += x[:, i : i + STRIPE].astype(kind) @ pairs[i : i + STRIPE].astype(kind)
    small = most * int(y.sum(1).max(initial=0)) < 2**62
    whole = met.astype(np.int64 if small else object)
    if not small and kind is not object:
        whole = met.astype(np.int64).astype(object)
    return [int(v) for v in (whole * y.astype(whole.dtype)).sum(1)]


def pair_sums(edges: DataFrame, counts: DataFrame, sums: tuple[str, ...] = ("linked", "unlinked")) -> DataFrame:
    """(topic, linked, unlinked), or those of them that sums names: sums of m(u) m(v) over all ordered pairs of different users of a topic,
    each pair looked at. Quadratic in users, in matrices: a mark serves all topics and, between two blocks, both orders."""
    blocks, n = packed(counts.select("topic", "user", "m"))

    def work(a: Block, b: Block, src: np.ndarray, dst: np.ndarray) -> Iterator[dict]:
        topics = [t for t in a.topics if t in b.of]
        marks = dict(zip(("linked", "unlinked"), marked(a, b, src, dst), strict=True))
        # topics of few users meet in their own part of the matrix
        dense = [t for t in topics if 8 * np.unique(a.at[a.of[t]]).size * np.unique(b.at[b.of[t]]).size > marks["linked"].size]
        for i in range(0, len(dense), 256):
            part = dense[i : i + 256]
            p, q = a.matrix(part, np.int64), b.matrix(part, np.int64)
            yield {"topic": pa.array(part, pa.string())} | {c: pa.array(map(str, products(p, marks[c], q)), pa.string()) for c in sums}
        own = []
        for t in set(topics).difference(dense):
            (u, p), (v, q) = ((np.unique(z.at[z.of[t]]), z.matrix([t], np.int64)) for z in (a, b))
            own.append((t, *(str(products(p[:, u], marks[c][np.ix_(u, v)], q[:, v])[0]) for c in sums)))
        if own:
            yield {c: pa.array([r[i] for r in own], pa.string()) for i, c in enumerate(("topic", *sums))}

    each = met(blocks, n, edges, work, ", ".join(f"{c} string" for c in ("topic", *sums)))
    return each.groupBy("topic").agg(*(F.sum(F.col(c).cast("decimal(38,0)")).cast("decimal(38,0)").alias(c) for c in sums))


def sums_before(marks: np.ndarray, real: np.ndarray, row: np.ndarray, before: np.ndarray, col: np.ndarray, m: np.ndarray) -> np.ndarray:
    """For each row[i] the sum of marks[row[i], col[j]] m[j] over the first before[i] of the j. real: marks as float32. What lies in whole
    runs is added up in matrix products, the rest mark by mark."""
    size = max(RUN, -(-len(col) // MOST_RUNS))
    runs = before // size
    n = int(runs.max(initial=0))
    out = np.zeros(len(row), np.int64)
    if n:
        heads = np.zeros((marks.shape[1], n))
        np.add.at(heads, (col[: n * size], np.arange(n * size) // size), m[: n * size])
        kind = np.float32 if 2 * heads.sum(0).max() < 2**24 else np.float64
        users, place = np.unique(row, return_inverse=True)
        few = 4 * len(users) < len(marks)
        met = (real[users] if few else real).astype(kind, copy=False) @ heads.astype(kind)
        whole = np.zeros((len(met), n + 1), np.int64)
        np.cumsum(met.astype(np.int64), axis=1, out=whole[:, 1:])
        out += whole[place if few else row, runs]
    step = max(1, (1 << 20) // size)
    for i in range(0, len(row), step):
        j = (runs[i : i + step] * size)[:, None] + np.arange(size)
        here = j < before[i : i + step, None]
        j = np.minimum(j, len(col) - 1)
        out[i : i + step] += (marks[row[i : i + step, None], col[j]] * (m[j] * here)).sum(1)
    return out


def unlinked_before(mentions: DataFrame, edges: DataFrame) -> DataFrame:
    """(topic, user, ts, mention_id, dh): for each different mention the earlier ones, by (ts, mention_id), of its topic by users that it does not
    link to, and those by users that don't link to it. All pairs of mentions are counted: one that comes is marked for all users at
    once, and running sums in the order of time say how many marks each had when it mentioned."""
    rows = mentions.groupBy("topic", "user", F.coalesce(F.unix_micros(F.col("ts").cast("timestamp")), F.lit(-(2**63))).alias("ts"), F.coalesce("mention_id", F.lit("")).alias("mention_id")).agg(F.count("*").alias("m"))
    blocks, n = packed(rows)

    def work(a: Block, b: Block, src: np.ndarray, dst: np.ndarray) -> Iterator[dict]:
        for x, y in ((a, b), (b, a))[: 1 if a.k == b.k else 2]:
            marks = marked(x, y, src, dst)[1]
            if a.k == b.k:
                marks = marks + marks.T
            real = marks.astype(np.float32)
            dh = np.zeros(len(x.at), np.int64)
            for t in x.topics:
                if t in y.of:
                    i, j = x.of[t], y.of[t]
                    before = places(y.ts[j], y.ids[j], x.ts[i], x.ids[i])
                    dh[i] = sums_before(marks, real, x.at[i], before, y.at[j], y.m[j])
            back = np.empty(len(dh), np.int64)
            back[x.order] = dh
            yield {"k": pa.array([x.k], pa.int32()), "dh": pa.array([back.tobytes()], pa.binary())}

    parts = met(blocks, n, edges, work, "k int, dh binary")

    def total(left: pa.Table, right: pa.Table) -> pa.Table:
        rows = []
        for r in left.to_pylist():
            dh = sum(np.frombuffer(v.as_py(), np.int64) for v in right["dh"]) if len(right) else np.zeros(len(r["ids"]), np.int64)
            users, at, code = (thick(r[c]) for c in ("users", "at", "code"))
            rows.append(pa.table({"topic": pa.array(r["topics"], pa.string()).take(pa.array(code)), "user": users[at], "ts": thick(r["ts"]), "mention_id": pa.array(r["ids"], pa.string()), "dh": dh}))
        return pa.concat_tables(rows) if rows else pa.table({c: pa.array([], kind) for c, kind in (("topic", pa.string()), ("user", pa.int64()), ("ts", pa.int64()), ("mention_id", pa.string()), ("dh", pa.int64()))})

    tasks = min(MOST_TASKS, n)
    return blocks.repartition(tasks, "k").groupBy("k").cogroup(parts.repartition(tasks, "k").groupBy("k")).applyInArrow(total, "topic string, user long, ts long, mention_id string, dh long")


def places(ts: np.ndarray, ids: np.ndarray, at: np.ndarray, own: np.ndarray) -> np.ndarray:
    """How many of (ts, ids), which are in order, come before each (at, own)."""
    n = len(ts)
    order = np.lexsort((np.arange(n + len(at)) < n, np.concatenate([ids, own]), np.concatenate([ts, at])))
    theirs = order < n
    out = np.empty(len(at), np.int64)
    out[order[~theirs] - n] = np.cumsum(theirs)[~theirs]
    return out
