"""Exact top-k inner products by no-random-access aggregation.

Each block of vectors is 64 (or any number of) lists, one a dimension, sorted by component. For a query, list d is read from
its top if the query's component is positive and from its bottom otherwise, a step of entries at a time in all lists. What has
been read of a vector gives its lower bound with the list's least possible contribution in the gaps, and its upper bound
with the contribution at the list's frontier. A vector whose upper bound falls below the k-th lower bound is out; when all
vectors not among the candidates are out, reading stops and the candidates' scores are resolved exactly. Blocks give their k
best for each query and a ranked window over those gives the k best of all.

Many queries read one block in lock step: a step is a matrix product over what has been read so far."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import cut, prepare

BLOCK_ROWS = 4096
#: Candidate blocks are dealt over groups of about so many, over MIN_GROUPS at least; each query block goes once to each group.
GROUP_BLOCKS, MIN_GROUPS = 4, 64
QUERY_ROWS = 512
#: About so many vectors give each query its first floor. They bound the others and decide nothing: the result is exact with any number.
PILOT = 16384
#: Blocks of queries that share a copy of those vectors, in a large table.
PILOT_BLOCKS = 64
#: Fractions of the lists read before the bounds are looked at.
STEPS = (0.06, 0.12, 0.25, 0.5, 1.0)
#: Below this share of vectors still in, their scores are resolved.
RESOLVE = 0.02


def quantised(embedding: pa.Array, ids: pa.Array, scale: float) -> tuple[np.ndarray, list[np.ndarray], list[int]]:
    """Ids and floor(scale * x) rows of the vectors that are whole, and where they stand: not null, no null or non-finite component."""
    keep, rows, places = [], [], []
    for at, (i, v) in enumerate(zip(ids.to_pylist(), embedding, strict=True)):
        if i is None or not v.is_valid or v.values.null_count:
            continue
        x = np.floor(v.values.to_numpy(zero_copy_only=False).astype(np.float64) * scale)
        if np.isfinite(x).all():
            keep.append(i)
            rows.append(x)
            places.append(at)
    return np.array(keep, np.int64), rows, places


def blocks(vectors: DataFrame, rows: int, scale: float) -> DataFrame:
    """One row for each block: (dim, ids BINARY, data BINARY, lists BINARY, floors BINARY), of one dimension and at most so many vectors
    (vec_id, embedding, floor), made where the input partition lies: no shuffle, no vector moved alone. lists are the vectors' places
    in order of each component, largest first: a block is sorted once, however many queries read it."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, tuple[list, list, list]] = {}

        def out(dim: int) -> pa.RecordBatch:
            ids, data, floors = held.pop(dim)
            x = np.array(data, np.float64).reshape(len(ids), dim)
            lists = np.argsort(-x, axis=0, kind="stable").astype(np.int32)
            one = {"ids": np.array(ids, np.int64), "data": x, "lists": lists, "floors": np.array(floors, np.float64)}
            return pa.RecordBatch.from_pydict({"dim": pa.array([dim], pa.int32())} | {k: pa.array([v.tobytes()], pa.binary()) for k, v in one.items()})

        for batch in batches:
            ids, data, places = quantised(batch.column(1), batch.column(0), scale)
            floor = batch.column(2).fill_null(-np.inf).to_numpy(zero_copy_only=False)
            for i, x, at in zip(ids, data, places, strict=True):
                for own, v in zip(held.setdefault(len(x), ([], [], [])), (i, x, floor[at]), strict=True):
                    own.append(v)
                if len(held[len(x)][0]) >= rows:
                    yield out(len(x))
        for dim in list(held):
            yield out(dim)

    picked = vectors.select(F.col("vec_id").cast("long"), F.col("embedding").cast("array<double>"), F.col("floor").cast("double"))
    return picked.mapInArrow(work, "dim int, ids binary, data binary, lists binary, floors binary")


def nra_block(q: np.ndarray, x: np.ndarray, own: np.ndarray, k: int, order: np.ndarray, floors: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(query row, vector row) pairs that can be among a query's k best of this block, the k best always among them as far as they
    reach the query's floor.

    own: (query row, vector row) pairs that are one row and take no part. order: the block's lists. floors: for each query a
    score that k vectors are known to reach; what can't reach it is out from the first step on."""
    n, dim = x.shape
    kind = np.float32 if len(q) and dim * float(np.abs(q).max(initial=0)) * float(np.abs(x).max(initial=0)) < 2**23 else np.float64
    q, x = q.astype(kind), x.astype(kind)
    up, down = np.maximum(q, 0), np.minimum(q, 0)
    rank = np.empty((n, dim), np.int32)  # place of each vector in each list, from the top
    np.put_along_axis(rank, order, np.arange(n, dtype=np.int32)[:, None].repeat(dim, 1), 0)
    lists = np.take_along_axis(x, order, 0)
    top, bottom = lists[0], lists[-1]
    alive = np.ones((len(q), n), bool)
    alive[own[:, 0], own[:, 1]] = False
    open_ = np.arange(len(q))
    for share in STEPS:
        depth = max(1, int(n * share))
        if depth >= n or not len(open_):
            break
        read_top, read_bottom = rank < depth, rank >= n - depth
        at_top, at_bottom = lists[depth - 1], lists[n - depth]
        u, d = up[open_], down[open_]
        # seen contributions plus, in the gaps, the frontier (upper) or the far end (lower)
        upper = u @ np.where(read_top, x, at_top).T + d @ np.where(read_bottom, x, at_bottom).T
        lower = u @ np.where(read_top, x, bottom).T + d @ np.where(read_bottom, x, top).T
        lower[~alive[open_]] = -np.inf
        kth = np.partition(lower, n - k, axis=1)[:, n - k] if n >= k else np.full(len(open_), -np.inf)
        alive[open_] &= upper >= np.maximum(kth, floors[open_])[:, None]
        open_ = open_[alive[open_].sum(1) > max(k, RESOLVE * n)]
    return np.nonzero(alive)


def best(q_ids: np.ndarray, q: np.ndarray, floors: np.ndarray, ids: np.ndarray, x: np.ndarray, order: np.ndarray, k: int) -> tuple[np.ndarray, ...]:
    """(query id, vector id, score) of each query's k best in a block that reach its floor, ties to the smaller id."""
    if not len(q_ids) or not len(ids):
        return (np.zeros(0, np.int64),) * 3
    own = np.argwhere(q_ids[:, None] == ids[None, :])
    a, b = nra_block(q, x, own, k, order, floors)
    score = np.empty(len(a), np.float64)
    for i in range(0, len(a), 1 << 16):
        score[i : i + (1 << 16)] = np.einsum("ij,ij->i", q[a[i : i + (1 << 16)]], x[b[i : i + (1 << 16)]])
    reach = score >= floors[a]
    a, b, score = a[reach], b[reach], score[reach]
    by = np.lexsort((ids[b], -score, a))
    a, b, score = a[by], b[by], score[by]
    first = np.searchsorted(a, a)
    keep = np.arange(len(a)) - first < k
    return q_ids[a[keep]], ids[b[keep]], score[keep].astype(np.int64)


def top_k(vectors: DataFrame, queries: str, k: int = 5, scale: float = 256.0) -> DataFrame:
    """(query_id, rank, vec_id, score): each query's k vectors of greatest integer inner product, ties to the smaller vec_id.

    queries: SQL condition that marks query rows of vectors (vec_id, embedding). Components become floor(scale * x). A row is no
    candidate of its own id. Vectors that are null or hold null or non-finite components take no part, neither do null ids;
    vectors of other lengths are never compared; fewer than k candidates: all. Repeated vec_ids are candidates each."""
    prepare(vectors.sparkSession)
    n_queries, n = vectors.agg(F.count(F.when(F.expr(queries), 1)), F.count("*")).first()
    groups = max(MIN_GROUPS, -(-n // (GROUP_BLOCKS * BLOCK_ROWS)))
    q_parts = max(1, -(-n_queries // QUERY_ROWS))
    plain = vectors.select("vec_id", "embedding", F.lit(None).cast("double").alias("floor"))
    asked = vectors.where(queries).select("vec_id", "embedding")
    # any k vectors' scores are a floor for the k best of all: those of a few blocks let most others go early
    some = plain.where(F.pmod(F.xxhash64("vec_id"), F.lit(max(1, n // PILOT))) == 0).repartition(max(1, min(n, PILOT) // BLOCK_ROWS))
    first = met(blocks(some, BLOCK_ROWS, scale), blocks(asked.withColumn("floor", F.lit(None).cast("double")).repartition(q_parts), QUERY_ROWS, scale), max(min(q_parts, 8), q_parts // PILOT_BLOCKS), k, "queries")
    floors = ranked(first, k).groupBy(F.col("query_id").alias("vec_id")).agg(F.min("score").alias("floor"), F.count("*").alias("n")).where(F.col("n") >= k).select("vec_id", "floor")
    again = asked.join(cut(floors), "vec_id", "left").select("vec_id", "embedding", "floor")
    found = met(blocks(plain, BLOCK_ROWS, scale), blocks(again.repartition(q_parts), QUERY_ROWS, scale), groups, k)
    return ranked(found, k).select("query_id", F.col("rank").cast("int"), "vec_id", "score")


def ranked(found: DataFrame, k: int) -> DataFrame:
    place = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
    return found.withColumn("rank", place).where(F.col("rank") <= k)


def met(c: DataFrame, q: DataFrame, groups: int, k: int, dealt: str = "vectors") -> DataFrame:
    """(query_id, vec_id, score): what each block of vectors has for each block of queries of its dimension. Blocks of what is dealt, the
    vectors or the queries, are dealt over groups and those of the other go to all of them. A task holds the vectors of one group and
    its blocks of queries pass by them one at a time: no row holds a pair of blocks."""
    own, all_ = F.pmod(F.xxhash64("ids"), F.lit(groups)).cast("int"), F.explode(F.sequence(F.lit(0), F.lit(groups - 1)))
    c = c.select((own if dealt == "vectors" else all_).alias("g"), F.lit(0).alias("kind"), "dim", "ids", "data", "lists", F.lit(None).cast("binary").alias("floors"))
    q = q.select((all_ if dealt == "vectors" else own).alias("g"), F.lit(1).alias("kind"), "dim", "ids", "data", F.lit(None).cast("binary").alias("lists"), "floors")

    def array(cell: pa.Scalar, kind: type) -> np.ndarray:
        return np.frombuffer(cell.as_buffer(), kind)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        group, held = None, []
        for batch in batches:
            for g, is_query, dim, *cells in zip(*batch.columns, strict=True):
                if g.as_py() != group:
                    group, held = g.as_py(), []
                d, (ids, data, lists, floors) = dim.as_py(), cells
                own_ids, rows = array(ids, np.int64), array(data, np.float64).reshape(len(ids.as_buffer()) // 8, d)
                if not is_query.as_py():
                    # copies: the batch goes when it has been read
                    held.append((d, own_ids.copy(), rows.copy(), array(lists, np.int32).reshape(rows.shape).copy()))
                    continue
                for dim_held, x_ids, x, order in held:
                    if dim_held == d:
                        found = best(own_ids, rows, array(floors, np.float64), x_ids, x, order, k)
                        yield pa.RecordBatch.from_arrays([pa.array(v, pa.int64()) for v in found], names=["query_id", "vec_id", "score"])

    placed = c.unionByName(q).repartition(groups, "g").sortWithinPartitions("g", "kind")
    return placed.mapInArrow(work, "query_id long, vec_id long, score long")
