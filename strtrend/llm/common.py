"""Shared pieces of the training-data operators: lineage cuts, bounded byte slices of Arrow text columns, graph components."""

from __future__ import annotations

import tempfile
from collections.abc import Iterator
from uuid import uuid4

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from strtrend import ship

#: Bytes of text that a Python worker handles at once.
SLICE_BYTES = 4 << 20
#: Rows of an Arrow batch. Texts of 100 KB in batches of Spark's 10,000 rows would be a gigabyte in each Python worker.
BATCH_ROWS = "2000"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    prepare(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def prepare(spark: SparkSession) -> None:
    """Code on the executors, and smaller Arrow batches unless the session has its own size."""
    ship(spark)
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if spark.conf.get(key) == "10000":
        spark.conf.set(key, BATCH_ROWS)


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir, or one of our own where it is unset (tests). On a cluster
    it must be set: no folder of one machine will do."""
    prepare(spark)
    sc = spark.sparkContext
    where = spark.conf.get("spark.checkpoint.dir", None) or sc.getCheckpointDir()
    if where is None:
        if not sc.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        where = "file://" + tempfile.mkdtemp(prefix="strtrend-")
    if sc.getCheckpointDir() is None:
        sc.setCheckpointDir(where)
    return where


#: Folders that cut, written and others have made, in order, by application.
_MADE: dict[str, list[str]] = {}


def note(spark: SparkSession, path: str) -> str:
    """Remembers a folder that remove_made may delete."""
    _MADE.setdefault(spark.sparkContext.applicationId, []).append(path)
    return path


def made(spark: SparkSession) -> int:
    """How many folders have been made so far."""
    return len(_MADE.get(spark.sparkContext.applicationId, []))


def remove_made(spark: SparkSession, since: int = 0) -> None:
    """Deletes the folders made after the first since ones. For when nothing will read them any more: a DataFrame that an operator has
    returned does until it is written."""
    paths = _MADE.get(spark.sparkContext.applicationId, [])
    for p in paths[since:]:
        where = spark._jvm.org.apache.hadoop.fs.Path(p)
        where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)
    del paths[since:]


def cut(df: DataFrame) -> DataFrame:
    """df, computed once and kept in the shared folder: survives lost executors, unlike a local checkpoint."""
    spark = df.sparkSession
    shared_dir(spark)
    kept = df.checkpoint(eager=True)
    file = kept._jdf.queryExecution().logical().rdd().getCheckpointFile()
    if file.isDefined():
        note(spark, file.get())
    return kept


def written(df: DataFrame) -> DataFrame:
    """df, computed once and kept as a compressed table in the shared folder."""
    path = note(df.sparkSession, f"{shared_dir(df.sparkSession)}/tables/{uuid4().hex}")
    df.write.option("compression", "zstd").parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def text_column(batch: pa.RecordBatch, name: str = "text") -> pa.Array:
    """The column as 64-bit-offset strings, null as empty."""
    col = batch.column(batch.schema.get_field_index(name))
    if isinstance(col, pa.ChunkedArray):
        col = col.combine_chunks()
    return col.cast(pa.large_string()).fill_null("")


def raw_bytes(col: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes of all texts after another, and len(col) + 1 offsets."""
    n = len(col)
    _, offsets, data = col.buffers()
    at = np.frombuffer(offsets, np.int64, n + 1, col.offset * 8) if n else np.zeros(1, np.int64)
    if data is None or at[-1] == at[0]:
        return np.zeros(0, np.uint8), at - at[0]
    return np.frombuffer(data, np.uint8, at[-1] - at[0], at[0]), at - at[0]


def runs_of_rows(at: np.ndarray, most: int = SLICE_BYTES) -> Iterator[tuple[int, int]]:
    """[a, b) row ranges of at most so many bytes (a row alone may have more)."""
    a, n = 0, len(at) - 1
    while a < n:
        b = max(a + 1, int(np.searchsorted(at, at[a] + most, "right")) - 1)
        yield a, b
        a = b


def least_reached(u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The ids of edges u, v, and the smallest id that each reaches: roots are hung below their least neighbour, then paths are cut short."""
    ids, at = np.unique(np.concatenate([u, v]), return_inverse=True)
    a, b = at[: len(u)], at[len(u) :]
    root = np.arange(len(ids))
    while True:
        x, y = root[a], root[b]
        apart = x != y
        if not apart.any():
            return ids, ids[root]
        a, b, x, y = a[apart], b[apart], x[apart], y[apart]
        np.minimum.at(root, np.maximum(x, y), np.minimum(x, y))
        while (root[root] != root).any():
            root = root[root]


def components(edges: DataFrame, at_once: int = 0) -> DataFrame:
    """(id, component): the smallest id that each id of edges (u, v) reaches.

    Alternating star contraction: each round joins every id with the smallest of its neighbours, so rounds grow with the
    logarithm of the graph and every row stays one (id, id) pair; no component is ever gathered in one place.
    Ids without edges don't appear. Null ids are left out.

    at_once: so many pairs of BIGINT ids, 16 bytes each, are solved in one task, and only more go in rounds. Each exchange of a round
    costs the driver a thread for a minute, however small the graph."""
    now = cut(
        edges.where("u is not null and v is not null and u <> v")
        .select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
        .distinct()
    )
    seen = None
    while True:
        mark = now.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if mark == seen or not mark[0]:
            break
        if mark[0] <= at_once and {t for _, t in now.dtypes} == {"bigint"}:

            def solve(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
                parts = [(b.column(0).to_numpy(), b.column(1).to_numpy()) for b in batches]
                if parts:
                    found = least_reached(*(np.concatenate(x) for x in zip(*parts, strict=True)))
                    yield pa.RecordBatch.from_arrays(list(map(pa.array, found)), names=["id", "component"])

            return now.coalesce(1).mapInArrow(solve, "id long, component long")
        seen = mark
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        small = large.groupBy("u").agg(F.min("v").alias("m"))
        linked = large.join(small, "u").select(F.explode(F.array(F.struct("u", F.col("m").alias("v")), F.struct(F.col("v").alias("u"), F.col("m").alias("v")))).alias("e"))
        now = cut(linked.select("e.u", "e.v").where("u <> v").distinct())
    return now.select(F.col("u").alias("id"), F.col("v").alias("component")).unionByName(now.select(F.col("v").alias("id"), F.col("v").alias("component")).distinct())
