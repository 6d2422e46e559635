"""Trends over an unbounded log of mentions, with Structured Streaming.

Path B (default, throughput): each micro-batch is collapsed to counts and applied as a delta to the buckets of topics that it
touches; a list of what was written is put in place last, and a batch id that is there already is not applied again. Path A (latency): a keyed state per topic holds its users' counts and running scores."""

from __future__ import annotations

import json
import sys
from collections.abc import Iterator

import pandas as pd
from pyspark import cloudpickle
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.stateful_processor import StatefulProcessor, StatefulProcessorHandle

from strtrend.operators.incremental import apply_delta
from strtrend.operators.mentions import count_profile
from strtrend.operators.sampling import keep
from strtrend.operators.scores import score_topics

COUNTS = "topic string, user bigint, m bigint"
SCORES = "topic string, f decimal(38,0), s2 decimal(38,0), g decimal(38,0), h decimal(38,0)"
EVENTS = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, props string"


def read_events(spark: SparkSession, folder: str, topic: str = "k", glob: str = "*.parquet", files: int | None = None) -> DataFrame:
    """A file stream of the events table as mentions; timestamps become TIMESTAMP, which watermarks need."""
    reader = spark.readStream.schema(EVENTS).option("pathGlobFilter", glob)
    if files:
        reader = reader.option("maxFilesPerTrigger", files)
    t = F.get_json_object("props", "$.k") if topic == "k" else F.col("event_type")
    return reader.parquet(folder).select(F.col("event_id").cast("string").alias("mention_id"), F.col("user_id").alias("user"), t.alias("topic"), F.col("ts").cast("timestamp").alias("ts"))


def prepare(mentions: DataFrame, p: float = 1.0, seed: int = 0, late: str = "40 days") -> DataFrame:
    """Deliveries made once, and sampled before any state is touched."""
    return (mentions if p >= 1 else keep(mentions, p, seed)).withWatermark("ts", late).dropDuplicatesWithinWatermark(["mention_id"])


class Store:
    """Counts and scores under a folder, in buckets of topics. A batch writes anew the buckets whose topics it holds, in a folder of its
    own, and then a list that says which batch wrote each bucket last. The list of the largest batch is the state: a run that
    dies before its list is there changed nothing, and no list is ever replaced."""

    def __init__(self, spark: SparkSession, folder: str, buckets: int = 16):
        self.spark, self.folder, self.buckets = spark, folder, buckets

    def _path(self, name: str):
        path = self.spark._jvm.org.apache.hadoop.fs.Path(f"{self.folder}/{name}")
        return path.getFileSystem(self.spark._jsc.hadoopConfiguration()), path

    def versions(self) -> list[int]:
        """Batches whose lists are there, in order."""
        fs, path = self._path("lists")
        names = [x.getPath().getName() for x in fs.listStatus(path)] if fs.exists(path) else []
        return sorted(int(n) for n in names if n.isdigit())

    def version(self) -> int:
        return max(self.versions(), default=-1)

    def _list(self, batch: int) -> dict[str, int]:
        return json.loads(self.spark.read.text(f"{self.folder}/lists/{batch}").first()[0]) if batch >= 0 else {}

    def commit(self, batch: int, written: dict[str, int]) -> None:
        """Writes the list under another name and renames it, so that it is there whole or not at all."""
        fs, hidden = self._path(f"lists/_{batch}")
        _, shown = self._path(f"lists/{batch}")
        stream = fs.create(hidden, True)
        stream.write(bytearray(json.dumps(written).encode()))
        stream.close()
        if not fs.rename(hidden, shown) and not fs.exists(shown):
            raise OSError(f"list of batch {batch} could not be put in place")

    def _read(self, kind: str, schema: str, buckets: list[int] | None = None) -> DataFrame:
        where = {int(b): v for b, v in self._list(self.version()).items() if buckets is None or int(b) in buckets}
        paths = [f"{self.folder}/{kind}/{v}/bucket={b}" for b, v in where.items()]
        fs, _ = self._path(kind)
        paths = [p for p in paths if fs.exists(self.spark._jvm.org.apache.hadoop.fs.Path(p))]
        return self.spark.read.schema(schema).parquet(*paths) if paths else self.spark.createDataFrame([], schema)

    def counts(self, buckets: list[int] | None = None) -> DataFrame:
        return self._read("counts", COUNTS, buckets)

    def scores(self, buckets: list[int] | None = None) -> DataFrame:
        return self._read("scores", SCORES, buckets)

    def bucket(self):
        return F.pmod(F.xxhash64("topic"), F.lit(self.buckets)).cast("int")

    def apply(self, batch: DataFrame, batch_id: int, edges: DataFrame) -> None:
        if batch_id <= self.version():
            return
        delta = count_profile(batch).persist()
        touched = sorted(r[0] for r in delta.select(self.bucket()).distinct().collect())  # at most as many as there are buckets
        if touched:
            counts, scores = apply_delta(self.counts(touched), self.scores(touched), delta, edges)
            for kind, rows in (("counts", counts), ("scores", scores.select("topic", "f", "s2", "g", "h"))):
                split = rows.withColumn("bucket", self.bucket()).repartition(len(touched), "bucket")
                split.write.mode("overwrite").partitionBy("bucket").parquet(f"{self.folder}/{kind}/{batch_id}")
        delta.unpersist()
        self.commit(batch_id, self._list(self.version()) | {str(b): batch_id for b in touched})

    def vacuum(self) -> None:
        """Removes what the latest list doesn't name: folders of buckets that were written again since, and older lists."""
        latest = self.version()
        named = self._list(latest)
        for kind in ("counts", "scores"):
            fs, top = self._path(kind)
            for v in fs.listStatus(top) if fs.exists(top) else []:
                batch = int(v.getPath().getName())
                for b in fs.listStatus(v.getPath()):
                    name = b.getPath().getName()
                    if batch <= latest and name.startswith("bucket=") and named.get(name.removeprefix("bucket=")) != batch:
                        fs.delete(b.getPath(), True)
        for old in self.versions()[:-1]:
            fs, path = self._path(f"lists/{old}")
            fs.delete(path, False)


def start(mentions: DataFrame, edges: DataFrame, store: Store, checkpoint: str, p: float = 1.0, seed: int = 0) -> StreamingQuery:
    """Path B over what is there now. With p < 1 the store holds the sample's scores: estimates(store, p) scales them."""
    ready = prepare(mentions, p, seed)
    return ready.writeStream.foreachBatch(lambda df, i: store.apply(df, i, edges)).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def estimates(store: Store, p: float) -> DataFrame:
    """(topic, f_est, g_est, h_est): running estimates of the whole stream's scores from the sample that the store has seen so far."""
    s = store.scores()
    return s.select("topic", (F.col("f").cast("double") / p).alias("f_est"), *((F.col(c).cast("double") / (p * p)).alias(f"{c}_est") for c in "gh"))


class TopicState(StatefulProcessor):
    """Per topic: a map of user counts and the running f, s2, g, h. Rows bring the user's neighbours."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.counts = handle.getMapState("counts", "user bigint", "m bigint")
        self.totals = handle.getValueState("totals", "f bigint, s2 bigint, g bigint, h bigint")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        f, s2, g, h = self.totals.get() if self.totals.exists() else (0, 0, 0, 0)
        held: dict[int, int] = {}

        def count(u: int) -> int:
            if u not in held:
                held[u] = self.counts.getValue((u,))[0] if self.counts.containsKey((u,)) else 0
            return held[u]

        changed = set()
        for frame in rows:
            for user, outs, ins in zip(frame.user.tolist(), frame.outs, frame.ins, strict=True):
                near = sum(count(int(v)) for v in outs) + sum(count(int(v)) for v in ins)
                own = count(user)
                g += near
                h += 2 * (f - own) - near
                f += 1
                s2 += 2 * own + 1
                held[user] = own + 1
                changed.add(user)
        for u in changed:
            self.counts.updateValue((u,), (held[u],))
        self.totals.update((f, s2, g, h))
        yield pd.DataFrame({"topic": [key[0]], "f": [f], "s2": [s2], "g": [g], "h": [h]})

    def close(self) -> None:
        pass


def enrich(mentions: DataFrame, adjacency: DataFrame) -> DataFrame:
    none = F.array().cast("array<bigint>")
    return mentions.join(adjacency, "user", "left").select("topic", "user", F.coalesce("outs", none).alias("outs"), F.coalesce("ins", none).alias("ins"))


def keyed_scores(mentions: DataFrame, adjacency: DataFrame) -> DataFrame:
    """Path A: (topic, f, s2, g, h) updates; needs the RocksDB state store provider."""
    # the driver's own streaming worker finds no shipped files: it gets the class itself
    cloudpickle.register_pickle_by_value(sys.modules[__name__])
    rows = enrich(mentions, adjacency)
    return rows.groupBy("topic").transformWithStateInPandas(statefulProcessor=TopicState(), outputStructType="topic string, f bigint, s2 bigint, g bigint, h bigint", outputMode="Update", timeMode="None")


def windowed_scores(mentions: DataFrame, edges: DataFrame, size: str, slide: str | None = None) -> DataFrame:
    """(window_start, topic, f, g, h) over tumbling or sliding windows of a batch log: counts of each window, then scores with
    the window as part of the topic. Pair scores of panes don't add up to a window's, counts do."""
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    keyed = mentions.select(F.to_json(F.struct(w.start.cast("string").alias("w"), F.col("topic").alias("t"))).alias("topic"), "user")
    s = score_topics(edges, count_profile(keyed))
    return s.select(F.get_json_object("topic", "$.w").cast("timestamp").alias("window_start"), F.get_json_object("topic", "$.t").alias("topic"), "f", "g", "h")


def windowed_counts(mentions: DataFrame, size: str, slide: str | None = None, late: str = "1 day") -> DataFrame:
    """(window, topic, user, m) of a stream, for append mode: late rows beyond the watermark are dropped."""
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    return mentions.withWatermark("ts", late).groupBy(w.alias("window"), "topic", "user").agg(F.count("*").alias("m"))


def sessions(mentions: DataFrame, gap: str = "30 minutes") -> DataFrame:
    """(topic, began, ended, mentions): bursts of a topic's activity."""
    return mentions.groupBy("topic", F.session_window("ts", gap).alias("s")).agg(F.count("*").alias("mentions")).select("topic", F.col("s.start").alias("began"), F.col("s.end").alias("ended"), "mentions")


def neighbour_replies(mentions: DataFrame, edges: DataFrame, lag: str, late: str = "1 day") -> DataFrame:
    """Stream-stream join: mentions followed, within lag, by one of a neighbour on the same topic."""
    a = mentions.join(edges, mentions.user == edges.src).select("topic", F.col("dst").alias("nbr"), F.col("ts").alias("t1"), F.col("mention_id").alias("i1")).withWatermark("t1", late)
    b = mentions.select(F.col("topic").alias("topic2"), F.col("user").alias("user2"), F.col("ts").alias("t2"), F.col("mention_id").alias("i2")).withWatermark("t2", late)
    return a.join(b, F.expr(f"topic = topic2 and nbr = user2 and t2 > t1 and t2 <= t1 + interval {lag}")).select("topic", "i1", "i2")


def throughput(query: StreamingQuery) -> float:
    """Mentions per second over the micro-batches of a query that has run."""
    done = [p for p in query.recentProgress if p["numInputRows"]]
    return sum(p["numInputRows"] for p in done) / max(1e-9, sum(p["durationMs"]["triggerExecution"] for p in done) / 1000)
