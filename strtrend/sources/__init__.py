"""Tables, and the graphs and mention logs that the workloads derive from them.

Graphs are (src, dst): distinct, no self-loops; dst is a neighbour of src. Mentions are (mention_id, user, topic, ts)."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StringType, StructField, StructType, TimestampType

from strtrend import ship

#: Passages of fewer than three words that are broadcast.
SHORT_PASSAGES = 10_000
EDGES = StructType([StructField("src", LongType(), False), StructField("dst", LongType(), False)])
MENTIONS = StructType([StructField("mention_id", StringType(), False), StructField("user", LongType(), False), StructField("topic", StringType(), False), StructField("ts", TimestampType())])


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    ship(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_edges(spark: SparkSession, path: str, fmt: str = "csv", **options) -> DataFrame:
    """An edge list from CSV, JSON or Parquet with the declared schema, cleaned."""
    from strtrend.operators.graph import clean

    return clean(spark.read.schema(EDGES).options(**options).format(fmt).load(path))


def read_mentions(spark: SparkSession, path: str, fmt: str = "csv", **options) -> DataFrame:
    return spark.read.schema(MENTIONS).options(**options).format(fmt).load(path)


def write_log(mentions: DataFrame, path: str, buckets: int = 1000, seed: int = 0) -> None:
    """The log laid out by sample bucket: rate p then reads the first p * buckets folders, and samples of lower rates nest."""
    from strtrend.operators.sampling import unit

    mentions.withColumn("bucket", F.floor(unit(F.col("mention_id"), seed) * buckets).cast("int")).write.mode("overwrite").partitionBy("bucket").parquet(path)


def read_log(spark: SparkSession, path: str, p: float = 1.0, buckets: int = 1000) -> DataFrame:
    """Mentions of a log written by write_log, at rate p: partition pruning instead of a filter over all of it."""
    return spark.read.parquet(path).where(F.col("bucket") < round(p * buckets))


def write_bucketed(df: DataFrame, name: str, key: str, buckets: int) -> None:
    """A table bucketed and sorted by key: joins on it need no shuffle of this side."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(name)


def _pairs(df: DataFrame) -> DataFrame:
    return df.where("src <> dst").select(F.col("src").cast("long"), F.col("dst").cast("long")).distinct()


# Graphs ------------------------------------------------------------------------------------------------------------------


def follow_commerce(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers: each to the next three of its nation and segment, every other such link back, and to the three richest of
    its nation."""
    c = load(spark, sf_dir, "customer").select("c_custkey", "c_nationkey", "c_mktsegment", "c_acctbal")
    w = Window.partitionBy("c_nationkey", "c_mktsegment").orderBy("c_custkey")
    near = c.select(F.col("c_custkey").alias("src"), F.array(*(F.lead("c_custkey", i).over(w) for i in (1, 2, 3))).alias("next"))
    near = near.select("src", F.explode("next").alias("dst")).where("dst is not null")
    back = near.where("(src + dst) % 2 = 0").select(F.col("dst").alias("src"), F.col("src").alias("dst"))
    rich = c.withColumn("r", F.row_number().over(Window.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey"))).where("r <= 3")
    hubs = c.select(F.col("c_custkey").alias("src"), "c_nationkey").join(F.broadcast(rich.select("c_nationkey", F.col("c_custkey").alias("dst"))), "c_nationkey").select("src", "dst")
    return _pairs(near.unionByName(back).unionByName(hubs))


def follow_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Event users: each to the user of the event before, of the same type and day."""
    e = load(spark, sf_dir, "events")
    w = Window.partitionBy("event_type", F.to_date("ts")).orderBy("ts", "event_id")
    return _pairs(e.select(F.col("user_id").alias("src"), F.lag("user_id").over(w).alias("dst")).where("dst is not null"))


def follow_docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents: each to the next three of its source and language."""
    w = Window.partitionBy("source", "lang").orderBy("doc_id")
    d = load(spark, sf_dir, "documents").select("doc_id", "source", "lang")
    near = d.select(F.col("doc_id").alias("src"), F.array(*(F.lead("doc_id", i).over(w) for i in (1, 2, 3))).alias("next"))
    return _pairs(near.select("src", F.explode("next").alias("dst")).where("dst is not null"))


#: Roles as numbers, so that a speaker (conv_id, role) is one BIGINT.
ROLES = ("assistant", "system", "user")


def speaker() -> Column:
    role = F.array_position(F.array(*map(F.lit, ROLES)), F.col("role"))
    return (F.col("conv_id") * 4 + role).cast("long")


def follow_dialogue(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Speakers of a dialogue: each to the one of the turn before."""
    c = load(spark, sf_dir, "conversations").select("conv_id", "turn", speaker().alias("src"))
    w = Window.partitionBy("conv_id").orderBy("turn")
    return _pairs(c.select("src", F.lag("src").over(w).alias("dst")).where("dst is not null"))


def follow_knn(spark: SparkSession, sf_dir: str, k: int = 5, block: int = 2048) -> DataFrame:
    """Vectors: each to the k of largest cosine, ties to the smaller id. An all-pairs workload, in blocks: a row holds a block of
    vectors, two blocks meet in one matrix product that keeps each vector's k best, and a ranked window takes the k best of those."""
    ship(spark)
    v = load(spark, sf_dir, "embeddings").select(F.col("vec_id").cast("long"), F.col("embedding").cast("array<double>").alias("x"))
    n = max(1, -(-v.count() // block))
    packed = v.groupBy(F.pmod(F.xxhash64("vec_id"), F.lit(n)).alias("b")).agg(F.collect_list(F.struct("vec_id", "x")).alias("rows"))
    a = packed.select(F.explode(F.sequence(F.lit(0).cast("long"), F.lit(n - 1).cast("long"))).alias("b"), F.col("rows").alias("left"))

    def nearest(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            for left, right in zip(f.left, f.right, strict=True):
                (i, x), (j, y) = ((np.array([r["vec_id"] for r in rows], np.int64), np.stack([r["x"] for r in rows])) for rows in (left, right))
                x, y = (z / np.maximum(np.linalg.norm(z, axis=1, keepdims=True), 1e-300) for z in (x, y))
                cos = np.round(x @ y.T, 9)
                cos[i[:, None] == j[None]] = -np.inf
                order = np.lexsort((np.broadcast_to(j, cos.shape), -cos), axis=1)[:, :k]
                src, dst, c = np.repeat(i, order.shape[1]), j[order].ravel(), np.take_along_axis(cos, order, 1).ravel()
                real = np.isfinite(c)
                yield pd.DataFrame({"src": src[real], "dst": dst[real], "cos": c[real]})

    met = a.join(packed.withColumnRenamed("rows", "right"), "b").select("left", "right").mapInPandas(nearest, "src long, dst long, cos double")
    w = Window.partitionBy("src").orderBy(F.desc("cos"), "dst")
    return met.withColumn("r", F.row_number().over(w)).where(F.col("r") <= k).select("src", "dst")


def hosts_of_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(page_id, user, host, html): pages with their host, numbered by its hash."""
    p = load(spark, sf_dir, "pages").select("page_id", F.lower(F.expr("try_parse_url(url, 'HOST')")).alias("host"), "html").where("host is not null")
    return p.select("page_id", F.conv(F.substring(F.md5("host"), 1, 15), 16, 10).cast("long").alias("user"), "host", "html")


def page_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(mention_id, user, topic): the normalised words that each page links to, once a page; the user is the page's host."""
    from strtrend.functions import normalize_label

    links = F.regexp_extract_all("html", F.lit('href="/([^"]*)"'), F.lit(1))
    words = F.explode(F.array_distinct(F.transform(links, normalize_label))).alias("topic")
    each = hosts_of_pages(spark, sf_dir).select("page_id", "user", words).where("topic is not null")
    return each.select(F.concat_ws("-", "page_id", "topic").alias("mention_id"), "user", "topic")


def follow_sites(spark: SparkSession, sf_dir: str, shared: int = 6) -> DataFrame:
    """Hosts: each to the others that link to at least so many words that it links to as well.

    Of that many words in common one at least is not among a host's most frequent shared - 1, so only the others are looked up;
    a word that all hosts link to makes no pairs. The words of the pairs found are then counted."""
    words = page_links(spark, sf_dir).select("user", "topic").distinct()
    often = words.groupBy("topic").agg(F.count("*").alias("n")).where("n > 1")
    place = F.row_number().over(Window.partitionBy("user").orderBy(F.desc("n"), "topic"))
    rare = words.join(often, "topic").withColumn("place", place).where(F.col("place") >= shared).select("user", "topic")
    met = rare.toDF("src", "topic").join(rare.toDF("dst", "topic"), "topic").where("src < dst").select("src", "dst").distinct()
    both = met.join(words.toDF("src", "topic"), "src").join(words.toDF("dst", "topic"), ["dst", "topic"])
    pairs = both.groupBy("src", "dst").agg(F.count("*").alias("n")).where(F.col("n") >= shared)
    return pairs.select(F.explode(F.array(F.struct("src", "dst"), F.struct(F.col("dst").alias("src"), F.col("src").alias("dst")))).alias("e")).select("e.src", "e.dst")


# Mentions ----------------------------------------------------------------------------------------------------------------


def _lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    l = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity")
    o = load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderdate")
    key = F.concat_ws("-", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", F.col("l_quantity").cast("long"))
    return l.join(o, F.col("l_orderkey") == F.col("o_orderkey")).select(key.alias("mention_id"), F.col("o_custkey").alias("user"), "l_partkey", F.col("o_orderdate").cast("timestamp").alias("ts"))


def brand_mentions(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = load(spark, sf_dir, "part").select("p_partkey", "p_brand")
    return _lines(spark, sf_dir).join(p, F.col("l_partkey") == F.col("p_partkey")).select("mention_id", "user", F.col("p_brand").alias("topic"), "ts")


def part_mentions(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _lines(spark, sf_dir).select("mention_id", "user", F.col("l_partkey").cast("string").alias("topic"), "ts")


def skewed_mentions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Parts folded by a cubic, so that few topics take most of the mentions."""
    n = load(spark, sf_dir, "part").agg(F.count("*").alias("n"))
    topic = F.expr("l_partkey * l_partkey * l_partkey div (n * n)").cast("string")
    return _lines(spark, sf_dir).crossJoin(F.broadcast(n)).select("mention_id", "user", topic.alias("topic"), "ts")


def two_halves_mentions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Brands, dispersed over the graph, and nations, clustered in it, equally popular."""
    brands = brand_mentions(spark, sf_dir).select(F.concat(F.lit("b:"), "mention_id").alias("mention_id"), "user", F.concat(F.lit("b:"), "topic").alias("topic"), "ts")
    c = load(spark, sf_dir, "customer").select("c_custkey", "c_nationkey")
    nations = _lines(spark, sf_dir).join(c, F.col("user") == F.col("c_custkey")).select(F.concat(F.lit("n:"), "mention_id").alias("mention_id"), "user", F.concat(F.lit("n:"), F.col("c_nationkey").cast("string")).alias("topic"), "ts")
    return brands.unionByName(nations)


def event_mentions(spark: SparkSession, sf_dir: str, topic: str = "k") -> DataFrame:
    """topic: "k" for the number in props, or "event_type"."""
    t = F.get_json_object("props", "$.k") if topic == "k" else F.col("event_type")
    return load(spark, sf_dir, "events").select(F.col("event_id").cast("string").alias("mention_id"), F.col("user_id").alias("user"), t.alias("topic"), F.col("ts").cast("timestamp").alias("ts"))


def word_mentions(df: DataFrame, user, least: int = 6) -> DataFrame:
    """(user, topic): each distinct normalised word of at least so many letters, once per row of df (text)."""
    from strtrend.functions import normalize_label

    words = F.array_distinct(F.transform(F.split("text", " "), normalize_label))
    return df.select(user.alias("user"), F.explode(words).alias("topic")).where(F.length("topic") >= least)


def passage_mentions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(user = doc_id, topic = item_id) where a document holds a benchmark passage. Between blanks, the words of a passage but its first
    and last stand whole in the document: the longest of them is looked up in an equi-join, and contains decides. Passages of
    fewer than three words, of which there are few, go by contains alone."""
    d = load(spark, sf_dir, "documents").select("doc_id", "text")
    words = F.split("passage", " ")
    inner = F.slice(words, 2, F.greatest(F.size(words) - 2, F.lit(0)))
    longest = F.array_max(F.transform(inner, lambda x: F.struct(F.length(x).alias("n"), x.alias("w"))))["w"]
    b = load(spark, sf_dir, "benchmark").select("item_id", F.col("text").alias("passage")).withColumn("seed", longest)
    hit = F.col("text").contains(F.col("passage"))
    found = d.select("doc_id", "text", F.explode(F.array_distinct(F.split("text", " "))).alias("seed")).join(b.where("seed is not null"), "seed").where(hit)
    rest = b.where("seed is null")
    few = rest.limit(SHORT_PASSAGES + 1).count() <= SHORT_PASSAGES
    short = d.join(F.broadcast(rest) if few else rest, hit)
    return found.select("doc_id", "item_id").unionByName(short.select("doc_id", "item_id")).select(F.col("doc_id").alias("user"), F.col("item_id").cast("string").alias("topic"))
