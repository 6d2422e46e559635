"""What kind of topics the structural scores find."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import graph


def rank_gap(ranks: DataFrame, low: int, high: int, by: str, n: int) -> DataFrame:
    """The n topics in a band of popularity ranks that a structural rank puts furthest ahead: (topic, rank_f, rank, gap)."""
    gap = F.col(f"rank_{by}") - F.col("rank_f")
    return ranks.where(F.col("rank_f").between(low, high)).select("topic", "rank_f", F.col(f"rank_{by}").alias("rank"), gap.alias("gap")).orderBy("gap", "topic").limit(n)


def anatomy(edges: DataFrame, counts: DataFrame) -> DataFrame:
    """(topic, users, links, links_per_user): distinct users of each topic and the links among them."""
    users = counts.select("topic", "user").distinct()
    links = users.withColumnRenamed("user", "src").join(edges, "src").join(users.withColumnRenamed("user", "dst"), ["topic", "dst"]).groupBy("topic").agg(F.count("*").alias("links"))
    n = users.groupBy("topic").agg(F.count("*").alias("users"))
    both = n.join(links, "topic", "left").withColumn("links", F.coalesce("links", F.lit(0)).cast("long"))
    return both.withColumn("links_per_user", F.col("links") / F.col("users"))


def subgraph(edges: DataFrame, counts: DataFrame, topic: str) -> tuple[DataFrame, DataFrame]:
    """Nodes (user, m, size = log2 m, isolated) and edges of a topic's users, for drawing."""
    own = counts.where(F.col("topic") == topic).select("user", "m")
    links = graph.induced(edges, own)
    tied = links.select(F.explode(F.array("src", "dst")).alias("user")).distinct().withColumn("tied", F.lit(1))
    nodes = own.join(tied, "user", "left").select("user", "m", F.log2(F.col("m").cast("double")).alias("size"), F.coalesce(1 - F.col("tied"), F.lit(1)).alias("isolated"))
    return nodes, links


def rank_cdf(ranks: DataFrame, labels: DataFrame, by: str) -> DataFrame:
    """(category, topic, rank, cdf): the share of a category's topics up to each rank; topics without a label: none."""
    r = ranks.join(labels, "topic", "left").select(F.coalesce("category", F.lit("none")).alias("category"), "topic", F.col(f"rank_{by}").alias("rank"))
    return r.withColumn("cdf", F.cume_dist().over(Window.partitionBy("category").orderBy("rank")))


def outliers(scores: DataFrame, ranks: DataFrame, gap: int) -> DataFrame:
    """Topics that links lift (rank by g well ahead of rank by f), and how h ranks them."""
    return ranks.where(F.col("rank_f") - F.col("rank_g") >= gap).join(scores, "topic")


def alike_pair(scores: DataFrame, share: float = 0.95) -> DataFrame:
    """(topic, f, rank_f, rank_g, rank_h) of two topics that follow each other by mentions, the second with at least that share of the first's,
    and are furthest apart by links: what a count of mentions can't tell apart."""
    from .ranking import rank_all

    r = rank_all(scores).join(scores.select("topic", "f"), "topic")
    w = Window.orderBy("rank_f")
    each = r.select("topic", "f", "rank_f", "rank_g", F.lead("topic").over(w).alias("next"), F.lead("rank_g").over(w).alias("other"), F.lead("f").over(w).alias("near"))
    close = each.where(F.col("near").cast("double") >= F.lit(share) * F.col("f").cast("double"))
    best = close.orderBy(F.desc(F.abs(F.col("rank_g") - F.col("other"))), "topic").limit(1)
    names = best.select(F.explode(F.array("topic", "next")).alias("topic"))
    return r.join(F.broadcast(names), "topic", "left_semi").select("topic", "f", "rank_f", "rank_g", "rank_h")


def tied_share(edges: DataFrame, counts: DataFrame) -> DataFrame:
    """(topic, users, links, tied_share): users of each topic, links among them and the share of the users that have one."""
    users = counts.select("topic", "user").distinct()
    links = users.withColumnRenamed("user", "src").join(edges, "src").join(users.withColumnRenamed("user", "dst"), ["topic", "dst"]).select("topic", "src", "dst")
    ends = links.select("topic", F.explode(F.array("src", "dst")).alias("user")).groupBy("topic").agg((F.count("*") / 2).cast("long").alias("links"), F.count_distinct("user").alias("tied"))
    both = users.groupBy("topic").agg(F.count("*").alias("users")).join(ends, "topic", "left")
    return both.select("topic", "users", F.coalesce("links", F.lit(0)).cast("long").alias("links"), (F.coalesce("tied", F.lit(0)) / F.col("users")).alias("tied_share"))
